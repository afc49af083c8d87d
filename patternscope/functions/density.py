"""Exact density of a coverage histogram on the driver: subsets, orbits, components, a submodular solver, a flow certificate.

A histogram maps a bitmask of pattern positions to the number of data vertices whose roles are exactly those. The coverage of a
group U is the number of vertices with a role in U; the support is the least coverage per member of U, floored.
"""

from __future__ import annotations

from collections import deque
from fractions import Fraction

import numpy as np


def coverage(hist: dict[int, int], group: int) -> int:
    return sum(c for mask, c in hist.items() if mask & group)


def weight_of(group: int, sizes: list[int]) -> int:
    return sum(s for i, s in enumerate(sizes) if group >> i & 1)


def overlap_components(hist: dict[int, int], m: int) -> list[int]:
    """Masks of positions that are tied by shared vertices."""
    parts = [1 << i for i in range(m)]
    for mask in hist:
        hit = [p for p in parts if p & mask]
        if len(hit) > 1:
            parts = [p for p in parts if not p & mask] + [sum(hit)]
    return sorted(parts)


def _subsets(group: int):
    sub = group
    while sub:
        yield sub
        sub = (sub - 1) & group


def density_rho(hist: dict[int, int], sizes: list[int], separable: bool = True, tau: int | None = None) -> tuple[Fraction, int]:
    """The least coverage per weight and a group that has it. ``sizes``: members of each position (1, or an orbit's). With
    ``separable`` only groups within one component are met; with ``tau`` the scan ends once the floor is at most ``tau``."""
    whole = (1 << len(sizes)) - 1
    best, witness = None, 0
    for part in overlap_components(hist, len(sizes)) if separable else [whole]:
        for group in _subsets(part):
            value = Fraction(coverage(hist, group), weight_of(group, sizes))
            if best is None or value < best or value == best and group.bit_count() < witness.bit_count():
                best, witness = value, group
                if tau is not None and best.numerator // best.denominator <= tau:
                    return best, witness
    return best if best is not None else Fraction(0), witness


def orbit_histogram(hist: dict[int, int], parts: tuple) -> dict[int, int]:
    """Vertex-level masks to orbit-level ones."""
    out: dict[int, int] = {}
    for mask, c in hist.items():
        m = sum(1 << i for i, part in enumerate(parts) if any(mask >> v & 1 for v in part))
        out[m] = out.get(m, 0) + c
    return out


def density_at_least_flow(hist: dict[int, int], sizes: list[int], k: int) -> bool:
    """Whether every position can be given k private vertices per member: a flow of k times all members through the masks."""
    if k <= 0:
        return True
    m, masks = len(sizes), list(hist)
    room = {i: {} for i in range(m + len(masks) + 2)}
    s, t = m + len(masks), m + len(masks) + 1

    def arc(a, b, c):
        room[a][b] = room[a].get(b, 0) + c
        room[b].setdefault(a, 0)

    for i in range(m):
        arc(s, i, k * sizes[i])
    for j, mask in enumerate(masks):
        arc(m + j, t, hist[mask])
        for i in range(m):
            if mask >> i & 1:
                arc(i, m + j, hist[mask])
    need, flow = k * sum(sizes), 0
    while flow < need:
        back, queue = {s: None}, deque([s])
        while queue and t not in back:
            a = queue.popleft()
            for b, c in room[a].items():
                if c > 0 and b not in back:
                    back[b] = a
                    queue.append(b)
        if t not in back:
            return False
        step, b = need - flow, t
        while back[b] is not None:
            step, b = min(step, room[back[b]][b]), back[b]
        b = t
        while back[b] is not None:
            room[back[b]][b] -= step
            room[b][back[b]] += step
            b = back[b]
        flow += step
    return True


def min_norm_negative(hist: dict[int, int], sizes: list[int], k: int, tol: float = 1e-9) -> bool:
    """Whether some group has coverage - k * weight below 0: minimises that submodular function by the minimum-norm point of
    its base polytope."""
    m = len(sizes)

    def vertex(order) -> np.ndarray:
        x, group, last = np.zeros(m), 0, 0.0
        for i in order:
            group |= 1 << i
            value = coverage(hist, group) - k * weight_of(group, sizes)
            x[i], last = value - last, value
        return x

    points, w = [vertex(range(m))], np.array([1.0])
    for _ in range(1000):
        x = w @ np.array(points)
        q = vertex(np.argsort(x, kind="stable"))
        if x @ x <= x @ q + tol * max(1.0, x @ x):
            break
        points.append(q)
        w = np.append(w, 0.0)
        while True:
            p = np.array(points)
            gram = np.ones((len(p) + 1, len(p) + 1))
            gram[0, 0], gram[1:, 1:] = 0, p @ p.T
            alpha = np.linalg.lstsq(gram, np.r_[1.0, np.zeros(len(p))], rcond=None)[0][1:]
            if (alpha > tol).all():
                w = alpha
                break
            low = alpha <= tol
            theta = min(1.0, np.min(w[low] / np.maximum(w[low] - alpha[low], 1e-300)))
            w = theta * alpha + (1 - theta) * w
            keep = w > tol
            if keep.all():
                keep[np.argmin(w)] = False
            points, w = [a for a, b in zip(points, keep) if b], w[keep] / w[keep].sum()
    x = w @ np.array(points)
    order = np.argsort(x, kind="stable")
    group = 0
    for i in order:  # the minimiser is a prefix of the order; exact integers decide
        group |= 1 << int(i)
        if coverage(hist, group) - k * weight_of(group, sizes) < 0:
            return True
    return False


def density_support(hist: dict[int, int], sizes: list[int], solver: str = "subsets", separable: bool = True) -> int:
    """Floored support. Solvers: 'subsets', 'flow' and 'submodular' (binary search over the integer answer)."""
    if solver == "subsets":
        rho, _ = density_rho(hist, sizes, separable)
        return rho.numerator // rho.denominator
    ok = {"flow": lambda k: density_at_least_flow(hist, sizes, k), "submodular": lambda k: not min_norm_negative(hist, sizes, k)}[solver]
    lo, hi = 0, min(coverage(hist, 1 << i) // s for i, s in enumerate(sizes))
    while lo < hi:
        mid = (lo + hi + 1) // 2
        lo, hi = (mid, hi) if ok(mid) else (lo, mid - 1)
    return lo


def density_bounds(confirmed: dict[int, int], possible: dict[int, int], sizes: list[int], tau: int | None = None) -> tuple[int, int]:
    """Floored lower and upper bound from the histograms of confirmed, and of confirmed or undecided vertices."""
    low, _ = density_rho(confirmed, sizes) if confirmed else (Fraction(0), 0)
    high, _ = density_rho(possible, sizes, tau=tau) if possible else (Fraction(0), 0)
    return low.numerator // low.denominator, high.numerator // high.denominator
