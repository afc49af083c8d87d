"""Small connected vertex-labelled patterns: canonical codes, automorphism orbits, extensions, topology. Driver side only."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property, lru_cache
from itertools import combinations


@dataclass(frozen=True)
class Pattern:
    """Labels by vertex 0..n-1 and edges (a, b) with a < b. Embeddings are injective and need only these edges."""

    labels: tuple
    edges: frozenset

    @staticmethod
    def of(labels, edges) -> "Pattern":
        es = frozenset((min(a, b), max(a, b)) for a, b in edges)
        n = len(labels)
        if not es or any(a == b or not 0 <= a < n or not 0 <= b < n for a, b in es):
            raise ValueError("a pattern has edges between two different vertices of its own")
        p = Pattern(tuple(labels), es)
        seen, todo = {0}, [0]
        while todo:
            for w in p.neighbours[todo.pop()]:
                if w not in seen:
                    seen.add(w)
                    todo.append(w)
        if len(seen) != n:
            raise ValueError("a pattern is connected")
        return p

    @property
    def n(self) -> int:
        return len(self.labels)

    @cached_property
    def neighbours(self) -> tuple:
        out: list[set] = [set() for _ in self.labels]
        for a, b in self.edges:
            out[a].add(b)
            out[b].add(a)
        return tuple(frozenset(x) for x in out)

    @cached_property
    def code(self) -> tuple:
        return canonical_code(self)

    @cached_property
    def orbits(self) -> tuple:
        return orbits(self)

    def __str__(self) -> str:
        return code_text(self.code)


def _rank(entry: tuple) -> tuple:
    """Order of code entries (i, j, label_i, label_j): closing edges first, to the earliest vertex; then new vertices from the
    deepest vertex of the rightmost path, by label."""
    i, j, li, lj = entry
    return (0, j, 0, "", "") if j < i else (1, 0, -i, str(li), str(lj))


@lru_cache(maxsize=100_000)
def canonical_code(p: Pattern) -> tuple:
    """The minimal depth-first code: grown entry by entry over all traversals that still agree with the least one."""
    first = min(str(x) for x in p.labels)
    # A traversal: vertices by discovery, the rightmost path (discovery numbers), edges used.
    runs = [((v,), (0,), frozenset()) for v in range(p.n) if str(p.labels[v]) == first]
    code: list[tuple] = []
    for _ in p.edges:
        best, after = None, []
        for order, path, used in runs:
            place = {v: i for i, v in enumerate(order)}
            tip = path[-1]
            moves = []
            for w in p.neighbours[order[tip]]:
                e = (min(order[tip], w), max(order[tip], w))
                if w in place and e not in used and place[w] in path:
                    moves.append(((tip, place[w], p.labels[order[tip]], p.labels[w]), (order, path, used | {e})))
            if not moves:
                for k in range(len(path) - 1, -1, -1):
                    i = path[k]
                    for w in p.neighbours[order[i]]:
                        if w not in place:
                            e = (min(order[i], w), max(order[i], w))
                            moves.append(((i, len(order), p.labels[order[i]], p.labels[w]), (order + (w,), path[: k + 1] + (len(order),), used | {e})))
            for entry, state in moves:
                r = _rank(entry)
                if best is None or r < best[0]:
                    best, after = (r, entry), []
                if r == best[0]:
                    after.append(state)
        code.append(best[1])
        runs = list(dict.fromkeys(after))
    return tuple(code)


def from_code(code: tuple) -> Pattern:
    labels: dict[int, object] = {}
    for i, j, li, lj in code:
        labels[i], labels[j] = li, lj
    return Pattern.of([labels[i] for i in range(len(labels))], [(i, j) for i, j, _, _ in code])


def code_text(code: tuple) -> str:
    return " ".join(f"{i}:{li}-{j}:{lj}" for i, j, li, lj in code)


@lru_cache(maxsize=100_000)
def automorphisms(p: Pattern) -> tuple:
    """All label- and edge-preserving permutations, searched among vertices of equal label, degree and neighbour labels."""
    kind = [(p.labels[v], len(p.neighbours[v]), tuple(sorted(str(p.labels[w]) for w in p.neighbours[v]))) for v in range(p.n)]
    out: list[tuple] = []

    def grow(image: list[int]) -> None:
        v = len(image)
        if v == p.n:
            out.append(tuple(image))
            return
        for w in range(p.n):
            if w not in image and kind[w] == kind[v] and all((image[u] in p.neighbours[w]) == (u in p.neighbours[v]) for u in range(v)):
                grow([*image, w])

    grow([])
    return tuple(out)


def orbits(p: Pattern) -> tuple:
    left, out = set(range(p.n)), []
    while left:
        v = min(left)
        orbit = tuple(sorted({a[v] for a in automorphisms(p)}))
        out.append(orbit)
        left -= set(orbit)
    return tuple(out)


def orbit_closure(mask: int, parts: tuple) -> int:
    """The smallest union of orbits that covers the vertices of ``mask``."""
    return sum(1 << v for part in parts if any(mask >> v & 1 for v in part) for v in part)


def all_extensions(p: Pattern, label_pairs: set) -> dict[tuple, Pattern]:
    """Every pattern with one edge more whose label pairs occur in the data, by code."""
    out = {}
    for v in range(p.n):
        for a, b in label_pairs:
            if a == p.labels[v]:
                child = Pattern.of([*p.labels, b], [*p.edges, (v, p.n)])
                out[child.code] = child
    for a, b in combinations(range(p.n), 2):
        if (a, b) not in p.edges and (p.labels[a], p.labels[b]) in label_pairs:
            child = Pattern.of(p.labels, [*p.edges, (a, b)])
            out[child.code] = child
    return out


def canonical_extensions(p: Pattern, label_pairs: set) -> list[Pattern]:
    """Extensions whose canonical code continues the parent's, so that each pattern has one parent only."""
    return [from_code(c) for c in sorted(all_extensions(p, label_pairs), key=code_text) if c[:-1] == p.code]


def subpattern_maps(small: Pattern, large: Pattern) -> list[tuple]:
    """Injective label- and edge-preserving maps of ``small`` into ``large``."""
    out: list[tuple] = []

    def grow(image: list[int]) -> None:
        v = len(image)
        if v == small.n:
            out.append(tuple(image))
            return
        for w in range(large.n):
            if w not in image and large.labels[w] == small.labels[v] and all(image[u] in large.neighbours[w] for u in small.neighbours[v] if u < v):
                grow([*image, w])

    grow([])
    return out


def topology(p: Pattern, triangle_as: str = "clique") -> str:
    n, m = p.n, len(p.edges)
    degrees = sorted(len(x) for x in p.neighbours)
    if m <= 2:
        return "path"
    if m == n - 1:
        return "star" if degrees[-1] == m and m >= 3 else "path" if degrees[-1] == 2 else "tree"
    if n == 3:
        return triangle_as
    if m == n * (n - 1) // 2:
        return "clique"
    return "cycle" if degrees[0] == degrees[-1] == 2 else "other"


#: Unlabelled shapes by name.
SHAPES = {
    "edge": ((0, 1),), "wedge": ((0, 1), (1, 2)), "path4": ((0, 1), (1, 2), (2, 3)), "star3": ((0, 1), (0, 2), (0, 3)),
    "triangle": ((0, 1), (1, 2), (0, 2)), "square": ((0, 1), (1, 2), (2, 3), (0, 3)), "paw": ((0, 1), (1, 2), (0, 2), (0, 3)),
    "k4": ((0, 1), (0, 2), (0, 3), (1, 2), (1, 3), (2, 3)),
}


def shape(name: str) -> Pattern:
    edges = SHAPES[name]
    return Pattern.of(["*"] * (1 + max(max(e) for e in edges)), edges)
