"""Worked examples and invariants of the supports, against brute force on small graphs."""

import random
from fractions import Fraction
from itertools import permutations

import pytest

from patternscope.functions import density as D
from patternscope.graph import PropertyGraph
from patternscope.operators import mine as M
from patternscope.operators import supports as S
from patternscope.operators.evaluate import evaluate
from patternscope.pattern import Pattern, all_extensions, canonical_extensions, from_code, orbits, topology


def brute_images(labels: dict, edges: set, p: Pattern):
    near = {v: set() for v in labels}
    for a, b in edges:
        near[a].add(b)
        near[b].add(a)
    return [m for m in permutations(labels, p.n) if all(labels[m[i]] == p.labels[i] for i in range(p.n)) and all(m[b] in near[m[a]] for a, b in p.edges)]


def brute_hist(embs, n):
    masks: dict = {}
    for m in embs:
        for i, v in enumerate(m):
            masks[v] = masks.get(v, 0) | 1 << i
    hist: dict = {}
    for k in masks.values():
        hist[k] = hist.get(k, 0) + 1
    return hist


# name: labels, edges, pattern, embeddings, min-image, rho, density, exact independent support
FIXTURES = {
    "chain": ("AAAAA", [(0, 1), (1, 2), (2, 3), (3, 4)], Pattern.of("AAA", [(0, 1), (1, 2)]), 6, 3, Fraction(5, 3), 1, 1),
    "stars": ("XYYYXYYY", [(0, 1), (0, 2), (0, 3), (4, 5), (4, 6), (4, 7)], Pattern.of("XYYY", [(0, 1), (0, 2), (0, 3)]), 12, 2, Fraction(2), 2, 2),
    "k5": ("AAAAA", [(a, b) for a in range(5) for b in range(a)], Pattern.of("AAA", [(0, 1), (1, 2), (0, 2)]), 60, 5, Fraction(5, 3), 1, 1),
    "triangles": ("A" * 9, [(3 * t + a, 3 * t + b) for t in range(3) for a, b in ((0, 1), (1, 2), (0, 2))], Pattern.of("AAA", [(0, 1), (1, 2), (0, 2)]), 18, 9, Fraction(3), 3, 3),
    "grid": ("A" * 9, [(3 * r + c, 3 * r + c + 1) for r in range(3) for c in range(2)] + [(3 * r + c, 3 * r + c + 3) for r in range(2) for c in range(3)], Pattern.of("AAAA", [(0, 1), (1, 2), (2, 3), (0, 3)]), 32, 9, Fraction(9, 4), 2, 1),
}


def make(spark, labels, edges):
    return PropertyGraph.from_edges(spark.createDataFrame(list(enumerate(labels)), "v long, label string"), spark.createDataFrame(edges, "a long, b long"))


@pytest.mark.parametrize("name", FIXTURES)
def test_worked_examples(spark, name):
    labels, edges, p, n, image, rho, dens, mis = FIXTURES[name]
    g = make(spark, labels, edges)
    hist = S.histograms(g, [p])[0]
    assert hist == brute_hist(brute_images(dict(enumerate(labels)), set(edges), p), p.n)
    assert S.min_image_of(hist, p) == image and D.density_rho(hist, [1] * p.n)[0] == rho
    for level in ("vertex", "orbit"):
        for solver in ("subsets", "flow", "submodular"):
            assert S.density_of(hist, p, level, solver) == dens
    assert S.density_of(hist, p, separable=False) == dens
    assert S.mis_exact(g, p) == mis and S.greedy_disjoint(g, p) <= mis


def test_progressive_agrees(spark):
    labels, edges, p, *_, dens, _ = FIXTURES["grid"]
    g = make(spark, labels, edges)
    e = evaluate(g, p, tau=-1, batch=2, cap=2)
    assert e.value == dens and all(a[1] <= dens <= a[2] for a in e.trace)
    assert evaluate(g, p, tau=dens).value == -1


def test_random_histograms():
    rng = random.Random(1)
    for _ in range(200):
        m = rng.randint(1, 5)
        hist = {mask: rng.randint(1, 9) for mask in rng.sample(range(1, 1 << m), rng.randint(1, (1 << m) - 1))}
        sizes = [rng.randint(1, 3) for _ in range(m)]
        want = min(D.coverage(hist, u) // D.weight_of(u, sizes) for u in range(1, 1 << m))
        assert {D.density_support(hist, sizes, s, sep) for s in ("subsets", "flow", "submodular") for sep in (True, False)} == {want}


def test_patterns():
    assert orbits(Pattern.of("AAAA", [(0, 1), (1, 2), (2, 3), (0, 3)])) == ((0, 1, 2, 3),)
    assert len(orbits(Pattern.of("AABC", [(0, 1), (0, 2), (1, 2), (2, 3)]))) == 3
    assert topology(Pattern.of("AAAA", [(0, 1), (0, 2), (0, 3)])) == "star"
    rng, pairs = random.Random(2), {("A", "A"), ("A", "B"), ("B", "A")}
    level = {p.code: p for p in (Pattern.of("AA", [(0, 1)]), Pattern.of("AB", [(0, 1)]))}
    for _ in range(3):
        every, once = {}, []
        for p in level.values():
            every |= all_extensions(p, pairs)
            once += [c.code for c in canonical_extensions(from_code(p.code), pairs)]
        assert sorted(map(str, once)) == sorted(map(str, every))  # each once, none missing
        level = every
    for p in list(level.values())[:30]:
        order = list(range(p.n))
        rng.shuffle(order)
        q = Pattern.of([p.labels[order.index(i)] for i in range(p.n)], [(order[a], order[b]) for a, b in p.edges])
        assert q.code == p.code


def test_topk_is_bruteforce(spark):
    rng = random.Random(3)
    labels = [rng.choice("AB") for _ in range(14)]
    edges = [(a, b) for a in range(14) for b in range(a) if rng.random() < 0.25]
    g = make(spark, labels, edges).stored()
    want = M.mine_bruteforce(g, 2)
    for batch in (1, 8):
        got = M.mine_topk(g, 5, "density", 2, batch=batch).answers
        assert [(s, str(p)) for s, p in got] == [(s, str(p)) for s, p in want[:5]]
    assert M.mine_topk(g, 1, "min_image", 1).answers[0][0] >= want[0][0]


def test_no_edges(spark):
    g = PropertyGraph.from_edges(spark.createDataFrame([(1, "A")], "v long, label string"), spark.createDataFrame([(1, 1), (1, 9)], "a long, b long"))
    assert g.edges.count() == 0 and M.mine_topk(g, 3).answers == []
