"""Independent supports under all conflict rules, nearest-neighbour graph, SQL surface and variants, against brute force."""

import random
from itertools import combinations

import numpy as np
import pytest

from patternscope import sql
from patternscope.operators import supports as S
from patternscope.pattern import Pattern
from patternscope.sources.graphs import knn_graph

from .test_engine import FIXTURES, brute_images, make


def brute_most(items, clash) -> int:
    best = 0
    for n in range(1, len(items) + 1):
        if not any(all(not clash(a, b) for a, b in combinations(c, 2)) for c in combinations(items, n)):
            break
        best = n
    return best


def test_conflict_rules(spark):
    rng = random.Random(5)
    labels = "".join(rng.choice("AB") for _ in range(8))
    edges = [(a, b) for a in range(8) for b in range(a) if rng.random() < 0.3]
    g = make(spark, labels, edges)
    for p in (Pattern.of("AB", [(0, 1)]), Pattern.of("ABA", [(0, 1), (1, 2)])):
        maps = brute_images(dict(enumerate(labels)), set(edges), p)
        used = lambda m: {frozenset((m[a], m[b])) for a, b in p.edges}  # noqa: B023, E731
        common = lambda a, b: set(a) & set(b)
        rules = {
            "vertex": lambda a, b: bool(common(a, b)),
            "edge": lambda a, b: bool(used(a) & used(b)),
            "harmful": lambda a, b: any(x in common(a, b) and y in common(a, b) for x, y in zip(a, b)),
        }
        got = {rule: S.mis_exact(g, p, conflict=rule) for rule in rules}
        assert got == {rule: brute_most(maps, clash) for rule, clash in rules.items()}
        assert got["vertex"] <= got["harmful"] <= S.min_image_of(S.histograms(g, [p])[0], p)
        assert got["vertex"] <= got["edge"]


def test_many_is_one_by_one(spark):
    labels, edges, *_ = FIXTURES["grid"]
    g = make(spark, labels, edges)
    ps = [Pattern.of("AA", [(0, 1)]), Pattern.of("AAA", [(0, 1), (1, 2)]), Pattern.of("AB", [(0, 1)]), Pattern.of("AAAA", [(0, 1), (1, 2), (2, 3), (0, 3)])]
    assert S.greedy_disjoint_many(g, ps) == [S.greedy_disjoint(g, p) for p in ps]
    assert S.mis_exact_many(g, ps) == [4, 3, 0, 1] and S.mis_exact_many(g, ps, max_embeddings=11)[:2] == [None, None]
    assert S.greedy_disjoint_many(g, []) == [] == S.mis_exact_many(g, [])


def test_variants_of_worked_examples(spark):
    want = {"chain": 19 / 6, "stars": 53 / 15, "k5": 145 / 42, "triangles": 87 / 14, "grid": 103 / 20}
    for name, mean in want.items():
        labels, edges, p, _, image, *_ = FIXTURES[name]
        got = S.variants_of(S.histograms(make(spark, labels, edges), [p])[0], p)
        assert got["average"] == pytest.approx(mean) and got["singleton"] == image


def test_nearest_neighbours(spark, tmp_path):
    rng = np.random.default_rng(7)
    vectors = [rng.normal(size=4).tolist() for _ in range(60)] + [[0.0] * 4, None]
    spark.createDataFrame([(i, x, i % 3) for i, x in enumerate(vectors)], "vec_id long, embedding array<float>, label int").write.parquet(f"{tmp_path}/embeddings.parquet")
    x = np.array(vectors[:60], dtype=np.float32).astype(float)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    cos = np.round(x @ x.T, 9)
    want = {tuple(sorted((a, int(b)))) for a in range(60) for b in sorted((i for i in range(60) if i != a), key=lambda i: (-cos[a, i], i))[:3]}
    for block in (4096, 16):
        assert {(r.src, r.dst) for r in knn_graph(spark, str(tmp_path), 3, block).edges.collect()} == want


def test_sql_surface(spark):
    labels, edges, p, *_, dens, _ = FIXTURES["chain"]
    sql.register(spark, make(spark, labels, edges), k=2)
    assert [r.density for r in spark.sql(sql.WEDGE_DENSITY).collect()] == [dens]
    assert sorted(tuple(r) for r in spark.sql("SELECT * FROM subsets(2)").collect()) == [(1, 1), (2, 1), (3, 2)]
    assert spark.table("top_patterns").count() == 2
    assert spark.sql("SELECT density_of_masks(NULL, array(1)) AS d").first().d == 0


def test_exact_support_is_solved_by_component(spark):
    # Ten separate paths of three edges A-B-A-B: more embeddings in all than the limit, few in each.
    g = make(spark, "ABAB" * 10, [(4 * i + j, 4 * i + j + 1) for i in range(10) for j in range(3)])
    ps = [Pattern.of(("A", "B"), [(0, 1)]), Pattern.of(("A", "B", "A"), [(0, 1), (1, 2)])]
    for rule in ("vertex", "edge", "harmful"):
        assert S.mis_exact_many(g, ps, max_embeddings=3, conflict=rule) == [30 if rule == "edge" else 20, 10]
    assert S.mis_exact_many(g, ps, max_embeddings=2) == [None, 10]


@pytest.mark.parametrize("model", ["er", "ws"])
def test_random_graphs_over_the_customers(spark, tmp_path, model):
    """The random graphs number the rows of the table: gaps, a copy and a null among the keys, against draws made by hand."""
    from hashlib import md5

    from patternscope.queries import Q

    keys = [7 * i + (i > 20) * 1000 for i in range(60)]
    rows = [(k, "AB"[k % 2]) for k in keys] + [(keys[3], "A"), (None, "A")]
    spark.createDataFrame(rows, "c_custkey long, c_mktsegment string").write.parquet(f"{tmp_path}/customer.parquet")
    dice = lambda salt, v, step, m: int(md5(f"42-{salt}-{v}-{step}".encode()).hexdigest()[:10], 16) % m
    n, edges = len(keys), set()
    for v in range(n):
        for step in range(1, 6):
            a, b = (dice(1, v, step, n), dice(2, v, step, n)) if model == "er" else (v, dice(2, v, step, n) if dice(1, v, step, 1_000_000) < 100_000 else (v + step) % n)
            edges |= {(min(a, b), max(a, b))} if a != b else set()
    degree = [sum(v in e for e in edges) for v in range(n)]
    got = Q[f"synth_{model}_summary"](spark, str(tmp_path)).collect()
    assert [tuple(r) for r in got] == [(sum(d > 0 for d in degree), len(edges), max(degree))]
