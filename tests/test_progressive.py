"""Progressive evaluation and the miner on it: worked trace, invariants, ties, batches, index, pure pattern algebra."""

import random
import time
from itertools import combinations

from pyspark.sql import functions as F

from patternscope.functions import density as D
from patternscope.graph import PropertyGraph
from patternscope.operators import evaluate as V
from patternscope.operators import index as I
from patternscope.operators import mine as M
from patternscope.operators import supports as S
from patternscope.pattern import Pattern, all_extensions, orbit_closure, subpattern_maps, topology

from .test_engine import brute_hist, brute_images, make


def random_graph(seed, n=9, labels="AB", share=0.35):
    rng = random.Random(seed)
    return [rng.choice(labels) for _ in range(n)], [(a, b) for a in range(n) for b in range(a) if rng.random() < share]


def test_worked_trace(spark):
    # a1..a5: 0-4, b1 b2: 5 6, c1..c3: 7-9; a triangle A, A, B with C hanging on B.
    edges = [(1, 2), (1, 5), (2, 5), (3, 4), (3, 6), (4, 6), (5, 7), (6, 8), (5, 9), (0, 5), (0, 3)]
    g = make(spark, "AAAAABBCCC", edges).stored()
    p = Pattern.of("AABC", [(0, 1), (0, 2), (1, 2), (2, 3)])
    assert {tuple(x) for x in p.orbits} == {(0, 1), (2,), (3,)}
    start = V.orbit_candidates(g, {0: p}, 1)
    con, pos, _, many = V.histograms(start, [0])[0]
    assert sorted(D.coverage(pos, 1 << i) for i in range(3)) == [2, 3, 5] and not con and many == 10
    tables = []
    e = V.evaluate(g, p, 0, sweeps=1, batch=1, observe=tables.append)
    assert e.value == 2 and e.trace[0][1:3] == (0, 2) and e.trace[-1][1:3] == (2, 2)
    assert all(a[1] <= b[1] and a[2] >= b[2] for a, b in zip(e.trace, e.trace[1:]))
    img = S.images_of(g, [p]).select("u", "v")
    assert all(V.invariant_holds(t, img, p) for t in tables)
    assert S.greedy_disjoint(g, p) == 2 and V.supports_at_least(g, p, 2) and not V.supports_at_least(g, p, 3, "density")


def test_many_patterns_small_caps(spark):
    labels, edges = random_graph(3, 12, share=0.3)
    g = make(spark, labels, edges).stored()
    want = M.mine_bruteforce(g, 3)
    got = V.evaluate_many(g, {i: p for i, (_, p) in enumerate(want)}, -1, batch=4, cap=1, sweeps=1)
    assert [got[i].value for i in range(len(want))] == [s for s, _ in want]
    for k, batch in ((1, 16), (5, 4), (20, 16)):
        run = M.mine_topk(g, k, "density", 3, batch=batch)
        assert [(s, str(p)) for s, p in run.answers] == [(s, str(p)) for s, p in want[:k]] and run.stats["complete"]
    images = M.mine_bruteforce(g, 3, "min_image")
    assert [(s, str(p)) for s, p in M.mine_topk(g, 5, "min_image", 3).answers] == [(s, str(p)) for s, p in images[:5]]
    assert not M.mine_topk(g, 20, "density", 3, timeout_s=0.0).stats["complete"]


def test_invariants_of_supports():
    for seed in range(12):
        labels, edges = random_graph(seed, 7)
        names = dict(enumerate(labels))
        pairs = {(labels[a], labels[b]) for a, b in edges} | {(labels[b], labels[a]) for a, b in edges}
        for p in [Pattern.of(x, [(0, 1)]) for x in sorted(pairs)]:
            for c in list(all_extensions(p, pairs).values())[:6]:
                hist, more = (brute_hist(brute_images(names, set(edges), q), q.n) for q in (p, c))
                rho = lambda h, q: D.density_rho(h, [1] * q.n)[0]
                assert rho(more, c) <= rho(hist, p) and S.min_image_of(more, c) <= S.min_image_of(hist, p)
                f = {u: D.coverage(more, u) for u in range(1 << c.n)}
                for a, b in combinations(range(1 << c.n), 2):
                    assert f[a] + f[b] >= f[a | b] + f[a & b] and (a & b != a or f[a] <= f[b])
                for u in range(1, 1 << c.n):
                    closed = orbit_closure(u, c.orbits)
                    assert closed & u == u and (not f[u] or min(f[x] / x.bit_count() for x in range(1, closed + 1) if orbit_closure(x, c.orbits) == x) <= f[u] / u.bit_count())
                for part in c.orbits:
                    assert len({f[1 << v] for v in part}) == 1
                assert subpattern_maps(p, c) and S.density_of(more, c) <= S.min_image_of(more, c)


def test_topology_families():
    cases = {"path": [(0, 1), (1, 2), (2, 3)], "star": [(0, 1), (0, 2), (0, 3)], "tree": [(0, 1), (0, 2), (0, 3), (3, 4)], "cycle": [(0, 1), (1, 2), (2, 3), (0, 3)], "clique": [(0, 1), (1, 2), (0, 2)], "other": [(0, 1), (1, 2), (0, 2), (2, 3)]}
    for name, es in cases.items():
        assert topology(Pattern.of("A" * (1 + max(max(e) for e in es)), es)) == name


def test_greedy_is_the_sequential_scan(spark):
    labels, edges = random_graph(8, 12, "A", 0.25)
    g = make(spark, labels, edges).stored()
    p = Pattern.of("AAA", [(0, 1), (1, 2)])
    sets = [(r.id, r.h, frozenset(r["items"])) for r in S.embedding_items(g, [p]).selectExpr("items", "xxhash64(items) AS id", "xxhash64(0, xxhash64(items)) AS h").collect()]
    near = {i: sum(sum(v in x for _, _, x in sets) for v in s) for i, _, s in sets}
    taken: set = set()
    count = 0
    for i, h, s in sorted(sets, key=lambda x: (near[x[0]], x[1], x[0])):
        if not s & taken:
            taken |= s
            count += 1
    assert S.greedy_disjoint(g, p) == count


def test_index_keeps_every_answer(spark, tmp_path):
    labels, edges = random_graph(5, 14, "ABC", 0.25)
    g = make(spark, labels, edges).stored()
    patterns = [p for _, p in M.mine_topk(g, 6, "density", 2).answers]
    index = I.build_index(g, patterns).persist()
    asked = I.sample_queries(g, 4, 3, 4)
    assert len(asked) == 4 and asked == I.sample_queries(g, 4, 3, 4)
    pruned = {r.qid: r for r in I.prune_queries(g, asked, index, patterns).collect()}
    for i, q in enumerate(asked[:3]):
        kept = I.indexed_candidates(g, q, index, patterns)
        assert sorted(map(tuple, I.answers(g, q, kept).collect())) == sorted(map(tuple, I.answers(g, q).collect())) != []
        assert pruned[i].after == kept.count() <= pruned[i].before == I.plain_candidates(g, q).count()


def test_graph_from_files(spark, tmp_path):
    e, v = spark.createDataFrame([(1, 2), (2, 1), (2, 3), (3, 3)], "a long, b long"), spark.createDataFrame([(1, "x"), (2, "y"), (3, "x")], "v long, label string")
    for form in ("csv", "json", "orc"):
        e.write.format(form).save(f"{tmp_path}/{form}/e")
        v.write.format(form).save(f"{tmp_path}/{form}/v")
        g = PropertyGraph.from_files(spark, f"{tmp_path}/{form}/e", f"{tmp_path}/{form}/v", form)
        assert sorted(map(tuple, g.edges.collect())) == [(1, 2, "x", "y"), (2, 3, "y", "x")]


def test_exact_patterns_are_scored_by_bit_sets(spark, monkeypatch):
    """Paths and stars on shared tests, more of them than a column has bits: the same histograms as the candidates give."""
    labels, edges = random_graph(5, 40, "ABCDE", 0.12)
    g = make(spark, labels, edges).stored()
    names = sorted(set(labels))
    ps = {("|".join((a, b, c))): Pattern.of((a, b, c), [(0, 1), (1, 2)]) for a in names for b in names for c in names if a <= c}
    ps |= {"path4": Pattern.of("ABCD", [(0, 1), (1, 2), (2, 3)]), "path5": Pattern.of("ABCDE", [(0, 1), (1, 2), (2, 3), (3, 4)]), "star": Pattern.of("BAAC", [(0, 1), (0, 2), (0, 3)]), "edge": Pattern.of("AA", [(0, 1)])}
    numbered = dict(enumerate(ps.values()))
    assert all(map(V.exact_domains, numbered.values())) and len(numbered) > V.BITS
    want = {i: h[0] for i, h in V.histograms(V.orbit_candidates(g, numbered), numbered).items()}
    assert V.exact_histograms(g, numbered) == want
    assert want == {i: D.orbit_histogram(h, numbered[i].orbits) for i, h in enumerate(S.histograms(g, list(numbered.values())))}

    rows, write = [], V.cut

    def seen(df, tag):
        out = write(df, tag)
        rows.append(out.count())
        return out

    monkeypatch.setattr(V, "cut", seen)
    assert [(s, str(p)) for s, p in M.mine_topk(g, 200, "density", 2).answers] == [(s, str(p)) for s, p in M.mine_topk(g, 200, "density", 2, progressive=False).answers]
    assert max(rows) <= len(labels)  # a row per pattern and vertex before


def test_writes_leave_no_shuffle_files(spark):
    from patternscope.plans import scratch

    was = spark.conf.get(scratch.CLEANUP, None)
    root = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()
    shuffles = lambda: sum(str(f).rsplit("/", 1)[-1].startswith("shuffle_") for f in root.getAllFiles().mkString("\n").split("\n"))
    before = shuffles()
    scratch.cut(spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count().repartition(3), "counts")
    for _ in range(50):  # files go in the background
        if shuffles() <= before:
            break
        time.sleep(0.1)
    assert shuffles() <= before and spark.conf.get(scratch.CLEANUP, None) == was


def test_fractional_children_are_bounded_by_least_images(spark):
    """A rare label's wedges lie below the k-th answer by their images, and are not scored."""
    labels = "A" * 6 + "B" * 6 + "CC"
    g = make(spark, labels, [(a, b) for a in range(6) for b in range(6, 12) if (a + b) % 3 or a == b - 6] + [(0, 12), (6, 12), (7, 13), (0, 13), (5, 9), (1, 12)]).stored()
    run = M.mine_topk(g, 2, "fractional", 2)
    every = M.mine_bruteforce(g, 2, "fractional")
    assert [s for s, _ in run.answers] == [s for s, _ in every[:2]]
    tau = [s for s, p in every if len(p.edges) == 1][1]  # what the search starts with
    assert run.stats["evaluated"] <= sum(S.min_image_of(h, p) >= tau for p, h in zip([p for _, p in every], S.histograms(g, [p for _, p in every])) if len(p.edges) == 2)


def sequential(g, p):
    """The scan of all sets in the greedy order, on the driver."""
    sets = [(r.id, r.h, frozenset(r["items"])) for r in S.embedding_items(g, [p]).selectExpr("items", "xxhash64(items) AS id", "xxhash64(0, xxhash64(items)) AS h").collect()]
    at = {}
    for _, _, s in sets:
        for v in s:
            at[v] = at.get(v, 0) + 1
    taken, count = set(), 0
    for _, _, s in sorted(sets, key=lambda x: (sum(at[v] for v in x[2]), x[1], x[0])):
        if not s & taken:
            taken |= s
            count += 1
    return count


def hubs(shared=()):
    """Three hubs U with A and B leaves and a chain through the leaves; ``shared`` ties leaves to further hubs."""
    labels = "UUU" + "AABAB" * 3
    own = [(h, 3 + 5 * h + i) for h in range(3) for i in range(5)]
    return labels, own + [(3 + 5 * h + i, 4 + 5 * h + i) for h in range(3) for i in range(4)] + list(shared)


HUB_PATTERNS = [Pattern.of("AU", [(0, 1)]), Pattern.of("AUB", [(0, 1), (1, 2)]), Pattern.of("AUA", [(0, 1), (1, 2)]), Pattern.of("UAB", [(0, 1), (1, 2)]), Pattern.of("UAA", [(0, 1), (1, 2)]), Pattern.of("AB", [(0, 1)]), Pattern.of("AAB", [(0, 1), (1, 2)]), Pattern.of("UAB", [(0, 1), (1, 2), (0, 2)]), Pattern.of("UAAB", [(0, 1), (0, 2), (0, 3)])]


def test_greedy_counts_apart_sets_by_one_vertex(spark, monkeypatch):
    """Rounds, scans and counts by a common vertex agree with the sequential scan, with leaves of one hub and of two."""
    g = make(spark, *hubs([(0, 8)])).stored()
    want = [sequential(g, p) for p in HUB_PATTERNS]
    assert S.greedy_disjoint_many(g, HUB_PATTERNS) == want == S.greedy_disjoint_many(g, HUB_PATTERNS, scan=0)
    assert S._key_roles(g, HUB_PATTERNS)[1] == 1
    labels, edges = random_graph(11, 30, "ABC", 0.15)
    g = make(spark, labels, edges).stored()
    ps = [Pattern.of(x, [(0, 1), (1, 2)]) for x in ("ABC", "AAB", "BAB", "CCC")]
    assert S.greedy_disjoint_many(g, ps) == [sequential(g, p) for p in ps] == S.greedy_disjoint_many(g, ps, scan=0)

    def none(*_, **__):
        raise AssertionError("embeddings of stars that meet no others")

    g = make(spark, *hubs()).stored()
    monkeypatch.setattr(S, "embedding_items", none)
    assert S.greedy_disjoint_many(g, HUB_PATTERNS[:3]) == [3, 3, 3]


def test_fractional_supports_of_exact_domains_build_no_images(spark, monkeypatch):
    """All patterns in one pass over the edges: the same supports as from a row per pattern and image."""
    labels, edges = random_graph(7, 40, "ABCD", 0.12)
    names = "ABCD"
    ps = [Pattern.of((a, b), [(0, 1)]) for a in names for b in names if a <= b]
    ps += [Pattern.of((a, b, c), [(0, 1), (1, 2)]) for a in names for b in names for c in names if a <= c]
    ps += [Pattern.of("ABCD", [(0, 1), (1, 2), (2, 3)]), Pattern.of("AABC", [(0, 1), (0, 2), (0, 3)])]
    for es in (edges, edges + [(0, v) for v in range(1, 40)]):
        g = make(spark, labels, es).stored()
        arcs = spark.createDataFrame([(i, a, b) for i, p in enumerate(ps) for a in range(p.n) for b in p.neighbours[a]], "pattern_id int, u int, x int")
        rows = {r.pattern_id: r.fractional for r in S.fractional_table(g, S.images_of(g, ps), "pattern_id", arcs).collect()}
        with monkeypatch.context() as m:
            m.setattr(S, "images_of", None)
            got = S.fractional_of(g, ps)
            few = {r.pattern_id: r.fractional for r in S.exact_fractional(g, dict(enumerate(ps)), rows=3).collect()}
        assert all(abs(x - rows.get(i, 0.0)) <= 1e-6 and abs(x - few.get(i, 0.0)) <= 1e-6 for i, x in enumerate(got))
