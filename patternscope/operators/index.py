"""Mined patterns as an index for subgraph queries: posting lists by role, candidate reduction, answers, pruning ratio."""

from __future__ import annotations

import random
import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..graph import PropertyGraph
from ..pattern import Pattern, subpattern_maps
from ..plans.match import embeddings
from .supports import images_of


def build_index(g: PropertyGraph, patterns: list[Pattern]) -> DataFrame:
    """``code, orbit, v``: which data vertices can play which role."""
    spark = g.edges.sparkSession
    if not patterns:
        return spark.createDataFrame([], "code string, orbit int, v long")
    roles = spark.createDataFrame([(i, u, str(p), k) for i, p in enumerate(patterns) for k, part in enumerate(p.orbits) for u in part], "pattern_id int, u int, code string, orbit int")
    return images_of(g, patterns).join(F.broadcast(roles), ["pattern_id", "u"]).select("code", "orbit", "v").distinct()


def save_index(index: DataFrame, table: str, buckets: int = 64) -> None:
    """Posting lists bucketed by vertex, so that candidate semi-joins need no shuffle of the index."""
    index.write.mode("overwrite").bucketBy(buckets, "v").sortBy("v").saveAsTable(table)


def plain_candidates(g: PropertyGraph, q: Pattern) -> DataFrame:
    """``u, v`` by label and degree."""
    deg, out = g.degrees(), None
    for u in range(q.n):
        d = deg.filter((F.col("label") == q.labels[u]) & (F.col("degree") >= len(q.neighbours[u]))).select(F.lit(u).alias("u"), "v")
        out = d if out is None else out.unionByName(d)
    return out


def indexed_candidates(g: PropertyGraph, q: Pattern, index: DataFrame, patterns: list[Pattern]) -> DataFrame:
    """Plain candidates that, for every map of an indexed pattern into the query, can play the mapped role. Sound: an embedding
    of the query restricted along the map embeds the pattern."""
    rows = plain_candidates(g, q)
    need = sorted({(m[u], str(p), k) for p in patterns for m in subpattern_maps(p, q) for k, part in enumerate(p.orbits) for u in part})
    if not need:
        return rows
    asked = g.edges.sparkSession.createDataFrame(need, "u int, code string, orbit int")
    count = {u: len({(c, k) for x, c, k in need if x == u}) for u in range(q.n)}
    hits = index.join(F.broadcast(asked), ["code", "orbit"]).groupBy("u", "v").agg(F.count("*").alias("n"))
    full = F.create_map(*(F.lit(x) for kv in count.items() for x in kv))
    passed = hits.filter(F.col("n") == full[F.col("u")]).select("u", "v")
    free = [u for u, c in count.items() if not c]
    return rows.join(passed, ["u", "v"], "left_semi").unionByName(rows.filter(F.col("u").isin(free))) if free else rows.join(passed, ["u", "v"], "left_semi")


def answers(g: PropertyGraph, q: Pattern, candidates: DataFrame | None = None) -> DataFrame:
    """Embeddings of the query, on reduced candidates where given."""
    rows = embeddings(g, q, g.rarity)
    for u in range(q.n) if candidates is not None else ():
        rows = rows.join(candidates.filter(F.col("u") == u).select(F.col("v").alias(f"u{u}")), f"u{u}", "left_semi")
    return rows.select(*(f"u{u}" for u in range(q.n)))


def sample_queries(g: PropertyGraph, many: int = 30, least: int = 3, most: int = 6, seed: int = 42) -> list[Pattern]:
    """Connected queries drawn by seeded edge expansion from the whole graph, so each has an answer. They start at the edges of
    least hash; a step joins each query's vertices with the adjacency and takes its edge of least hash. A query that cannot grow
    to ``least`` edges is left out, so twice as many are started. At most ``2 * many`` queries reach the driver."""
    rng = random.Random(seed)
    starts = g.edges.orderBy(F.xxhash64(F.lit(seed), "src", "dst")).limit(2 * many).collect()
    label, grown = {}, []
    for r in starts:
        label[r.src], label[r.dst] = r.src_label, r.dst_label
        grown.append(([(r.src, r.dst)], rng.randint(least, most)))
    spark = g.edges.sparkSession
    for step in range(1, most):
        open_ = [(q, v) for q, (es, size) in enumerate(grown) if len(es) == step and step < size for v in {x for e in es for x in e}]
        if not open_:
            break
        used = [(q, a, b) for q, (es, _) in enumerate(grown) for a, b in es]
        near = g.adj.join(F.broadcast(spark.createDataFrame(open_, "q int, src long")), "src")
        near = near.withColumn("a", F.least("src", "dst")).withColumn("b", F.greatest("src", "dst")).join(F.broadcast(spark.createDataFrame(used, "q int, a long, b long")), ["q", "a", "b"], "left_anti")
        turn = F.row_number().over(Window.partitionBy("q").orderBy(F.xxhash64(F.lit(seed + step), "q", "a", "b"), "src"))
        for r in near.withColumn("turn", turn).filter("turn = 1").collect():
            grown[r.q][0].append((r.a, r.b))
            label[r.src], label[r.dst] = r.src_label, r.dst_label
    out = []
    for es, _ in grown:
        vs = list(dict.fromkeys(x for e in es for x in e))
        if len(es) >= least and len(out) < many:
            out.append(Pattern.of([label[v] for v in vs], [(vs.index(a), vs.index(b)) for a, b in es]))
    return out


def prune_queries(g: PropertyGraph, queries: list[Pattern], index: DataFrame, patterns: list[Pattern]) -> DataFrame:
    """``qid, before, after, pruning`` of all queries in one job: candidates by label and degree, and those that the index leaves."""
    spark = g.edges.sparkSession
    asked = [(i, u, q.labels[u], len(q.neighbours[u])) for i, q in enumerate(queries) for u in range(q.n)]
    plain = g.degrees().join(F.broadcast(spark.createDataFrame(asked, "qid int, u int, label string, least int")), "label").filter("degree >= least").select("qid", "u", "v")
    need = sorted({(i, m[u], str(p), k) for i, q in enumerate(queries) for p in patterns for m in subpattern_maps(p, q) for k, part in enumerate(p.orbits) for u in part})
    roles = spark.createDataFrame(need, "qid int, u int, code string, orbit int")
    many = roles.groupBy("qid", "u").agg(F.count("*").alias("needs"))
    hits = index.join(F.broadcast(roles), ["code", "orbit"]).groupBy("qid", "u", "v").agg(F.count("*").alias("n"))
    both = plain.join(F.broadcast(many), ["qid", "u"], "left").join(hits, ["qid", "u", "v"], "left")
    kept = F.col("needs").isNull() | (F.col("n") == F.col("needs"))
    out = both.groupBy("qid").agg(F.count("*").alias("before"), F.count_if(kept).alias("after"))
    return out.withColumn("pruning", F.round(1 - F.col("after") / F.col("before"), 6))


def run_queries(g: PropertyGraph, queries: list[Pattern], index: DataFrame, patterns: list[Pattern]) -> list[tuple]:
    """Per query ``(qid, before, after, pruning, answers, seconds)``; seconds cover candidates, pruning and verification."""
    out = []
    for i, q in enumerate(queries):
        began = time.time()
        before = plain_candidates(g, q).count()
        cand = indexed_candidates(g, q, index, patterns)
        after = cand.count()
        n = answers(g, q, cand).count()
        out.append((i, before, after, 1 - after / before if before else 0.0, n, time.time() - began))
    return out
