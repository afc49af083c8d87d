"""Embedding plans: a left-deep chain of equi-joins over the adjacency table for a pattern, or for every labelling of a shape."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import PropertyGraph
from ..pattern import Pattern, automorphisms


def order_vertices(p: Pattern, start: int | None = None, rarity: dict | None = None) -> list[int]:
    """Connected order: from ``start`` (or the rarest label's vertex of highest degree), next the vertex with most placed
    neighbours, the rarer label first."""
    rare = lambda v: (rarity or {}).get(p.labels[v], 0)
    first = start if start is not None else min(range(p.n), key=lambda v: (rare(v), -len(p.neighbours[v]), v))
    order = [first]
    while len(order) < p.n:
        rest = [v for v in range(p.n) if v not in order and p.neighbours[v] & set(order)]
        order.append(min(rest, key=lambda v: (-len(p.neighbours[v] & set(order)), rare(v), v)))
    return order


def _step(g: PropertyGraph, p: Pattern, rows: DataFrame, placed: list[int], v: int, keep_labels: bool) -> DataFrame:
    """Place pattern vertex ``v``: one join through a placed neighbour, a semi-join for each further edge, injectivity."""
    near = sorted(p.neighbours[v] & set(placed), key=placed.index)
    adj = g.adj if p.labels[v] == "*" else g.adj.filter(F.col("dst_label") == p.labels[v])
    if p.labels[near[0]] != "*":
        adj = adj.filter(F.col("src_label") == p.labels[near[0]])
    cols = [F.col("src").alias(f"u{near[0]}"), F.col("dst").alias(f"u{v}")] + ([F.col("dst_label").alias(f"l{v}")] if keep_labels else [])
    rows = rows.join(adj.select(*cols), f"u{near[0]}")
    for w in placed:
        if w != near[0] and (p.labels[w] == p.labels[v] or "*" in (p.labels[w], p.labels[v])):
            rows = rows.filter(F.col(f"u{w}") != F.col(f"u{v}"))
    for w in near[1:]:
        rows = rows.join(g.adj.select(F.col("src").alias(f"u{w}"), F.col("dst").alias(f"u{v}")), [f"u{w}", f"u{v}"], "left_semi")
    return rows


def embeddings(g: PropertyGraph, p: Pattern, rarity: dict | None = None) -> DataFrame:
    """All embeddings as rows ``u0..``; for a shape (labels '*') with ``l0..``, every labelling at once."""
    any_label = "*" in p.labels
    order = order_vertices(p, rarity=rarity)
    a, b = order[0], order[1]
    first = g.adj
    for v, col in ((a, "src_label"), (b, "dst_label")):
        if p.labels[v] != "*":
            first = first.filter(F.col(col) == p.labels[v])
    rows = first.select(F.col("src").alias(f"u{a}"), F.col("dst").alias(f"u{b}"), *([F.col("src_label").alias(f"l{a}"), F.col("dst_label").alias(f"l{b}")] if any_label else []))
    for i in range(2, p.n):
        rows = _step(g, p, rows, order[:i], order[i], any_label)
    return rows.select(*(f"u{v}" for v in range(p.n)), *(f"l{v}" for v in range(p.n) if any_label))


def canonical_labelling(p: Pattern):
    """Condition that the labels l0.. are the least among the shape's symmetric arrangements of them."""
    own, ok = F.array(*(f"l{v}" for v in range(p.n))), F.lit(True)
    for a in automorphisms(p):
        if a != tuple(range(p.n)):
            ok = ok & (own <= F.array(*(f"l{v}" for v in a)))
    return ok


def shape_embeddings(g: PropertyGraph, p: Pattern) -> DataFrame:
    """Embeddings of every labelling of a shape, each labelling in one arrangement: ``labels`` ('A|B|..') and ``u0..``."""
    rows = embeddings(g, p).filter(canonical_labelling(p))
    return rows.select(F.concat_ws("|", *(f"l{v}" for v in range(p.n))).alias("labels"), *(f"u{v}" for v in range(p.n)))


def pattern_embeddings(g: PropertyGraph, patterns: list[Pattern], first: DataFrame | None = None) -> DataFrame:
    """Embeddings of patterns that share one unlabelled edge list, in one chain: ``pattern_id`` (their place) and ``u0..``.
    ``first(v)``: the only vertices that the chain may begin at (see :func:`order_vertices`).

    The label tuples are a broadcast table of the patterns asked for, so its size is theirs.
    """
    p = patterns[0]
    bare = Pattern(("*",) * p.n, p.edges)
    spark = g.edges.sparkSession
    live = spark.createDataFrame([(i, *q.labels) for i, q in enumerate(patterns)], "pattern_id int, " + ", ".join(f"l{v} string" for v in range(p.n)))
    order = order_vertices(bare)
    rows = g.adj.select(F.col("src").alias(f"u{order[0]}"), F.col("dst").alias(f"u{order[1]}"), F.col("src_label").alias(f"l{order[0]}"), F.col("dst_label").alias(f"l{order[1]}"))
    if first is not None:
        rows = rows.join(first.select(F.col("v").alias(f"u{order[0]}")).distinct(), f"u{order[0]}", "left_semi")
    for i in range(2, p.n + 1):
        # Rows whose labels so far begin no asked pattern end here.
        rows = rows.join(F.broadcast(live.select(*(f"l{v}" for v in order[:i])).distinct()), [f"l{v}" for v in order[:i]], "left_semi")
        if i < p.n:
            rows = _step(g, bare, rows, order[:i], order[i], True)
    return rows.join(F.broadcast(live), [f"l{v}" for v in range(p.n)]).select("pattern_id", *(f"u{v}" for v in range(p.n)))
