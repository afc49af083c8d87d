"""Graphs derived from the given tables and synthetic ones; each table graph also as SQL for the oracle.

Ids of mixed graphs are ``kind * 10^12 + key``.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..graph import PropertyGraph
from ..plans.scratch import cut

KIND = 10**12


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def _id(kind: int, col: str):
    return (F.lit(kind * KIND) + F.col(col)).cast("long")


def copurchase_graph(spark: SparkSession, sf_dir: str, min_orders: int = 2, label: str = "p_type") -> PropertyGraph:
    """Parts that occur together in at least ``min_orders`` orders; vertices without an edge are left out."""
    lines = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").distinct()
    a, b = lines.withColumnRenamed("l_partkey", "a"), lines.withColumnRenamed("l_partkey", "b")
    pairs = a.join(b, "l_orderkey").filter("a < b").groupBy("a", "b").agg(F.count("*").alias("n")).filter(F.col("n") >= min_orders)
    part = read(spark, sf_dir, "part").select(F.col("p_partkey").cast("long").alias("v"), F.col(label).alias("label"))
    return PropertyGraph(None, PropertyGraph.from_edges(part, pairs).edges)


def event_graph(spark: SparkSession, sf_dir: str, hubs: bool = True, bands: int = 0, chains: bool = True) -> PropertyGraph:
    """Events with their type, tied to their user (if ``hubs``) and (if ``chains``) to the user's next event by (ts, event_id). With ``bands`` the
    label also says in which of so many equal ranges the number in the event's JSON properties lies."""
    ev = read(spark, sf_dir, "events")
    if bands:
        k = F.from_json("props", "k int")["k"]
        ev = ev.withColumn("event_type", F.concat_ws("/", "event_type", F.least(F.floor(F.coalesce(k, F.lit(0)) * bands / 100), F.lit(bands - 1)).cast("string")))
    ev = ev.select("event_id", "user_id", "ts", "event_type")
    nxt = F.lead("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    chain = ev.select(_id(0, "event_id").alias("a"), nxt.alias("b")).filter("b is not null")
    events = ev.select(_id(0, "event_id").alias("v"), F.col("event_type").alias("label"))
    if not hubs:
        return PropertyGraph.from_edges(events, chain)
    users = ev.select(_id(1, "user_id").alias("v"), F.lit("user").alias("label")).distinct()
    own = ev.select(_id(1, "user_id").alias("a"), _id(0, "event_id").alias("b"))
    return PropertyGraph.from_edges(events.unionByName(users), chain.unionByName(own) if chains else own)


def trade_graph(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Regions, nations, customers, suppliers, parts and orders with the ties between them."""
    t = {n: read(spark, sf_dir, n) for n in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem")}
    kinds = {"region": (0, "r_regionkey", F.lit("region")), "nation": (1, "n_nationkey", F.lit("nation")), "customer": (2, "c_custkey", F.col("c_mktsegment")), "supplier": (3, "s_suppkey", F.lit("supplier")), "part": (4, "p_partkey", F.col("p_type")), "orders": (5, "o_orderkey", F.col("o_orderpriority"))}
    vertices = pairs = None
    for name, (kind, key, label) in kinds.items():
        v = t[name].select(_id(kind, key).alias("v"), label.alias("label"))
        vertices = v if vertices is None else vertices.unionByName(v)
    for table, (k1, c1), (k2, c2) in (("nation", (0, "n_regionkey"), (1, "n_nationkey")), ("customer", (1, "c_nationkey"), (2, "c_custkey")), ("supplier", (1, "s_nationkey"), (3, "s_suppkey")), ("orders", (2, "o_custkey"), (5, "o_orderkey")), ("lineitem", (5, "l_orderkey"), (4, "l_partkey")), ("lineitem", (4, "l_partkey"), (3, "l_suppkey"))):
        p = t[table].select(_id(k1, c1).alias("a"), _id(k2, c2).alias("b"))
        pairs = p if pairs is None else pairs.unionByName(p)
    return PropertyGraph.from_edges(vertices, pairs)


def customer_supplier_graph(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Customers (segment) and suppliers (region) that met in an order."""
    o, li = read(spark, sf_dir, "orders"), read(spark, sf_dir, "lineitem")
    pairs = li.select("l_orderkey", "l_suppkey").distinct().join(o.select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey")).select(_id(2, "o_custkey").alias("a"), _id(3, "l_suppkey").alias("b"))
    cust = read(spark, sf_dir, "customer").select(_id(2, "c_custkey").alias("v"), F.col("c_mktsegment").alias("label"))
    nation = read(spark, sf_dir, "nation").join(read(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_name")
    supp = read(spark, sf_dir, "supplier").join(nation, F.col("s_nationkey") == F.col("n_nationkey")).select(_id(3, "s_suppkey").alias("v"), F.col("r_name").alias("label"))
    return PropertyGraph.from_edges(cust.unionByName(supp), pairs)


def page_link_graph(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Pages (language from the url) and the link targets in them."""
    pages = read(spark, sf_dir, "pages").select("page_id", "url", F.explode(F.array_distinct(F.regexp_extract_all(F.coalesce("html", F.lit("")), F.lit('href="([^"]*)"'), F.lit(1)))).alias("href"))
    target = (F.lit(KIND) + F.conv(F.substring(F.md5("href"), 1, 10), 16, 10).cast("long")).alias("b")
    pairs = pages.select(_id(0, "page_id").alias("a"), target)
    own = read(spark, sf_dir, "pages").select(_id(0, "page_id").alias("v"), F.coalesce(F.nullif(F.regexp_extract(F.coalesce("url", F.lit("")), "://[^/]+/([a-z]{2})/", 1), F.lit("")), F.lit("other")).alias("label"))
    return PropertyGraph.from_edges(own.unionByName(pairs.select(F.col("b").alias("v"), F.lit("anchor").alias("label")).distinct()), pairs)


def conversation_graph(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Turns (role), each tied to the next of its conversation. Ids are conversation * 10^4 + turn."""
    c = read(spark, sf_dir, "conversations").select((F.col("conv_id") * 10_000 + F.col("turn")).cast("long").alias("v"), F.col("role").alias("label"), "conv_id", "turn")
    nxt = F.lead("v").over(Window.partitionBy("conv_id").orderBy("turn"))
    return PropertyGraph.from_edges(c.select("v", "label"), c.select(F.col("v").alias("a"), nxt.alias("b")).filter("b is not null"))


def knn_graph(spark: SparkSession, sf_dir: str, k: int = 5, block: int = 4096) -> PropertyGraph:
    """Vectors (label), each tied to its ``k`` most similar others by cosine, ties to the smaller id.

    Exact: every block of vectors meets every other in one matrix product, which keeps ``k`` rows per query and block. That is
    quadratic work by nature; memory is two blocks a task. Vectors that are null, empty or without a length take no part.
    """
    rows = read(spark, sf_dir, "embeddings").select("vec_id", "label", F.col("embedding").cast("array<double>").alias("x"))
    norm = F.sqrt(F.aggregate("x", F.lit(0.0), lambda a, y: a + y * y))
    rows = rows.withColumn("norm", norm).filter("norm > 0 and norm < double('infinity')").select("vec_id", "label", F.transform("x", lambda y: y / F.col("norm")).alias("x"))
    blocks = max(1, -(-rows.count() // block))
    at = F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int")
    other = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    query = rows.select(at.alias("q"), other.alias("c"), "vec_id", "x")
    candidate = rows.select(at.alias("c"), other.alias("q"), "vec_id", "x")

    def nearest(q, c):
        if not len(q) or not len(c):
            return pd.DataFrame({"a": [], "b": [], "cos": []})
        c = c.sort_values("vec_id")
        ids = c["vec_id"].to_numpy()
        right, out = np.stack(c["x"].to_numpy()), []
        for i in range(0, len(q), 512):
            part = q.iloc[i : i + 512]
            cos = np.round(np.stack(part["x"].to_numpy()) @ right.T, 9)
            cos[part["vec_id"].to_numpy()[:, None] == ids[None, :]] = -np.inf
            best = np.argsort(-cos, axis=1, kind="stable")[:, :k]
            out.append(pd.DataFrame({"a": np.repeat(part["vec_id"].to_numpy(), best.shape[1]), "b": ids[best].ravel(), "cos": np.take_along_axis(cos, best, 1).ravel()}))
        got = pd.concat(out)
        return got[np.isfinite(got["cos"])]

    found = query.groupBy("q", "c").cogroup(candidate.groupBy("q", "c")).applyInPandas(nearest, "a long, b long, cos double")
    best = F.row_number().over(Window.partitionBy("a").orderBy(F.desc("cos"), "b"))
    pairs = found.withColumn("place", best).filter(F.col("place") <= k).select("a", "b")
    return PropertyGraph.from_edges(rows.select(F.col("vec_id").alias("v"), F.col("label").cast("string").alias("label")), pairs)


BUILDERS = {"g1": copurchase_graph, "g2": lambda s, d: copurchase_graph(s, d, 1, "p_brand"), "g3": event_graph, "g4": trade_graph, "g5": customer_supplier_graph, "g6": knn_graph, "g8": page_link_graph, "g9": conversation_graph,
            "g3b": lambda s, d: event_graph(s, d, bands=2), "g3u": lambda s, d: event_graph(s, d, chains=False)}


def graph(spark: SparkSession, sf_dir: str, name: str) -> PropertyGraph:
    return BUILDERS[name](spark, sf_dir)


def synthetic_graph(spark: SparkSession, model: str, n: int, seed: int = 42, labels: int = 30, alpha: float = 0.8, degree: int = 10, beta: float = 0.1) -> PropertyGraph:
    """Erdős–Rényi ('er'), small-world ('ws') or preferential-attachment ('ba') graph of mean degree about ``degree``.

    Everything is a hash of (seed, id), so the graph is the same on any cluster. Preferential attachment: slot 2i of the
    endpoint list is the edge's own vertex, slot 2i + 1 copies a hashed earlier slot; copies are resolved by repeated joins.
    """
    weights = [r**-alpha for r in range(1, labels + 1)]
    u = F.pmod(F.xxhash64(F.lit(seed), F.col("v")), F.lit(1 << 30)) / float(1 << 30) * sum(weights)
    label, run = None, 0.0
    for r, w in enumerate(weights[:-1], 1):
        run += w
        label = F.when(u < run, f"L{r}") if label is None else label.when(u < run, f"L{r}")
    vertices = spark.range(n).select(F.col("id").alias("v")).withColumn("label", F.lit(f"L{labels}") if label is None else label.otherwise(f"L{labels}"))
    dice = lambda salt, m: F.pmod(F.xxhash64(F.lit(seed + salt), F.col("id")), m)
    if model == "er":
        pairs = spark.range(n * degree // 2).select(dice(1, F.lit(n)).alias("a"), dice(2, F.lit(n)).alias("b"))
    elif model == "ws":
        half = degree // 2
        ring = spark.range(n * half).select("id", F.floor(F.col("id") / half).cast("long").alias("a"), (F.col("id") % half + 1).alias("step"))
        moved = dice(1, F.lit(1_000_000)) < beta * 1_000_000
        pairs = ring.select("a", F.when(moved, dice(2, F.lit(n))).otherwise((F.col("a") + F.col("step")) % n).alias("b"))
    elif model == "ba":
        m = degree // 2
        slots = spark.range(2 * m * n)
        edge = F.floor(F.col("id") / 2)
        fixed = (F.col("id") % 2 == 0) | (edge < m)
        slots = slots.select("id", F.when(F.col("id") % 2 == 0, F.floor(edge / m)).when(edge < m, F.lit(0)).cast("long").alias("v"), F.when(~fixed, F.pmod(F.xxhash64(F.lit(seed + 1), F.col("id")), F.floor(edge / m) * m * 2)).cast("long").alias("ref"))
        for _ in range(2 + (2 * m * n).bit_length()):
            known = slots.select(F.col("id").alias("ref"), F.col("v").alias("got"), F.col("ref").alias("further"))
            slots = slots.join(known, "ref", "left").select("id", F.coalesce("v", "got").alias("v"), F.when(F.coalesce("v", "got").isNull(), F.col("further")).alias("ref")).persist()
            if slots.filter("v is null").isEmpty():
                break
        pairs = slots.groupBy(F.floor(F.col("id") / 2).alias("e")).agg(F.min("v").alias("a"), F.max("v").alias("b"))
    else:
        raise ValueError(model)
    return PropertyGraph.from_edges(vertices, pairs)


def _places(rows: DataFrame, key: str) -> DataFrame:
    """``rows`` with ``v``, their place in the order of ``key`` from 0: ranges are numbered apart, behind the sizes of those before."""
    parts = cut(rows.repartitionByRange(key).withColumn("part", F.spark_partition_id()), "ranges")
    before = F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    starts = parts.groupBy("part").agg(F.count("*").alias("n")).select("part", before.alias("start"))  # a row per range
    place = F.row_number().over(Window.partitionBy("part").orderBy(key)) - 1
    return parts.withColumn("place", place).join(F.broadcast(starts), "part").withColumn("v", F.col("start") + F.col("place")).drop("part", "start", "place")


def customer_random_graph(spark: SparkSession, sf_dir: str, model: str, seed: int = 42, degree: int = 10, beta: float = 0.1) -> PropertyGraph:
    """Erdős–Rényi ('er') or small-world ('ws') graph of mean degree about ``degree`` over the customers (segment), numbered in the
    order of their keys. Draws are digests of (seed, salt, place, step), so that SQL can make the same ones."""
    half = degree // 2
    people = read(spark, sf_dir, "customer").filter("c_custkey is not null").groupBy("c_custkey").agg(F.min("c_mktsegment").alias("label"))
    vertices = cut(_places(people, "c_custkey").select("v", "label"), "customers")
    n = F.lit(max(vertices.count(), 1))
    slots = vertices.select("v", F.explode(F.sequence(F.lit(1), F.lit(half))).alias("step"))
    dice = lambda salt, m: F.conv(F.substring(F.md5(F.concat_ws("-", F.lit(seed), F.lit(salt), "v", "step")), 1, 10), 16, 10).cast("long") % m
    if model == "er":
        pairs = slots.select(dice(1, n).alias("a"), dice(2, n).alias("b"))
    elif model == "ws":
        moved = dice(1, F.lit(1_000_000)) < int(beta * 1_000_000)
        pairs = slots.select(F.col("v").alias("a"), F.when(moved, dice(2, n)).otherwise((F.col("v") + F.col("step")) % n).alias("b"))
    else:
        raise ValueError(model)
    return PropertyGraph.from_edges(vertices, pairs)


def customer_random_sql(model: str, seed: int = 42, degree: int = 10, beta: float = 0.1) -> str:
    """Common table expressions up to ``und(src, dst)`` of :func:`customer_random_graph`."""
    dice = lambda salt, m: f"('0x' || substr(md5(concat_ws('-', {seed}, {salt}, v, step)), 1, 10))::BIGINT % {m}"
    ends = {"er": (dice(1, "n"), dice(2, "n")), "ws": ("v", f"CASE WHEN {dice(1, 1_000_000)} < {int(beta * 1_000_000)} THEN {dice(2, 'n')} ELSE (v + step) % n END")}[model]
    return (
        "people AS (SELECT row_number() OVER (ORDER BY c_custkey) - 1 AS v, count(*) OVER () AS n FROM (SELECT DISTINCT c_custkey FROM customer WHERE c_custkey IS NOT NULL)), "
        f"pairs AS (SELECT {ends[0]} AS a, {ends[1]} AS b FROM people, range(1, {degree // 2 + 1}) t(step)), und AS (SELECT DISTINCT least(a, b) AS src, greatest(a, b) AS dst FROM pairs WHERE a <> b)"
    )


# SQL of the table graphs, for the oracle: vertices(v, label) and pairs(a, b).
_CO = "SELECT x.l_partkey AS a, y.l_partkey AS b FROM (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) x JOIN (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) y ON x.l_orderkey = y.l_orderkey AND x.l_partkey < y.l_partkey GROUP BY 1, 2 HAVING count(*) >= {n}"
_CHAIN = "SELECT event_id AS a, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS b FROM events"
SQL = {
    "g1": ("SELECT p_partkey AS v, p_type AS label FROM part", _CO.format(n=2)),
    "g2": ("SELECT p_partkey AS v, p_brand AS label FROM part", _CO.format(n=1)),
    "g3": ("SELECT event_id AS v, event_type AS label FROM events UNION ALL SELECT DISTINCT 1000000000000 + user_id, 'user' FROM events", f"SELECT * FROM ({_CHAIN}) UNION ALL SELECT 1000000000000 + user_id, event_id FROM events"),
    "g4": (
        "SELECT r_regionkey::BIGINT AS v, 'region' AS label FROM region UNION ALL SELECT 1000000000000 + n_nationkey, 'nation' FROM nation UNION ALL SELECT 2000000000000 + c_custkey, c_mktsegment FROM customer UNION ALL SELECT 3000000000000 + s_suppkey, 'supplier' FROM supplier UNION ALL SELECT 4000000000000 + p_partkey, p_type FROM part UNION ALL SELECT 5000000000000 + o_orderkey, o_orderpriority FROM orders",
        "SELECT n_regionkey::BIGINT AS a, 1000000000000 + n_nationkey AS b FROM nation UNION ALL SELECT 1000000000000 + c_nationkey, 2000000000000 + c_custkey FROM customer UNION ALL SELECT 1000000000000 + s_nationkey, 3000000000000 + s_suppkey FROM supplier UNION ALL SELECT 2000000000000 + o_custkey, 5000000000000 + o_orderkey FROM orders UNION ALL SELECT 5000000000000 + l_orderkey, 4000000000000 + l_partkey FROM lineitem UNION ALL SELECT 4000000000000 + l_partkey, 3000000000000 + l_suppkey FROM lineitem",
    ),
    "g5": (
        "SELECT 2000000000000 + c_custkey AS v, c_mktsegment AS label FROM customer UNION ALL SELECT 3000000000000 + s_suppkey, r_name FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey",
        "SELECT 2000000000000 + o_custkey AS a, 3000000000000 + l_suppkey AS b FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    ),
    "g6": (
        "SELECT vec_id AS v, label::VARCHAR AS label FROM embeddings",
        "SELECT a, b FROM (SELECT x.vec_id AS a, y.vec_id AS b, row_number() OVER (PARTITION BY x.vec_id ORDER BY round(list_cosine_similarity(x.embedding::DOUBLE[], y.embedding::DOUBLE[]), 9) DESC, y.vec_id) AS place FROM embeddings x JOIN embeddings y ON x.vec_id <> y.vec_id) WHERE place <= 5",
    ),
    "g3b": (
        "SELECT event_id AS v, event_type || '/' || least(coalesce((props->>'$.k')::INTEGER, 0) * 2 // 100, 1) AS label FROM events UNION ALL SELECT DISTINCT 1000000000000 + user_id, 'user' FROM events",
        f"SELECT * FROM ({_CHAIN}) UNION ALL SELECT 1000000000000 + user_id, event_id FROM events",
    ),
    "g3u": (
        "SELECT event_id AS v, event_type AS label FROM events UNION ALL SELECT DISTINCT 1000000000000 + user_id, 'user' FROM events",
        "SELECT 1000000000000 + user_id AS a, event_id AS b FROM events",
    ),
    "g8": (
        "SELECT page_id AS v, CASE WHEN regexp_extract(coalesce(url, ''), '://[^/]+/([a-z]{2})/', 1) = '' THEN 'other' ELSE regexp_extract(coalesce(url, ''), '://[^/]+/([a-z]{2})/', 1) END AS label FROM pages UNION ALL SELECT DISTINCT b, 'anchor' FROM (SELECT 1000000000000 + ('0x' || substr(md5(href), 1, 10))::BIGINT AS b FROM (SELECT unnest(regexp_extract_all(coalesce(html, ''), 'href=\"([^\"]*)\"', 1)) AS href FROM pages))",
        "SELECT page_id AS a, 1000000000000 + ('0x' || substr(md5(href), 1, 10))::BIGINT AS b FROM (SELECT page_id, unnest(list_distinct(regexp_extract_all(coalesce(html, ''), 'href=\"([^\"]*)\"', 1))) AS href FROM pages)",
    ),
    "g9": ("SELECT conv_id * 10000 + turn AS v, role AS label FROM conversations", "SELECT conv_id * 10000 + turn AS a, lead(conv_id * 10000 + turn) OVER (PARTITION BY conv_id ORDER BY turn) AS b FROM conversations"),
}


def graph_sql(name: str) -> str:
    """Common table expressions ``vertices``, ``edges`` and ``adj``."""
    v, p = SQL[name]
    cut = "SELECT * FROM allv WHERE v IN (SELECT src FROM edges UNION SELECT dst FROM edges)" if name in ("g1", "g2") else "SELECT * FROM allv"
    return (
        f"allv AS ({v}), pairs AS ({p}), und AS (SELECT DISTINCT least(a, b) AS src, greatest(a, b) AS dst FROM pairs WHERE a <> b), "
        "edges AS (SELECT src, dst, s.label AS src_label, d.label AS dst_label FROM und JOIN allv s ON s.v = src JOIN allv d ON d.v = dst), "
        f"vertices AS ({cut}), adj AS (SELECT * FROM edges UNION ALL SELECT dst, src, dst_label, src_label FROM edges)"
    )
