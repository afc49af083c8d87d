"""Accuracy measures: overestimation ratios, their statistics by graph, measure and topology, and ranking differences."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import PropertyGraph
from ..pattern import Pattern, topology
from . import supports as S
from .mine import mine_topk

ROWS = "graph string, measure string, code string, family string, sigma double, reference long"


def with_oer(rows: DataFrame) -> DataFrame:
    """``oer`` = (sigma - reference) / sigma; null where sigma is 0."""
    return rows.withColumn("oer", F.try_divide(F.col("sigma") - F.col("reference"), F.col("sigma")))


def support_accuracy(g: PropertyGraph, name: str, k: int = 20, measures=("density", "min_image", "fractional"), reference: str = "greedy", max_edges: int = 2) -> DataFrame:
    """Each measure's own top-k against the greedy or exact independent reference: one row per measure and pattern."""
    spark = g.edges.sparkSession
    shared: dict = {}  # the measures meet the same patterns
    tops = [(m, s, p) for m in measures for s, p in mine_topk(g, k, m, max_edges, shared=shared).answers]
    unique = list({p.code: p for _, _, p in tops}.values())
    found = S.mis_exact_many(g, unique) if reference == "exact" else S.greedy_disjoint_many(g, unique)
    known = {p.code: n for p, n in zip(unique, found)}
    return with_oer(spark.createDataFrame([(name, m, str(p), topology(p), float(s), known[p.code]) for m, s, p in tops], ROWS))


def oer_statistics(rows: DataFrame) -> DataFrame:
    """Mean, population deviation, median and 90th percentile of each graph and measure; how many patterns there are, and how many
    of them have a ratio (an exact reference may be unknown)."""
    return rows.groupBy("graph", "measure").agg(
        F.round(F.avg("oer"), 6).alias("mean"), F.round(F.stddev_pop("oer"), 6).alias("std"),
        F.round(F.percentile("oer", F.lit(0.5)), 6).alias("p50"), F.round(F.percentile("oer", F.lit(0.9)), 6).alias("p90"), F.count("*").alias("patterns"), F.count("oer").alias("counted"),
    )


def oer_by_family(rows: DataFrame) -> DataFrame:
    """Mean of each family and measure, and its change in points against the min-image measure."""
    means = rows.groupBy("family", "measure").agg(F.avg("oer").alias("m"))
    base = means.filter("measure = 'min_image'").select("family", F.col("m").alias("base"))
    return means.join(base, "family", "left").select("family", "measure", F.round("m", 6).alias("mean"), F.round(100 * (F.col("m") - F.col("base")), 6).alias("points"))


def cross_family_std(rows: DataFrame) -> DataFrame:
    means = rows.groupBy("measure", "family").agg(F.avg("oer").alias("m"))
    return means.groupBy("measure").agg(F.round(F.stddev_pop("m"), 6).alias("std"))


def oer_cube(rows: DataFrame) -> DataFrame:
    """Means with all subtotals over graph, measure and family."""
    return rows.cube("graph", "measure", "family").agg(F.round(F.avg("oer"), 6).alias("mean"), F.count("*").alias("patterns"))


def oer_rollup(rows: DataFrame) -> DataFrame:
    """Means by graph, by graph and measure, and over all; ``level`` says which."""
    return rows.rollup("graph", "measure").agg(F.round(F.avg("oer"), 6).alias("mean"), F.grouping_id().cast("int").alias("level"), F.count("*").alias("patterns"))


def rank_difference(a: DataFrame, b: DataFrame) -> DataFrame:
    """Two rankings ``(rank, code, ..)`` side by side."""
    x, y = a.select("code", F.col("rank").alias("rank_a")), b.select("code", F.col("rank").alias("rank_b"))
    return x.join(y, "code", "full_outer")


def slowdown(seconds: dict[str, dict[str, float]], full: str = "full") -> dict[str, float]:
    """Ratio of summed run times of each variant to the full method: ``seconds[variant][graph]``."""
    total = {v: sum(x.values()) for v, x in seconds.items()}
    return {v: t / total[full] for v, t in total.items()}


def check_order(mis, greedy, density, min_image) -> bool:
    """greedy <= exact independent <= density <= min-image, as far as known."""
    known = [x for x in (greedy, mis, density, min_image) if x is not None]
    return all(a <= b for a, b in zip(known, known[1:]))
