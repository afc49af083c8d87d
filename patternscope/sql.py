"""SQL surface: ``register(spark, graph)`` makes the graph's tables and the support functions usable from SQL text."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType
from pyspark.sql.udtf import UserDefinedTableFunction

from .functions import density as D
from .graph import PropertyGraph
from .operators.mine import mine_topk


@F.pandas_udf(LongType())
def density_of_masks(hist: pd.Series, sizes: pd.Series) -> pd.Series:
    """Density support from ``array<struct<mask int, cnt long>>`` and the sizes of the mask's groups; null or empty gives 0."""

    def one(rows, parts):
        if rows is None or len(rows) == 0:
            return 0
        got: dict = {}
        for r in rows:
            got[int(r["mask"])] = got.get(int(r["mask"]), 0) + int(r["cnt"])
        return int(D.density_support(got, [int(x) for x in parts]))

    return pd.Series([one(h, z) for h, z in zip(hist, sizes)])


class _Subsets:
    def eval(self, m: int):
        """Every non-empty subset of ``m`` groups as a mask, with its size."""
        for mask in range(1, 1 << m):
            yield mask, mask.bit_count()


def subsets() -> UserDefinedTableFunction:
    return F.udtf(_Subsets, returnType="mask int, size int")


def register(spark: SparkSession, g: PropertyGraph, k: int | None = None, max_edges: int = 2) -> None:
    """Views ``vertices``, ``edges``, ``adj``, and with ``k`` also ``top_patterns``; functions ``density_of_masks`` and the table
    function ``subsets``."""
    g.vertices.createOrReplaceTempView("vertices")
    g.edges.createOrReplaceTempView("edges")
    g.adj.createOrReplaceTempView("adj")
    spark.udf.register("density_of_masks", density_of_masks)
    spark.udtf.register("subsets", subsets())
    if k is not None:
        mine_topk(g.stored(), k, "density", max_edges).frame(spark).createOrReplaceTempView("top_patterns")


#: Density of every wedge labelling with equal ends, in SQL text over the registered names.
WEDGE_DENSITY = """
WITH roles AS (
  SELECT a.src_label AS centre, a.dst_label AS ends, explode(array(struct(a.src AS v, 2 AS bit), struct(a.dst AS v, 1 AS bit), struct(b.dst AS v, 4 AS bit))) AS r
  FROM adj a JOIN adj b ON a.src = b.src AND a.dst <> b.dst AND a.dst_label = b.dst_label
), masks AS (SELECT centre, ends, r.v, bit_or(r.bit) AS mask FROM roles GROUP BY centre, ends, r.v),
hist AS (SELECT centre, ends, mask, count(*) AS cnt FROM masks GROUP BY centre, ends, mask)
SELECT centre, ends, density_of_masks(collect_list(struct(mask, cnt)), array(1, 1, 1)) AS density FROM hist GROUP BY centre, ends
"""
