"""Connected components of an edge table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import cut


def components(edges: DataFrame) -> DataFrame:
    """``node, component`` (least node reachable) of every node of the undirected ``edges(a, b)``, which may be loops.

    Each round a node takes the least component around it, then that component's own; a number a round reaches the driver.
    """
    arcs = cut(edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "arcs")
    now = cut(arcs.groupBy("a").agg(F.least(F.col("a"), F.min("b")).alias("component")).withColumnRenamed("a", "node"), "components")
    while True:
        near = arcs.join(now, F.col("b") == F.col("node")).groupBy("a").agg(F.min("component").alias("least"))
        step = now.join(near, F.col("node") == F.col("a")).select("node", F.least("component", "least").alias("to"), F.col("component").alias("was"))
        jump = now.select(F.col("node").alias("to"), F.col("component").alias("far"))
        new = cut(step.join(jump, "to").select("node", F.least("to", "far").alias("component"), "was"), "components")
        if not new.filter("component <> was").count():
            return new.select("node", "component")
        now = new.select("node", "component")
