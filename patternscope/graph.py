"""The data graph as DataFrames: ``vertices(v, label)``, ``edges(src, dst, src_label, dst_label)`` with src < dst, ``adj`` both ways."""

from __future__ import annotations

from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .plans.scratch import cut


class PropertyGraph:
    """Simple, undirected, vertex-labelled. Build with :meth:`from_edges` to enforce that, or directly from clean tables. Without
    ``vertices`` they are the ends of the edges."""

    def __init__(self, vertices: DataFrame | None, edges: DataFrame):
        self.ends_only, self.edges = vertices is None, edges
        self.vertices = self._ends() if vertices is None else vertices

    def _ends(self) -> DataFrame:
        return self.edges.select(F.explode(F.array(F.struct(F.col("src").alias("v"), F.col("src_label").alias("label")), F.struct(F.col("dst").alias("v"), F.col("dst_label").alias("label")))).alias("e")).select("e.*").distinct()

    @staticmethod
    def from_edges(vertices: DataFrame, pairs: DataFrame) -> "PropertyGraph":
        """From ``pairs(a, b)`` in any order: loops go, parallel edges merge, edges to unknown vertices are dropped."""
        v = vertices.select(F.col("v").cast("long"), "label")
        e = pairs.filter("a <> b").select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst")).distinct()
        e = e.join(v.select(F.col("v").alias("src"), F.col("label").alias("src_label")), "src").join(v.select(F.col("v").alias("dst"), F.col("label").alias("dst_label")), "dst")
        return PropertyGraph(v, e.select("src", "dst", "src_label", "dst_label"))

    @cached_property
    def adj(self) -> DataFrame:
        """Both directions of each edge by one explode, so that the edges are derived once."""
        out = F.struct("src", "dst", "src_label", "dst_label")
        back = F.struct(F.col("dst").alias("src"), F.col("src").alias("dst"), F.col("dst_label").alias("src_label"), F.col("src_label").alias("dst_label"))
        return self.edges.select(F.explode(F.array(out, back)).alias("e")).select("e.*")

    def label_pairs(self) -> DataFrame:
        return self.adj.groupBy("src_label", "dst_label").agg(F.count("*").alias("edges"))

    def degrees(self) -> DataFrame:
        return self.adj.groupBy(F.col("src").alias("v"), F.col("src_label").alias("label")).agg(F.count("*").alias("degree"))

    def label_profile(self) -> DataFrame:
        """``v, label, near, cnt``: neighbours of each vertex by label."""
        if "profile" in self.__dict__:
            return self.__dict__["profile"]
        return self.adj.groupBy(F.col("src").alias("v"), F.col("src_label").alias("label"), F.col("dst_label").alias("near")).agg(F.count("*").alias("cnt"))

    def stored(self) -> "PropertyGraph":
        """The same graph over tables in the shared folder, for the many plans of a search. The adjacency stays a view of the edges."""
        g = PropertyGraph(None if self.ends_only else self.vertices, cut(self.edges, "edges"))
        g.vertices = cut(g.vertices, "vertices")  # ends are read off the stored edges, which are derived once
        g.__dict__["profile"] = cut(g.label_profile(), "profile")
        return g

    @cached_property
    def rarity(self) -> dict[str, int]:
        """Ends of edges by label, a row per label: joins start at the rarest."""
        return {r.label: r.n for r in self.label_profile().groupBy("label").agg(F.sum("cnt").alias("n")).collect()}

    def save(self, path: str) -> None:
        """Edges in directories by label pair, so that a pattern edge reads only its own."""
        self.vertices.write.mode("overwrite").parquet(f"{path}/vertices")
        self.edges.write.mode("overwrite").partitionBy("src_label", "dst_label").parquet(f"{path}/edges")

    @staticmethod
    def from_files(spark: SparkSession, edges: str, labels: str, form: str = "csv") -> "PropertyGraph":
        """From an edge list ``a, b`` and a label list ``v, label`` in 'csv', 'json', 'orc' or 'parquet' files; the schema is given,
        not inferred."""
        read = lambda path, schema: spark.read.schema(schema).format(form).load(path)
        return PropertyGraph.from_edges(read(labels, "v long, label string"), read(edges, "a long, b long"))

    @staticmethod
    def load(spark: SparkSession, path: str) -> "PropertyGraph":
        edges = spark.read.parquet(f"{path}/edges").select("src", "dst", F.col("src_label").cast("string"), F.col("dst_label").cast("string"))
        return PropertyGraph(spark.read.parquet(f"{path}/vertices"), edges)
