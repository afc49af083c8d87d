"""Mining a stream again by micro-batch, against the miner on the same edges; scratch tables of a search go when it ends."""

import os

import pytest
from pyspark.sql import functions as F

from patternscope.graph import PropertyGraph
from patternscope.operators import mine as M
from patternscope.operators import supports as S
from patternscope.pattern import Pattern
from patternscope.plans.scratch import cut, passing
from patternscope.streaming import edges as X

from .test_engine import make

EDGE = "src long, dst long, src_label string, dst_label string"


def write(spark, path, batches):
    for rows in batches:
        spark.createDataFrame(rows, EDGE).coalesce(1).write.mode("append").parquet(path)


@pytest.mark.parametrize("every", [1, 2])
def test_mined_stream(spark, tmp_path, every):
    a = [(i, 100 + i % 3, "AB"[i % 2], "U") for i in range(8)]
    b = [(i, 100 + i % 4, "AB"[i % 2], "U") for i in range(4, 14)]
    c = a[:5] + [(50, 51, "A", "B")]  # repeats, and one new pair of labels
    path = str(tmp_path / "edges")
    write(spark, path, (a, b, c))
    got = X.mined(spark, X.event_stream(spark, path, spark.createDataFrame([], EDGE).schema), f"t{every}", 6, every=every)
    rows = got.collect()
    last = max(r.batch for r in rows)
    assert {r.batch for r in rows} == ({0, 1, 2} if every == 1 else {1, 2}) and last == 2
    edges = spark.createDataFrame(sorted(set(a + b + c)), EDGE)
    ends = edges.select(F.col("src").alias("v"), F.col("src_label").alias("label")).union(edges.select("dst", "dst_label")).distinct()
    want = M.mine_topk(PropertyGraph(ends, edges).stored(), 6, "density", 2).answers
    assert [(r.code, r.support) for r in sorted(rows, key=lambda r: r.rank) if r.batch == last] == [(str(p), s) for s, p in want]


def test_empty_stream(spark, tmp_path):
    path = str(tmp_path / "none")
    os.mkdir(path)
    got = X.mined(spark, X.event_stream(spark, path, spark.createDataFrame([], EDGE).schema), "empty", 3)
    assert got.count() == 0 and got.columns == ["batch", "rank", "code", "n_edges", "support", "family"]


def test_user_edges(spark):
    ev = spark.createDataFrame([(1, 5, "view"), (None, 5, "view"), (2, None, "buy")], "event_id long, user_id long, event_type string")
    assert [tuple(r) for r in X.user_edges(ev).collect()] == [(1, 10**12 + 5, "view", "user")]


def test_passing_tables(spark):
    def folder(df):
        return df.inputFiles()[0].removeprefix("file://").rsplit("/", 1)[0]

    kept = cut(spark.range(3).toDF("x"), "kept")
    with passing():
        outer = folder(cut(spark.range(3).toDF("x"), "outer"))
        with passing():
            inner = folder(cut(spark.range(3).toDF("x"), "inner"))
            assert os.path.isdir(inner)
        assert os.path.isdir(outer) and not os.path.exists(inner)
    assert not os.path.exists(outer) and os.path.isdir(folder(kept)) and kept.count() == 3


def test_search_leaves_no_tables(spark):
    g = make(spark, "AABBA", [(0, 2), (1, 2), (1, 3), (3, 4), (0, 4)]).stored()
    root = os.path.dirname(g.edges.inputFiles()[0].removeprefix("file://").rsplit("/", 1)[0])
    before = set(os.listdir(root))
    M.mine_topk(g, 5, "density", 3)
    S.mis_exact_many(g, [Pattern.of("AB", [(0, 1)])])
    assert set(os.listdir(root)) == before
