from patternscope import graph as G


def test_ends_are_read_off_the_stored_edges(spark, monkeypatch):
    """The plan behind the edges runs once, for the edges' own table."""
    plans, write = {}, G.cut

    def seen(df, tag):
        plans[tag] = df._jdf.queryExecution().optimizedPlan().toString()
        return write(df, tag)

    monkeypatch.setattr(G, "cut", seen)
    v = spark.createDataFrame([(1, "A"), (2, "B"), (3, "A"), (9, "C")], "v long, label string")
    pairs = spark.createDataFrame([(1, 2), (3, 2), (2, 1)], "a long, b long")
    whole = G.PropertyGraph.from_edges(v, pairs)
    g = G.PropertyGraph(None, whole.edges).stored()
    assert "Join" in plans["edges"] and "Join" not in plans["vertices"]
    assert sorted(map(tuple, g.vertices.collect())) == [(1, "A"), (2, "B"), (3, "A")]
    assert whole.stored().vertices.count() == 4
