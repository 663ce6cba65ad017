"""Contraction goes on until nothing changes, however many rounds that takes."""


def test_components_that_need_more_than_forty_rounds(spark, monkeypatch):
    from pyspark.sql import functions as F

    from sieverank.llm import components as module

    monkeypatch.setattr(module, "_large_star", lambda edges: edges)
    monkeypatch.setattr(module, "_small_star", lambda edges: edges.select("u", F.greatest(F.col("v") - 1, F.lit(0)).alias("v")).coalesce(1))
    edges = spark.createDataFrame([(100, 43)], "a long, b long")
    got = {r.vertex: r.root for r in module.components(edges, "a", "b").collect()}
    assert got == {100: 0, 0: 0}
