"""The data source of edges and the registered functions."""

from edgeflow.functions.udf import register_all
from edgeflow.sources import edgegen, synth


def test_data_source(spark):
    edgegen.register(spark)
    got = spark.read.format("edgegen").options(kind="uniform", n="64", m="500", parts="3").load()
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, synth.uniform(spark, 64, 500).edges.collect()))
    assert spark.read.format("edgegen").options(kind="path", n="5").load().count() == 4


def test_registered(spark):
    assert len(register_all(spark)) == 5
    assert [r[0] for r in spark.sql("SELECT block FROM expand_requests(250, 20, 4096, 16)").collect()] == [0, 1]
    assert spark.sql("SELECT * FROM grid_edges(4)").count() == 24
    assert round(spark.sql("SELECT ssd_bandwidth(CAST(32 AS INT)) AS b").first()[0], 3) == 177
    assert round(spark.sql("SELECT geometric_mean(v) FROM VALUES (1.0D), (4.0D) AS t(v)").first()[0], 6) == 2
    assert tuple(spark.sql("SELECT is_medium('ssd'), is_medium('tape')").first()) == (True, False)
