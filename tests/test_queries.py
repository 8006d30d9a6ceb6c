"""Every query of the catalogue with a DuckDB counterpart gives the same rows."""

import duckdb
import pytest

from edgeflow import queries
from edgeflow.plans import lineage

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: The same program by another engine is compared in test_graph.
ELSEWHERE = {f"pagerank_fixed5_{e}" for e in ("two_phase", "lookahead", "adaptive", "sorted_shard")} | {"wcc_grid", "wcc_two_phase", "wcc_sorted_shard", "stream_incremental_wcc"}


@pytest.fixture(scope="module")
def duck(small):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{small}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(set(queries.ORACLES) - ELSEWHERE))
def test_query(spark, small, duck, name):
    df = queries.QUERIES[name](spark, small)
    columns = sorted(df.columns)
    got = sorted(str(tuple(r)) for r in df.select(*columns).collect())
    found = duck.execute(queries.ORACLES[name])
    names = [c[0] for c in found.description]
    assert sorted(names) == columns
    assert got == sorted(str(tuple(r[names.index(c)] for c in columns)) for r in found.fetchall())


@pytest.mark.parametrize("name", sorted(set(queries.QUERIES) - set(queries.ORACLES)))
def test_runs(spark, small, name):
    assert queries.QUERIES[name](spark, small).count() > 0


@pytest.mark.parametrize("name", ["gen_uniform", "gen_scale_free", "gen_grid", "gen_path", "media_table", "break_even", "queue_depth_curve"])
def test_reads_its_table(spark, small, name):
    df = queries.QUERIES[name](spark, small)
    df.collect()
    assert lineage.scanned(df)["numOutputRows"] >= 100


def test_preprocessing_is_of_a_table(spark, small):
    got = queries.QUERIES["workload_preprocess_cost"](spark, small).first()
    assert (got["graph"], got["edges"]) == ("order_part", spark.read.parquet(f"{small}/lineitem.parquet").count())
