"""A cross-section of the queries against their SQL, and the driver's contract."""

import pytest

from pdq.queries import ORACLES, QUERIES
from tests.conftest import SF, check_query

SOME = [n for n in sorted(ORACLES) if n.startswith(("op_", "stream_t", "stream_st", "null_mode", "validate_", "evaluate_owner_r", "pollute_m", "explain_records", "metric_ratio"))]


@pytest.mark.parametrize("name", SOME)
def test_query(spark, duck, name):
    check_query(spark, duck, name, QUERIES, ORACLES)


def test_contract(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    assert set(e.oracle_sql()) <= set(e.queries())


@pytest.mark.parametrize("name", ["budget", "op_cross_grid", "overlap_r1", "overlap_r3", "overlap_r6"])
def test_queries_read_given_tables(spark, duck, name):
    df = QUERIES[name](spark, SF)
    assert df.inputFiles()
    check_query(spark, duck, name, QUERIES, ORACLES)


@pytest.mark.parametrize("fmt", ["csv", "json", "orc"])
def test_sources_keep_both_relations(spark, fmt, tmp_path):
    """All rows and columns of nation and customer come back from a round trip, whatever their text holds."""
    for name in ("nation", "customer"):
        spark.read.parquet(f"{SF}/{name}.parquet").write.parquet(f"{tmp_path}/{name}.parquet")
    odd = [(10**9 + i, x, i, -0.1 / 3, None) for i, x in enumerate([" blanks ", 'a "quote", \\" and \\', "two\nlines", "", None, "é#"])]
    spark.createDataFrame(odd, spark.read.parquet(f"{SF}/customer.parquet").schema).write.mode("append").parquet(f"{tmp_path}/customer.parquet")
    got = QUERIES[f"op_source_{fmt}"](spark, str(tmp_path))
    for key, name in (("n_nationkey", "nation"), ("c_custkey", "customer")):
        want = spark.read.parquet(f"{tmp_path}/{name}.parquet")
        back = got.filter(f"{key} IS NOT NULL").select(*want.columns)
        assert back.schema.simpleString() == want.schema.simpleString()
        assert sorted(map(repr, back.collect())) == sorted(map(repr, want.collect()))
    assert got.count() == sum(spark.read.parquet(f"{tmp_path}/{name}.parquet").count() for name in ("nation", "customer"))
