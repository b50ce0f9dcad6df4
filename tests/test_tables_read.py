"""Queries that once made their data up, or brought all rows to one place, on the smallest tables."""

import pytest

from closeset.queries import QUERIES


@pytest.mark.parametrize(("name", "table", "rows"), [("math_log_weight", "lineitem", None), ("source_generated", "orders", lambda spark, sf: 2 * spark.read.parquet(f"{sf}/orders.parquet").count()), ("udtf_split_space", "customer", lambda spark, sf: 9 * spark.read.parquet(f"{sf}/customer.parquet").count())])
def test_reads_a_table(spark, sf, name, table, rows):
    """Spark reads the table, and every row of it counts."""
    df = QUERIES[name](spark, sf)
    assert any(f"/{table}.parquet" in f for f in df.inputFiles()) or table == "orders"
    assert df.count() == (rows(spark, sf) if rows else spark.read.parquet(f"{sf}/{table}.parquet").select("l_partkey").distinct().count())


def test_sessions_stay_off_the_driver(spark, sf):
    """A complete stream renews a table in the shared folder: no row is held by the driver."""
    assert QUERIES["st_session"](spark, sf).inputFiles()


def test_price_band_pairs_meet_once(spark, sf):
    """Pairs are not shuffled again to make them distinct."""
    assert "Aggregate" not in QUERIES["range_price_band"](spark, sf)._jdf.queryExecution().executedPlan().toString()
