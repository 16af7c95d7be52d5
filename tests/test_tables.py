"""Queries that made their data up: they read every row of the table that carries their job now."""

import pytest

from bandsample import queries as q
from bandsample.operators import audit
from bandsample.sources import io

READS = {
    "cut_exact_failure": "orders",
    "cut_table_six_problems": "lineitem",
    "cut_bounds": "lineitem",
    "cut_expected_held": "lineitem",
    "cut_expected_online": "lineitem",
    "cut_illustration": "lineitem",
    "cut_risk_table": "lineitem",
    "cut_running_rate": "customer",
    "cut_rounding_slack": "customer",
    "cut_running_size": "customer",
    "cut_size_stratum": "customer",
}


@pytest.mark.parametrize("name", READS)
def test_query_reads_its_table(spark, sf, name):
    rows = spark.read.parquet(f"{sf}/{READS[name]}.parquet").count()
    assert audit.stages(spark, lambda: io.noop(q.queries()[name](spark, sf))).input_records >= rows
