"""Queries that once made their data up read a given table, and agree with DuckDB over it."""

import duckdb
import pytest

from tests.test_oracle import rows

READS = {
    "experiment_cost_curves": "orders", "hop_pairs": "lineitem", "link_cost": "lineitem", "msg_cost": "orders", "packets": "orders", "proximity_groups": "lineitem", "request_draws_random": "lineitem",
    "request_lists_gateway": "lineitem", "request_lists_leader_remote": "lineitem", "request_lists_plain": "lineitem", "ring_order": "lineitem", "ring_replay": "events",
}


@pytest.mark.parametrize("name", READS)
def test_reads_a_table(spark, small, name):
    from grovewalk.plans.catalogue import QUERIES, SQL

    df = QUERIES[name](spark, small)
    assert any(f.endswith(f"/{READS[name]}.parquet") for f in df.inputFiles())
    c = duckdb.connect()
    c.execute(f"create view {READS[name]} as select * from '{small}/{READS[name]}.parquet'")
    want = c.sql(SQL[name]).df()
    assert len(want) and rows(df.toPandas()) == rows(want)


def test_workers_without_work_are_left_out(spark):
    from grovewalk.operators import topology

    work = spark.createDataFrame([(k,) for k in (0, 3, 43, 8)], "k long")
    assert sorted(r["rank"] for r in topology.workers_of(work, "k", 40).collect()) == [0, 3, 8]
    assert topology.workers_of(spark.range(400), "id", 40).exceptAll(topology.workers(spark, 40)).count() == 0
