"""Queries against DuckDB on the smallest tables."""

import duckdb
import numpy as np
import pandas as pd
import pytest

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
KEYS = """walk_star walk_web walk_threads_deep walk_pruned walk_from_roots walk_preorder_rank walk_follow_hard_links walk_star_sql subtree_totals du_rollup fanout_stats
size_histogram_pow2 largest_per_directory size_percentiles byte_chunks ntile_cut_points proximity_groups request_lists_gateway ring_order hop_pairs split_half_once split_random_once
split_members_once idle_workers busy_victims request_draws_random steal_rounds_random protocol_nps protocol_cdk central_messages central_peak_list static_partition_share copy_segments
worst_transfer worst_total time_bounds byte_matrix_dense comm_balance fruitless_streaks idle_gaps busy_concurrency time_profile ring_replay search_passages page_links last_event_asof
snapshot_added events_last_hour stream_session stream_dedup stream_running_totals stream_follow_up digest_tree kept_paths
empty_directories orphans grandparents exactly_once experiment_links_followed experiment_archive_copy experiment_content_search experiment_content_index experiment_deep_chains
experiment_changing_tree experiment_real_listing experiment_stolen_listing experiment_cost_curves central_messages_by_p matrix_totals split_conservation classified_nodes similar_names
months_of_age""".split()


@pytest.fixture(scope="module")
def duck(small):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{small}/{t}.parquet'")
    return c


def rows(df: pd.DataFrame) -> list:
    def plain(x):
        if x is None or x is pd.NaT or x is pd.NA or (isinstance(x, (float, np.floating)) and x != x):
            return "null"
        if isinstance(x, (int, float, np.integer, np.floating)) and not isinstance(x, (bool, np.bool_)):
            return f"{round(float(x), 5):.5f}"
        return str(x.to_pydatetime() if hasattr(x, "to_pydatetime") else x)

    return sorted(tuple(map(plain, r)) for r in df[sorted(df.columns)].astype(object).itertuples(index=False))


@pytest.mark.parametrize("name", KEYS)
def test_same_rows(spark, duck, small, name):
    from grovewalk.plans.catalogue import QUERIES, SQL

    assert rows(QUERIES[name](spark, small).toPandas()) == rows(duck.sql(SQL[name]).df())


def test_the_catalogue_is_complete():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries()) and len(e.queries()) > 150
