"""The registry, and a sample of queries against their SQL at the smallest size."""

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SAMPLE = ["moments_by_flag", "gini_equals_twice_variance", "cuts_exact_equidepth", "bin_codes", "split_exact_ordered", "split_unordered_prefix", "left_sets", "sample_sizes", "holdout_split", "pr_curve", "star_features", "asof_prev_event", "time_attributes", "anti_holdout", "tree_depth2_binary", "stream_dedupe", "tree_depth3_binary", "tree_offset_target", "tree_null_targets", "tree_urls", "tree_stored_node", "tree_forward_scheduled", "boost_depth3", "boost_resumed", "error_curve_boost", "forest_nodes", "bag_replacement_roots", "route_membership_variants", "worked_example", "stream_late_rows", "stream_bounce_state", "refreshed_leaves"]


def rows_of(frame) -> list[tuple]:
    frame = frame[sorted(frame.columns)]

    def plain(v):
        if v is None or v != v:
            return "null"
        return repr(round(float(v), 6) + 0.0) if isinstance(v, (int, float)) and not isinstance(v, bool) or type(v).__module__ == "numpy" and v.dtype.kind in "if" else str(v)

    return sorted(tuple(plain(v) for v in row) for row in frame.itertuples(index=False))


def test_registry():
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert len(entry.queries()) > 90


def test_flagship(spark):
    got = entry.entry(spark).collect()
    assert sum(r["n"] for r in got) == 87


@pytest.mark.parametrize("name", [n for n in SAMPLE if n in entry.oracle_sql()])
def test_against_sql(spark, name):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    assert rows_of(entry.queries()[name](spark, SF).toPandas()) == rows_of(con.sql(entry.oracle_sql()[name]).df())
