"""Registered queries against their DuckDB SQL, with ranges kept apart as those of large tables are."""

import duckdb
import pytest

import __spark_entry__

SF = "/root/testdata/sf0.01"
COALESCE = "spark.sql.adaptive.coalescePartitions.enabled"


def equal(spark, name: str, sf_dir: str = SF) -> bool:
    got = __spark_entry__.queries()[name](spark, sf_dir)
    sql = duckdb.connect()
    for table in ("events", "lineitem", "orders"):
        sql.execute(f"CREATE VIEW {table} AS FROM '{sf_dir}/{table}.parquet'")
    want = sql.execute(__spark_entry__.oracle_sql()[name])
    names = [c[0] for c in want.description]
    text = lambda rows: sorted(tuple(map(repr, r)) for r in rows)
    return text(want.fetchall()) == text(map(tuple, got.select(*names).collect()))


@pytest.fixture(scope="module")
def one_mode(spark, tmp_path_factory):
    """Events of the first two days, which have no key above 12: ranges of the second mode meet no segment."""
    folder = str(tmp_path_factory.mktemp("one-mode"))
    spark.read.parquet(f"{SF}/events.parquet").filter("day(ts) <= 2").write.parquet(f"{folder}/events.parquet")
    return folder


@pytest.mark.parametrize(
    "name",
    [
        "write_amp_by_layout",
        "pruning_by_layout",
        "range_scan_sql",
        "store_data_source",
    ],
)
def test_no_segment_overlaps(spark, one_mode, name):
    got = __spark_entry__.queries()[name](spark, one_mode).collect()
    assert got[0][0] if name.endswith("by_layout") else got == []


@pytest.mark.parametrize(
    "name",
    [
        "batch_range_queries_nested",
        "grid_13_per_epoch_12_pivots",
        "grid_2_per_epoch_12_pivots",
        "grid_6_per_epoch_12_pivots",
        "interval_2_per_epoch",
        "interval_trigger_rounds_2",
        "interval_trigger_rounds_6",
        "manifest_gapfree_tables",
        "op_over_layout",
        "point_query_key",
    ],
)
def test_ranks_of_several_ranges(spark, name):
    """Either no ranges of the two scans are merged, or rows enough that those of the wide scan are merged unlike those of the narrow one."""
    small = name.startswith(("grid", "interval"))
    shuffles = "spark.sql.shuffle.partitions"
    key, value, before = (COALESCE, "false", "true") if small else (shuffles, "8", spark.conf.get(shuffles))
    spark.conf.set(key, value)
    try:
        assert equal(spark, name, SF if small else "/root/testdata/sf0.1")
    finally:
        spark.conf.set(key, before)


@pytest.mark.parametrize(
    "name",
    [
        "global_histogram",
        "local_histogram_by_rank",
        "pivots_with_oob",
        "pivot_union_resampled",
        "op_agg_distinct",
    ],
)
def test_keys_past_the_bins_and_ties(spark, name):
    """At sf0.1 keys pass 512, and the least value occurs more than once in a type."""
    assert equal(spark, name, "/root/testdata/sf0.1")


_NO_ROWS = "FROM events LIMIT 0"
_FAR = "SELECT * REPLACE (CASE event_id WHEN 500 THEN 2e10 WHEN 501 THEN -3e9 ELSE value END AS value) FROM events"
_NO_NUMBER = "SELECT * REPLACE (CASE WHEN event_id % 50 = 7 THEN 'nan' ELSE value END AS value) FROM events"


@pytest.mark.parametrize(
    "name,select",
    [
        ("pivots_with_oob", _FAR),
        ("pivot_union_resampled", _FAR),
        ("pivot_union_resampled", _NO_ROWS),
        ("point_query_key", _NO_ROWS),
        ("point_query_key", _NO_NUMBER),
    ],
    ids=["oob-far", "resampled-far", "resampled-no-rows", "point-no-rows", "point-no-number"],
)
def test_odd_events(spark, tmp_path, name, select):
    """No rows, keys too far apart for a table of all bins between them, and keys that are no numbers."""
    sql = duckdb.connect()
    for table in ("events", "lineitem", "orders"):
        sql.execute(f"CREATE VIEW {table} AS FROM '{SF}/{table}.parquet'")
        sql.execute(f"COPY ({select if table == 'events' else f'FROM {table} LIMIT 0'}) TO '{tmp_path}/{table}.parquet'")
    assert equal(spark, name, str(tmp_path))
