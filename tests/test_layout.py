"""The store against scans of its source, and routing at the edges of the key space."""

import math

import pytest
from pyspark.sql import functions as F

from driftrange.config import Options
from driftrange.model import PartitionTable
from driftrange.operators import ingest, measures, query
from driftrange.operators.baselines import bitmap_build, bitmap_query, global_sort
from driftrange.operators.extensions import compact
from driftrange.operators.routing import ranked, route, shuffle_to_owner
from driftrange.sources import workloads as w

SF = "/root/testdata/sf0.001"
COALESCE = "spark.sql.adaptive.coalescePartitions.enabled"


def test_route_edges(spark):
    rows = [(1, None), (2, math.nan), (3, -0.0), (4, 0.0), (5, 10.0), (6, 5.0), (7, 11.0), (8, -1.0), (9, math.inf)]
    got = {r.id: (r.pid, r.oob) for r in route(spark.createDataFrame(rows, "id int, key double"), "key", PartitionTable((0.0, 5.0, 10.0))).collect()}
    assert got == {1: (-1, False), 2: (1, False), 3: (0, False), 4: (0, False), 5: (1, False), 6: (1, False), 7: (1, True), 8: (0, True), 9: (1, True)}


def test_ranked_matches_sort(spark):
    df = spark.range(500).select((F.col("id") % 3).alias("g"), F.pmod(F.xxhash64("id"), F.lit(50)).alias("k"), "id")
    got = ranked(df, ["g"], ["k", "id"], "r").collect()
    for g in range(3):
        own = sorted((r for r in got if r.g == g), key=lambda r: r.r)
        assert [r.r for r in own] == list(range(1, len(own) + 1))
        assert [(r.k, r.id) for r in own] == sorted((r.k, r.id) for r in own)


def test_ranked_keeps_wide_rows_and_null_groups(spark):
    """Wide rows and their narrow counters are sampled and dealt apart; neither may be lost or ranked by the other's ranges."""
    rows = spark.range(20_000).select(F.when(F.col("id") % 3 > 0, F.col("id") % 3).alias("g"), F.when(F.col("id") % 7 > 0, F.pmod(F.xxhash64("id"), F.lit(50))).alias("k"), "id", F.repeat(F.sha2(F.col("id").cast("string"), 256), F.lit(4)).alias("pad"))
    spark.conf.set(COALESCE, "false")  # as large tables are: more than one range is left
    try:
        got = [(r.g, r.k, r.id, r.r) for r in ranked(rows, ["g"], ["k", "id"], "r").select("g", "k", "id", "r", F.length("pad").alias("n")).collect()]
        wide = ranked(rows.filter("g is not null"), ["g"], ["k", "id"], "r").filter("length(pad) = 256").groupBy("g").agg(F.count("*").alias("n"), F.max("r").alias("r"), F.count_distinct("r").alias("d")).collect()
    finally:
        spark.conf.unset(COALESCE)
    assert sum(r.n for r in wide) == 13_333 and all(r.n == r.r == r.d for r in wide)
    assert len(got) == 20_000
    for g in (None, 1, 2):
        own = sorted((x for x in got if x[0] == g), key=lambda x: x[3])
        assert [x[3] for x in own] == list(range(1, len(own) + 1))
        assert own == sorted(own, key=lambda x: (-1 if x[1] is None else x[1], x[2]))


@pytest.mark.parametrize("policy,lag,subs", [("separate", 9, 1), ("mix", 9, 1), ("drain", 0, 4)])
def test_store_loses_nothing(spark, tmp_path, policy, lag, subs):
    options = Options(partitions=8, pivots=64, oob_capacity=16, bootstrap_rows=20, stray_policy=policy, subpartitions=subs, inflight_lag=lag)
    source = w.plasma_intra(spark, SF).withColumn("seq", F.col("event_id"))
    store, controller = ingest.ingest(w.in_rounds(source, 3, 4, 20, lag), "energy", str(tmp_path), options)
    rows = store.data.select("event_id", "energy")
    assert rows.exceptAll(source.select("event_id", "energy")).count() == 0 and rows.count() == source.count()
    assert store.manifest.agg(F.sum("n_rows")).first()[0] == source.count()
    assert (store.manifest.filter("is_stray").count() > 0) == (policy == "separate")
    for lo, hi in ((0.1, 0.5), (20.0, 30.0), (5.0, 4.0), (0.0, 100.0), (1e6, 2e6)):
        assert query.range_query(store, lo, hi).count() == source.filter(F.col("energy").between(lo, hi)).count()
    got = [r.energy for r in query.range_query(store, 1.0, 3.0, ordered=True).collect()]
    assert got == sorted(got)
    assert all(len({t.version for t in lane.history}) == len(lane.history) > 1 for lane in controller.lanes.values())
    merged = compact(store, 0.5, 2.0, 2, str(tmp_path) + "-compacted")
    assert merged.data.count() == source.count()
    assert measures.overlap_degree(merged.manifest).count() > 0


def test_one_exchange_in_a_round(spark):
    plan = shuffle_to_owner(route(w.table(spark, SF, "events"), "value", PartitionTable((0.0, 10.0, 1000.0))), 2).sortWithinPartitions("pid", "value")._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1


def test_bitmap_equals_scan(spark):
    ev, edges = w.table(spark, SF, "events"), [0.0, 10.0, 50.0, 1000.0]
    got = bitmap_query(ev, bitmap_build(ev, "value", "event_id", edges), "value", "event_id", edges, 5, 60)
    assert got.count() == ev.filter("value between 5 and 60").count()


def test_global_sort_does_not_overlap(spark):
    seg = global_sort(w.table(spark, SF, "events"), "value", 4).groupBy("pid").agg(F.min("value").alias("a"), F.max("value").alias("b")).orderBy("pid").collect()
    assert all(x.b <= y.a for x, y in zip(seg, seg[1:], strict=False))


def test_entry_without_training_data_operators():
    import subprocess
    import sys
    from pathlib import Path

    code = "import sys; sys.modules['corpus_pipeline'] = None; sys.path.insert(0, '.'); import __spark_entry__ as e; assert 'range_query_mid' in e.queries() and not any(n.startswith('op1_') for n in e.queries())"
    subprocess.run([sys.executable, "-c", code], cwd=Path(__file__).parent.parent, check=True)


def test_split_merge_counts_all_rows(spark):
    """Ranges of a whole table, found by rank, are those of sorted arrays; the registered query takes every event."""
    import numpy as np

    from driftrange.operators import baselines
    from driftrange.plans import catalog

    r = np.random.default_rng(6)
    turns = [np.round(r.exponential(20, 3000) + 5 * i, 1) for i in range(3)]
    turns[1][:700] = 7.7  # one key over the limit
    rows = spark.createDataFrame([(float(x), i) for i, keys in enumerate(turns) for x in keys] + [(None, 1)], "k double, t int")
    got = baselines.split_merge_rows(rows, "k", "t", 3, 400)
    assert got == baselines.split_merge(turns, 400) | {"rows": 9000}

    seen = []
    whole, baselines.split_merge_rows = baselines.split_merge_rows, lambda *a: seen.append(whole(*a)) or seen[0]
    try:
        assert tuple(catalog.QUERIES["split_merge_counts"](spark, "/root/testdata/sf0.1").first()) == (True, True)
    finally:
        baselines.split_merge_rows = whole
    assert seen[0]["rows"] == 100_000
