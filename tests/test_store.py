"""What the store opens, shares and replaces, and streams that stop and start."""

import pytest
from pyspark.sql import functions as F

from driftrange.config import Options
from driftrange.operators import extensions, ingest, query
from driftrange.sources import workloads as w
from driftrange.streaming.ingest import start

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def source(spark):
    return w.plasma(spark, SF).select("event_id", "epoch", "energy", "seq")


@pytest.fixture(scope="module")
def store(spark, source, tmp_path_factory):
    options = Options(partitions=4, pivots=32, oob_capacity=8, subpartitions=2, segment_rows=40)
    return ingest.ingest(w.in_rounds(source, 2, 3, 20), "energy", str(tmp_path_factory.mktemp("store")), options)[0]


def test_a_query_opens_overlapping_segments_only(store, source):
    for lo, hi in ((20.0, 22.0), (0.5, 3.0)):
        need = query.overlapping(store, lo, hi).agg(F.count("*"), F.sum("n_bytes")).first()
        assert query.opened(store, lo, hi) == tuple(need)
    assert query.opened(store, 20.0, 22.0)[1] < store.manifest.agg(F.sum("n_bytes")).first()[0]
    m = store.manifest
    assert m.select("path").distinct().count() == m.count() and m.agg(F.max("n_rows")).first()[0] <= 40


def test_batches_open_what_their_queries_need(spark, store, source):
    q = spark.createDataFrame([(i, float(i), i + 0.4) for i in range(20)] + [(20, 5.0, 4.0)], "qid int, lo double, hi double")
    want = {r.qid: r.n for r in source.join(q, F.col("energy").between(F.col("lo"), F.col("hi"))).groupBy("qid").agg(F.count("*").alias("n")).collect()}
    for bins in (None, [0.0, 1.0, 5.0, 30.0]):
        assert {r.qid: r.n for r in query.batch_query(store, q, bins).groupBy("qid").agg(F.count("*").alias("n")).collect()} == want


def test_compaction_shares_what_it_does_not_merge(store, source, tmp_path):
    need = query.overlapping(store, 1.0, 2.0).agg(F.sum("n_rows")).first()[0]
    merged = extensions.compact(store, 1.0, 2.0, 2, str(tmp_path))
    assert extensions.rows_rewritten(store, merged)[0] == need < source.count()
    assert merged.data.select("event_id", "epoch", "energy").exceptAll(source.select("event_id", "epoch", "energy")).count() == 0 and merged.data.count() == source.count()
    assert query.range_query(merged, 0.0, 99.0, epochs=[3]).count() == source.filter("epoch = 3").count()
    assert store.data.count() == source.count()  # readers of the old store are left alone


def test_other_estimators(source, tmp_path):
    options = Options(partitions=4, pivots=16, oob_capacity=8, estimator="gk")
    store, controller = ingest.ingest(w.in_rounds(source.filter("epoch < 2"), 2, 3, 20), "energy", str(tmp_path), options)
    assert store.data.count() == source.filter("epoch < 2").count() and all(lane.table for lane in controller.lanes.values())


def test_start_takes_up_and_late_rows_make_late_segments(spark, source, tmp_path):
    rows = source.withColumn("rank", F.pmod("event_id", F.lit(2)).cast("int")).drop("seq")
    (tmp_path / "in").mkdir()
    files, options = str(tmp_path / "in"), Options(partitions=4, pivots=16, oob_capacity=8)
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(files)
    counts = []
    for part in ("epoch < 6", "epoch >= 6", "epoch = 0"):
        rows.filter(part).coalesce(1).write.mode("append").parquet(files)
        running, work = start(stream, "energy", str(tmp_path / "store"), options, str(tmp_path / "checkpoint"))
        running.awaitTermination()
        counts.append(work.last)
        store = work.finish(spark) if part != "epoch < 6" else None
    assert counts[0] < counts[1] < counts[2]
    late = store.manifest.filter("epoch = 0").groupBy("round").agg(F.sum("n_rows").alias("n")).orderBy("round").collect()
    assert store.data.count() == source.count() + source.filter("epoch = 0").count() and len(late) > 1


def test_a_scan_in_sql_reads_the_segments_of_its_range(spark, store, source):
    from driftrange.functions.registered import register_scan

    register_scan(store)
    for lo, hi in ((20.0, 22.0), (5.0, 4.0)):
        got = spark.sql(f"SELECT event_id, epoch, energy FROM dr_range_scan({lo}D, {hi}D)")
        want = source.filter(F.col("energy").between(lo, hi)).select("event_id", "epoch", "energy")
        assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    assert spark.sql("SELECT * FROM dr_range_scan(20D, 22D)").rdd.getNumPartitions() == query.overlapping(store, 20.0, 22.0).count() < store.manifest.count()


def test_the_data_source_reads_keys_that_are_null_or_no_number(spark, source, tmp_path):
    from driftrange.sources.store_source import register

    key = F.when(F.col("event_id") % 10 == 4, F.lit(float("nan"))).when(F.col("event_id") % 10 != 3, F.col("energy"))
    rows = source.filter("epoch < 2").withColumn("energy", key)
    # one partition: its segments hold such keys beside all others
    store = ingest.ingest(w.in_rounds(rows, 2, 3, 20), "energy", str(tmp_path), Options(partitions=1, pivots=16, oob_capacity=8))[0]
    register(spark)
    got = spark.read.format("driftrange").options(path=store.path, key="energy", columns="event_id bigint, energy double").load()
    for where in ("true", "energy between 0.5 and 1.5", "energy >= 0.5", "energy <= 1.5", "energy is null", "energy = double('NaN')"):
        want = [r.event_id for r in rows.filter(where).select("event_id").collect()]
        assert want and sorted(r.event_id for r in got.filter(where).select("event_id").collect()) == sorted(want), where
