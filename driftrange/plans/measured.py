"""Measures and streams whose oracles compute the same figures from the tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import registered
from ..operators import measures
from ..operators.routing import pid_by_bounds
from ..sources import workloads as w
from . import catalog as c
from .catalog import P, entry, scratch, store

# ---- segments of the store ---------------------------------------------------------------------------------------

entry("segments_manifest", f"WITH {w.PLASMA_SQL} SELECT epoch, count(*) AS n, min(energy) AS lo, max(energy) AS hi FROM plasma GROUP BY epoch")(
    lambda s, d: store(s, d).manifest.groupBy("epoch").agg(F.sum("n_rows").alias("n"), F.min("min_key").alias("lo"), F.max("max_key").alias("hi"))
)


@entry("segments_sorted", f"WITH {w.PLASMA_SQL} SELECT epoch, count(*) AS n, 0 AS unsorted FROM plasma GROUP BY epoch")
def _sorted(s, d):
    """Rows of a file in the order they lie there; a file is a memtable at most."""
    rows = store(s, d).data.select("epoch", "energy", F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("at"))
    before = F.lag("energy").over(Window.partitionBy("file").orderBy("at"))
    return rows.withColumn("before", before).groupBy("epoch").agg(F.count("*").alias("n"), F.count_if(F.col("before") > F.col("energy")).cast("int").alias("unsorted"))


@entry("manifest_gapfree_tables", f"WITH {w.PLASMA_SQL} SELECT DISTINCT epoch, 0 AS missing_versions, 0 AS elsewhere FROM plasma")
def _gapfree(s, d):
    """Versions follow one another, and segments lie where the table of their version puts them."""
    st = store(s, d)
    versions = st.tables.groupBy("epoch").agg((F.max("version") - F.count_distinct("version")).cast("int").alias("missing_versions"))
    placed = st.manifest.filter("pid >= 0 and not is_stray").join(st.tables.select("epoch", "version", "bounds"), ["epoch", "version"], "left")
    right = (F.col("expected_lo") == F.get("bounds", F.col("pid"))) & (F.col("expected_hi") == F.get("bounds", F.col("pid") + 1))
    wrong = placed.groupBy("epoch").agg(F.count_if(~F.coalesce(right, F.lit(False))).cast("int").alias("elsewhere"))
    return versions.join(wrong, "epoch")


@entry("subpartition_sizes", f"WITH {w.PLASMA_SQL} SELECT epoch, count(*) AS n, 0 AS uneven FROM plasma GROUP BY epoch")
def _even(s, d):
    """Sub-partitions of a partition differ by a row for each memtable that was cut."""
    key = ["epoch", "version", "pid", "is_stray", "round"]
    subs = store(s, d).manifest.groupBy(*key, "sub").agg(F.sum("n_rows").alias("rows"), F.count("*").alias("files"))
    parts = subs.groupBy(*key).agg(F.sum("rows").alias("rows"), (F.max("rows") - F.min("rows") > F.max("files")).alias("bad"))
    return parts.groupBy("epoch").agg(F.sum("rows").alias("n"), F.count_if("bad").cast("int").alias("uneven"))


@entry("range_scan_sql", f"WITH {w.PLASMA_SQL} SELECT event_id, epoch, energy FROM plasma WHERE energy BETWEEN 24 AND 26")
def _scan(s, d):
    registered.register_scan(store(s, d))
    return s.sql("SELECT event_id, epoch, energy FROM dr_range_scan(24D, 26D)")


@entry("sql_functions_of_keys", f"WITH {w.PLASMA_SQL} SELECT epoch, min(energy) AS least, max(energy) AS most, CAST(9 AS INTEGER) AS edges FROM plasma GROUP BY epoch")
def _pivots(s, d):
    """Pivots of each epoch's keys by the aggregate function: they begin and end with the epoch's keys."""
    registered.register(s)
    w.plasma(s, d).createOrReplaceTempView("dr_keys")
    return s.sql("SELECT epoch, get(p, 0) AS least, element_at(p, -1) AS most, size(p) AS edges FROM (SELECT epoch, dr_pivots(energy, 8) AS p FROM dr_keys GROUP BY epoch)")


@entry("zipf_function", "SELECT CAST(i AS INTEGER) AS i, TRUE AS in_range FROM range(0, 100) g(i)")
def _zipf(s, d):
    registered.register(s)
    return s.sql("SELECT i, start BETWEEN 0 AND 99 AS in_range FROM dr_zipf(100, 0.99D, 5)")


# ---- read amplification and selectivity of exact tables ------------------------------------------------------------

_PROBES = (0.5, 1.0, 2.0, 18.0, 40.0)
_SEGMENTS_SQL = f"""WITH {w.PLASMA_SQL}, {c._exact_sql("plasma")}, seg AS (SELECT epoch, pid, min(energy) AS lo, max(energy) AS hi, count(*) AS cnt FROM
(SELECT epoch, energy, (SELECT count(*) FROM tab WHERE tab.epoch = plasma.epoch AND i BETWEEN 1 AND {P - 1} AND bound <= energy) AS pid FROM plasma) GROUP BY ALL),
total AS (SELECT epoch, sum(cnt) AS total FROM seg GROUP BY epoch)"""


def _exact_segments(s, d) -> DataFrame:
    rows = w.plasma(s, d)
    rows = rows.join(F.broadcast(c._arrays(c._bounds(rows))), "epoch").select("epoch", "energy", pid_by_bounds(F.col("energy"), F.col("bounds")).alias("pid"))
    return rows.groupBy("epoch", "pid").agg(F.min("energy").alias("min_key"), F.max("energy").alias("max_key"), F.count("*").alias("n_rows"))


@entry(
    "key_read_amp",
    f"""{_SEGMENTS_SQL}, probe AS (SELECT epoch, unnest([{", ".join(f"{p}E0" for p in _PROBES)}]) AS probe FROM total)
SELECT probe.epoch, probe, round(coalesce((SELECT sum(cnt) FROM seg WHERE seg.epoch = probe.epoch AND probe BETWEEN lo AND hi), 0) / (total / {P}.0E0), 6) AS amp FROM probe JOIN total USING (epoch)""",
)
def _amp(s, d):
    segments = _exact_segments(s, d)
    probes = segments.select("epoch").distinct().select("epoch", F.explode(F.array(*map(F.lit, _PROBES))).alias("probe"))
    return measures.key_read_amp(segments, probes, P).select("epoch", "probe", F.round("amp", 6).alias("amp"))


@entry("segment_selectivity", f"{_SEGMENTS_SQL} SELECT epoch, round(min(cnt / total), 6) AS least, round(median(cnt / total), 6) AS middle FROM seg JOIN total USING (epoch) GROUP BY epoch")
def _selectivity(s, d):
    """The share of an epoch that a query reads at least: its smallest segment's and the median segment's."""
    segments = _exact_segments(s, d)
    shares = segments.join(segments.groupBy("epoch").agg(F.sum("n_rows").alias("total")), "epoch").select("epoch", (F.col("n_rows") / F.col("total")).alias("share"))
    return shares.groupBy("epoch").agg(F.round(F.min("share"), 6).alias("least"), F.round(F.median("share"), 6).alias("middle"))


# ---- fit of static tables to the other distributions -----------------------------------------------------------------

_OTHERS = {
    "blast": (lambda s, d: w.blast(s, d).select("epoch", "energy", "l_orderkey", "l_linenumber"), w.BLAST_SQL, ("l_orderkey", "l_linenumber")),
    "flat": (lambda s, d: w.flat(s, d).withColumnRenamed("key", "energy"), "flat AS (SELECT o_orderkey, CAST(year(o_orderdate) - 1995 AS INTEGER) AS epoch, o_totalprice AS energy FROM orders)", ("o_orderkey",)),
}


def _fit_sql(name: str, which: str) -> str:
    _, cte, ties = _OTHERS[name]
    return f"""WITH {cte}, {c._exact_sql(name, ties=", ".join(ties))}, pids AS (SELECT epoch, (SELECT count(*) FROM tab WHERE tab.epoch = {which} AND i BETWEEN 1 AND {P - 1} AND bound <= energy) AS pid
FROM {name} WHERE {which} IN (SELECT epoch FROM {name})), {c._spread_sql("pids")}"""


def _fit(s, d, name: str, table: str) -> DataFrame:
    """Spread of each epoch's loads by the exact table of that epoch, of the one before it, or of epoch 0."""
    source, _, ties = _OTHERS[name]
    rows = source(s, d)
    bounds = c._bounds(rows, ties=ties)
    if table == "previous":
        bounds = bounds.withColumn("epoch", F.col("epoch") + 1)
    if table == "first":
        bounds = bounds.filter("epoch = 0").drop("epoch").join(F.broadcast(rows.select("epoch").distinct()), how="cross")  # a few epochs
    return c._fit(rows, bounds)


for _name in _OTHERS:
    for _table, _which in (("current", "epoch"), ("previous", "epoch - 1"), ("first", "0")):
        entry(f"fit_{_table}_epoch_{_name}", _fit_sql(_name, _which.replace("epoch", f"{_name}.epoch")))(lambda s, d, name=_name, table=_table: _fit(s, d, name, table))

for _k in (128, 256, 512):
    entry(f"pivot_fidelity_{_k}", c._fidelity_sql(_k))(lambda s, d, k=_k: c._fidelity(s, d, k))

# ---- streams that are fed and restarted ------------------------------------------------------------------------------


def _fed(s, pieces: list[DataFrame], build, mode: str) -> tuple[DataFrame, list]:
    """What a stream puts out over ``pieces`` of its input, each drained by a run that goes on from the last one's checkpoint,
    and the progress of all runs. A batch that is taken again replaces its own output."""
    files, out, check, progress = scratch(s, "fed-in"), scratch(s, "fed-out"), scratch(s, "checkpoint"), []
    for piece in pieces:
        piece.write.mode("append").parquet(files)
        rows = build(s.readStream.schema(piece.schema).parquet(files))
        run = rows.writeStream.outputMode(mode).option("checkpointLocation", check).foreachBatch(lambda b, n: b.write.mode("overwrite").parquet(f"{out}/batch={n}")).trigger(availableNow=True).start()
        run.awaitTermination()
        progress += run.recentProgress
    return s.read.parquet(out).drop("batch"), progress


def _timed(s, d) -> DataFrame:
    return w.table(s, d, "events").withColumn("at", F.col("ts").cast("timestamp"))


@entry("stream_watermark_late", "SELECT date_trunc('day', ts) AS day, count(*) AS n FROM events WHERE ts >= TIMESTAMP '2024-01-16' GROUP BY 1")
def _late(s, d):
    """The first half of the month arrives after the second: its windows are closed by then and its rows are dropped."""
    rows, middle = _timed(s, d), F.lit("2024-01-16").cast("timestamp_ntz")
    build = lambda x: x.withWatermark("at", "1 hour").groupBy(F.window("at", "1 day").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("day"), "n")
    return _fed(s, [rows.filter(F.col("ts") >= middle), rows.filter(F.col("ts") < middle)], build, "update")[0]


@entry("stream_dedupe_within_watermark", "SELECT DISTINCT user_id FROM events")
def _dedupe(s, d):
    """Users that come again in a later run, inside the watermark's reach, are dropped there."""
    rows = _timed(s, d)
    halves = [rows.filter(F.pmod("event_id", F.lit(2)) == k) for k in (0, 1)]
    return _fed(s, halves, lambda x: x.withWatermark("at", "60 days").dropDuplicatesWithinWatermark(["user_id"]).select("user_id"), "append")[0]


@entry("stream_progress", "SELECT count(*) AS n, count_if(value > 50) AS high, CAST(2 AS BIGINT) AS batches FROM events")
def _progress(s, d):
    """Rows and an observed metric, as the progress of each batch reports them."""
    rows = _timed(s, d)
    halves = [rows.filter(F.pmod("event_id", F.lit(2)) == k) for k in (0, 1)]
    _, told = _fed(s, halves, lambda x: x.observe("seen", F.count("*").alias("n"), F.count_if(F.col("value") > 50).alias("high")).select("event_id"), "append")
    seen = [p.observedMetrics["seen"] for p in told if p.numInputRows]
    return s.createDataFrame([(sum(p.numInputRows for p in told), sum(x.high for x in seen), len(seen))], "n long, high long, batches long")
