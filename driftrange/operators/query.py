"""Range and point queries through the manifest: the files that are opened are the segments that overlap."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .storage import SEGMENT, Store

#: Most queries of a batch whose ranges are sent to every task; more meet the manifest by an equi-join of bins.
MOST_BROADCAST = 100_000


def overlapping(store: Store, lo: float, hi: float, epochs: list[int] | None = None) -> DataFrame:
    """Segments whose key range meets [lo, hi]; merged segments hold rows of several epochs and have none."""
    found = store.manifest.filter((F.col("min_key") <= hi) & (F.col("max_key") >= lo))
    return found.filter(F.col("epoch").isin(epochs) | F.col("epoch").isNull()) if epochs is not None else found


def range_query(store: Store, lo: float, hi: float, ordered: bool = False, columns: list[str] | None = None, epochs: list[int] | None = None) -> DataFrame:
    """Rows with lo <= key <= hi, from the overlapping segments alone. The key filter is pushed to their row groups. An ordered
    answer is dealt at cuts that the manifest knows, without a sampling pass, and merged inside each part."""
    found = overlapping(store, lo, hi, epochs).select("path", "min_key", "n_rows").collect() if not lo > hi else []  # a key that is no number is greater than all others
    value = F.col(store.key)
    # statistics of row groups leave such keys out, so that no bound may be pushed there where the range ends with them
    inside = value.between(lo, hi) if hi == hi else F.isnan(value) | (value >= lo)
    rows = store.read(sorted({r.path for r in found})).filter(inside)
    if epochs is not None:
        rows = rows.filter(F.col("epoch").isin(epochs))
    if ordered:
        rows = in_order(rows, store.key, cuts([(max(r.min_key, lo), r.n_rows) for r in found], int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))))
    return rows.select(*columns) if columns else rows


def cuts(weights: list[tuple[float, int]], parts: int) -> list[float]:
    """Inner cuts of about equal weight among the least keys of segments; rising strictly."""
    at, total, out = 0, sum(n for _, n in weights), []
    for key, n in sorted(weights):
        if at >= total * (len(out) + 1) / max(1, parts) and key > (out[-1] if out else sorted(weights)[0][0]):
            out.append(float(key))
        at += n
    return out[: max(0, parts - 1)]


def in_order(rows: DataFrame, key: str, inner: list[float]) -> DataFrame:
    """Rows sorted by key over all partitions, dealt at the given cuts."""
    from .routing import pid_by_bounds, shuffle_to_owner

    if not inner:
        return rows.coalesce(1).sortWithinPartitions(key)
    bounds = F.array(*[F.lit(x) for x in [float("-inf"), *inner, float("inf")]])
    placed = rows.withColumn("__part", pid_by_bounds(F.col(key).cast("double"), bounds))
    return shuffle_to_owner(placed, len(inner) + 1, None, "__part").sortWithinPartitions(key).drop("__part")


def point_query(store: Store, value: float | None) -> DataFrame:
    """Rows of one key; no key equals null."""
    return store.read([]) if value is None else range_query(store, value, value)


def union_of_ranges(store: Store, ranges: list[tuple[float, float]]) -> DataFrame:
    """Rows in any of the ranges; overlapping ranges are merged before planning."""
    merged: list[list[float]] = []
    for lo, hi in sorted(r for r in ranges if r[0] <= r[1]):
        if merged and lo <= merged[-1][1]:
            merged[-1][1] = max(merged[-1][1], hi)
        else:
            merged.append([lo, hi])
    out = None
    for lo, hi in merged:
        part = range_query(store, lo, hi)
        out = part if out is None else out.unionByName(part)
    return out if out is not None else store.read([])


def hits(store: Store, queries: DataFrame, bins: list[float] | None = None) -> DataFrame:
    """(path, qid, lo_q, hi_q): which segments each query (qid, lo, hi) needs. Few queries go to every task that reads the
    manifest; with ``bins``, or where there are more, both sides are cut at edges and meet by an equi-join."""
    m = store.manifest.filter("min_key is not null").select("path", "min_key", "max_key")
    q = queries.filter("lo <= hi").withColumnsRenamed({"lo": "lo_q", "hi": "hi_q"})
    meets = (F.col("lo_q") <= F.col("max_key")) & (F.col("hi_q") >= F.col("min_key"))
    if bins is None and q.limit(MOST_BROADCAST + 1).count() <= MOST_BROADCAST:
        return m.join(F.broadcast(q), meets).select("path", "qid", "lo_q", "hi_q")
    if bins is None:
        bins = sorted(set(m.agg(F.percentile_approx("min_key", [i / 256 for i in range(1, 256)], 1000)).first()[0] or [0.0]))
    edges = F.array(*[F.lit(float(b)) for b in bins])
    number = lambda c: F.size(F.filter(edges, lambda e: e <= c))
    m = m.withColumn("bin", F.explode(F.sequence(number(F.col("min_key")), number(F.col("max_key")))))
    q = q.withColumn("bin", F.explode(F.sequence(number(F.col("lo_q")), number(F.col("hi_q")))))
    return m.join(q, "bin").filter(meets).select("path", "qid", "lo_q", "hi_q").distinct()


def batch_query(store: Store, queries: DataFrame, bins: list[float] | None = None) -> DataFrame:
    """Rows of many ranges (qid, lo, hi), with their qid. The manifest tells which segments each query needs; only those are
    opened, and a segment's rows meet its own queries by an equi-join on its name."""
    found = hits(store, queries, bins)
    paths = sorted(r.path for r in found.select("path").distinct().collect())
    if found.limit(MOST_BROADCAST + 1).count() <= MOST_BROADCAST:
        found = F.broadcast(found)
    rows = store.read(paths).withColumn("__path", F.col("_metadata.file_path")) if paths else store.read([]).withColumn("__path", F.lit(""))
    # one form of name on both sides
    plain = lambda c: F.regexp_replace(c, "^file:/+", "file:///")
    got = rows.withColumn("__path", plain(F.col("__path"))).join(found.withColumn("__path", plain(F.col("path"))).drop("path"), "__path")
    return got.filter(F.col(store.key).between(F.col("lo_q"), F.col("hi_q"))).drop("__path")


def opened(store: Store, lo: float, hi: float) -> tuple[int, int]:
    """(files, bytes) that the scan of a range query opens, by its own metrics."""
    plan = range_query(store, lo, hi)._jdf.queryExecution().executedPlan()
    plan.execute().count()
    leaves = [plan.collectLeaves().apply(i) for i in range(plan.collectLeaves().size())]
    scans = [x.metrics() for x in leaves if x.metrics().contains("filesSize")]
    return sum(m.apply("numFiles").value() for m in scans), sum(m.apply("filesSize").value() for m in scans)


def segments_read(store: Store, queries: DataFrame) -> DataFrame:
    """qid, segments, rows_read, bytes_read: what each query fetches."""
    m = store.manifest.select(*SEGMENT, "n_rows", "n_bytes", "min_key", "max_key")
    return queries.join(m, (F.col("lo") <= F.col("max_key")) & (F.col("hi") >= F.col("min_key")), "left").groupBy("qid").agg(F.count("min_key").alias("segments"), F.coalesce(F.sum("n_rows"), F.lit(0)).alias("rows_read"), F.coalesce(F.sum("n_bytes"), F.lit(0)).alias("bytes_read"))
