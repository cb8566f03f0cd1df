"""Cost and accuracy measures."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def loads(routed: DataFrame, partitions: int, groups: tuple[str, ...] = ("epoch",), pid: str = "pid") -> DataFrame:
    """(groups, pid, cnt) with empty partitions."""
    cells = routed.select(*groups).distinct().withColumn(pid, F.explode(F.sequence(F.lit(0), F.lit(partitions - 1))))
    got = routed.groupBy(*groups, pid).agg(F.count("*").alias("cnt"))
    return cells.join(got, [*groups, pid], "left").withColumn("cnt", F.coalesce("cnt", F.lit(0)))


def balance(load: DataFrame, groups: tuple[str, ...] = ("epoch",)) -> DataFrame:
    """Normalised standard deviation and straggler factor of partition loads."""
    return load.groupBy(*groups).agg((F.stddev_pop("cnt") / F.avg("cnt")).alias("load_std"), (F.max("cnt") / F.avg("cnt")).alias("max_over_mean"))


def partition_read_amp(load: DataFrame, groups: tuple[str, ...] = ("epoch",)) -> DataFrame:
    """Actual size over that of a perfectly balanced partition."""
    from pyspark.sql import Window

    return load.withColumn("read_amp", F.col("cnt") / F.avg("cnt").over(Window.partitionBy(*groups)))


def key_read_amp(manifest: DataFrame, probes: DataFrame, partitions: int) -> DataFrame:
    """(epoch, probe, amp): rows of all segments whose range covers a probe, over a balanced partition's rows."""
    total = manifest.groupBy("epoch").agg((F.sum("n_rows") / partitions).alias("fair"))
    hit = probes.join(manifest, (probes.epoch == manifest.epoch) & (probes.probe >= manifest.min_key) & (probes.probe <= manifest.max_key), "left")
    got = hit.groupBy(probes.epoch, probes.probe).agg(F.coalesce(F.sum("n_rows"), F.lit(0)).alias("rows"))
    return got.join(total, "epoch").select("epoch", "probe", (F.col("rows") / F.col("fair")).alias("amp"))


def overlap_degree(segments: DataFrame, groups: tuple[str, ...] = ("epoch",)) -> DataFrame:
    """Most segments that cover one key, by a sweep over segment ends."""
    from pyspark.sql import Window

    ends = segments.select(*groups, F.explode(F.array(F.struct(F.col("min_key").alias("x"), F.lit(0).alias("o"), F.lit(1).alias("d")), F.struct(F.col("max_key").alias("x"), F.lit(1).alias("o"), F.lit(-1).alias("d")))).alias("e")).select(*groups, "e.*")
    # segment ends are some per partition and version: one group is one epoch's manifest
    open_ = F.sum("d").over(Window.partitionBy(*groups).orderBy("x", "o").rowsBetween(Window.unboundedPreceding, 0))
    return ends.withColumn("open", open_).groupBy(*groups).agg(F.max("open").alias("most"))


def write_amplification(written: int, taken: int) -> float:
    return written / taken if taken else 0.0


def effective_throughput(data_bytes: float, app_seconds: float, index_seconds: float) -> float:
    return data_bytes / (app_seconds + index_seconds)


def fidelity(partitions: int, pivots_of, keys_of) -> float:
    """Normalised deviation of loads by a table rebuilt from pivots of the same keys."""
    import numpy as np

    table, keys = pivots_of, np.asarray(keys_of)
    count = np.bincount(np.clip(table.locate(keys), 0, table.partitions - 1), minlength=partitions)
    return float(np.std(count) / np.mean(count))


def rows_fetched(df: DataFrame, key: str, lo: float, hi: float) -> int:
    """Rows of the files whose key range meets [lo, hi]: what pruning by minima and maxima leaves to read."""
    files = df.groupBy(F.input_file_name().alias("file")).agg(F.count("*").alias("n"), F.min(key).alias("a"), F.max(key).alias("b"))
    return files.filter((F.col("a") <= hi) & (F.col("b") >= lo)).agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]


def cdf_distance(df: DataFrame, key: str, groups: list[str], edges: DataFrame) -> DataFrame:
    """Greatest distance between the true distribution of a group and that of its equal-mass ``edges`` (groups, edges)."""
    from ..functions.registered import pivot_cdf
    from .routing import ranked

    n = df.groupBy(*groups).agg(F.count("*").alias("n"))
    known = edges.select(*groups, "edges").join(n, groups)  # a row per group
    at = ranked(df.select(*groups, key), groups, [key], "rank").join(F.broadcast(known), groups)
    gap = F.abs(F.col("rank") / F.col("n") - pivot_cdf(F.col("edges"), F.lit(1.0), F.col(key)))
    return at.groupBy(*groups).agg(F.max(gap).alias("distance"))


def timed(df: DataFrame, repeats: int = 3) -> float:
    """Mean seconds of running a query to the end, its rows dropped."""
    begun = time.perf_counter()
    for _ in range(repeats):
        df.write.format("noop").mode("overwrite").save()
    return (time.perf_counter() - begun) / repeats


def replan_seconds(ranks: int, k: int, topology: str = "tree", fanout: int = 64) -> float:
    """Seconds to unite the pivots of ``ranks`` producers and cut a table, on the driver."""
    from ..model import Pivots
    from .pivots import reduce_pivots, resample

    parts = [Pivots(1.0, tuple(r / ranks + i for i in range(k + 1))) for r in range(ranks)]
    begun = time.perf_counter()
    resample(reduce_pivots(parts, k, fanout, topology), ranks)
    return time.perf_counter() - begun
