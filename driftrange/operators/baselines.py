"""The layouts and indexes the adaptive layout is compared with."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import PartitionTable, collapse
from .routing import hash_route, ranked, route, shuffle_to_owner


def raw_write(df: DataFrame, path: str) -> None:
    """No exchange, no order: the storage bound."""
    df.write.mode("overwrite").parquet(path)


def shuffle_only(df: DataFrame, key: str, table: PartitionTable) -> None:
    """Rows reach their owners and are dropped there: the network bound."""
    shuffle_to_owner(route(df, key, table), table.partitions).write.format("noop").mode("overwrite").save()


def hash_layout(df: DataFrame, column: str, partitions: int, path: str | None = None) -> DataFrame:
    """Owners by id: points read one partition, ranges all."""
    placed = hash_route(df, column, partitions)
    if path:
        shuffle_to_owner(placed, partitions).write.mode("overwrite").partitionBy("pid").parquet(path)
        return df.sparkSession.read.parquet(path)
    return placed


def global_sort(df: DataFrame, key: str, partitions: int, path: str | None = None) -> DataFrame:
    """The clustered order, after the fact: a sampling pass, an exchange, a sort and a write."""
    rows = df.repartitionByRange(partitions, key).sortWithinPartitions(key).withColumn("pid", F.spark_partition_id())
    if path:
        rows.write.mode("overwrite").parquet(path)
        return df.sparkSession.read.parquet(path)
    return rows


def sorted_auxiliary(df: DataFrame, key: str, partitions: int, *ids: str) -> DataFrame:
    """Sorted (key, row identity) only; rows are fetched by a semi-join."""
    return df.select(key, *ids).repartitionByRange(partitions, key).sortWithinPartitions(key)


def auxiliary_lookup(df: DataFrame, aux: DataFrame, key: str, lo: float, hi: float, *ids: str) -> DataFrame:
    return df.join(aux.filter(F.col(key).between(lo, hi)).select(*ids), list(ids), "left_semi")


def bin_of(key: str, edges: list[float]):
    """Bin of a key: the number of inner edges at or below it."""
    return F.size(F.filter(F.array(*[F.lit(float(e)) for e in edges[1:-1]]), lambda e: e <= F.col(key)))


def bitmap_build(df: DataFrame, key: str, row: str, edges: list[float]) -> DataFrame:
    """(bin, bucket, bits): a bit per row in the bitmap of its bin; rows are numbered from 0 by ``row``."""
    at = df.select(bin_of(key, edges).alias("bin"), F.expr(f"bitmap_bucket_number({row} + 1)").alias("bucket"), F.expr(f"bitmap_bit_position({row} + 1)").alias("bit"))
    return at.groupBy("bin", "bucket").agg(F.expr("bitmap_construct_agg(bit)").alias("bits"))


def bitmap_query(df: DataFrame, index: DataFrame, key: str, row: str, edges: list[float], lo: float, hi: float) -> DataFrame:
    """Rows in [lo, hi]: bins inside the range by their bits alone, edge bins with a check of each candidate."""
    first, last = (int(np.searchsorted(edges[1:-1], x, side="right")) for x in (lo, hi))
    bits = index.filter(F.col("bin").between(first, last)).groupBy("bucket").agg(F.expr("bitmap_or_agg(bits)").alias("bits"))
    bit = f"bitmap_bit_position({row} + 1)"
    at = df.withColumn("bucket", F.expr(f"bitmap_bucket_number({row} + 1)")).join(bits, "bucket")
    byte = f"cast(conv(hex(substring(bits, cast({bit} div 8 as int) + 1, 1)), 16, 10) as int)"
    inside = F.expr(f"shiftright({byte}, cast({bit} % 8 as int)) % 2 = 1")
    return at.filter(inside).filter(F.col(key).between(lo, hi)).drop("bucket", "bits")


def full_scan(df: DataFrame, key: str, lo: float, hi: float) -> DataFrame:
    return df.filter(F.col(key).between(lo, hi))


def equal_width_table(lo: float, hi: float, partitions: int) -> PartitionTable:
    return PartitionTable(collapse(np.linspace(lo, hi, partitions + 1)))


def lsm_simulate(sizes: list[int], fanout: int = 4, policy: str = "leveled") -> dict:
    """Rows written per row taken in, for memtables of the given sizes merged down levels. Counts only."""
    levels: list[list[int]] = [[]]
    written = sum(sizes)
    for size in sizes:
        levels[0].append(size)
        k = 0
        while len(levels[k]) >= fanout:
            if len(levels) == k + 1:
                levels.append([])
            moved = sum(levels[k])
            if policy == "leveled" and levels[k + 1] and sum(levels[k + 1]) < fanout ** (k + 2) * max(sizes):
                moved += levels[k + 1].pop()
            levels[k] = []
            levels[k + 1].append(moved)
            written += moved
            k += 1
    total = max(1, sum(sizes))
    return {"written": written, "waf": written / total, "levels": len(levels)}


def btree_waf(rows: int, row_bytes: int, page_bytes: int = 4096, dirty_rows_per_flush: float = 1.0) -> float:
    """Bytes written per byte taken in, if a page is written for every ``dirty_rows_per_flush`` rows that changed it."""
    return page_bytes / (row_bytes * dirty_rows_per_flush) if rows else 0.0


def split_merge(counts: list[np.ndarray], most: int) -> dict:
    """Range splitting by size: keys arrive in rounds, a range over ``most`` rows splits at its median and half moves."""
    ranges: list[np.ndarray] = [np.zeros(0)]
    moved = splits = total = 0
    for keys in counts:
        total += len(keys)
        bounds = [r[0] if len(r) else -np.inf for r in ranges[1:]]
        at = np.searchsorted(bounds, keys, side="right") if bounds else np.zeros(len(keys), int)
        ranges = [np.sort(np.concatenate([r, keys[at == i]])) for i, r in enumerate(ranges)]
        again = True
        while again:
            again = False
            for i, r in enumerate(ranges):
                if len(r) > most and r[0] != r[-1]:
                    cut = np.searchsorted(r, r[len(r) // 2], side="left") or np.searchsorted(r, r[0], side="right")
                    ranges[i : i + 1] = [r[:cut], r[cut:]]
                    moved, splits, again = moved + len(r) - cut, splits + 1, True
                    break
    return {"splits": splits, "moved": moved, "waf": (total + moved) / max(1, total), "ranges": len(ranges)}


def split_merge_rows(rows: DataFrame, key: str, turn: str, turns: int, most: int) -> dict:
    """``split_merge`` over all rows of a table that have a key; ``turn`` (0 .. turns - 1) says when each arrives. The driver
    holds a range as its first key and its places in the order of keys; medians are looked up by rank, those of all
    ranges over ``most`` rows at once, as the split of one range does not change another."""
    spark, rows = rows.sparkSession, rows.select(F.col(key).cast("double").alias("k"), F.col(turn).alias("turn")).filter("k is not null")
    firsts: list[float] = []  # first keys of all ranges but the lowest
    moved = splits = total = 0
    for now in range(turns):
        places = ranked(rows.filter(F.col("turn") <= now).select("k"), [], ["k"]).select("k", "rank").persist()
        runs = places.groupBy("k").agg((F.min("rank") - 1).alias("below"), F.count("*").alias("n")).persist()
        total = places.count()
        known = spark.createDataFrame([(x,) for x in firsts], "k double")
        edges = [0, *sorted(r.below for r in runs.join(F.broadcast(known), "k").select("below").collect()), total]
        done, over, added = [], [(a, b) for a, b in zip(edges, edges[1:], strict=False)], []
        while over:
            done += [r for r in over if r[1] - r[0] <= most]
            over = [r for r in over if r[1] - r[0] > most]
            if not over:
                break
            wanted = spark.createDataFrame([(a, b, a + (b - a) // 2 + 1) for a, b in over], "a long, b long, rank long")
            found = places.join(F.broadcast(wanted), "rank").join(runs, "k").select("a", "b", "below", "n").collect()
            over = []
            for r in found:
                cut = r.below if r.below > r.a else r.below + r.n
                if cut == r.b:  # one key alone
                    done.append((r.a, r.b))
                    continue
                moved, splits = moved + r.b - cut, splits + 1
                added.append(cut)
                over += [(r.a, cut), (cut, r.b)]
        cuts = spark.createDataFrame([(x,) for x in added], "below long")
        firsts += [r.k for r in runs.join(F.broadcast(cuts), "below").select("k").collect()]
        places.unpersist()
        runs.unpersist()
    return {"rows": total, "splits": splits, "moved": moved, "waf": (total + moved) / max(1, total), "ranges": len(firsts) + 1}
