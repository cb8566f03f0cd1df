"""Derived, drifting inputs and query sets; the same arithmetic in Spark and in DuckDB (``*_SQL``)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_EPOCH = "least(11, ((day(ts) - 1) * 12) {div} 30)"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def plasma(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Epochs 0 to 11 of events; a growing share of keys moves to a second mode between 16 and 64."""
    epoch = _EPOCH.format(div="div")
    tail = f"((event_id * 7919) % 100) < (30 * {epoch}) div 11"
    return table(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type", "value", F.expr(f"cast({epoch} as int)").alias("epoch"), F.col("event_id").alias("seq"), F.expr(f"round(value / 50.0D + case when {tail} then 16 + value % 48 else 0 end, 4)").alias("energy"))


def plasma_intra(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same drift inside every epoch: ``pos`` is the place in the epoch in thousandths."""
    from pyspark.sql import Window

    base = plasma(spark, sf_dir).drop("energy")
    n = F.count("*").over(Window.partitionBy("epoch"))
    base = base.withColumn("n", n).withColumn("r", F.row_number().over(Window.partitionBy("epoch").orderBy("event_id")) - 1)
    base = base.withColumn("pos", F.expr("((r * 1000) div n)"))
    return base.withColumn("energy", F.expr("round(value / 50.0D + case when ((event_id * 7919) % 100) < (30 * pos) div 1000 then 16 + value % 48 else 0 end, 4)")).drop("n", "r")


def blast(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seven epochs of lineitem: a spike of zeros that drains while the far tail moves in."""
    e, h = "(year(l_shipdate) - 1995)", "((l_orderkey * 7919 + l_partkey * 104729 + l_suppkey) % 100)"
    energy = f"case when {h} < 2 + (58 * {e}) div 6 then round(l_extendedprice / (1.0D + 4.0D * {e}), 4) else 0.0D end"
    return table(spark, sf_dir, "lineitem").select("*", F.expr(f"cast({e} as int)").alias("epoch"), F.expr(energy).alias("energy"))


def flat(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "orders").select("o_orderkey", F.expr("cast(year(o_orderdate) - 1995 as int)").alias("epoch"), F.col("o_totalprice").alias("key"))


_E = _EPOCH.format(div="//")
PLASMA_SQL = f"""plasma AS (
    SELECT event_id, user_id, ts, event_type, value, CAST({_E} AS INTEGER) AS epoch, event_id AS seq,
        round(value / 50.0E0 + CASE WHEN ((event_id * 7919) % 100) < (30 * {_E}) // 11 THEN 16 + value % 48 ELSE 0 END, 4) AS energy FROM events)"""
PLASMA_INTRA_SQL = f"""intra0 AS (
    SELECT *, ((row_number() OVER (PARTITION BY epoch ORDER BY event_id) - 1) * 1000) // count(*) OVER (PARTITION BY epoch) AS pos FROM
    (SELECT event_id, user_id, value, CAST({_E} AS INTEGER) AS epoch FROM events)),
plasma_intra AS (SELECT *, round(value / 50.0E0 + CASE WHEN ((event_id * 7919) % 100) < (30 * pos) // 1000 THEN 16 + value % 48 ELSE 0 END, 4) AS energy FROM intra0)"""
BLAST_SQL = """blast AS (
    SELECT *, CAST(year(l_shipdate) - 1995 AS INTEGER) AS epoch, CASE WHEN ((l_orderkey * 7919 + l_partkey * 104729 + l_suppkey) % 100) < 2 + (58 * (year(l_shipdate) - 1995)) // 6
        THEN round(l_extendedprice / (1.0E0 + 4.0E0 * (year(l_shipdate) - 1995)), 4) ELSE 0.0E0 END AS energy FROM lineitem)"""


def fnv1a64(x: int) -> int:
    """64-bit FNV-1a of the eight little-endian bytes of x. Offset basis and prime of the function."""
    h = 0xCBF29CE484222325
    for byte in x.to_bytes(8, "little"):
        h = ((h ^ byte) * 0x100000001B3) & 0xFFFFFFFFFFFFFFFF
    return h


def zipf_scans(edges: list[tuple[float, float]], width: int, n: int, theta: float = 0.99, seed: int = 5) -> list[tuple[int, float, float]]:
    """(qid, lo, hi): scans of ``width`` sorted segments whose starts are Zipfian ranks scrambled by the FNV hash.
    ``edges`` are the (min, max) keys of the sorted layout's segments."""
    import numpy as np

    s = len(edges)
    weight = 1.0 / np.arange(1, s + 1) ** theta
    ranks = np.random.default_rng(seed).choice(s, n, p=weight / weight.sum())
    starts = [fnv1a64(int(r)) % max(1, s - width + 1) for r in ranks]
    return [(i, edges[a][0], edges[min(a + width, s) - 1][1]) for i, a in enumerate(starts)]


def in_rounds(df: DataFrame, rounds: int, ranks: int, bootstrap: int, lag: int = 0, seq: str = "seq") -> DataFrame:
    """epoch, seq -> rank, round (0: the first ``bootstrap`` rows of the epoch), in_flight (the last ``lag`` of a round)."""
    from .. import operators  # noqa: F401
    from ..operators.routing import ranked

    placed = ranked(df, ["epoch"], [seq], "__place").withColumn("rank", F.pmod(F.col(seq), F.lit(ranks)).cast("int"))
    total = placed.groupBy("epoch").agg(F.max("__place").alias("__n"))
    placed = placed.join(F.broadcast(total), "epoch")  # one row an epoch
    step = F.greatest(F.ceil((F.col("__n") - bootstrap) / rounds), F.lit(1))
    rest = F.col("__place") - 1 - bootstrap
    placed = placed.withColumn("round", F.when(rest < 0, 0).otherwise(F.floor(rest / step) + 1).cast("int"))
    return placed.withColumn("in_flight", (rest >= 0) & (F.pmod(rest, step) < lag) & (F.col("round") > 1)).drop("__place", "__n")
