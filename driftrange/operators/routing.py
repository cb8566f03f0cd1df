"""Routing of records by key, and the shuffle to the owners of partitions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import PartitionTable

NULL_PARTITION = -1


def route(df: DataFrame, key: str, table: PartitionTable) -> DataFrame:
    """Adds ``pid`` and ``oob``. Binary search in the JVM by one table; null keys get partition -1, NaN the last one."""
    from pyspark.ml.feature import Bucketizer

    inf, last = float("inf"), table.partitions - 1
    inner = table.bounds[1:-1]
    value = F.col(key).cast("double")
    if inner:
        search = Bucketizer(splits=[-inf, *inner, inf], inputCol="__key", outputCol="__bin", handleInvalid="keep")
        df = search.transform(df.withColumn("__key", value))
        pid = F.least(F.col("__bin").cast("int"), F.lit(last))
    else:
        df, pid = df.withColumns({"__key": value, "__bin": F.lit(0.0)}), F.lit(0)
    outside = (value < table.bounds[0]) | ((value > table.bounds[-1]) & ~F.isnan(value))
    return df.withColumns({"pid": F.when(value.isNull(), NULL_PARTITION).when(F.isnan(value), last).otherwise(pid).cast("int"), "oob": F.coalesce(outside, F.lit(False))}).drop("__key", "__bin")


def pid_by_bounds(value: Column, bounds: Column, most: int = 1 << 16) -> Column:
    """Partition by a bounds column, for rows of several epochs with a table each: a binary search in steps of falling
    powers of two, for tables of up to ``most`` partitions. Values that are no numbers go last, those below go first."""
    steps = F.array(*[F.lit(1 << i) for i in range(most.bit_length() - 1, -1, -1)])
    # past the table's end there is no bound, and the step is not taken
    at = F.aggregate(steps, F.lit(0), lambda at, step: F.when(F.get(bounds, at + step) <= value, at + step).otherwise(at))
    return F.when(bounds.isNotNull() & value.isNotNull(), F.least(at, F.size(bounds) - 2)).cast("int")


def shuffle_to_owner(df: DataFrame, partitions: int, receivers: int | None = None, pid: str = "pid") -> DataFrame:
    """One exchange by partition number itself: no hashing, no sampling pass. Fewer receivers hold neighbouring partitions."""
    n = receivers or partitions
    return df.repartitionById(n, F.least(F.greatest(F.floor(F.col(pid) * n / partitions), F.lit(0)), F.lit(n - 1)).cast("int"))


def hash_route(df: DataFrame, column: str, partitions: int) -> DataFrame:
    """The hash layout: owner by the id's remainder."""
    return df.withColumn("pid", F.pmod(F.col(column), F.lit(partitions)).cast("int"))


#: Ranges that ``ranked`` cuts for each shuffle partition, and sampled rows that place a cut.
RANGES, SAMPLED = 2, 32


def _ranges(df: DataFrame, columns: list[str]) -> DataFrame:
    """``df`` with ``__part``, the range of its row by ``columns``. The cuts come from one bounded sample that is collected here:
    a row's range then depends on its values alone, however often and in whatever stages the frame is evaluated."""
    spark, at = df.sparkSession, F.struct(*columns)
    parts = RANGES * int(spark.conf.get("spark.sql.shuffle.partitions"))
    keys = df.select(*columns)
    share = min(1.0, SAMPLED * parts / max(1, keys.count()))
    found = keys.sample(share, seed=7).agg(F.array_sort(F.collect_list(at)).alias("c"))
    cuts = found.first().c
    inner = [cuts[len(cuts) * i // parts] for i in range(1, parts)] if cuts else []
    if not inner:
        return df.withColumn("__part", F.lit(0))
    # an array of bounds whose ends are never compared
    bounds = spark.createDataFrame([([inner[0], *inner, inner[-1]],)], found.schema).select(F.array_sort("c").alias("__cuts"))
    return df.crossJoin(F.broadcast(bounds)).withColumn("__part", pid_by_bounds(at, F.col("__cuts"), parts)).drop("__cuts")


def ranked(df: DataFrame, groups: list[str], order: list[str], name: str = "rank") -> DataFrame:
    """1-based rank in each group by ``order`` without one task per group: ranges are ranked alone and offset by the
    counts of the ranges before them."""
    from pyspark.sql import Window

    placed = _ranges(df, [*groups, *order])
    inside = placed.withColumn("__r", F.row_number().over(Window.partitionBy(*groups, "__part").orderBy(*order)))
    before = Window.partitionBy(*groups).orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
    counts = placed.groupBy(*groups, "__part").agg(F.count("*").alias("__n"))
    counts = counts.select(*[F.col(g).alias(f"__g{i}") for i, g in enumerate(groups)], F.col("__part").alias("__p"), F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__before"))
    same = F.col("__part") == F.col("__p")
    for i, g in enumerate(groups):
        same &= F.col(g).eqNullSafe(F.col(f"__g{i}"))
    # a row for each group and each cut
    return inside.join(F.broadcast(counts), same).withColumn(name, (F.col("__r") + F.col("__before")).cast("long")).drop("__part", "__r", *counts.columns)


def exact_bounds(df: DataFrame, groups: list[str], key: str, ties: list[str], partitions: int) -> DataFrame:
    """The oracle table: (groups, i, bound), bound i the key at rank ceil(i N / P), the least key at 0."""
    places = ranked(df.filter(F.col(key).isNotNull()), groups, [key, *ties])
    total = places.groupBy(*groups).agg(F.max("rank").alias("n")) if groups else places.agg(F.max("rank").alias("n"))
    wanted = total.withColumn("i", F.explode(F.sequence(F.lit(0), F.lit(partitions)))).withColumn("rank", F.greatest(F.lit(1), F.ceil(F.col("i") * F.col("n") / partitions)).cast("long"))
    return wanted.join(places, [*groups, "rank"]).select(*groups, "i", F.col(key).alias("bound"))
