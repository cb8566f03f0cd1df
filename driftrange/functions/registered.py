"""SQL functions over pivots and keys, as expressions of built-in functions."""

from __future__ import annotations

from collections.abc import Iterator
from decimal import Decimal

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf


def pivot_cdf(edges: Column, mass: Column, x: Column) -> Column:
    """Mass at or below x of pivots held in a row."""
    k = F.size(edges) - 1
    piece = lambda i: F.when(x >= F.get(edges, i + 1), 1.0).when(x <= F.get(edges, i), 0.0).otherwise((x - F.get(edges, i)) / (F.get(edges, i + 1) - F.get(edges, i)))
    return F.aggregate(F.transform(F.sequence(F.lit(0), k - 1), piece), F.lit(0.0), lambda a, b: a + b) * mass / k


def pivot_quantile(edges: Column, q: Column) -> Column:
    """Key at share q of the mass."""
    k = F.size(edges) - 1
    at = F.least(F.floor(q * k), k - 1).cast("int")
    return F.get(edges, at) + (q * k - at) * (F.get(edges, at + 1) - F.get(edges, at))


def register(spark) -> None:
    """dr_pivots(keys, k) and dr_pivot_union(edges, mass, k) as grouped aggregates, dr_fnv64(x) vectorised,
    dr_zipf(n, theta, seed) as a table, and dr_route(key, bounds), dr_cdf(edges, x) and dr_quantile(edges, q) as SQL expressions."""
    from ..model import Pivots
    from ..operators.pivots import bootstrap_pivots, union_pivots
    from ..shipping import ship
    from ..sources.workloads import fnv1a64

    ship(spark)

    @pandas_udf("array<double>")
    def dr_pivots(keys: pd.Series, k: pd.Series) -> list:
        got = bootstrap_pivots(keys.dropna().to_numpy(), int(k.iloc[0]))
        return list(got.edges) if got else []

    @udtf(returnType="i: int, start: int")
    class Zipf:
        def eval(self, n: int, theta: float, seed: int) -> Iterator:
            weight = 1.0 / np.arange(1, n + 1) ** theta
            for i, r in enumerate(np.random.default_rng(seed).choice(n, n, p=weight / weight.sum())):
                yield i, int(r)

    @pandas_udf("array<double>")
    def dr_pivot_union(edges: pd.Series, mass: pd.Series, k: pd.Series) -> list:
        got = union_pivots([Pivots(float(m), tuple(e)) for e, m in zip(edges, mass, strict=True)], int(k.iloc[0]))
        return list(got.edges) if got else []

    @pandas_udf("decimal(20,0)")
    def dr_fnv64(x: pd.Series) -> pd.Series:
        return pd.Series([Decimal(fnv1a64(int(v))) for v in x])

    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION dr_cdf(edges ARRAY<DOUBLE>, x DOUBLE) RETURNS DOUBLE RETURN aggregate(transform(sequence(0, size(edges) - 2), i -> CASE WHEN x >= get(edges, i + 1) THEN 1D WHEN x <= get(edges, i) THEN 0D ELSE (x - get(edges, i)) / (get(edges, i + 1) - get(edges, i)) END), 0D, (a, b) -> a + b) / (size(edges) - 1)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION dr_quantile(edges ARRAY<DOUBLE>, q DOUBLE) RETURNS DOUBLE RETURN get(edges, cast(least(floor(q * (size(edges) - 1)), size(edges) - 2) AS INT)) + (q * (size(edges) - 1) - least(floor(q * (size(edges) - 1)), size(edges) - 2)) * (get(edges, cast(least(floor(q * (size(edges) - 1)), size(edges) - 2) AS INT) + 1) - get(edges, cast(least(floor(q * (size(edges) - 1)), size(edges) - 2) AS INT)))")
    steps = ", ".join(str(1 << i) for i in range(16, -1, -1))
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION dr_route(key DOUBLE, bounds ARRAY<DOUBLE>) RETURNS INT RETURN aggregate(array({steps}), -1, (at, step) -> CASE WHEN get(bounds, at + step) <= key THEN at + step ELSE at END)")
    spark.udf.register("dr_pivots", dr_pivots)
    spark.udf.register("dr_pivot_union", dr_pivot_union)
    spark.udf.register("dr_fnv64", dr_fnv64)
    spark.udtf.register("dr_zipf", Zipf)


def register_views(store) -> None:
    """dr_manifest and dr_partition_table of a store as temporary views."""
    store.manifest.createOrReplaceTempView("dr_manifest")
    store.tables.createOrReplaceTempView("dr_partition_table")


def register_scan(store) -> None:
    """dr_range_scan(lo, hi): a SQL table function of a store's rows with keys from lo to hi. It reads through the store's data
    source, whose tasks are the segments that the manifest leaves where the range is given by constants."""
    from ..shipping import ship
    from ..sources.store_source import register as register_source

    spark = store.spark
    ship(spark)
    register_source(spark)
    columns = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in store.schema)
    spark.read.format("driftrange").options(path=store.path, key=store.key, columns=columns).load().createOrReplaceTempView("dr_store")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION dr_range_scan(lo DOUBLE, hi DOUBLE) RETURNS TABLE ({columns}) RETURN SELECT * FROM dr_store WHERE `{store.key}` BETWEEN lo AND hi")
