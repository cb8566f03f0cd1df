"""Local histograms, estimators and drift measures as DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def local_histogram(routed: DataFrame, rank: str = "rank", groups: tuple[str, ...] = ()) -> DataFrame:
    """(groups, rank, bin, cnt): one counter per partition and rank, counted map-side before the shuffle."""
    return routed.filter(~F.col("oob") & (F.col("pid") >= 0)).groupBy(*groups, rank, F.col("pid").alias("bin")).agg(F.count("*").alias("cnt"))


def estimated_quantiles(df: DataFrame, key: str, probabilities: list[float], estimator: str = "gk", groups: tuple[str, ...] = ()) -> DataFrame:
    """(groups, q array): bounded summaries in one aggregation. ``exact`` sorts inside an aggregate: small data only."""
    at = [float(p) for p in probabilities]
    if estimator == "kll":
        sketch = df.groupBy(*groups).agg(F.expr(f"kll_sketch_agg_double({key})").alias("s"))
        return sketch.select(*groups, F.array(*[F.expr(f"kll_sketch_get_quantile_double(s, {p}D)") for p in at]).alias("q"))
    if estimator == "gk":
        return df.groupBy(*groups).agg(F.percentile_approx(key, at, 10_000).alias("q"))
    if estimator == "exact":
        return df.groupBy(*groups).agg(F.percentile(key, F.array(*map(F.lit, at))).alias("q"))
    if estimator == "reservoir":
        return df.sample(0.1, seed=11).groupBy(*groups).agg(F.percentile_approx(key, at, 10_000).alias("q"))
    raise ValueError(estimator)
