"""What the centre does with summaries: sums, bounds, outliers, error bars, extensions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from geoagg.functions.scores import outlier_degree, ratio
from geoagg.plans.planner import beside

THRESHOLD = 100.0


def combine(entries: DataFrame, headers: DataFrame, bound: str = "c_bar", weights: DataFrame | None = None) -> DataFrame:
    """(key, est, raw_sum, n_contrib, var_bound): sums of estimates over devices.

    The variance of every sum is at most the sum of the bounds of all devices, also of
    those that did not send the key. With weights (device, weight) sums are weighted
    means over the participants. headers must name every device that sampled, also those
    whose sample is empty. The total is one row; weights are broadcast while they are few.
    """
    if weights is None:
        total = headers.agg(F.sum(bound).alias("var_bound"))
        sums = entries.groupBy("key").agg(F.sum("est").alias("est"), F.sum("v").alias("raw_sum"), F.count(F.lit(1)).alias("n_contrib"))
        return sums.crossJoin(F.broadcast(total))
    own = headers.join(weights, "device")
    total = own.agg(F.sum("weight").alias("weights"), F.sum(F.col("weight") * F.col("weight") * F.col(bound)).alias("spread"))
    sums = beside(entries, weights).groupBy("key").agg(F.sum(F.col("weight") * F.col("est")).alias("est"), F.sum(F.col("weight") * F.col("v")).alias("raw_sum"), F.count(F.lit(1)).alias("n_contrib"))
    w = F.col("weights")
    return sums.crossJoin(F.broadcast(total)).select("key", (F.col("est") / w).alias("est"), (F.col("raw_sum") / w).alias("raw_sum"), "n_contrib", (F.col("spread") / (w * w)).alias("var_bound"))


def with_degree(combined: DataFrame, mode: str = "signed") -> DataFrame:
    degree = outlier_degree(F.col("est"), F.col("var_bound"), F.col("raw_sum"))
    return combined.withColumn("degree", F.abs(degree) if mode == "abs" else degree)


def suppress_outliers(combined: DataFrame, threshold: float = THRESHOLD, mode: str = "signed") -> DataFrame:
    """Adds degree, is_outlier and est_clean, which is 0 for outliers."""
    out = with_degree(combined, mode).withColumn("is_outlier", F.col("degree") > threshold)
    return out.withColumn("est_clean", F.when(F.col("is_outlier"), 0.0).otherwise(F.col("est")))


def degree_to_confidence(degree: Column) -> Column:
    """Share of certainty that a degree marks an outlier: 100 gives 99 %."""
    return F.greatest(F.lit(0.0), 1 - ratio(F.lit(1.0), degree))


def with_interval(combined: DataFrame, level: float = 0.95, kind: str = "normal") -> DataFrame:
    """Adds low and high around est from the variance bound."""
    from statistics import NormalDist

    z = NormalDist().inv_cdf((1 + level) / 2) if kind == "normal" else (1 / (1 - level)) ** 0.5
    half = F.sqrt("var_bound") * z
    return combined.withColumn("low", F.col("est") - half).withColumn("high", F.col("est") + half)


def state_topk(combined: DataFrame, k: int, column: str = "est") -> DataFrame:
    """The k keys with the largest estimates; ties by key."""
    return combined.orderBy(F.col(column).desc(), F.col("key").asc()).limit(k)


def lookup(combined: DataFrame, keys: DataFrame) -> DataFrame:
    """Estimates of given keys, 0 where nothing arrived."""
    return keys.select("key").distinct().join(combined, "key", "left").select("key", F.coalesce("est", F.lit(0.0)).alias("est"), F.coalesce("n_contrib", F.lit(0)).alias("n_contrib"))


def where_keys(df: DataFrame, keys: DataFrame, scope: str = "after") -> DataFrame:
    """Rows of some keys. Before scoring this is a different, more accurate query: c changes."""
    if scope not in ("before", "after"):
        raise ValueError(scope)
    return df.join(keys.select("key").distinct(), "key", "left_semi")


def weighted_sum(terms: list[tuple[float, DataFrame]]) -> DataFrame:
    """(key, est) of a linear combination of combined tables."""
    parts = [t.select("key", (F.col("est") * w).alias("est")) for w, t in terms]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.groupBy("key").agg(F.sum("est").alias("est"))


def estimate_average(sums: DataFrame, counts: DataFrame) -> DataFrame:
    """Ratio of two summaries: consistent, not exactly unbiased. A missing side is 0."""
    s, c = sums.select("key", F.col("est").alias("total")), counts.select("key", F.col("est").alias("n"))
    both = s.join(c, "key", "full").select("key", F.coalesce("total", F.lit(0.0)).alias("total"), F.coalesce("n", F.lit(0.0)).alias("n"))
    return both.withColumn("average", ratio(F.col("total"), F.col("n")))


def exact_aggregate(vectors: DataFrame) -> DataFrame:
    """The uncompressed answer."""
    return vectors.groupBy("key").agg(F.sum("v").alias("est"))
