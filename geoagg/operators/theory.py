"""Closed forms, and the statements that tests and queries check by replication."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from geoagg.functions.rng import u52
from geoagg.functions.scores import rank_score
from geoagg.operators.ranked import finish


def equal_values_variance(m: int, k: int, v: float = 1.0) -> tuple[float, float]:
    """Variance of m equal values at size k: equal-variance Poisson, ranked fixed-size."""
    return (m - k) / k * v * v, (m - k) / (k - 1) * v * v


def pareto_order_mean(m: int, k: int) -> float:
    """Mean of the k-th largest of m scores 1/u: m / (k - 1)."""
    return m / (k - 1)


def inversion_probability(rho: float) -> float:
    """Chance that a value ranks above one that is rho times as large (rho > 1).

    With odds u/(1-u) of the larger and t of the smaller, the smaller wins when
    (1/u2 - 1) > rho^2 (1/u1 - 1); integrating over both uniforms with a = rho^2 gives
    (a - 1 - ln a) subtracted from the square of a - 1, over that square, turned around.
    """
    a = rho * rho
    if a == 1:
        return 0.5
    return 1 - (a * (a - 1 - math.log(a))) / (a - 1) ** 2


def poisson_variances(p: DataFrame) -> DataFrame:
    """Largest and summed variance of Poisson samplers; p has scheme, v, p."""
    var = (1 / F.col("p") - 1) * F.col("v") * F.col("v")
    return p.groupBy("scheme").agg(F.max(var).alias("max_variance"), F.sum(var).alias("sum_variance"), F.sum("p").alias("size"))


def replicates(vectors: DataFrame, k: int, seeds: int, shared: bool = False) -> DataFrame:
    """(seed, device, key, v, est, c, c_bar) of ranked samples, all seeds in one job.

    shared: one uniform a key for all devices, which must break the square-root growth.
    """
    s = vectors.sparkSession.range(seeds).withColumnRenamed("id", "seed")
    rows = vectors.crossJoin(F.broadcast(s))
    identity = (F.col("key"),) if shared else (F.col("device"), F.col("key"))
    rows = rows.withColumn("score", rank_score(F.col("v"), u52(F.col("seed"), "score", *identity)))
    both = rows.withColumn("device", F.struct("seed", "device"))
    from pyspark.sql import Window as W

    rn = F.row_number().over(W.partitionBy("device").orderBy(F.col("score").desc(), F.col("key").asc()))
    top = both.withColumn("rn", rn).where(F.col("rn") <= k + 1).drop("rn").withColumn("k", F.lit(k).cast("long"))
    out = finish(top)
    return out.select(F.col("device.seed").alias("seed"), F.col("device.device").alias("device"), "key", "v", "est", "c", "c_bar")


def coordinate_variance(rows: DataFrame, seeds: int) -> DataFrame:
    """(device, c, mean_ratio, max_ratio): measured variance of coordinates over c; rows has seed, device, key, v, c, p."""
    u = u52(F.col("seed"), "score", F.col("device"), F.col("key"))
    square = F.col("v") * F.col("v")
    error = F.when(u < F.col("p"), F.col("c") * F.col("c") / square).otherwise(square)  # kept: c / v too much, else v too little
    var = rows.groupBy("device", "key", "c").agg((F.sum(error) / seeds).alias("var"))
    return var.groupBy("device", "c").agg((F.avg("var") / F.col("c")).alias("mean_ratio"), (F.max("var") / F.col("c")).alias("max_ratio"))


def ranked_variance(vectors: DataFrame, k: int, seeds: int) -> DataFrame:
    """(device, mean_over_c, mean_over_bound): measured variance of the ranked sampler over the means of c and of its bound."""
    kept = replicates(vectors, k, seeds)
    drawn = kept.groupBy("seed", "device").agg(F.first("c").alias("c"), F.first("c_bar").alias("c_bar")).where("c > 0")
    means = drawn.groupBy("device").agg(F.avg("c").alias("c"), F.avg("c_bar").alias("c_bar"))
    sent = kept.groupBy("device", "key").agg(F.count(F.lit(1)).alias("n"), F.sum((F.col("est") - F.col("v")) * (F.col("est") - F.col("v"))).alias("s"))
    square = F.col("v") * F.col("v")
    var = vectors.join(sent, ["device", "key"], "left").select("device", ((F.coalesce("s", F.lit(0.0)) + (seeds - F.coalesce("n", F.lit(0))) * square) / seeds).alias("var"))
    return var.groupBy("device").agg(F.avg("var").alias("var")).join(means, "device").select("device", (F.col("var") / F.col("c")).alias("mean_over_c"), (F.col("var") / F.col("c_bar")).alias("mean_over_bound"))


def spread_variance(rows: DataFrame, spreads: tuple[float, ...], seeds: int) -> DataFrame:
    """(spread, measured, expected): summed variance of estimates v / p * (1 +- spread), over that of v / p.

    The sign is a fair coin, so all are unbiased with the same inclusion probabilities.
    """
    spark = rows.sparkSession
    many = rows.crossJoin(F.broadcast(spark.range(seeds).withColumnRenamed("id", "seed"))).crossJoin(F.broadcast(spark.createDataFrame([(x,) for x in spreads], "spread double")))
    u, coin = (u52(F.col("seed"), salt, F.col("device"), F.col("key")) for salt in ("score", "coin"))
    off = F.col("v") / F.col("p") * (1 + F.when(coin < 0.5, F.col("spread")).otherwise(-F.col("spread"))) - F.col("v")
    error = F.when(u < F.col("p"), off * off).otherwise(F.col("v") * F.col("v"))
    plain = (1 / F.col("p") - 1) * F.col("v") * F.col("v")
    more = F.col("spread") * F.col("spread") * F.col("v") * F.col("v") / F.col("p")
    one = many.groupBy("spread").agg(F.sum(error).alias("error"), F.sum(plain).alias("plain"), F.sum(plain + more).alias("expected"))
    return one.select("spread", (F.col("error") / F.col("plain")).alias("measured"), (F.col("expected") / F.col("plain")).alias("expected"))
