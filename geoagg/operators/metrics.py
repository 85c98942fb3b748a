"""Cost and accuracy measures. Estimates and truths have columns key, est; missing is 0."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from geoagg.functions.scores import ratio
from geoagg.operators.central import state_topk

ENTRY_BYTES, HEADER_BYTES = 16, 16


def sent_entries(entries: DataFrame) -> DataFrame:
    return entries.groupBy("device").agg(F.count(F.lit(1)).alias("sent"))


def max_sent(entries: DataFrame) -> DataFrame:
    return sent_entries(entries).agg(F.max("sent").alias("max_sent"))


def wire_bytes(entries: DataFrame) -> DataFrame:
    return sent_entries(entries).withColumn("bytes", F.col("sent") * ENTRY_BYTES + HEADER_BYTES)


def budget_for_ratio(vectors: DataFrame, ratio_: float) -> DataFrame:
    """(device, k): non-zeros over the compression ratio, at least 1."""
    return vectors.groupBy("device").agg(F.greatest(F.lit(1), F.floor(F.count(F.lit(1)) / ratio_)).cast("long").alias("k"))


def sketch_width(k: int, rows: int = 3) -> int:
    """Cells a row for the words of k entries: an entry is two words, a cell one."""
    return max(1, 2 * k // rows)


def errors(truth: DataFrame, est: DataFrame) -> DataFrame:
    """(key, truth, est, err) over keys of either side."""
    both = truth.select("key", F.col("est").alias("truth")).join(est.select("key", "est"), "key", "full")
    both = both.select("key", F.coalesce("truth", F.lit(0.0)).alias("truth"), F.coalesce("est", F.lit(0.0)).alias("est"))
    return both.withColumn("err", F.col("est") - F.col("truth"))


def rmse_mae(truth: DataFrame, est: DataFrame) -> DataFrame:
    return errors(truth, est).agg(F.sqrt(F.avg(F.col("err") * F.col("err"))).alias("rmse"), F.avg(F.abs("err")).alias("mae"), F.count(F.lit(1)).alias("keys"))


def topk_precision(truth: DataFrame, est: DataFrame, k: int) -> DataFrame:
    hit = state_topk(truth, k).select("key").join(state_topk(est, k).select("key"), "key")
    return hit.agg((F.count(F.lit(1)) / k).alias("precision"))


def topk_mae(truth: DataFrame, est: DataFrame, k: int, over: str = "true") -> DataFrame:
    """Mean error over the true top k, or over the reported one."""
    if over == "true":
        return errors_of(state_topk(truth, k).select("key", F.col("est").alias("truth")), est, "truth")
    return errors_of(state_topk(est, k).select("key", F.col("est").alias("truth")), truth, "truth")


def errors_of(top: DataFrame, other: DataFrame, column: str) -> DataFrame:
    met = top.join(other.select("key", "est"), "key", "left")
    return met.agg(F.avg(F.abs(F.col(column) - F.coalesce("est", F.lit(0.0)))).alias("topk_mae"))


def error_quantiles(truth: DataFrame, est: DataFrame, shares: list[float]) -> DataFrame:
    """Exact quantiles of the absolute and the relative error."""
    e = errors(truth, est).select(F.abs("err").alias("a"), ratio(F.abs("err"), F.abs("truth")).alias("r"))
    one = e.agg(*[F.percentile("a", s).alias(f"a{i}") for i, s in enumerate(shares)], *[F.percentile("r", s).alias(f"r{i}") for i, s in enumerate(shares)])
    rows = F.array(*[F.struct(F.lit(s).alias("share"), F.col(f"a{i}").alias("abs_error"), F.col(f"r{i}").alias("rel_error")) for i, s in enumerate(shares)])
    return one.select(F.inline(rows))


def threshold_sweep(truth: DataFrame, degrees: DataFrame, thresholds: list[float]) -> DataFrame:
    """Error of the estimates cleaned at each threshold; degrees has key, est, degree."""
    t = degrees.sparkSession.createDataFrame([(float(x),) for x in thresholds], "threshold double")
    both = truth.select("key", F.col("est").alias("truth")).join(degrees.select("key", "est", "degree"), "key", "full").crossJoin(F.broadcast(t))
    err = F.when(F.coalesce("degree", F.lit(0.0)) > F.col("threshold"), 0.0).otherwise(F.coalesce("est", F.lit(0.0))) - F.coalesce("truth", F.lit(0.0))
    return both.withColumn("err", err).groupBy("threshold").agg(F.sqrt(F.avg(F.col("err") * F.col("err"))).alias("rmse"), F.avg(F.abs("err")).alias("mae"), F.sum(F.when(F.col("degree") > F.col("threshold"), 1).otherwise(0)).alias("outliers"))


def bias(estimates: DataFrame, truth: DataFrame, seeds: int) -> DataFrame:
    """(key, bias): mean over seeds (missing is 0) minus truth; estimates has seed, key, est."""
    mean = estimates.groupBy("key").agg((F.sum("est") / seeds).alias("est"))
    return errors(truth, mean).select("key", F.col("err").alias("bias"))


def empirical_variance(estimates: DataFrame, truth: DataFrame, seeds: int) -> DataFrame:
    """(key, variance) over seeds around the truth, missing estimates counting as 0."""
    square = (F.col("est") - F.col("truth")) * (F.col("est") - F.col("truth"))
    met = truth.select("key", F.col("est").alias("truth")).join(estimates.select("key", F.col("est")), "key", "left")
    one = met.groupBy("key", "truth").agg(F.sum(F.when(F.col("est").isNotNull(), square)).alias("s"), F.count("est").alias("n"))
    return one.select("key", ((F.coalesce("s", F.lit(0.0)) + (seeds - F.col("n")) * F.col("truth") * F.col("truth")) / seeds).alias("variance"))


def improvement_factor(report: DataFrame, ours: str, column: str) -> DataFrame:
    """(scheme, factor): other error over ours, averaged over ratios; report has scheme, ratio."""
    own = report.where(F.col("scheme") == ours).select("ratio", F.col(column).alias("own"))
    return report.where(F.col("scheme") != ours).join(own, "ratio").groupBy("scheme").agg(F.avg(F.try_divide(column, "own")).alias("factor"))


def growth_exponent(report: DataFrame) -> DataFrame:
    """Slope of log error on log number of devices; report has scheme, n, rmse."""
    return report.groupBy("scheme").agg(F.regr_slope(F.ln("rmse"), F.ln("n")).alias("exponent"))


def placement_profile(vectors: DataFrame) -> DataFrame:
    one = vectors.groupBy("device").agg(F.count(F.lit(1)).alias("n"))
    return one.agg(F.count(F.lit(1)).alias("devices"), F.avg("n").alias("keys_per_device"))


def bound_gap(heads: DataFrame) -> DataFrame:
    """How much the upper bound exceeds c, on average over sampled devices."""
    return heads.where(F.col("c") > 0).agg(F.avg(F.col("c_bar") / F.col("c") - 1).alias("gap"), F.count(F.lit(1)).alias("devices"))


def timed_stages(stages: dict[str, Callable[[], DataFrame]]) -> dict[str, float]:
    """Wall seconds to build each plan and run it into a sink that keeps nothing."""
    out = {}
    for name, build in stages.items():
        began = time.perf_counter()
        build().write.format("noop").mode("overwrite").save()
        out[name] = time.perf_counter() - began
    return out


def smoothed(report: DataFrame, column: str, width: int) -> DataFrame:
    """Moving mean over rounds."""
    return report.withColumn(f"{column}_smooth", F.avg(column).over(W.partitionBy("scheme").orderBy("round").rowsBetween(-width, 0)))
