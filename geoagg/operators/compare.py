"""All schemes at several compression ratios over the same vectors, in one pass.

What a scheme needs to know of a device is a few numbers (a constant, a rate, a
threshold), so one sort of a device by priority and one by size, and aggregates with a
column for every ratio, settle all budgets at once: a smaller sample is a prefix of a
larger one. Values are hashed once, and the estimates of all schemes and ratios are
columns of a single aggregate by key.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from geoagg.functions.rng import SEED, u52
from geoagg.functions.scores import outlier_degree, rank_score, ratio, scaled
from geoagg.operators.baselines import _now, count_sketch_encode, count_sketch_estimate
from geoagg.operators.central import THRESHOLD
from geoagg.operators.metrics import sketch_width
from geoagg.plans.planner import beside
from geoagg.sources.scratch import written
from geoagg.sources.vectors import drop_empty

RATIOS = (5, 10, 20, 50, 100)
#: In the order of reports: ours, ours with suppression, then what it is compared with.
SCHEMES = ("rfs", "rfs_os", "topk", "iceberg", "magnitude", "uniform", "count_sketch")


def _plans(ranked: DataFrame, ratios: tuple[int, ...], greedy: int = 4) -> DataFrame:
    """One row a device with a struct r<ratio> of k, c, c_bar and rate for each ratio."""
    one = ranked.groupBy("device").agg(F.count(F.lit(1)).alias("n"), F.sum(F.abs("v")).alias("total"))
    one = _now(one.select("device", "n", "total", *(F.greatest(F.lit(1), F.floor(F.col("n") / r)).cast("long").alias(f"k{r}") for r in ratios)))
    at = lambda r, step: F.max(F.when(F.col("rn") == F.col(f"k{r}") + step, F.col("score")))
    met = beside(ranked, one).groupBy("device", *one.columns[1:]).agg(*(at(r, 1).alias(f"c{r}") for r in ratios), *(at(r, 0).alias(f"b{r}") for r in ratios))
    state = met.select("device", *one.columns[1:], *(F.coalesce(f"c{r}", F.lit(0.0)).alias(f"c{r}") for r in ratios), *(F.when(F.col("n") > F.col(f"k{r}"), F.col(f"b{r}")).otherwise(0.0).alias(f"b{r}") for r in ratios), *((F.col(f"k{r}") / F.col("total")).alias(f"g{r}") for r in ratios))
    state = _now(state)
    for _ in range(greedy):
        p = {r: F.col(f"g{r}") * F.abs("v") for r in ratios}
        sums = [x for r in ratios for x in (F.sum(F.when(p[r] >= 1, 1).otherwise(0)).alias(f"f{r}"), F.sum(F.when(p[r] < 1, p[r]).otherwise(0.0)).alias(f"l{r}"))]
        turned = beside(ranked.select("device", "v"), state).groupBy(*state.columns).agg(*sums)
        raised = {f"g{r}": F.col(f"g{r}") * F.greatest(F.lit(1.0), F.coalesce(ratio(F.col(f"k{r}") - F.col(f"f{r}"), F.col(f"l{r}")), F.lit(1.0))) for r in ratios}
        state = _now(turned.withColumns(raised).select(*state.columns))
    return state


def estimates_by_ratio(vectors: DataFrame, ratios: tuple[int, ...] = RATIOS, seed: int = SEED, threshold: float = THRESHOLD, sketch: bool = True) -> DataFrame:
    """(ratio, scheme, key, truth, est): est is 0 for keys of which a scheme sent nothing."""
    rows = drop_empty(vectors).withColumn("u", u52(seed, "score", F.col("device"), F.col("key")))
    rows = rows.withColumn("score", rank_score(F.col("v"), F.col("u")))
    device = W.partitionBy("device")
    ranked = rows.withColumn("rn", F.row_number().over(device.orderBy(F.col("score").desc(), "key"))).withColumn("rv", F.row_number().over(device.orderBy(F.abs("v").desc(), "key")))
    ranked = written(ranked, "ranked")
    plans = _plans(ranked, ratios)
    poisson = lambda p: F.when(F.col("u") < F.least(F.lit(1.0), p), F.col("v") / F.least(F.lit(1.0), p))
    sums: list[Column] = [F.sum("v").alias("truth")]
    for r in ratios:
        k = F.col(f"k{r}")
        mine = F.col("rn") <= k
        sums += [
            F.sum(F.when(mine, scaled(F.col("v"), F.col(f"c{r}")))).alias(f"rfs{r}"), F.sum(F.when(mine, F.col("v"))).alias(f"raw{r}"),
            F.sum(F.when(F.col("rv") <= k, F.col("v"))).alias(f"topk{r}"), F.sum(poisson(k * F.abs("v") / F.col("total"))).alias(f"iceberg{r}"),
            F.sum(poisson(F.col(f"g{r}") * F.abs("v"))).alias(f"magnitude{r}"), F.sum(poisson(k / F.col("n"))).alias(f"uniform{r}"),
        ]
    by_key = beside(ranked, plans).groupBy("key").agg(*sums)
    bounds = plans.agg(*(F.sum(f"b{r}").alias(f"b{r}") for r in ratios))
    wide = by_key.crossJoin(F.broadcast(bounds))
    parts = []
    for r in ratios:
        est = F.coalesce(f"rfs{r}", F.lit(0.0))
        degree = outlier_degree(est, F.col(f"b{r}"), F.coalesce(f"raw{r}", F.lit(0.0)))
        own = {"rfs": est, "rfs_os": F.when(degree > threshold, 0.0).otherwise(est), **{s: F.coalesce(f"{s}{r}", F.lit(0.0)) for s in ("topk", "iceberg", "magnitude", "uniform")}}
        parts += [F.struct(F.lit(r).alias("ratio"), F.lit(s).alias("scheme"), e.alias("est")) for s, e in own.items()]
    out = wide.select("key", "truth", F.inline(F.array(*parts))).select("ratio", "scheme", "key", "truth", "est")
    if not sketch:
        return out
    mean = plans.agg(*(F.floor(F.avg(f"k{r}")).alias(f"k{r}") for r in ratios)).first()
    totals = by_key.select("key", "truth")
    for r in ratios:
        width = sketch_width(int(mean[f"k{r}"]))
        cells = count_sketch_encode(totals.select("key", F.col("truth").alias("v")), width, seed=seed)  # cells add up over devices
        met = count_sketch_estimate(cells, totals, width, seed=seed).join(totals, "key")
        out = out.unionByName(met.select(F.lit(r).alias("ratio"), F.lit("count_sketch").alias("scheme"), "key", "truth", "est"))
    return out


def frequency_report(estimates: DataFrame) -> DataFrame:
    """(ratio, scheme, rmse, mae) over all keys."""
    err = F.col("est") - F.col("truth")
    return estimates.groupBy("ratio", "scheme").agg(F.sqrt(F.avg(err * err)).alias("rmse"), F.avg(F.abs(err)).alias("mae"))


def topk_report(estimates: DataFrame, k: int) -> DataFrame:
    """(ratio, scheme, precision, topk_mae): share of the true top k among the reported one, and mean error of the true one."""
    any_ratio = estimates.agg(F.min(F.struct("ratio", "scheme")).alias("x")).select("x.*")
    truth = estimates.join(F.broadcast(any_ratio), ["ratio", "scheme"], "left_semi").orderBy(F.col("truth").desc(), "key").limit(k).select("key")
    # Many estimates of a scheme are equal but for the last digit of a division.
    rn = F.row_number().over(W.partitionBy("ratio", "scheme").orderBy(F.round("est", 6).desc(), "key"))
    mine = estimates.withColumn("rn", rn).where(F.col("rn") <= k)  # limited before the shuffle
    hits = mine.join(F.broadcast(truth), "key", "left_semi").groupBy("ratio", "scheme").agg((F.count(F.lit(1)) / k).alias("precision"))
    mae = estimates.join(F.broadcast(truth), "key", "left_semi").groupBy("ratio", "scheme").agg(F.avg(F.abs(F.col("est") - F.col("truth"))).alias("topk_mae"))
    return mae.join(hits, ["ratio", "scheme"], "left").select("ratio", "scheme", F.coalesce("precision", F.lit(0.0)).alias("precision"), "topk_mae")


def factors(report: DataFrame, columns: tuple[str, ...], ours: str = "rfs_os") -> DataFrame:
    """(scheme, <column>_factor): how many times our error the others have, averaged over the ratios."""
    own = report.where(F.col("scheme") == ours).select("ratio", *(F.col(c).alias(f"own_{c}") for c in columns))
    met = report.where(F.col("scheme") != ours).join(own, "ratio")
    return met.groupBy("scheme").agg(*(F.avg(F.try_divide(c, f"own_{c}")).alias(f"{c}_factor") for c in columns))
