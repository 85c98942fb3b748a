"""The methods that the samplers are compared with.

Every encoder gives entries (device, key, v, est, ...) that the same centre sums up; the
sketches give cells, which add up over devices, and estimates for given keys.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from geoagg.functions.rng import SEED, h52, u52
from geoagg.functions.scores import ratio
from geoagg.operators.poisson import poisson_sample
from geoagg.operators.ranked import best, with_budget
from geoagg.plans.planner import beside, few_rows
from geoagg.sources.vectors import drop_empty


def topk_encode(vectors: DataFrame, k: int | DataFrame) -> DataFrame:
    """The k largest by size, sent as they are: biased, no bound. Selected like the ranked sampler's entries."""
    top = best(drop_empty(vectors).withColumn("score", F.abs("v")), k)
    rn = F.row_number().over(W.partitionBy("device").orderBy(F.col("score").desc(), F.col("key").asc()))
    return top.withColumn("rn", rn).where(F.col("rn") <= F.col("k")).drop("score", "k").withColumn("est", F.col("v"))


def topk_with_memory(vectors: DataFrame, residual: DataFrame, k: int | DataFrame) -> tuple[DataFrame, DataFrame]:
    """Entries of value plus what earlier rounds left unsent, and what is left now."""
    both = vectors.select("device", "key", "v").unionByName(residual.select("device", "key", "v")).groupBy("device", "key").agg(F.sum("v").alias("v"))
    sent = topk_encode(both, k)
    return sent, drop_empty(both).join(sent.select("device", "key"), ["device", "key"], "left_anti")


def sizes(vectors: DataFrame, k: int | DataFrame) -> DataFrame:
    """(device, total, n, k): sums of a device, by partial aggregation."""
    one = drop_empty(vectors).groupBy("device").agg(F.sum(F.abs("v")).alias("total"), F.count(F.lit(1)).alias("n"))
    return with_budget(one, k)


def with_rate(vectors: DataFrame, rates: DataFrame) -> DataFrame:
    """p = min(1, rate * |v|) from (device, rate)."""
    return beside(drop_empty(vectors), rates.select("device", "rate")).withColumn("p", F.least(F.lit(1.0), F.col("rate") * F.abs("v"))).drop("rate")


def uniform_encode(vectors: DataFrame, k: int | DataFrame, seed: int = SEED) -> DataFrame:
    """Every value with the same probability k / n."""
    share = sizes(vectors, k).select("device", F.least(F.lit(1.0), F.col("k") / F.col("n")).alias("p"))
    return poisson_sample(beside(drop_empty(vectors), share), seed)


def iceberg_probability(vectors: DataFrame, d: int | DataFrame) -> DataFrame:
    """p linear in the value's size, 1 from total / d on."""
    return with_rate(vectors, sizes(vectors, d).select("device", (F.col("k") / F.col("total")).alias("rate")))


def iceberg_encode(vectors: DataFrame, d: int | DataFrame, seed: int = SEED, calibrate: bool = False) -> DataFrame:
    """Sends at most d entries on average; calibrated, exactly d on average."""
    rows = magnitude_sorted(vectors, d) if calibrate else iceberg_probability(vectors, d)
    return poisson_sample(rows, seed)


def greedy_rates(vectors: DataFrame, k: int | DataFrame, rounds: int = 4) -> DataFrame:
    """(device, k, rate): the rate raised for a few rounds until the sum of p is k. A round is one aggregate."""
    rates = _now(sizes(vectors, k).select("device", "k", (F.col("k") / F.col("total")).alias("rate")))
    for _ in range(rounds):
        p = F.col("rate") * F.abs("v")
        met = drop_empty(vectors).join(rates, "device").groupBy("device", "k", "rate").agg(F.sum(F.when(p >= 1, 1).otherwise(0)).alias("full"), F.sum(F.when(p < 1, p).otherwise(0.0)).alias("loose"))
        rates = _now(met.select("device", "k", (F.col("rate") * F.greatest(F.lit(1.0), F.coalesce(ratio(F.col("k") - F.col("full"), F.col("loose")), F.lit(1.0)))).alias("rate")))
    return rates


def _now(state: DataFrame) -> DataFrame:
    small = few_rows(state)
    return state if small is None else small


def magnitude_greedy(vectors: DataFrame, k: int | DataFrame, rounds: int = 4) -> DataFrame:
    """p = min(1, rate * size) with greedy_rates."""
    return with_rate(vectors, greedy_rates(vectors, k, rounds))


def magnitude_sorted(vectors: DataFrame, k: int | DataFrame) -> DataFrame:
    """The exact rate: the smallest set sent for certain.

    Only the k largest values of a device can be sent for certain, so no more are sorted.
    """
    one = sizes(vectors, k).select("device", "k", "total")
    top = best(drop_empty(vectors).withColumn("score", F.abs("v")), k).select("device", "key", F.abs("v").alias("size"))
    by = W.partitionBy("device").orderBy(F.col("size").desc(), F.col("key").asc())
    top = top.join(one, "device").withColumn("rn", F.row_number().over(by)).withColumn("before", F.coalesce(F.sum("size").over(by.rowsBetween(W.unboundedPreceding, -1)), F.lit(0.0)))
    # The first place from which on the largest remaining value has p <= 1.
    fits = (F.col("size") * (F.col("k") - F.col("rn") + 1) <= F.col("total") - F.col("before")) & (F.col("rn") <= F.col("k"))
    rates = top.where(fits).groupBy("device").agg(F.min(F.struct("rn", ((F.col("k") - F.col("rn") + 1) / (F.col("total") - F.col("before"))).alias("rate")))["rate"].alias("rate"))
    rows = beside(drop_empty(vectors), rates, "device", "left")
    return rows.withColumn("p", F.when(F.col("rate").isNull(), 1.0).otherwise(F.least(F.lit(1.0), F.col("rate") * F.abs("v")))).drop("rate")


def magnitude_poisson(vectors: DataFrame, k: int | DataFrame, seed: int = SEED, method: str = "greedy") -> DataFrame:
    """Unbiased, minimises the summed variance at an expected size."""
    return poisson_sample(magnitude_greedy(vectors, k) if method == "greedy" else magnitude_sorted(vectors, k), seed)


# --- sketches ----------------------------------------------------------------------


def bucket(row: Column, key: Column, width: int, seed: int = SEED) -> Column:
    return F.pmod(h52(seed, "bkt", row, key), F.lit(width))


def sign(row: Column, key: Column, seed: int = SEED) -> Column:
    return F.when(u52(seed, "sgn", row, key) < 0.5, 1.0).otherwise(-1.0)


def _rows(df: DataFrame, rows: int) -> DataFrame:
    return df.withColumn("row", F.explode(F.sequence(F.lit(0), F.lit(rows - 1))))


def count_sketch_encode(vectors: DataFrame, width: int, rows: int = 3, seed: int = SEED) -> DataFrame:
    """(row, bucket, cell) added up over all devices, whose hashes agree."""
    x = _rows(drop_empty(vectors), rows)
    return x.groupBy("row", bucket(F.col("row"), F.col("key"), width, seed).alias("bucket")).agg(F.sum(sign(F.col("row"), F.col("key"), seed) * F.col("v")).alias("cell"))


def count_sketch_estimate(cells: DataFrame, keys: DataFrame, width: int, rows: int = 3, seed: int = SEED) -> DataFrame:
    """(key, est): median over the rows; the rows * width cells are broadcast while they are few."""
    x = _rows(keys.select("key").distinct(), rows).withColumn("bucket", bucket(F.col("row"), F.col("key"), width, seed)).withColumn("sign", sign(F.col("row"), F.col("key"), seed))
    met = beside(x, cells, ["row", "bucket"], "left").select("key", (F.col("sign") * F.coalesce("cell", F.lit(0.0))).alias("one"))
    return met.groupBy("key").agg(F.median("one").alias("est"))


def count_min_encode(vectors: DataFrame, width: int, rows: int = 3, seed: int = SEED) -> DataFrame:
    x = _rows(drop_empty(vectors), rows)
    return x.groupBy("row", bucket(F.col("row"), F.col("key"), width, seed).alias("bucket")).agg(F.sum("v").alias("cell"))


def count_min_estimate(cells: DataFrame, keys: DataFrame, width: int, rows: int = 3, seed: int = SEED) -> DataFrame:
    x = _rows(keys.select("key").distinct(), rows).withColumn("bucket", bucket(F.col("row"), F.col("key"), width, seed))
    return beside(x, cells, ["row", "bucket"], "left").groupBy("key").agg(F.min(F.coalesce("cell", F.lit(0.0))).alias("est"))


class SketchedServer:
    """Training centre on sketches: momentum and error are sketches, the update is their top k."""

    def __init__(self, keys: DataFrame, width: int, k: int, rows: int = 3, momentum: float = 0.9, step: float = 1.0, seed: int = SEED):
        self.keys, self.width, self.k, self.rows, self.momentum, self.rate, self.seed = keys, width, k, rows, momentum, step, seed
        self.speed: DataFrame | None = None
        self.error: DataFrame | None = None

    def _add(self, a: DataFrame | None, x: float, b: DataFrame, y: float) -> DataFrame:
        parts = b.select("row", "bucket", (F.col("cell") * y).alias("cell"))
        if a is not None:
            parts = parts.union(a.select("row", "bucket", (F.col("cell") * x).alias("cell")))
        return parts.groupBy("row", "bucket").agg(F.sum("cell").alias("cell"))

    def step(self, sketch: DataFrame) -> DataFrame:
        """(key, est) of the update for the mean sketch of a round."""
        self.speed = self._add(self.speed, self.momentum, sketch, 1.0)
        self.error = self._add(self.error, 1.0, self.speed, self.rate)
        est = count_sketch_estimate(self.error, self.keys, self.width, self.rows, self.seed)
        update = est.orderBy(F.abs("est").desc(), "key").limit(self.k)
        sent = update.select(F.lit(0).alias("device"), "key", F.col("est").alias("v"))
        cells = count_sketch_encode(sent, self.width, self.rows, self.seed)
        self.error = self._add(self.error, 1.0, cells, -1.0)
        self.speed = self.speed.join(cells.select("row", "bucket"), ["row", "bucket"], "left_anti")
        return update


def spark_topk_control(rows: DataFrame, k: int) -> DataFrame:
    """Spark's own heavy-hitter sketch over raw rows (column key)."""
    top = rows.agg(F.expr(f"approx_top_k(key, {k})").alias("top"))
    return top.select(F.explode("top").alias("x")).select(F.col("x.item").alias("key"), F.col("x.count").cast("double").alias("est"))
