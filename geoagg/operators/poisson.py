"""Poisson samplers, and the equal-variance one whose constant c solves sum p = K.

c lies in [sum v^2 / K - max v^2, sum v^2 / K - min v^2]. Three solvers:
  bisect        halvings inside one expression, for devices that fit an array
  multisection  G candidates a pass: log_G(1/eps) passes, any device size
  histogram     a log histogram of v^2 gives c roughly, two Newton passes make it exact
With at most K values c is 0 and everything is sent.
"""

from __future__ import annotations

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from geoagg.functions.rng import SEED, u52
from geoagg.functions.scores import inclusion, ratio, scaled
from geoagg.operators.ranked import with_budget
from geoagg.plans.planner import ARRAY_BYTES, beside, few_rows, scan_bytes
from geoagg.sources.vectors import drop_empty

HALVINGS = 60


def poisson_sample(vectors: DataFrame, seed: int = SEED, salt: str = "score") -> DataFrame:
    """Keeps each value with its own probability p; est = v / p. Map-only."""
    u = u52(seed, salt, F.col("device"), F.col("key"))
    return drop_empty(vectors).where(u < F.col("p")).withColumn("est", ratio(F.col("v"), F.col("p")))


def c_bracket(vectors: DataFrame, budgets: int | DataFrame) -> DataFrame:
    """(device, k, n, lo, hi): bounds of c from one aggregate."""
    w = F.col("v") * F.col("v")
    one = with_budget(drop_empty(vectors).groupBy("device").agg(F.sum(w).alias("total"), F.max(w).alias("most"), F.min(w).alias("least"), F.count(F.lit(1)).alias("n")), budgets)
    mean = F.col("total") / F.col("k")
    return one.select("device", "k", "n", F.greatest(F.lit(0.0), mean - F.col("most")).alias("lo"), F.greatest(F.lit(0.0), mean - F.col("least")).alias("hi"))


def _sum_p(ws: Column, c: Column) -> Column:
    return F.aggregate(ws, F.lit(0.0), lambda s, w: s + w / (w + c))


def solve_c(vectors: DataFrame, budgets: int | DataFrame, method: str = "auto", **options) -> DataFrame:  # noqa: ANN003
    """(device, k, c). Arrays are only chosen where all that is scanned is small."""
    if method == "auto":
        method = "bisect" if scan_bytes(vectors) <= ARRAY_BYTES else "histogram"
    return {"bisect": solve_c_array, "multisection": solve_c_multisection, "histogram": solve_c_histogram}[method](vectors, budgets, **options)


def solve_c_array(vectors: DataFrame, budgets: int | DataFrame, halvings: int = HALVINGS) -> DataFrame:
    lists = with_budget(drop_empty(vectors).groupBy("device").agg(F.sort_array(F.collect_list(F.col("v") * F.col("v"))).alias("ws")), budgets)
    mean = F.aggregate("ws", F.lit(0.0), lambda s, w: s + w) / F.col("k")
    lists = lists.withColumn("lo", F.greatest(F.lit(0.0), mean - F.array_max("ws"))).withColumn("hi", F.greatest(F.lit(0.0), mean - F.array_min("ws")))

    def half(s: Column, _: Column) -> Column:
        mid = (s["lo"] + s["hi"]) / 2
        over = _sum_p(F.col("ws"), mid) > F.col("k")
        return F.struct(F.when(over, mid).otherwise(s["lo"]).alias("lo"), F.when(over, s["hi"]).otherwise(mid).alias("hi"))

    found = F.aggregate(F.sequence(F.lit(1), F.lit(halvings)), F.struct("lo", "hi"), half)
    return lists.withColumn("s", found).select("device", "k", F.when(F.size("ws") <= F.col("k"), 0.0).otherwise((F.col("s.lo") + F.col("s.hi")) / 2).alias("c"))


def _squares(vectors: DataFrame) -> DataFrame:
    return drop_empty(vectors).select("device", (F.col("v") * F.col("v")).alias("w")).persist(StorageLevel.MEMORY_AND_DISK)


def _settled(state: DataFrame) -> DataFrame:
    """One row a device, brought up to date now while the devices are few (else recomputed with the plan)."""
    small = few_rows(state)
    return state if small is None else small


def solve_c_multisection(vectors: DataFrame, budgets: int | DataFrame, candidates: int = 32, passes: int = 7) -> DataFrame:
    values = _squares(vectors)
    try:
        state = _settled(c_bracket(vectors, budgets))
        for _ in range(passes):
            step = (F.col("hi") - F.col("lo")) / candidates
            sums = [F.sum(F.col("w") / (F.col("w") + F.col("lo") + step * g)).alias(f"s{g}") for g in range(1, candidates)]
            met = values.join(state, "device").groupBy("device", "k", "n", "lo", "hi").agg(*sums)
            # p falls with c: as many candidates lie below c as still have too large a sum.
            below = sum((F.when(F.col(f"s{g}") > F.col("k"), 1).otherwise(0) for g in range(2, candidates)), F.when(F.col("s1") > F.col("k"), 1).otherwise(0))
            state = _settled(met.select("device", "k", "n", (F.col("lo") + step * below).alias("lo"), (F.col("lo") + step * (below + 1)).alias("hi")))
    finally:
        values.unpersist()
    return state.select("device", "k", F.when(F.col("n") <= F.col("k"), 0.0).otherwise((F.col("lo") + F.col("hi")) / 2).alias("c"))


def solve_c_histogram(vectors: DataFrame, budgets: int | DataFrame, bins: int = 128, newton: int = 3) -> DataFrame:
    values = _squares(vectors)
    try:
        counts = values.withColumn("bin", F.floor(F.log2("w") * bins).cast("long")).groupBy("device", "bin").agg(F.count(F.lit(1)).alias("n"), F.sum("w").alias("total"))
        kind = dict(vectors.dtypes)["device"]

        def start(key, pdf):  # noqa: ANN001, ANN202
            import numpy as np
            import pandas as pd

            n, w, k = pdf.n.to_numpy(float), (pdf.total / pdf.n).to_numpy(float), float(pdf.k.iloc[0])
            if n.sum() <= k:
                return pd.DataFrame({"device": [key[0]], "k": [int(k)], "c": [0.0]})
            lo, hi = max(0.0, (n * w).sum() / k - w.max()), (n * w).sum() / k - w.min()
            for _ in range(80):
                mid = (lo + hi) / 2
                lo, hi = (mid, hi) if (n * w / (w + mid)).sum() > k else (lo, mid)
            return pd.DataFrame({"device": [key[0]], "k": [int(k)], "c": [np.float64((lo + hi) / 2)]})

        state = _settled(with_budget(counts, budgets).groupBy("device").applyInPandas(start, f"device {kind}, k long, c double"))
        for _ in range(newton):
            met = values.join(state, "device").groupBy("device", "k", "c").agg(F.sum(F.col("w") / (F.col("w") + F.col("c"))).alias("s"), F.sum(F.col("w") / ((F.col("w") + F.col("c")) * (F.col("w") + F.col("c")))).alias("d"))
            state = _settled(met.select("device", "k", F.when(F.col("c") > 0, F.col("c") + ratio(F.col("s") - F.col("k"), F.col("d"))).otherwise(0.0).alias("c")))
    finally:
        values.unpersist()
    return state


def with_probability(vectors: DataFrame, constants: DataFrame) -> DataFrame:
    """Attaches k, c and p from one row a device."""
    return beside(drop_empty(vectors), constants).withColumn("p", inclusion(F.col("v"), F.col("c")))


def sample_with(vectors: DataFrame, constants: DataFrame, seed: int = SEED, salt: str = "score") -> DataFrame:
    """Entries of the equal-variance sampler for given constants (device, k, c)."""
    rows = with_probability(vectors, constants)
    kept = rows.where(u52(seed, salt, F.col("device"), F.col("key")) < F.col("p"))
    return kept.withColumn("est", scaled(F.col("v"), F.col("c"))).withColumn("c_bar", F.col("c"))


def equal_variance_poisson(vectors: DataFrame, budgets: int | DataFrame, seed: int = SEED, salt: str = "score", method: str = "auto") -> DataFrame:
    """Entries of the sampler that minimises the largest variance at an expected size."""
    return sample_with(vectors, solve_c(vectors, budgets, method), seed, salt)


def constant_headers(constants: DataFrame, entries: DataFrame) -> DataFrame:
    """Headers of all devices, also of those whose sample came out empty: their variance counts too."""
    sent = entries.groupBy("device").agg(F.count(F.lit(1)).alias("k_sent"))
    return constants.join(sent, "device", "left").select("device", "k", F.coalesce("k_sent", F.lit(0)).alias("k_sent"), "c", F.col("c").alias("c_bar"))


def size_spread(vectors: DataFrame, constants: DataFrame, seeds: DataFrame) -> DataFrame:
    """(seed, device, sent) of repeated draws; seeds has a column seed."""
    rows = with_probability(vectors, constants).crossJoin(F.broadcast(seeds))
    kept = F.when(u52(F.col("seed"), "score", F.col("device"), F.col("key")) < F.col("p"), 1).otherwise(0)
    return rows.groupBy("seed", "device").agg(F.sum(kept).alias("sent"))
