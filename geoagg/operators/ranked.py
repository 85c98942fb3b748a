"""Ranked fixed-size sampler: exactly K entries a device, in linear time, unbiased.

Every value gets a random priority; the K largest are kept and the next one is the
constant c that makes the kept values v + c/v unbiased with equal variance. Budgets are a
number or a table (device, k). Devices with at most K values are sent exactly (c = 0).

Four ways to the K + 1 largest give the same rows:
  window     rank with a partial limit before the shuffle (Catalyst's group limit)
  threshold  a histogram of log scores first, so only one bin is ranked: for huge K
  arrow      a local selection per task in Arrow, then the window
  array      one sorted array a device: for devices that fit a row
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from geoagg.functions.rng import SEED, u52
from geoagg.functions.scores import rank_score, ratio, scaled
from geoagg.plans.planner import SORTED_BYTES, beside, rank_strategy, scan_bytes
from geoagg.sources.scratch import written
from geoagg.sources.vectors import drop_empty


def order() -> list[Column]:
    return [F.col("score").desc(), F.col("key").asc()]


def with_score(vectors: DataFrame, seed: int = SEED, salt: str = "score", uniform: Callable = u52) -> DataFrame:
    return drop_empty(vectors).withColumn("score", rank_score(F.col("v"), uniform(seed, salt, F.col("device"), F.col("key"))))


def with_budget(rows: DataFrame, budgets: int | DataFrame) -> DataFrame:
    """Adds k; a table of budgets has one row a device."""
    return rows.withColumn("k", F.lit(budgets).cast("long")) if isinstance(budgets, int) else rows.join(budgets.select("device", F.col("k").cast("long").alias("k")), "device")


def best(scored: DataFrame, budgets: int | DataFrame, strategy: str = "auto") -> DataFrame:
    """The K + 1 rows of the highest scores of each device."""
    if strategy == "auto":
        strategy = rank_strategy(scored, budgets)
    return {"window": _window, "threshold": _threshold, "array": _array, "arrow": _arrow}[strategy](scored, budgets)


def _window(scored: DataFrame, budgets: int | DataFrame) -> DataFrame:
    rn = F.row_number().over(W.partitionBy("device").orderBy(*order()))
    if isinstance(budgets, int):  # a literal bound lets Catalyst limit groups before the shuffle, up to its own bound of ranks
        return scored.withColumn("rn", rn).where(F.col("rn") <= budgets + 1).drop("rn").withColumn("k", F.lit(budgets).cast("long"))
    return with_budget(scored.withColumn("rn", rn), budgets).where(F.col("rn") <= F.col("k") + 1).drop("rn")


def _threshold(scored: DataFrame, budgets: int | DataFrame) -> DataFrame:
    """Radix selection: a histogram of log scores says from which bin on a device's rows can matter.

    Two linear passes; only rows from that bin on are shuffled and ranked. The bins of the
    devices are counted once and broadcast while the devices are few.
    """
    bin_ = F.coalesce(F.floor(F.least(F.log2("score") * 16, F.lit(1e6))).cast("int"), F.lit(-1_000_000))
    binned = scored.withColumn("bin", bin_)
    counts = with_budget(binned.groupBy("device", "bin").agg(F.count(F.lit(1)).alias("n")), budgets)
    down = W.partitionBy("device").orderBy(F.col("bin").desc()).rowsBetween(W.unboundedPreceding, W.currentRow)
    upto = counts.withColumn("upto", F.sum("n").over(down))
    # One row a device: the first bin with which more than k rows are reached, if there is one.
    edge = upto.where(F.col("upto") > F.col("k")).groupBy("device").agg(F.max("bin").alias("edge"))
    # As a score, and a little lower, so that the second pass takes no logarithm and loses no row to rounding.
    floor = edge.select("device", (F.pow(F.lit(2.0), F.col("edge") / 16) * (1 - 1e-9)).alias("floor"))
    kept = beside(scored, floor, "device", "left").where(F.col("floor").isNull() | (F.col("score") >= F.col("floor"))).select(scored.columns)
    rn = F.row_number().over(W.partitionBy("device").orderBy(*order()))
    return with_budget(kept, budgets).withColumn("rn", rn).where(F.col("rn") <= F.col("k") + 1).drop("rn")


def _array(scored: DataFrame, budgets: int | DataFrame) -> DataFrame:
    rest = [c for c in scored.columns if c not in ("device", "score", "key")]
    row = F.struct((-F.col("score")).alias("minus"), "key", *rest)
    kept = with_budget(scored.groupBy("device").agg(F.sort_array(F.collect_list(row)).alias("all")), budgets)
    one = kept.select("device", "k", F.explode(F.slice("all", F.lit(1), (F.col("k") + 1).cast("int"))).alias("x"))
    return one.select("device", "x.key", *[f"x.{c}" for c in rest], (-F.col("x.minus")).alias("score"), "k").select(*scored.columns, "k")


def _arrow(scored: DataFrame, budgets: int | DataFrame) -> DataFrame:
    limited = with_budget(scored, budgets)

    def local(batches: Iterator) -> Iterator:
        import pyarrow as pa
        import pyarrow.compute as pc

        for batch in batches:
            t = pa.Table.from_batches([batch]).sort_by([("device", "ascending"), ("score", "descending"), ("key", "ascending")])
            if not t.num_rows:
                continue
            d = t.column("device").combine_chunks()
            ends = pc.run_end_encode(d).run_ends.to_numpy()
            import numpy as np

            starts = np.concatenate([[0], ends[:-1]])
            at = np.arange(t.num_rows) - np.repeat(starts, ends - starts)
            yield from t.filter(pa.array(at <= t.column("k").to_numpy())).to_batches()

    kept = limited.mapInArrow(local, limited.schema)
    rn = F.row_number().over(W.partitionBy("device").orderBy(*order()))
    return kept.withColumn("rn", rn).where(F.col("rn") <= F.col("k") + 1).drop("rn")


def finish(top: DataFrame) -> DataFrame:
    """Entries (device, key, v, score, rn, k, c, c_bar, est) from the K + 1 best rows."""
    whole = W.partitionBy("device")
    ranked = top.withColumn("rn", F.row_number().over(whole.orderBy(*order())))
    c = F.coalesce(F.min(F.when(F.col("rn") == F.col("k") + 1, F.col("score"))).over(whole), F.lit(0.0))
    full = F.max("rn").over(whole) > F.col("k")
    c_bar = F.when(full, F.min(F.when(F.col("rn") == F.col("k"), F.col("score"))).over(whole)).otherwise(F.lit(0.0))
    out = ranked.withColumn("c", c).withColumn("c_bar", c_bar).where(F.col("rn") <= F.col("k"))
    return out.withColumn("est", scaled(F.col("v"), F.col("c")))


def ranked_fixed_size(vectors: DataFrame, budgets: int | DataFrame, seed: int = SEED, strategy: str = "auto", salt: str = "score", uniform: Callable = u52) -> DataFrame:
    """Basic mode: entries of every device's summary. K below 2 has unbounded variance."""
    return finish(best(with_score(vectors, seed, salt, uniform), budgets, strategy))


def headers(entries: DataFrame) -> DataFrame:
    """One row a device that sent entries: budget, entries sent, c and its upper bound."""
    return entries.groupBy("device").agg(F.first("k").alias("k"), F.count(F.lit(1)).alias("k_sent"), F.first("c").alias("c"), F.first("c_bar").alias("c_bar"))


def constants(top: DataFrame) -> DataFrame:
    """The same from the K + 1 best rows, so that devices with a budget of 0 are there too.

    Their constant is the best score of all. With K below 1 there is no entry to bound c by.
    """
    rn = F.row_number().over(W.partitionBy("device").orderBy(*order()))
    one = top.withColumn("rn", rn).groupBy("device").agg(
        F.first("k").alias("k"), F.count(F.lit(1)).alias("n"), F.max(F.when(F.col("rn") == F.col("k") + 1, F.col("score"))).alias("next"), F.max(F.when(F.col("rn") == F.col("k"), F.col("score"))).alias("last")
    )
    full = F.col("n") > F.col("k")
    return one.select("device", "k", F.least("n", "k").alias("k_sent"), F.coalesce("next", F.lit(0.0)).alias("c"), F.when(full, F.coalesce("last", F.lit(float("inf")))).otherwise(0.0).alias("c_bar"))


def rank_all(vectors: DataFrame, seed: int = SEED, salt: str = "score", strategy: str = "auto") -> DataFrame:
    """Incremental mode: every value by priority; c of a prefix is the score after it.

    "window" sorts a device in one task; "range" sorts ranges of (device, score) and adds
    what the ranges before hold of the device, so that a device may span many tasks.
    """
    scored = with_score(vectors, seed, salt)
    if strategy == "auto":
        strategy = "range" if scan_bytes(scored) > SORTED_BYTES else "window"
    by = W.partitionBy("device").orderBy(*order())
    if strategy == "window":
        return scored.withColumn("rank", F.row_number().over(by)).withColumn("next_score", F.lead("score", 1, 0.0).over(by))
    placed = written(scored.repartitionByRange("device", F.col("score").desc(), "key").withColumn("part", F.spark_partition_id()), "ranges")
    ends = placed.groupBy("device", "part").agg(F.count(F.lit(1)).alias("size"), F.max("score").alias("top"))
    parts = W.partitionBy("device").orderBy("part")
    ends = ends.select("device", "part", F.coalesce(F.sum("size").over(parts.rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("before"), F.lead("top", 1, 0.0).over(parts).alias("after"))
    within = W.partitionBy("device", "part").orderBy(*order())
    inner = placed.withColumn("rn", F.row_number().over(within)).withColumn("next", F.lead("score").over(within))
    out = beside(inner, ends, ["device", "part"])
    return out.withColumn("rank", (F.col("before") + F.col("rn")).cast("int")).withColumn("next_score", F.coalesce("next", "after")).drop("part", "rn", "next", "before", "after")


def cut_prefix(ranked: DataFrame, budgets: int | DataFrame) -> DataFrame:
    """The summary of each device's first k entries; stop rules must not look at scores."""
    kept = with_budget(ranked, budgets).where(F.col("rank") <= F.col("k"))
    c = F.min("next_score").over(W.partitionBy("device"))
    return kept.withColumn("c", c).withColumn("est", scaled(F.col("v"), F.col("c")))


def resize(ranked: DataFrame, budgets: int | DataFrame) -> DataFrame:
    """Another size of the same summary: a longer or shorter prefix."""
    return cut_prefix(ranked, budgets)


def budgets_from_bytes(limits: DataFrame, entry_bytes: int = 16, header_bytes: int = 16) -> DataFrame:
    """(device, k) that fit a byte budget (device, bytes)."""
    return limits.select("device", F.greatest(F.lit(0), F.floor((F.col("bytes") - header_bytes) / entry_bytes)).cast("long").alias("k"))


def budgets_from_link(trace: DataFrame, seconds: float, entry_bytes: int = 16) -> DataFrame:
    """(device, k) sent by a deadline over a trace (device, start, end, bytes_per_s)."""
    used = F.greatest(F.lit(0.0), F.least(F.col("end"), F.lit(float(seconds))) - F.col("start"))
    return trace.groupBy("device").agg(F.floor(F.sum(used * F.col("bytes_per_s")) / entry_bytes).cast("long").alias("k"))


def budgets_from_signals(trace: DataFrame, signals: DataFrame, entry_bytes: int = 16) -> DataFrame:
    """(device, k) sent until the centre's stop signal arrives; signals (device, at), at most one a device."""
    used = F.greatest(F.lit(0.0), F.least(F.col("end"), F.col("at").cast("double")) - F.col("start"))
    return trace.join(signals, "device").groupBy("device").agg(F.floor(F.sum(used * F.col("bytes_per_s")) / entry_bytes).cast("long").alias("k"))


def merge_ranked(a: DataFrame, b: DataFrame, k: int) -> DataFrame:
    """The K + 1 best of two partial selections over disjoint keys."""
    return _window(a.union(b.select(a.columns)), k)


def rfs_array(values: Column, uniforms: Column, k: int) -> Column:
    """Dense kernel on one array: estimates, 0 where not kept."""
    score = F.zip_with(values, uniforms, lambda v, u: rank_score(v, u))
    c = F.coalesce(F.get(F.reverse(F.array_sort(score)), F.lit(k)), F.lit(0.0))
    return F.zip_with(values, score, lambda v, s: F.when(s > c, v + ratio(c, v)).otherwise(F.lit(0.0)))
