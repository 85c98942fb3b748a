"""Aggregation over a tree of devices: every level sums its children and samples again.

Randomness is fresh at each level (the level is part of the salt), which keeps nested
estimates unbiased, and the variance bound of a node is its own plus its children's.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from geoagg.functions.rng import SEED, u52
from geoagg.functions.scores import rank_score, ratio, scaled
from geoagg.operators.baselines import iceberg_probability, topk_encode
from geoagg.operators.poisson import poisson_sample
from geoagg.operators.ranked import headers, order, ranked_fixed_size
from geoagg.sources.scratch import written
from geoagg.sources.vectors import drop_empty


def tree_step(vectors: DataFrame, bounds: DataFrame | None, budget: int | DataFrame, level: int, seed: int = SEED) -> tuple[DataFrame, DataFrame]:
    """Entries of the devices of one level, and their headers with the carried bound."""
    entries = ranked_fixed_size(vectors, budget, seed, salt=f"score{level}")
    heads = headers(entries)
    if bounds is None:
        return entries, heads.withColumn("bound", F.col("c_bar"))
    return entries, heads.join(bounds, "device", "left").withColumn("bound", F.col("c_bar") + F.coalesce("carried", F.lit(0.0))).drop("carried")


def lift(entries: DataFrame, heads: DataFrame, parent: Column) -> tuple[DataFrame, DataFrame]:
    """Vectors of the parents and the bounds carried up to them; parent: expression on device."""
    vectors = entries.groupBy(parent.alias("device"), "key").agg(F.sum("est").alias("v"))
    return vectors, heads.groupBy(parent.alias("device")).agg(F.sum("bound").alias("carried"))


def tree_aggregate(vectors: DataFrame, parents: list[Column], budgets: list[int], seed: int = SEED) -> tuple[DataFrame, DataFrame]:
    """(key, est, raw_sum, n_contrib, var_bound) at the root, and the headers of the top level.

    parents: for each level but the root, the device of the next level; the last is ignored
    by the root, which sums what its children sent. No action runs in the loop over levels.
    """
    bounds = None
    for level, budget in enumerate(budgets):
        entries, heads = tree_step(vectors, bounds, budget, level, seed)
        if level < len(budgets) - 1:
            vectors, bounds = lift(entries, heads, parents[level])
    total = heads.agg(F.sum("bound").alias("var_bound"))
    sums = entries.groupBy("key").agg(F.sum("est").alias("est"), F.sum("v").alias("raw_sum"), F.count(F.lit(1)).alias("n_contrib"))
    return sums.crossJoin(F.broadcast(total)), heads


#: Values that a task looks at together.
HELD_VALUES = 1_000_000


def _sendable(k: int, held_values: int) -> Callable:
    """Of (device, key, v, u), what a scheme may send: what it would send of the values held; with them their totals by device.

    The best of all values are among the best of some, and a rate only falls as a total grows.
    """

    def chosen(held: list) -> Iterator:
        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc

        t = pa.Table.from_batches(held)
        device, key = (t.column(c).combine_chunks().dictionary_encode() for c in ("device", "key"))
        own, v, u = device.indices.to_numpy(), t.column("v").to_numpy(), t.column("u").to_numpy()
        rank = np.empty(len(key.dictionary), np.int64)
        rank[pc.sort_indices(key.dictionary).to_numpy()] = np.arange(rank.size)
        size, code = np.abs(v), rank[key.indices.to_numpy()]
        total = np.bincount(own, size, len(device.dictionary))
        keep = u < k / total[own] * size * (1 + 1e-9)
        ends = np.cumsum(np.bincount(own, minlength=total.size))
        for measure, most in (((1 / u - 1) * v * v, k + 1), (size, k)):
            best = np.lexsort((code, -measure, own))
            keep[best[np.arange(own.size) - np.concatenate([[0], ends[:-1]])[own[best]] < most]] = True
        kept = t.filter(pa.array(keep))
        yield from kept.append_column("total", pa.nulls(kept.num_rows, pa.float64())).to_batches()
        none = [pa.nulls(total.size, t.schema.field(c).type) for c in ("key", "v", "u")]
        yield pa.RecordBatch.from_arrays([device.dictionary, *none, pa.array(total)], ["device", "key", "v", "u", "total"])

    def run(batches: Iterator) -> Iterator:
        held, size = [], 0
        for batch in batches:
            held.append(batch)
            size += batch.num_rows
            if size >= held_values:
                yield from chosen(held)
                held, size = [], 0
        if size:
            yield from chosen(held)

    return run


def leaf_entries(vectors: DataFrame, k: int, seed: int = SEED, held_values: int = HELD_VALUES) -> DataFrame:
    """(device, key, rfs, topk, iceberg): what each scheme sends of a value, null if it sends nothing.

    One pass settles all schemes: a value is hashed once, and only what a scheme may send is sorted.
    """
    rows = drop_empty(vectors).select("device", "key", "v", u52(seed, "score0", F.col("device"), F.col("key")).alias("u"))
    fields = {f.name: f.dataType.simpleString() for f in rows.schema}
    rows = rows.mapInArrow(_sendable(k, held_values), ", ".join(f"{name} {kind}" for name, kind in fields.items()) + ", total double")
    whole = W.partitionBy("device")
    p = F.least(F.lit(1.0), k / F.col("total") * F.abs("v"))
    rows = rows.withColumn("score", rank_score(F.col("v"), F.col("u"))).withColumn("total", F.sum("total").over(whole))
    rows = rows.withColumn("rv", F.row_number().over(whole.orderBy(F.abs("v").desc(), "key"))).withColumn("rn", F.row_number().over(whole.orderBy(*order())))
    rows = rows.withColumn("c", F.coalesce(F.max(F.when(F.col("rn") == k + 1, F.col("score"))).over(whole), F.lit(0.0)))
    sent = {"rfs": F.when(F.col("rn") <= k, scaled(F.col("v"), F.col("c"))), "topk": F.when(F.col("rv") <= k, F.col("v")), "iceberg": F.when(F.col("u") < p, ratio(F.col("v"), p))}
    return rows.select("device", "key", *(e.alias(name) for name, e in sent.items())).where(F.coalesce(*sent).isNotNull())


def tree_encode(vectors: DataFrame, parent: Column, leaf_k: int, parent_k: int, seed: int = SEED) -> DataFrame:
    """(scheme, key, est) at the root of the same two-level tree for every scheme of TREE_ENCODERS.

    Schemes that draw do so anew at every level, as numbers of devices come again.
    """
    sent = written(leaf_entries(vectors, leaf_k, seed), "leaves")
    out = None
    for name, encode in TREE_ENCODERS.items():
        lifted = sent.where(F.col(name).isNotNull()).groupBy(parent.alias("device"), "key").agg(F.sum(name).alias("v"))
        one = encode(lifted, parent_k, seed).groupBy("key").agg(F.sum("est").alias("est")).select(F.lit(name).alias("scheme"), "key", "est")
        out = one if out is None else out.unionByName(one)
    return out


#: Encoders of the parents by name, for tree_encode.
TREE_ENCODERS = {
    "rfs": lambda v, k, seed: ranked_fixed_size(v, k, seed, salt="score1"),
    "topk": lambda v, k, seed: topk_encode(v, k),  # noqa: ARG005
    "iceberg": lambda v, k, seed: poisson_sample(iceberg_probability(v, k), seed, salt="score1"),
}
