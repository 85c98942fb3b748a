"""Federated training of a linear classifier, with every scheme and compression ratio at once.

A run is a scheme at a ratio. Runs have weights of their own but the same participants
and batches, so a round is one plan for all of them: workers compute the gradients of
their batch for every run, each scheme encodes its runs' gradients under "run|worker" as
devices, and one small table of updates reaches the driver. The driver holds the weights
and, for sketched descent, the sketches (both of the model's size); what workers keep
between rounds (the unsent part of top-K) is a written table.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from geoagg.functions.rng import SEED, u52
from geoagg.functions.scores import outlier_degree
from geoagg.operators.baselines import bucket, magnitude_poisson, sign, topk_with_memory
from geoagg.operators.federated import choose_participants
from geoagg.operators.metrics import sketch_width
from geoagg.operators.ranked import headers, ranked_fixed_size
from geoagg.sources.scratch import written
from geoagg.sources.vectors import drop_empty

SCHEMES = ("rfs", "magnitude", "topk", "sketch")


@dataclass(frozen=True)
class Setting:
    """One federated or distributed placement."""

    workers: int
    share: float
    batch: int
    placement: str = "iid"  # iid, non-iid (main label) or natural (column pool)
    rounds: int = 6
    rate: float = 4.0
    cells: int = 256
    classes: int = 4
    ratios: tuple[int, ...] = (5, 20, 100)
    schemes: tuple[str, ...] = SCHEMES
    threshold: float = 100.0
    momentum: float = 0.9
    rows: int = 3
    seed: int = SEED

    def runs(self) -> list[tuple[str, int]]:
        return [("exact", 1), *((s, r) for s in self.schemes for r in self.ratios)]

    def budget(self, ratio: int) -> int:
        return max(1, self.classes * self.cells // ratio)


def draw_batches(samples: DataFrame, setting: Setting, round_: int) -> DataFrame:
    """(device, weight, label, cells, values): `batch` rows of each participant, drawn with replacement by hash.

    samples: pool, label, cells, values. Non-iid workers draw four fifths from their main
    label and the rest from all; natural workers are the pools themselves.
    """
    spark, s = samples.sparkSession, setting
    by_pool = samples.groupBy("pool").agg(F.count(F.lit(1)).alias("size"))
    if s.placement == "natural":
        names = W.orderBy("pool")  # one row a pool
        workers = by_pool.withColumn("device", F.row_number().over(names).cast("long") - 1).select("device", "pool", F.col("size").cast("double").alias("weight"))
        picked = workers.orderBy(u52(s.seed, "pick", round_, F.col("device")), "device").limit(max(1, round(s.workers * s.share)))
    else:
        picked = choose_participants(spark, s.workers, s.share, round_, s.seed).withColumn("weight", F.lit(float(s.batch)))
    draws = picked.crossJoin(F.broadcast(spark.range(s.batch).withColumnRenamed("id", "draw")))
    u = lambda salt: u52(s.seed, salt, F.lit(round_), F.col("device"), F.col("draw"))
    if s.placement != "natural":
        anywhere = F.floor(u("any") * s.classes).cast("long")
        home = F.pmod(F.col("device"), F.lit(s.classes)).cast("long")
        pool = anywhere if s.placement == "iid" else F.when(u("part") < 0.8, home).otherwise(anywhere)
        draws = draws.withColumn("pool", pool)
    drawn = draws.join(F.broadcast(by_pool), "pool").withColumn("place", F.floor(u("row") * F.col("size")).cast("long"))
    numbered = samples.withColumn("place", F.row_number().over(W.partitionBy("pool").orderBy("doc_id")).cast("long") - 1)
    return drawn.join(numbered, ["pool", "place"]).select("device", "weight", "label", "cells", "values")


def _sparse(table: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, cell, value) of lists of cells and values."""
    cells, values = (table.column(c).combine_chunks() for c in ("cells", "values"))
    rows = np.repeat(np.arange(table.num_rows), cells.value_lengths().to_numpy(zero_copy_only=False))
    return rows, cells.flatten().to_numpy(), values.flatten().to_numpy()


def _log_softmax(rows: np.ndarray, cells: np.ndarray, values: np.ndarray, n: int, weights: np.ndarray) -> np.ndarray:
    z = np.stack([np.bincount(rows, values * w[cells], minlength=n) for w in weights], 1)
    z -= z.max(1, keepdims=True)
    return z - np.log(np.exp(z).sum(1, keepdims=True))


def gradients(batches: DataFrame, weights: np.ndarray) -> DataFrame:
    """(device "run|worker", run, worker, weight, key, v): mean softmax gradient of each worker's batch; weights: run x class x cell."""
    shared = batches.sparkSession.sparkContext.broadcast(weights)

    def gradient(table: pa.Table) -> pa.Table:
        rows, cells, values = _sparse(table)
        label, n = table.column("label").to_numpy(), table.num_rows
        runs, classes, m = shared.value.shape
        worker, weight = table.column("device")[0].as_py(), table.column("weight")[0].as_py()
        out: list[tuple] = []
        for run in range(runs):
            p = np.exp(_log_softmax(rows, cells, values, n, shared.value[run]))
            p[np.arange(n), label] -= 1
            g = np.concatenate([np.bincount(cells, values * p[rows, c], minlength=m) for c in range(classes)]) / n
            at = np.flatnonzero(g)
            out.append((np.full(at.size, run), at, g[at]))
        run, key, v = (np.concatenate([o[k] for o in out]) for k in range(3))
        size = run.size
        return pa.table({"run": pa.array(run, pa.int32()), "worker": pa.array([worker] * size, pa.int64()), "weight": pa.array([weight] * size, pa.float64()), "key": pa.array(key, pa.int64()), "v": pa.array(v)})

    one = batches.groupBy("device").applyInArrow(gradient, "run int, worker long, weight double, key long, v double")
    return one.withColumn("device", F.concat_ws("|", "run", "worker"))


def evaluate(test: DataFrame, weights: np.ndarray) -> dict[int, tuple[float, float]]:
    """Mean loss and accuracy of held-out rows by run."""
    shared = test.sparkSession.sparkContext.broadcast(weights)

    def score(batches):  # noqa: ANN001, ANN202
        for batch in batches:
            table = pa.Table.from_batches([batch])
            if not table.num_rows:
                continue
            label, n = table.column("label").to_numpy(), table.num_rows
            for run, w in enumerate(shared.value):
                log = _log_softmax(*_sparse(table), n, w)
                hit = (log.argmax(1) == label).sum()
                yield pa.RecordBatch.from_arrays([pa.array([run], pa.int32()), pa.array([-log[np.arange(n), label].sum()]), pa.array([float(hit)]), pa.array([n], pa.int64())], ["run", "loss", "hit", "n"])

    rows = test.select("label", "cells", "values").mapInArrow(score, "run int, loss double, hit double, n long")
    found = rows.groupBy("run").agg((F.sum("loss") / F.sum("n")).alias("loss"), (F.sum("hit") / F.sum("n")).alias("accuracy")).collect()
    return {r.run: (r.loss, r.accuracy) for r in found}


def weighted_mean(entries: DataFrame, volumes: DataFrame) -> DataFrame:
    """(run, key, est): weighted mean over the participants; volumes: device, run, weight of all of them."""
    total = volumes.groupBy("run").agg(F.sum("weight").alias("all"))
    sums = entries.join(F.broadcast(volumes), "device").groupBy("run", "key").agg(F.sum(F.col("est") * F.col("weight")).alias("s"))
    return sums.join(F.broadcast(total), "run").select("run", "key", (F.col("s") / F.col("all")).alias("est"))


def without_outliers(entries: DataFrame, volumes: DataFrame, threshold: float) -> DataFrame:
    """weighted_mean of ranked entries, with 0 where the variance bound of the run's mean marks an outlier."""
    bound = headers(entries).join(F.broadcast(volumes), "device").groupBy("run").agg(F.sum(F.col("weight") * F.col("weight") * F.col("c_bar")).alias("spread"))
    raw = weighted_mean(entries.withColumn("est", F.col("v")), volumes).withColumnRenamed("est", "raw")
    total = volumes.groupBy("run").agg(F.sum("weight").alias("all"))
    met = weighted_mean(entries, volumes).join(raw, ["run", "key"]).join(F.broadcast(bound), "run").join(F.broadcast(total), "run")
    degree = F.abs(outlier_degree(F.col("est"), F.col("spread") / (F.col("all") * F.col("all")), F.col("raw")))
    return met.select("run", "key", F.when(degree > threshold, 0.0).otherwise(F.col("est")).alias("est"))


@dataclass
class Sketches:
    """The centre of sketched descent: momentum and error are sketches, an update is the top of what they hold."""

    setting: Setting
    ratio: int
    buckets: np.ndarray
    signs: np.ndarray
    speed: np.ndarray = field(init=False)
    error: np.ndarray = field(init=False)

    def __post_init__(self) -> None:
        self.width = sketch_width(self.setting.budget(self.ratio), self.setting.rows)
        self.speed = np.zeros((self.setting.rows, self.width))
        self.error = np.zeros_like(self.speed)

    def step(self, cells: np.ndarray) -> np.ndarray:
        """The update (one number a key) for the mean sketch of a round."""
        at = np.arange(self.setting.rows)[:, None]
        self.speed = self.setting.momentum * self.speed + cells
        # Momentum adds up to 1 / (1 - momentum) steps, which the other schemes do not have.
        self.error += (1 - self.setting.momentum) * self.speed
        est = np.median(self.signs * self.error[at, self.buckets], axis=0)
        # Far fewer than the cells of a row, or what is taken out of shared cells would grow.
        top = np.argsort(-np.abs(est), kind="stable")[: max(1, self.width // 10)]
        update = np.zeros(est.size)
        update[top] = est[top]
        np.add.at(self.error, (np.broadcast_to(at, self.buckets[:, top].shape), self.buckets[:, top]), -self.signs[:, top] * est[top])
        self.speed[np.broadcast_to(at, self.buckets[:, top].shape), self.buckets[:, top]] = 0
        return update


def _sketches(spark: SparkSession, setting: Setting, ratio: int) -> Sketches:
    """Places and signs of all keys, from the expressions that the workers use."""
    width, m = sketch_width(setting.budget(ratio), setting.rows), setting.classes * setting.cells
    keys = spark.range(m).withColumnRenamed("id", "key").withColumn("row", F.explode(F.sequence(F.lit(0), F.lit(setting.rows - 1))))
    found = keys.select("row", "key", bucket(F.col("row"), F.col("key"), width, setting.seed).alias("b"), sign(F.col("row"), F.col("key"), setting.seed).alias("s")).collect()
    buckets, signs = np.zeros((setting.rows, m), np.int64), np.zeros((setting.rows, m))
    for r in found:
        buckets[r.row, r.key], signs[r.row, r.key] = r.b, r.s
    return Sketches(setting, ratio, buckets, signs)


def train(samples: DataFrame, setting: Setting) -> list[tuple[str, int, int, float, float]]:
    """(scheme, ratio, round, loss, accuracy) on the held-out fifth of samples (doc_id, pool, label, cells, values)."""
    s, spark, runs = setting, samples.sparkSession, setting.runs()
    fold = u52(s.seed, "fold", F.col("doc_id"))
    test, own = written(samples.where(fold < 0.2), "test"), written(samples.where(fold >= 0.2), "train")
    weights = np.zeros((len(runs), s.classes, s.cells))
    of = {name: [k for k, (scheme, _) in enumerate(runs) if scheme == name] for name in ("exact", *s.schemes)}
    servers = {k: _sketches(spark, s, runs[k][1]) for k in of.get("sketch", [])}
    budget = spark.createDataFrame([(k, s.budget(r)) for k, (_, r) in enumerate(runs)], "run int, k long")
    width = spark.createDataFrame([(k, x.width) for k, x in servers.items()], "run int, width long")
    residual: DataFrame | None = None
    report = []
    for turn in range(s.rounds):
        g = written(drop_empty(gradients(draw_batches(own, s, turn), weights)), "gradients")
        volumes = written(g.groupBy("device", "run").agg(F.first("weight").alias("weight")), "volumes")
        limits = volumes.join(F.broadcast(budget), "run").select("device", "k")
        part = lambda name: g.where(F.col("run").isin(of[name])).select("device", "key", "v")  # noqa: B023, E731
        parts = [weighted_mean(part("exact").withColumn("est", F.col("v")), volumes)]
        if "rfs" in of:
            entries = ranked_fixed_size(part("rfs"), limits, s.seed, salt=f"round{turn}", strategy="window")
            parts.append(without_outliers(entries, volumes, s.threshold))
        if "magnitude" in of:
            parts.append(weighted_mean(magnitude_poisson(part("magnitude"), limits, s.seed + turn + 1), volumes))
        if "topk" in of:
            mine = part("topk")
            sent, rest = topk_with_memory(mine, mine.limit(0) if residual is None else residual, limits)
            sent = written(sent, "sent")
            parts.append(weighted_mean(sent, volumes))
            # Workers that were not drawn keep what they had.
            residual = written(rest if residual is None else rest.select("device", "key", "v").unionByName(residual.join(volumes.select("device"), "device", "left_anti")), "residual")
        updates = parts[0]
        for more in parts[1:]:
            updates = updates.unionByName(more)
        step = np.zeros((len(runs), s.classes * s.cells))
        for r in updates.collect():  # at most one number a run and weight
            step[r.run, r.key] = r.est
        if servers:
            total = volumes.groupBy("run").agg(F.sum("weight").alias("all"))
            x = g.join(F.broadcast(width), "run").join(F.broadcast(total), "run").withColumn("row", F.explode(F.sequence(F.lit(0), F.lit(s.rows - 1))))
            at = F.pmod(bucket(F.col("row"), F.col("key"), 1 << 52, s.seed), F.col("width"))
            value = sign(F.col("row"), F.col("key"), s.seed) * F.col("v") * F.col("weight") / F.col("all")
            cells = {k: np.zeros_like(server.speed) for k, server in servers.items()}
            for r in x.groupBy("run", "row", at.alias("b")).agg(F.sum(value).alias("cell")).collect():
                cells[r.run][r.row, r.b] = r.cell
            for k, server in servers.items():
                step[k] = server.step(cells[k])
        weights = weights - s.rate * step.reshape(weights.shape)
        scores = evaluate(test, weights)
        report += [(scheme, ratio, turn, *scores.get(k, (0.0, 0.0))) for k, (scheme, ratio) in enumerate(runs)]
    return report


def lost(report: DataFrame) -> DataFrame:
    """(scheme, accuracy_lost, loss_added) against exact rounds, at the last round and averaged over the ratios."""
    last = report.where(F.col("round") == report.agg(F.max("round")).first()[0])
    ideal = last.where("scheme = 'exact'").select(F.col("accuracy").alias("best"), F.col("loss").alias("least"))
    met = last.where("scheme <> 'exact'").crossJoin(F.broadcast(ideal))
    return met.groupBy("scheme").agg(F.avg(F.col("best") - F.col("accuracy")).alias("accuracy_lost"), F.avg(F.col("loss") - F.col("least")).alias("loss_added"))
