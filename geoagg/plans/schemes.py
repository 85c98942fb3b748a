"""Registry of encoders, so that every experiment is a loop over names."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from geoagg.functions.rng import SEED
from geoagg.operators import baselines, central, metrics, poisson, ranked

Encoder = Callable[[DataFrame, int], DataFrame]

#: (vectors, k) -> entries with device, key, v, est.
SCHEMES: dict[str, Encoder] = {
    "rfs": lambda v, k: ranked.ranked_fixed_size(v, k),
    "evp": lambda v, k: poisson.equal_variance_poisson(v, k),
    "topk": baselines.topk_encode,
    "iceberg": lambda v, k: baselines.iceberg_encode(v, k),
    "iceberg_calibrated": lambda v, k: baselines.iceberg_encode(v, k, calibrate=True),
    "magnitude": lambda v, k: baselines.magnitude_poisson(v, k),
    "uniform": lambda v, k: baselines.uniform_encode(v, k),
    "exact": lambda v, k: v.withColumn("est", F.col("v")),  # noqa: ARG005
}


@dataclass(frozen=True)
class Frame:
    """What devices send: entries (device, key, v, est) and one header a device (k, k_sent, c_bar)."""

    entries: DataFrame
    headers: DataFrame


@dataclass(frozen=True)
class Scheme:
    """Device side and centre side of a method; c_bar is null where there is no variance bound."""

    name: str
    bounded: bool = False

    def encode(self, vectors: DataFrame, k: int) -> Frame:
        if self.name == "rfs":
            top = ranked.best(ranked.with_score(vectors), k)
            return Frame(ranked.finish(top), ranked.constants(top))
        if self.name == "evp":
            constants = poisson.solve_c(vectors, k)
            entries = poisson.sample_with(vectors, constants)
            return Frame(entries, poisson.constant_headers(constants, entries))
        entries = SCHEMES[self.name](vectors, k)
        sent = entries.groupBy("device").agg(F.count(F.lit(1)).alias("k_sent"))
        bound = F.lit(0.0 if self.name == "exact" else None).cast("double")
        names = vectors.select("device").distinct().join(sent, "device", "left")
        return Frame(entries, names.select("device", F.lit(k).cast("long").alias("k"), F.coalesce("k_sent", F.lit(0)).alias("k_sent"), bound.alias("c_bar")))

    def decode(self, frame: Frame, weights: DataFrame | None = None) -> DataFrame:
        """(key, est, raw_sum, n_contrib, var_bound) at the centre."""
        return central.combine(frame.entries, frame.headers, weights=weights)


FRAMES = {name: Scheme(name, bounded=name in ("rfs", "evp", "exact")) for name in SCHEMES}


def estimates(scheme: str, vectors: DataFrame, k: int, keys: DataFrame | None = None, threshold: float = central.THRESHOLD) -> DataFrame:
    """(key, est) of a scheme by name; "rfs_os" suppresses outliers, the sketches need keys."""
    if scheme == "rfs_os":
        entries = SCHEMES["rfs"](vectors, k)
        return central.suppress_outliers(central.combine(entries, ranked.headers(entries)), threshold).select("key", F.col("est_clean").alias("est"))
    if scheme in ("count_sketch", "count_min"):
        devices = 1  # cells add up over devices, so one width serves all
        width = metrics.sketch_width(k * devices)
        keys = vectors.select("key").distinct() if keys is None else keys
        if scheme == "count_sketch":
            return baselines.count_sketch_estimate(baselines.count_sketch_encode(vectors, width), keys, width)
        return baselines.count_min_estimate(baselines.count_min_encode(vectors, width), keys, width)
    return SCHEMES[scheme](vectors, k).groupBy("key").agg(F.sum("est").alias("est"))


@dataclass
class Engine:
    """The whole flow in one chain; every step returns DataFrames and nothing is collected."""

    vectors: DataFrame
    k: int
    seed: int = SEED
    scheme: str = "rfs"

    def encode(self) -> DataFrame:
        if self.scheme == "rfs":
            return ranked.ranked_fixed_size(self.vectors, self.k, self.seed)
        if self.scheme == "evp":
            return poisson.equal_variance_poisson(self.vectors, self.k, self.seed)
        return SCHEMES[self.scheme](self.vectors, self.k)

    def combine(self) -> DataFrame:
        entries = self.encode()
        if "c_bar" in entries.columns:
            return central.combine(entries, ranked.headers(entries))
        return entries.groupBy("key").agg(F.sum("est").alias("est"))

    def suppress(self, threshold: float = central.THRESHOLD) -> DataFrame:
        return central.suppress_outliers(self.combine(), threshold)

    def topk(self, k: int) -> DataFrame:
        return central.state_topk(self.combine(), k)

    def evaluate(self) -> DataFrame:
        return metrics.rmse_mae(central.exact_aggregate(self.vectors), self.combine())
