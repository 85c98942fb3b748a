"""Kernels that are no column expressions: a vectorised array function and a table function."""

from __future__ import annotations

import hashlib
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def rfs_array_fast(k: int) -> Callable:
    """(values, uniforms) -> estimates, 0 where not kept: partial selection instead of a sort of the array."""

    @F.pandas_udf("array<double>")
    def kernel(values: pd.Series, uniforms: pd.Series) -> pd.Series:
        out = []
        for v, u in zip(values, uniforms, strict=True):
            v, u = np.asarray(v, float), np.asarray(u, float)  # noqa: PLW2901
            score = (1 / u - 1) * v * v
            c = np.partition(score, -k - 1)[-k - 1] if score.size > k else 0.0
            out.append(np.where(score > c, v + np.divide(c, v, out=np.zeros_like(v), where=v != 0), 0.0))
        return pd.Series(out)

    return kernel


def hash52(*parts: object) -> int:
    """As rng.h52, outside of Spark."""
    return int(hashlib.md5("|".join(map(str, parts)).encode()).hexdigest()[:13], 16)


def register_sketch_cells(spark: SparkSession, name: str = "geoagg_sketch_cells") -> None:
    """Table function (key, v, rows, width, seed) -> (row, bucket, cell); expressions are faster, this one serves plain SQL."""

    @F.udtf(returnType="row int, bucket bigint, cell double")
    class SketchCells:
        def eval(self, key: str, v: float, rows: int, width: int, seed: int):  # noqa: ANN202
            for row in range(rows):
                flip = (hash52(seed, "sgn", row, key) + 0.5) / float(1 << 52) >= 0.5
                yield row, hash52(seed, "bkt", row, key) % width, -v if flip else v

    spark.udtf.register(name, SketchCells)
