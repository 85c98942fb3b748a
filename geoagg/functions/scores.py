"""Column expressions of the samplers."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def ratio(a: Column, b: Column) -> Column:
    """a / b, and 0 where b is 0."""
    return F.coalesce(F.try_divide(a, b), F.lit(0.0))


def rank_score(v: Column, u: Column) -> Column:
    """Priority of a value: the larger, the likelier it is among the kept."""
    return (1 / u - 1) * v * v


def inclusion(v: Column, c: Column) -> Column:
    """Probability that gives every non-zero value the variance c."""
    return ratio(v * v, v * v + c)


def scaled(v: Column, c: Column) -> Column:
    """Estimate of a kept value: v divided by its inclusion probability."""
    return v + ratio(c, v)


def outlier_degree(est: Column, bound: Column, raw: Column) -> Column:
    """How far the estimate, shrunk by its variance bound, exceeds what was really received.

    About one over the probability of so large a gap, so 100 means outlier with more
    than 99 %. Negative where signs differ (kept), 0 where nothing was received.
    """
    return ratio(ratio(est * est * est, est * est + bound), raw)


def register_sql(spark: SparkSession) -> None:
    """The same expressions as SQL functions, which Catalyst inlines."""
    for name, args, body in (
        ("u52", "s STRING", f"(CAST(conv(substr(md5(s), 1, 13), 16, 10) AS BIGINT) + 0.5D) / {float(1 << 52)!r}D"),
        ("rank_score", "v DOUBLE, u DOUBLE", "(1D / u - 1D) * v * v"),
        ("evp_p", "v DOUBLE, c DOUBLE", "coalesce(try_divide(v * v, v * v + c), 0D)"),
        ("evp_est", "v DOUBLE, c DOUBLE", "v + coalesce(try_divide(c, v), 0D)"),
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS DOUBLE RETURN {body}")
