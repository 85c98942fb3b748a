"""Random numbers as hashes of identity: the same on every retry, engine and partitioning.

rand() depends on how rows are dealt to tasks and would draw a new sample when a task is
run again. Uniforms come from md5 (other SQL engines give the same number) or, faster
and for Spark alone, from xxhash64. Salts keep the streams independent: "place" for the
device of a row, "score" (with the tree level) for samplers, "bkt" and "sgn" for
sketches, "part", "pick" and "batch" for federated rounds.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SEED = 7
TWO52 = float(1 << 52)


def text(*parts) -> Column:  # noqa: ANN002
    return F.concat_ws("|", *[p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts])


def h52(*parts) -> Column:  # noqa: ANN002
    """52-bit whole number of the parts."""
    return F.conv(F.substring(F.md5(text(*parts).cast("binary")), 1, 13), 16, 10).cast("long")


def u52(*parts) -> Column:  # noqa: ANN002
    """Uniform in (0, 1), never 0 or 1."""
    return (h52(*parts) + F.lit(0.5)) / F.lit(TWO52)


def fast(*parts) -> Column:  # noqa: ANN002
    """As u52 from xxhash64: about five times cheaper, for production."""
    return (F.shiftrightunsigned(F.xxhash64(*[p if isinstance(p, Column) else F.lit(p) for p in parts]), 12) + F.lit(0.5)) / F.lit(TWO52)


UNIFORMS = {"md5": u52, "xxhash": fast}
