"""Choice of physical strategies, and what a plan shows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Rows of a side (one a device, some dozen bytes each) up to which it is broadcast.
BROADCAST_ROWS = 200_000
#: Beyond this many ranks (Spark's own bound of the limit) a histogram of scores is cheaper than sorting every task's rows.
RANKED_MOST = 1_000
#: Beyond this size of the scanned tables two linear passes beat one sort.
SORTED_BYTES = 256 << 20
#: Up to this size a device's values are solved as one array.
ARRAY_BYTES = 1 << 20


def scan_bytes(df: DataFrame) -> int:
    """Bytes that the leaves of a plan hold, from the optimizer's own statistics."""
    leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves().iterator()
    total = 0
    while leaves.hasNext():
        total += int(str(leaves.next().stats().sizeInBytes()))
    return total


def rank_strategy(scored: DataFrame, budgets: int | DataFrame) -> str:
    """Sorting every task's rows for the group limit pays only for small inputs and budgets."""
    if isinstance(budgets, int) and budgets > RANKED_MOST:
        return "threshold"
    return "threshold" if scan_bytes(scored) > SORTED_BYTES else "window"


def few_rows(side: DataFrame, most: int = BROADCAST_ROWS) -> DataFrame | None:
    """The side as a small local table if it has at most so many rows, else None.

    The check is a run of the side that brings at most one row more to the driver.
    """
    rows = side.limit(most + 1).collect()
    return side.sparkSession.createDataFrame(rows, side.schema) if len(rows) <= most else None


def beside(rows: DataFrame, side: DataFrame, on: str | list[str] = "device", how: str = "inner") -> DataFrame:
    """rows joined with a table of one row a device (or key of `on`): broadcast if it is small, else by a shuffle."""
    small = few_rows(side)
    return rows.join(side, on, how) if small is None else rows.join(F.broadcast(small), on, how)


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
