"""Streaming mode: K is known and values arrive one by one.

Two stages. Windowed sums per (window, device, key) in append mode make each value final
before it is scored; then every (window, device) keeps the K + 1 best priorities seen so
far, which is all the state there is. The second stage is either a stateful operator with
an event-time timer, or a merge of partial selections in foreachBatch: selections over
disjoint keys can be merged, so a batch contributes at most K + 1 rows a device.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from geoagg.functions.rng import SEED
from geoagg.operators.ranked import finish, order, with_score


def windowed_vectors(stream: DataFrame, device: Column, key: Column, measure: Column, length: str = "1 day", slide: str | None = None, watermark: str = "1 hour", ts: str = "ts") -> DataFrame:
    """(window start, device, key, v) of closed windows; works on batch tables as well."""
    rows = stream.withColumn("at", F.col(ts).cast("timestamp"))
    if stream.isStreaming:
        rows = rows.withWatermark("at", watermark)
    window = F.window("at", length, slide) if slide else F.window("at", length)
    sums = rows.groupBy(window.alias("w"), device.alias("device"), key.alias("key")).agg(F.sum(measure).alias("v"))
    return sums.select(F.col("w.start").alias("start"), "device", "key", "v")


def sessions(stream: DataFrame, gap: str = "30 minutes", ts: str = "ts") -> DataFrame:
    """(user_id, start, n, total) of sessions by user."""
    rows = stream.withColumn("at", F.col(ts).cast("timestamp"))
    if stream.isStreaming:
        rows = rows.withWatermark("at", "1 hour")
    s = rows.groupBy(F.session_window("at", gap).alias("s"), "user_id").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))
    return s.select("user_id", F.col("s.start").alias("start"), "n", "total")


def select_windows(vectors: DataFrame, k: int, seed: int = SEED) -> DataFrame:
    """Entries of every (window, device): the batch form of the second stage."""
    both = vectors.withColumn("device", F.concat_ws("|", F.col("start").cast("long"), "device"))
    scored = with_score(both, seed)
    rn = F.row_number().over(W.partitionBy("device").orderBy(*order()))
    top = scored.withColumn("rn", rn).where(F.col("rn") <= k + 1).drop("rn").withColumn("k", F.lit(k).cast("long"))
    out = finish(top)
    return out.select("start", F.split("device", r"\|", 2)[1].alias("device"), "key", "v", "c", "c_bar", "est")


def merge_windows(state: DataFrame, batch: DataFrame, k: int, seed: int = SEED) -> DataFrame:
    """The K + 1 best of what is held and a batch of final values, by (start, device)."""
    scored = with_score(batch.withColumn("device", F.concat_ws("|", F.col("start").cast("long"), "device")), seed).select("start", "device", "key", "v", "score")
    rn = F.row_number().over(W.partitionBy("device").orderBy(*order()))
    return state.select("start", "device", "key", "v", "score").union(scored).withColumn("rn", rn).where(F.col("rn") <= k + 1).drop("rn")


def finish_windows(state: DataFrame, k: int) -> DataFrame:
    out = finish(state.withColumn("k", F.lit(k).cast("long")))
    return out.select("start", F.split("device", r"\|", 2)[1].alias("device"), "key", "v", "c", "c_bar", "est")


def run_to_table(stream: DataFrame, path: str, checkpoint: str) -> DataFrame:
    """Runs a stream over all that is there now and reads what it has appended."""
    q = stream.writeStream.format("parquet").outputMode("append").option("checkpointLocation", checkpoint).option("path", path).trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(path)


def ranked_fixed_size_stream(vectors: DataFrame, k: int, seed: int = SEED) -> DataFrame:
    """Stateful second stage over a stream of final values (start, device, key, v).

    State is a list of at most K + 1 values a (window, device); a summary is emitted when
    the event-time timer of its window fires. Needs the RocksDB state store.
    """
    from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

    class Best(StatefulProcessor):
        def init(self, handle: StatefulProcessorHandle) -> None:
            self.handle = handle
            self.best = handle.getListState("best", "score double, key string, v double")

        def handleInputRows(self, key, rows, timerValues) -> Iterator:  # noqa: ANN001, ARG002, N802, N803
            held = [tuple(x) for x in self.best.get()] if self.best.exists() else []
            end = None
            for pdf in rows:
                held += list(zip(pdf.score.tolist(), pdf.key.tolist(), pdf.v.tolist(), strict=True))
                end = int(pdf.start.max().timestamp() * 1000)
            held.sort(key=lambda x: (-x[0], x[1]))
            self.best.put(held[: k + 1])
            if end is not None:
                self.handle.registerTimer(end)
            return iter(())

        def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator:  # noqa: ANN001, ARG002, N802, N803
            import pandas as pd

            held = [tuple(x) for x in self.best.get()]
            c = held[k][0] if len(held) > k else 0.0
            rows = held[:k]
            self.best.clear()
            if rows:
                yield pd.DataFrame({"start": [key[0]] * len(rows), "device": [key[1]] * len(rows), "key": [r[1] for r in rows], "v": [r[2] for r in rows], "c": [c] * len(rows), "est": [r[2] + c / r[2] for r in rows]})

        def close(self) -> None:
            pass

    both = vectors.withColumn("name", F.col("device")).withColumn("device", F.concat_ws("|", F.col("start").cast("long"), "device"))
    scored = with_score(both, seed).withColumn("key", F.col("key").cast("string"))
    grouped = scored.select("start", F.col("name").alias("device"), "key", "v", "score").groupBy("start", "device")
    return grouped.transformWithStateInPandas(Best(), "start timestamp, device string, key string, v double, c double, est double", "Append", "EventTime", eventTimeColumnName="start")
