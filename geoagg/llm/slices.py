"""Questions of stored document slices to owners of key ranges, and their answers.

Texts are stored once as slices (runs of rows, about a megabyte each) in a table bucketed
by slice number. In a round every slice sends sorted keys to the owners of their ranges,
one packed row an owner; the owner sees the keys of all slices and answers in the order
of the keys, so an answer needs neither keys nor places, often one bit a key. Answers
join the slices bucket by bucket: the texts themselves are never shuffled, and rows are
told apart by their place in a slice, whatever their ids.

An owner gets a key once a slice at most (twice where the slice has it more than once),
so a content that a third of all documents share weighs as much as the slices are many.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from geoagg.llm.common import Scratch, id_text, runs
from geoagg.llm.text import U, row_slices

#: Bytes of text in one slice (one document at least).
SLICE = 1 << 20
RANGES_PER_PARTITION = 2
#: Bytes that a task holds of the table of slices before it writes them.
ROW_GROUP = 16 << 20
_SLICES = "slice long, ids array<long>, offsets binary, data binary"
_CODEC = pa.Codec("zstd", 1)


@dataclass
class Slice:
    ids: pa.Array
    data: np.ndarray
    offsets: np.ndarray
    #: Answers by round, then by range.
    answers: dict[int, dict[int, bytes]]


def packed(*columns: np.ndarray) -> bytes:
    """Arrays as one compressed value; bytes of equal weight stand together."""
    raw = b"".join(np.ascontiguousarray(np.ascontiguousarray(c).view(np.uint8).reshape(c.size, c.itemsize).T).tobytes() for c in columns)
    return len(raw).to_bytes(8, "little") + _CODEC.compress(raw, asbytes=True)


def unpacked(value: bytes, *kinds: type) -> list[np.ndarray]:
    """The arrays again; all have the same length."""
    raw = np.frombuffer(_CODEC.decompress(value[8:], int.from_bytes(value[:8], "little"), asbytes=True), np.uint8)
    widths = [np.dtype(k).itemsize for k in kinds]
    n, at, out = raw.size // sum(widths), 0, []
    for kind, width in zip(kinds, widths, strict=True):
        out.append(np.ascontiguousarray(raw[at : at + n * width].reshape(width, n).T).view(kind).reshape(-1))
        at += n * width
    return out


def ranges_of(keys: np.ndarray, ranges: int) -> np.ndarray:
    """Owner of each key: the key space cut into equal ranges, in order."""
    return ((keys >> U(32)) * U(ranges) >> U(32)).astype(np.int32)


def by_range(keys: np.ndarray, ranges: int) -> list[tuple[int, int, int]]:
    """(range, first, end) of sorted keys."""
    own = ranges_of(keys, ranges)
    cuts = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1], [True]])) if own.size else np.zeros(0, np.int64)
    return [(int(own[a]), int(a), int(b)) for a, b in zip(cuts, cuts[1:], strict=False)]


class Question:
    """What the slices ask in the rounds, what owners answer, and what becomes of a slice."""

    #: Schema of result().
    result_schema = ""

    def ask(self, turn: int, part: Slice, ranges: int) -> Iterator[tuple[int, bytes]]:
        """(range, keys) that the slice sends."""
        raise NotImplementedError

    def answer(self, turn: int, keys: list[bytes]) -> list[bytes | None]:
        """The answer to each slice's keys in one range; None if there is nothing to say."""
        raise NotImplementedError

    def result(self, part: Slice, ranges: int) -> pa.RecordBatch:
        raise NotImplementedError


def _cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for row, data, offsets in row_slices(batch, SLICE):
            ids = pa.ListArray.from_arrays(pa.array([0, offsets.size - 1], pa.int32()), batch.column(0).slice(row, offsets.size - 1))
            yield pa.RecordBatch.from_arrays([pa.array([0]), ids, pa.array([offsets.astype(np.int64).tobytes()], pa.binary()), pa.array([data.tobytes()], pa.binary())], ["slice", "ids", "offsets", "data"])


def _read(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, Slice]]:
    for batch in batches:
        for k in range(batch.num_rows):
            answers: dict[int, dict[int, bytes]] = {}
            for a in batch.column(4)[k].as_py() or []:
                answers.setdefault(a["turn"], {})[a["range"]] = a["said"]
            offsets, data = (np.frombuffer(batch.column(c)[k].as_buffer(), t) for c, t in ((2, np.int64), (3, np.uint8)))
            yield batch.column(0)[k].as_py(), Slice(batch.column(1)[k].values, data, offsets, answers)


def _asks(question: Question, turn: int, ranges: int):  # noqa: ANN202
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for number, part in _read(batches):
            rows = list(question.ask(turn, part, ranges))
            yield pa.RecordBatch.from_arrays([pa.array([r for r, _ in rows], pa.int32()), pa.array([number] * len(rows), pa.int64()), pa.array([k for _, k in rows], pa.binary())], ["range", "slice", "keys"])

    return run


def _answers(question: Question, turn: int):  # noqa: ANN202
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in runs(batches, "range"):
            said = question.answer(turn, group.column("keys").to_pylist())
            own = [(s, r, a) for s, r, a in zip(group.column("slice").to_pylist(), group.column("range").to_pylist(), said, strict=True) if a is not None]
            if own:
                yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in own], pa.int64()), pa.array([turn] * len(own), pa.int32()), pa.array([x[1] for x in own], pa.int32()), pa.array([x[2] for x in own], pa.binary())], ["slice", "turn", "range", "said"])

    return run


def _results(question: Question, ranges: int):  # noqa: ANN202
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, part in _read(batches):
            yield question.result(part, ranges)

    return run


def stored(docs: DataFrame, scratch: Scratch, parts: int) -> DataFrame:
    """The slices as a bucketed table in the scratch folder; no name of it stays in the catalog."""
    spark, name = docs.sparkSession, f"geoagg_{uuid.uuid4().hex}"
    rows = docs.mapInArrow(_cut, _SLICES).withColumn("slice", F.monotonically_increasing_id())
    rows.write.format("parquet").option("compression", "zstd").option("parquet.block.size", ROW_GROUP).option("path", f"{scratch.base}/slices").bucketBy(parts, "slice").saveAsTable(name)
    out = spark.table(name)
    out.schema  # noqa: B018 - resolved while the name is known
    spark.sql(f"DROP TABLE {name}")
    return out


def run_rounds(docs: DataFrame, question: Question, turns: int, scratch: Scratch, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The question's result for every slice after so many rounds, or as soon as no owner has anything to say."""
    spark = docs.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    ranges = parts * RANGES_PER_PARTITION
    slices = stored(id_text(docs, key, text), scratch, parts)
    said: DataFrame | None = None

    def informed() -> DataFrame:
        if said is None:
            return slices.withColumn("answers", F.lit(None).cast("array<struct<turn:int,range:int,said:binary>>"))
        own = said.groupBy("slice").agg(F.collect_list(F.struct("turn", "range", "said")).alias("answers"))
        return slices.join(own.hint("shuffle_hash"), "slice", "left").select("slice", "ids", "offsets", "data", "answers")

    for turn in range(turns):
        asked = informed().mapInArrow(_asks(question, turn, ranges), "range int, slice long, keys binary")
        met = asked.repartition(parts, "range").sortWithinPartitions("range", "slice")
        new = scratch.keep(met.mapInArrow(_answers(question, turn), "slice long, turn int, range int, said binary"), f"round-{turn}")
        scratch.release()
        if new.isEmpty():
            break
        said = new if said is None else said.union(new)
    return informed().mapInArrow(_results(question, ranges), question.result_schema)
