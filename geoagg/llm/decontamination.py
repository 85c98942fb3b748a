"""Benchmark decontamination by a stored, distributed positional inverted index.

The index is partitioned by document: every shard (a run of training documents) is a row
of a shared table that holds its terms, sorted, each with the sorted list of positions,
and where its documents begin. It is written once (`build_index`) and can be searched by
any number of test sets. For each test window a shard takes the term with the shortest
list, shifts its positions back by the term's offset, and intersects the shifted list
with those of the other terms, rarest first; a window with a term that the shard does
not have costs nothing more. With slop 0 the matches are exact phrases; with more, each
term may stand that many places off (proximity). The texts are not read again.

The test side is cut into blocks of bounded size. One block is broadcast at a time and
released when the index has been searched for it; hits of several blocks are joined by
shard.

Defined results: null, empty and separator-only texts have no words and no hits; an
item without words matches nothing; an item shorter than the window is one window; an item
without id is named null;
repeated rows are judged each on its own, whatever their ids; empty tables give empty or
clean results; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from geoagg.llm.common import Scratch, id_text, table
from geoagg.llm.slices import packed, unpacked
from geoagg.llm.text import LOWER, NOT_ALNUM, U, row_slices, signed, word_hashes

#: Bytes of test text in one broadcast block.
BLOCK_BYTES = 16 << 20
#: Bytes of training text in one shard (one document at least).
SHARD_BYTES = 1 << 20
#: Places of rarest terms that are followed up at once.
CANDIDATES = 1_000_000
_INDEX = "shard long, ids array<long>, before binary, terms binary, positions binary"


def _index(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One row a shard; the shard's number is set when it is written."""
    for batch in batches:
        for row, data, offsets in row_slices(batch, SHARD_BYTES):
            hashes, before = word_hashes(LOWER[data], offsets, NOT_ALNUM)
            order = np.argsort(hashes, kind="stable")
            own = hashes[order]
            at = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1]])) if own.size else np.zeros(0, np.int64)
            counts = np.diff(np.append(at, own.size))
            values = [packed(before.astype(np.int64)), packed(own[at], counts.astype(np.int32)), packed(order.astype(np.int32))]
            ids = pa.ListArray.from_arrays(pa.array([0, offsets.size - 1], pa.int32()), batch.column(0).slice(row, offsets.size - 1))
            yield pa.RecordBatch.from_arrays([pa.array([0]), ids, *(pa.array([x], pa.binary()) for x in values)], ["shard", "ids", "before", "terms", "positions"])


def build_index(docs: DataFrame, scratch: Scratch, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The stored index: one row a shard."""
    shards = id_text(docs, key, text).mapInArrow(_index, _INDEX)
    return scratch.keep(shards.withColumn("shard", F.monotonically_increasing_id()), "index")


def postings(index: DataFrame) -> DataFrame:
    """(term, shard, positions) of a stored index, one row a term and shard; positions count from the shard's first word."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for shard, terms, positions in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                own, counts = unpacked(terms, U, np.int32)
                edge = np.concatenate([[0], np.cumsum(counts)]).astype(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(edge), pa.array(unpacked(positions, np.int32)[0]))
                yield pa.RecordBatch.from_arrays([pa.array(signed(own)), pa.array(np.full(own.size, shard)), lists], ["term", "shard", "positions"])

    return index.select("shard", "terms", "positions").mapInArrow(run, "term long, shard long, positions array<int>")


class TestSide:
    """Vocabulary and windows of a block of test items."""

    def __init__(self, items: list[tuple[int | None, bytes]], width: int):
        self.names = ["null" if own is None else str(own) for own, _ in items]
        text = np.frombuffer(b"".join(t for _, t in items), np.uint8)
        offsets = np.concatenate([[0], np.cumsum([len(t) for _, t in items])]).astype(np.int64)
        hashes, before = word_hashes(LOWER[text], offsets, NOT_ALNUM)
        self.vocabulary, terms = np.unique(hashes, return_inverse=True)
        rows, sizes, owners = [], [], []
        for k in range(len(items)):
            low, high = before[k], before[k + 1]
            n = min(width, high - low)
            if n:
                grid = terms[low + np.arange(high - low - n + 1)[:, None] + np.arange(n)]
                grid = np.unique(grid, axis=0)
                rows.append(np.pad(grid, ((0, 0), (0, width - n)), constant_values=-1))
                sizes.append(np.full(len(grid), n))
                owners.append(np.full(len(grid), k))
        self.windows = np.concatenate(rows) if rows else np.zeros((0, width), np.int64)
        self.sizes = np.concatenate(sizes) if sizes else np.zeros(0, np.int64)
        self.owners = np.concatenate(owners) if owners else np.zeros(0, np.int64)


class Shard:
    """Positional inverted index of one slice of documents."""

    def __init__(self, before: np.ndarray, terms: np.ndarray, counts: np.ndarray, positions: np.ndarray, vocabulary: np.ndarray):
        """Lists of the test side's vocabulary, in its order."""
        spot = np.minimum(np.searchsorted(terms, vocabulary), max(0, terms.size - 1))
        known = np.flatnonzero(terms[spot] == vocabulary) if terms.size else np.zeros(0, np.int64)
        edge = np.concatenate([[0], np.cumsum(counts)])
        own = spot[known]
        self.counts = np.zeros(vocabulary.size, np.int64)
        self.counts[known] = counts[own]
        self.starts = np.concatenate([[0], np.cumsum(self.counts)])
        pick = np.repeat(edge[own] - self.starts[known], counts[own]) + np.arange(self.starts[-1])
        self.positions = positions[pick].astype(np.int64)
        self.terms = np.full(int(before[-1]), -1, np.int32)
        self.terms[self.positions] = np.repeat(known, counts[own])

    def has(self, term: np.ndarray, place: np.ndarray, slop: int) -> np.ndarray:
        """Whether a term's list has the place, give or take slop."""
        inside = (place >= -slop) & (place < self.terms.size + slop)
        if not slop:
            return inside & (self.terms[np.clip(place, 0, self.terms.size - 1)] == term)
        span = self.terms.size + 2 * slop + 1
        lists = np.repeat(np.arange(self.counts.size), self.counts) * span + self.positions
        low = np.searchsorted(lists, term * span + np.maximum(place - slop, 0))
        high = np.searchsorted(lists, term * span + np.minimum(place + slop, self.terms.size - 1), "right")
        return inside & (high > low)

    def match(self, test: TestSide, slop: int = 0) -> tuple[np.ndarray, np.ndarray]:
        """(window, start) of every occurrence."""
        lengths = np.where(test.windows >= 0, self.counts[test.windows], np.iinfo(np.int64).max)
        ranks = np.argsort(lengths, axis=1, kind="stable")
        all_of = np.arange(len(lengths))
        rarest = ranks[:, 0]
        few = lengths[all_of, rarest]
        live = np.flatnonzero(few > 0)
        found = [(np.zeros(0, np.int64), np.zeros(0, np.int64))]
        total = np.cumsum(few[live])
        low = 0
        while low < live.size:  # so many candidate places at a time
            high = max(low + 1, int(np.searchsorted(total, (total[low - 1] if low else 0) + CANDIDATES, "right")))
            found.append(self._intersect(test, live[low:high], few, ranks, slop))
            low = high
        return np.concatenate([w for w, _ in found]), np.concatenate([s for _, s in found])

    def _intersect(self, test: TestSide, live: np.ndarray, few: np.ndarray, ranks: np.ndarray, slop: int) -> tuple[np.ndarray, np.ndarray]:
        """Occurrences of these windows: places of the rarest term, kept while the other terms' lists have their places."""
        window = np.repeat(live, few[live])
        term = test.windows[live, ranks[live, 0]]
        own = np.arange(window.size) - np.repeat(np.cumsum(few[live]) - few[live], few[live])
        start = self.positions[np.repeat(self.starts[term], few[live]) + own] - ranks[window, 0]
        for k in range(1, test.windows.shape[1]):
            offset = ranks[window, k]
            wanted = test.windows[window, offset]
            good = (wanted < 0) | self.has(wanted, start + offset, slop)
            window, start = window[good], start[good]
        return window, start


def _hits(batch: pa.RecordBatch, test: TestSide, slop: int) -> Iterator[tuple[int, pa.Array, np.ndarray, np.ndarray, np.ndarray]]:
    """(row, ids, word offsets, hit words, distinct (document, number of item)) of each shard."""
    for row in range(batch.num_rows):
        (before,), (terms, counts), (positions,) = (unpacked(batch.column(k)[row].as_py(), *kinds) for k, kinds in ((2, (np.int64,)), (3, (U, np.int32)), (4, (np.int32,))))
        shard = Shard(before, terms, counts, positions, test.vocabulary)
        window, start = shard.match(test, slop) if before[-1] and len(test.windows) else (np.zeros(0, np.int64),) * 2
        doc = np.searchsorted(before, np.maximum(start, 0), "right") - 1
        inside = (start >= before[doc]) & (start + test.sizes[window] <= before[doc + 1])
        window, start, doc = window[inside], start[inside], doc[inside]
        delta = np.zeros(before[-1] + 1, np.int32)
        np.add.at(delta, start, 1)
        np.add.at(delta, start + test.sizes[window], -1)
        yield row, batch.column(1)[row].values, before, np.cumsum(delta[:-1]) > 0, np.unique(np.stack([doc, test.owners[window]], 1), axis=0)


_RESULT = "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean"


def _judged(ids: pa.Array, before: np.ndarray, hit: np.ndarray, pairs: Iterable[tuple[int, str]]) -> pa.RecordBatch:
    total = np.concatenate([[0], np.cumsum(hit)])
    n_hit = total[before[1:]] - total[before[:-1]]
    found: list[set[str]] = [set() for _ in range(len(ids))]
    for doc, item in pairs:
        found[doc].add(item)
    sha = [hashlib.sha256(",".join(sorted(f)).encode()).hexdigest() for f in found]
    return pa.RecordBatch.from_arrays([ids, pa.array(np.diff(before)), pa.array(n_hit), pa.array([len(f) for f in found], pa.int64()), pa.array(sha), pa.array(n_hit > 0)], ["doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated"])


def _search(side, slop: int) -> Callable:  # noqa: ANN001
    """The result, where one block is the whole test side."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, ids, before, hit, pairs in _hits(batch, side.value, slop):
                yield _judged(ids, before, hit, ((doc, side.value.names[k]) for doc, k in pairs.tolist()))

    return run


def _search_block(side, slop: int) -> Callable:  # noqa: ANN001
    """(shard, hit words as bits, documents, item names) of one block of several, where there are hits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row, _, _, hit, pairs in _hits(batch, side.value, slop):
                if len(pairs):
                    lists = [pa.array([pairs[:, 0].tolist()], pa.list_(pa.int64())), pa.array([[side.value.names[k] for k in pairs[:, 1]]], pa.list_(pa.string()))]
                    yield pa.RecordBatch.from_arrays([batch.column(0).slice(row, 1), pa.array([np.packbits(hit).tobytes()], pa.binary()), *lists], ["shard", "hits", "docs", "items"])

    return run


def _joined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The result from a shard's documents and what its blocks found."""
    for batch in batches:
        for ids, before, found in zip(batch.column(0), batch.column(1), batch.column(2), strict=True):
            (offsets,) = unpacked(before.as_py(), np.int64)
            hit, pairs = np.zeros(offsets[-1], bool), []
            for block in found.as_py() or []:
                hit |= np.unpackbits(np.frombuffer(block["hits"], np.uint8), count=hit.size).astype(bool)
                pairs += zip(block["docs"], block["items"], strict=True)
            yield _judged(ids.values, offsets, hit, pairs)


def blocks(benchmark: DataFrame, key: str, text: str) -> Iterator[list[tuple[int, bytes]]]:
    """Items in blocks of bounded size; the driver holds one block at a time."""
    held, size = [], 0
    for r in id_text(benchmark.where(F.col(text).isNotNull()), key, text).toLocalIterator():
        held.append((r[0], bytes(r[1])))
        size += len(r[1])
        if size >= BLOCK_BYTES:
            yield held
            held, size = [], 0
    yield held


def search(index: DataFrame, benchmark: DataFrame, scratch: Scratch, width: int = 10, slop: int = 0, item: str = "item_id", item_text: str = "text") -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated of every document of a stored index."""
    context = index.sparkSession.sparkContext
    found: DataFrame | None = None
    waiting = None
    for k, block in enumerate(blocks(benchmark, item, item_text)):
        if waiting is not None:
            found = _block_hits(index, waiting, slop, scratch, f"block-{k}", found)
        waiting = context.broadcast(TestSide(block, width))
    if found is None:
        return index.mapInArrow(_search(waiting, slop), _RESULT)
    found = _block_hits(index, waiting, slop, scratch, "block-last", found)
    per_shard = found.groupBy("shard").agg(F.collect_list(F.struct("hits", "docs", "items")).alias("found"))
    return index.select("shard", "ids", "before").join(per_shard, "shard", "left").select("ids", "before", "found").mapInArrow(_joined, _RESULT)


def _block_hits(index: DataFrame, side, slop: int, scratch: Scratch, name: str, earlier: DataFrame | None) -> DataFrame:  # noqa: ANN001
    kept = scratch.keep(index.mapInArrow(_search_block(side, slop), "shard long, hits binary, docs array<long>, items array<string>"), name)
    side.destroy()
    return kept if earlier is None else earlier.union(kept)


def contamination(docs: DataFrame, benchmark: DataFrame, width: int = 10, slop: int = 0, key: str = "doc_id", text: str = "text", item: str = "item_id", item_text: str = "text") -> DataFrame:
    """search() of an index built for these documents."""
    scratch = Scratch(docs.sparkSession, "postings")
    return search(build_index(docs, scratch, key, text), benchmark, scratch, width, slop, item, item_text)


def op6_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
