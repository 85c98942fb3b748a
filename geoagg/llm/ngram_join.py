"""N-gram Jaccard join over a forest of count-vector R-trees.

A document is the set of its word n-grams. Tokens of a set are hashed into groups, and
the vector of group counts is a point: two sets share at most the sum of the smaller
coordinates, which bounds their Jaccard similarity from above.

1. Blocks. Two sets of a + b tokens link only if they differ in at most
   (a + b)(1 - t)/(1 + t) of them. With more groups than that, one non-empty group is
   equal in both, so documents are blocked by the content of each group of their size
   band. (Where so many groups are empty that only empty ones might be shared, both
   documents know it and also block under a second, third ... hash. The first one leaves
   out tokens whose counts over all documents are heavy.) A sort on the block key streams star edges; a hot key is reduced to one row per input slice.
2. Clusters: connected components of the blocks. Every link lies within a cluster.
   Passages shared by a few documents each chain long documents to clusters that grow with
   the corpus. The points of a large cluster are therefore clustered anew by their rarest
   tokens, so many that two linked sets have one in common, as often as that helps.
3. R-tree join. A cluster is one leaf or, when large, many: a band of sizes, halved by
   one group count after the other. In a leaf the points are bulk-loaded into a tree,
   each point queries it by summed minima, and surviving pairs not yet connected are
   verified on the token sets themselves. The point nearest the median goes first (in a
   large cluster also the middle point of the band, which is in all its leaves), so
   that a dense group of near copies is settled by one pass and its pairs are never
   listed. What is then not connected to the largest part of its cluster meets those
   leaves whose boxes allow the needed overlap.
4. Equal sets are one point from the start; components of the verified links are
   spread over their members at the end.

Defined results: null, empty and white-only texts have no tokens and link with nothing,
not even each other; a text shorter than n words is one token; repeated rows link with
each other (equal sets) and are all returned, also where one id has several texts; a
null id counts as below all others when a component is named; an empty table gives an
empty result; extra columns are ignored.
"""

from __future__ import annotations

import struct
from bisect import bisect_right
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from geoagg.llm.common import Scratch, components, id_order, id_text, numbered, runs, table
from geoagg.llm.text import LOWER, U, mix, sequence_hash, signed, slices, window_hashes, word_hashes

COARSE, FINE, LEAF = 8, 64, 32
#: Cells of the table of token counts, and of a row of it. The table's size is fixed; what
#: comes back from it is one bit a cell.
CELL_BITS, ROW_BITS = 20, 12
SEEDS = 5
#: Cells, at most, of the table of token counts over large clusters and cells of the table of ids;
#: four bits a cell reach the driver and are broadcast. Cells of a row of them (two bytes tell one).
RARE_BITS, ID_BITS, PACK_BITS = 25, 24, 16
#: Hashes that a task holds before it gives their cells out.
HELD_HASHES = 4_000_000
#: Points left for the second comparison (24 bytes each) up to which they are broadcast to the texts.
BROADCAST_POINTS = 100_000
SALT = U(0xA0761D6478BD642F)


class Rule:
    """Link when den * overlap >= num * union."""

    def __init__(self, num: int, den: int):
        self.num, self.den = num, den
        growth = 1 + 2.5 * (den - num) / den
        self.bands = [1]
        while self.bands[-1] < 1 << 40:
            self.bands.append(max(self.bands[-1] + 1, int(self.bands[-1] * growth)))

    def enough(self, overlap, both):
        """Whether an overlap of sets with so many tokens together makes a link."""
        return overlap * (self.den + self.num) >= self.num * both

    def rarest(self, tokens: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """The tokens of least (count, value) in a sorted set, one of which any set that links has among its own.

        What is left out is less than the overlap a link needs, and all sets have the same order.
        """
        least = -(-tokens.size * self.num // self.den)
        return tokens[np.argsort(counts, kind="stable")[: tokens.size - least + 1]]

    def band(self, n: int) -> int:
        return bisect_right(self.bands, n) - 1

    def of(self, n: int) -> range:
        """Bands of the smaller set of any pair that a set of n tokens can be in."""
        return range(self.band(-(-n * self.num // self.den)), self.band(n) + 1)

    @lru_cache(maxsize=4096)  # noqa: B019
    def plan(self, band: int) -> tuple[int, np.ndarray, np.ndarray]:
        """Most differing tokens, group limits and group salts of a size band."""
        high = self.bands[band + 1] - 1
        differ = (high + high * self.den // self.num) * (self.den - self.num) // (self.den + self.num)
        if not differ:
            return 0, np.zeros(0, U), np.zeros(0, U)
        groups = differ + 3 + differ // 20
        while True:  # at least a twentieth more non-empty groups than can differ
            mean = max(1.0, self.bands[band] / groups)
            if groups * (1 - 2.72**-mean) >= 1.05 * differ + 2 or groups > 4 * differ + 8:
                break
            groups += 1 + groups // 50
        limits = np.array([k * (1 << 64) // groups for k in range(1, groups)], U)
        return differ, limits, mix(np.arange(groups, dtype=U) + U((band + 1) << 32))

    def keys(self, tokens: np.ndarray, heavy: np.ndarray | None = None) -> np.ndarray:
        """Block keys of a sorted token set.

        Seed 0 leaves out tokens of heavy count cells: that cannot make two sets differ in
        more tokens, so groups still meet, but passages that many documents share make no
        blocks. If only empty groups might be shared, the whole set is grouped, anew each time.
        """
        out = []
        rare = tokens if heavy is None else tokens[~heavy[tokens >> U(64 - CELL_BITS)]]
        for band in self.of(tokens.size):
            differ, limits, salts = self.plan(band)
            if not differ:
                continue
            for seed in range(SEEDS):
                own = rare if not seed else np.sort(mix(tokens ^ U(seed * 0x9E3779B97F4A7C15 % (1 << 64))))
                at = np.concatenate([[0], np.searchsorted(own, limits), [own.size]])
                sums = np.concatenate([np.zeros(1, U), np.cumsum(mix(own ^ SALT))])[at]
                keys = mix((sums[1:] - sums[:-1]) + mix(salts + U(seed)))
                empty = at[1:] == at[:-1]
                short = empty.sum() >= salts.size - differ
                out.append(keys if short and seed == SEEDS - 1 else keys[~empty])
                if not short:
                    break
        return np.concatenate(out) if out else np.zeros(0, U)


def token_sets(data: np.ndarray, offsets: np.ndarray, n: int) -> list[np.ndarray]:
    """Sorted distinct hashes of the word n-grams of each document."""
    hashes, before = word_hashes(LOWER[data], offsets)
    grams = window_hashes(hashes, n)
    out = []
    for low, high in zip(before[:-1].tolist(), before[1:].tolist(), strict=True):
        if high - low >= n:
            out.append(np.unique(grams[low : high - n + 1]))
        elif high > low:
            out.append(sequence_hash(hashes[low:high]))
        else:
            out.append(np.zeros(0, U))
    return out


def _count_cells(n: int) -> Callable:
    """Rows (row, counts) of this task's n-grams by hash cell."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(1 << CELL_BITS, np.int64)
        for batch in batches:
            for _, data, offsets in slices(batch):
                hashes, before = word_hashes(LOWER[data], offsets)
                grams = window_hashes(hashes, n)
                whole = np.repeat(before[1:], np.diff(before))[: grams.size] - np.arange(grams.size) >= n
                counts += np.bincount((grams[whole] >> U(64 - CELL_BITS)).astype(np.int64), minlength=1 << CELL_BITS)
        rows = counts.astype(np.int32).reshape(-1, 1 << ROW_BITS)
        used = np.flatnonzero(rows.any(1))
        yield pa.RecordBatch.from_arrays([pa.array(used.astype(np.int32)), pa.array([rows[k].tobytes() for k in used], pa.binary())], ["row", "counts"])

    return run


def _heavy_cells(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Packed bits of the cells far above the mean of their row."""
    total: dict[int, np.ndarray] = {}
    for batch in batches:
        for row, counts in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            total[row] = total.get(row, 0) + np.frombuffer(counts.as_buffer(), np.int32).astype(np.int64)
    bits = [np.packbits(c > c.mean() + 6 * c.mean() ** 0.5 + 4).tobytes() for c in total.values()]
    yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array(bits, pa.binary())], ["row", "bits"])


def heavy_cells(rows: DataFrame, n: int) -> np.ndarray:
    """Which cells of the token counts of all documents are heavy; 2**CELL_BITS bits reach the driver."""
    parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    counts = rows.mapInArrow(_count_cells(n), "row int, counts binary").repartition(min(parts, 1 << (CELL_BITS - ROW_BITS)), "row")
    out = np.zeros((1 << (CELL_BITS - ROW_BITS), 1 << ROW_BITS), bool)
    for r in counts.mapInArrow(_heavy_cells, "row int, bits binary").collect():
        out[r.row] = np.unpackbits(np.frombuffer(r.bits, np.uint8)).astype(bool)
    return out.reshape(-1)


def _cells(hashes: Callable, bits: int) -> Callable:
    """Rows (row, cells) of the arrays that hashes(batch) yields, each cell as often as it is hit."""

    def packed(held: list[np.ndarray]) -> pa.RecordBatch:
        cells = np.sort(np.concatenate(held) >> U(64 - bits))
        rows, first = np.unique(cells >> U(PACK_BITS), return_index=True)
        own = np.split(cells.astype(np.uint16), first[1:])
        return pa.RecordBatch.from_arrays([pa.array(rows.astype(np.int32)), pa.array([x.tobytes() for x in own[: rows.size]], pa.binary())], ["row", "cells"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for batch in batches:
            for found in hashes(batch):
                held.append(found)
                size += found.size
                if size >= HELD_HASHES:
                    yield packed(held)
                    held, size = [], 0
        if size:
            yield packed(held)

    return run


def _cell_sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The counts of a row's cells, up to 15, two in a byte."""
    total: dict[int, np.ndarray] = {}
    for batch in batches:
        for row, cells in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            hits = np.bincount(np.frombuffer(cells.as_buffer(), np.uint16), minlength=1 << PACK_BITS)
            total[row] = np.minimum(hits + total.get(row, 0), 15).astype(np.uint8)
    yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array([(c[::2] | c[1::2] << 4).tobytes() for c in total.values()], pa.binary())], ["row", "counts"])


def cell_counts(rows: DataFrame, hashes: Callable, bits: int) -> np.ndarray:
    """How often the 2**bits cells are hit by the hashes of all rows, as _cell_sums packs them."""
    parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    cells = rows.mapInArrow(_cells(hashes, bits), "row int, cells binary").repartition(min(parts, 1 << (bits - PACK_BITS)), "row")
    out = np.zeros((1 << (bits - PACK_BITS), 1 << (PACK_BITS - 1)), np.uint8)
    for r in cells.mapInArrow(_cell_sums, "row int, counts binary").collect():
        out[r.row] = np.frombuffer(r.counts, np.uint8)
    return out.reshape(-1)


def looked_up(counts: np.ndarray, hashes: np.ndarray) -> np.ndarray:
    """The counts of the cells of these hashes in a table of cell_counts."""
    cell = (hashes >> U(64 - counts.size.bit_length())).astype(np.int64)
    return counts[cell >> 1] >> ((cell & 1) << 2).astype(np.uint8) & np.uint8(15)


def _id_hashes(batch: pa.RecordBatch) -> Iterator[np.ndarray]:
    yield mix(batch.column(0).to_numpy().view(U))


def only(texts: DataFrame, ids: DataFrame) -> DataFrame:
    """The texts (id, text) of these ids and a few others, so that the rest need not move to be joined."""
    table_ = texts.sparkSession.sparkContext.broadcast(cell_counts(ids.select("id"), _id_hashes, ID_BITS))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(looked_up(table_.value, next(_id_hashes(batch))) > 0))

    return texts.mapInArrow(run, "id long, text binary")


def _keyed(ids: np.ndarray, keys: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
    """Rows (key, id, null) of the first id of each key in this slice, and star edges (1 byte) to its others."""
    key, own = np.concatenate(keys), np.repeat(ids, [k.size for k in keys])
    if not key.size:
        return
    order = np.lexsort((own, key))
    key, own = key[order], own[order]
    first = np.concatenate([[True], key[1:] != key[:-1]])
    hub = own[first][np.cumsum(first) - 1]
    yield pa.RecordBatch.from_arrays([pa.array(signed(key[first])), pa.array(own[first]), pa.nulls(int(first.sum()), pa.binary())], ["key", "id", "payload"])
    star = np.unique(np.stack([hub, own], 1)[hub != own], axis=0)
    yield pa.RecordBatch.from_arrays([pa.array(star[:, 0]), pa.array(star[:, 1]), pa.array([b"e"] * len(star), pa.binary())], ["key", "id", "payload"])


def _rare(n: int, rule: Rule, counts) -> Callable:  # noqa: ANN001
    """Rows (key, id, payload) of the rarest tokens, as _emit gives them for block keys."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for ids, data, offsets in slices(batch):
                yield from _keyed(ids.to_numpy(), [rule.rarest(s, looked_up(counts.value, s)) for s in token_sets(data, offsets, n)])

    return run


def _emit(n: int, rule: Rule, heavy) -> Callable:  # noqa: ANN001
    """Rows (key, id, payload): block keys, local star edges (1 byte) and features."""
    feature = f"<qQQ{COARSE}I"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for ids, data, offsets in slices(batch):
                ids = ids.to_numpy()
                keys, payload = [], []
                for tokens in token_sets(data, offsets, n):
                    with np.errstate(over="ignore"):
                        payload.append(struct.pack(feature, tokens.size, int(tokens.sum(dtype=U)), int(mix(tokens ^ SALT).sum(dtype=U)), *np.bincount((tokens >> U(61)).astype(np.int64), minlength=COARSE)))
                    keys.append(rule.keys(tokens, heavy.value))
                yield pa.RecordBatch.from_arrays([pa.array(signed(mix(ids.view(U)))), pa.array(ids), pa.array(payload, pa.binary())], ["key", "id", "payload"])
                yield from _keyed(ids, keys)

    return run


STARS = "kind int, a long, b long, n long, d1 long, d2 long, g array<int>"


def _stars(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """From rows sorted by (key, id): star edges of each block, and the features."""
    names = ["kind", "a", "b", "n", "d1", "d2", "g"]
    last_key, last_hub = None, None
    kind = np.dtype([("n", "<i8"), ("d1", "<i8"), ("d2", "<i8"), ("g", "<i4", COARSE)])
    for batch in batches:
        if not batch.num_rows:
            continue
        key, own = (batch.column(k).to_numpy() for k in (0, 1))
        payload = batch.column(2)
        lengths = payload.fill_null(b"")
        size = np.diff(np.frombuffer(lengths.buffers()[1], np.int32)[lengths.offset : lengths.offset + len(lengths) + 1])
        wide = np.flatnonzero(size > 1)
        if wide.size:
            x = np.frombuffer(b"".join(payload.take(pa.array(wide)).to_pylist()), kind)
            g = pa.ListArray.from_arrays(pa.array(np.arange(wide.size + 1, dtype=np.int32) * COARSE), pa.array(x["g"].reshape(-1)))
            yield pa.RecordBatch.from_arrays([pa.array(np.zeros(wide.size, np.int32)), pa.array(own[wide]), pa.nulls(wide.size, pa.int64()), *[pa.array(np.ascontiguousarray(x[c])) for c in ("n", "d1", "d2")], g], names)
        edges = [np.stack([key, own], 1)[size == 1]]
        key, own = key[size == 0], own[size == 0]
        if key.size:
            first = np.concatenate([[key[0] != last_key], key[1:] != key[:-1]])
            at = np.maximum.accumulate(np.where(first, np.arange(key.size), -1))
            hub = np.where(at >= 0, own[np.maximum(at, 0)], last_hub if last_hub is not None else 0)
            last_key, last_hub = key[-1], hub[-1]
            edges.append(np.stack([hub, own], 1)[hub != own])
        pairs = np.unique(np.concatenate(edges), axis=0)
        if pairs.size:
            m = len(pairs)
            yield pa.RecordBatch.from_arrays([pa.array(np.ones(m, np.int32)), pa.array(pairs[:, 0]), pa.array(pairs[:, 1]), *[pa.nulls(m, pa.int64())] * 3, pa.nulls(m, pa.list_(pa.int32()))], names)


class Tree:
    """Bulk-loaded R-tree over group counts; boxes keep the largest coordinates."""

    def __init__(self, points: np.ndarray, sizes: np.ndarray):
        self.order = np.lexsort((points[:, 0], sizes))
        self.points, self.sizes = points[self.order], sizes[self.order]
        at = np.arange(0, len(points), LEAF)
        self.tops = np.maximum.reduceat(self.points, at, axis=0)
        self.least = np.minimum.reduceat(self.sizes, at)

    def near(self, point: np.ndarray, size: int, rule: Rule, wanted: np.ndarray) -> np.ndarray:
        """Places of wanted points whose summed minima with the point allow a link."""
        leaves = np.flatnonzero(rule.enough(np.minimum(self.tops, point).sum(1), self.least + size))
        at = (leaves[:, None] * LEAF + np.arange(LEAF)).ravel()
        at = at[at < self.sizes.size]
        at = at[wanted[self.order[at]]]
        at = at[rule.enough(np.minimum(self.points[at], point).sum(1), self.sizes[at] + size)]
        return self.order[at]


def links(sets: list[np.ndarray], rule: Rule, label: np.ndarray | None = None) -> list[tuple[int, int]]:
    """Edges of a spanning forest of the link graph among the given sets.

    label: sets of one label are known to be connected and are not compared.
    """
    sizes = np.array([s.size for s in sets], np.int64)
    m = sizes.size
    if m < 2:
        return []
    starts = np.concatenate([[0], np.cumsum(sizes)])
    flat = np.concatenate(sets)
    points = np.bincount(np.repeat(np.arange(m), sizes) * FINE + (flat >> U(58)).astype(np.int64), minlength=m * FINE).reshape(m, FINE).astype(np.int32)
    names, tokens = np.unique(flat, return_inverse=True)
    mark = np.zeros(names.size, np.int32)
    tree = Tree(points, sizes)
    part = np.arange(m) if label is None else np.unique(label, return_inverse=True)[1]
    open_, out = np.ones(m, bool), []
    open_[sizes == 0] = False
    hub = int(np.abs(points - np.median(points, axis=0)).sum(1).argmin())
    # Where labels are given, small ones are compared with all, so that a large one is never run through.
    order = [hub, *(k for k in range(m) if k != hub)] if label is None else np.argsort(np.bincount(part)[part], kind="stable").tolist()
    for q in order:
        if not open_[q]:
            continue
        open_[q] = False
        wanted = open_ & (part != part[q])
        if not wanted.any():
            continue
        near = tree.near(points[q], int(sizes[q]), rule, wanted)
        if not near.size:
            continue
        mark[tokens[starts[q] : starts[q + 1]]] = 1
        if near.size * 4 > m:
            overlap = np.concatenate([[0], np.cumsum(mark[tokens])])
            overlap = overlap[starts[near + 1]] - overlap[starts[near]]
        else:
            overlap = np.array([mark[tokens[starts[y] : starts[y + 1]]].sum() for y in near.tolist()])
        mark[tokens[starts[q] : starts[q + 1]]] = 0
        for y in near[rule.enough(overlap, sizes[near] + sizes[q])].tolist():
            if part[y] != part[q]:
                part[part == part[y]] = part[q]
                out.append((q, y))
    return out


def _verify(n: int, rule: Rule) -> Callable:
    """Links within each group of rows (group, id, label, text); label null: not known."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in runs(batches):
            sets = [s for batch in group.select(["id", "text"]).to_batches() for _, data, offsets in slices(batch) for s in token_sets(data, offsets, n)]
            ids, label = group.column("id").to_numpy(), group.column("label")
            found = links(sets, rule, None if label.null_count else label.to_numpy())
            if found:
                a, b = ids[[x for x, _ in found]], ids[[y for _, y in found]]
                yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], ["a", "b"])

    return run


def refined(points: DataFrame, over: DataFrame, texts: DataFrame, n: int, rule: Rule, scratch: Scratch, name: str) -> DataFrame:
    """points with those of the clusters in over clustered by their rarest tokens; who shares none of them is left out."""
    spark = points.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    own = points.join(over, "cluster", "left_semi")
    bits = min(RARE_BITS, max(PACK_BITS + 4, int(4 * own.agg(F.sum("n")).first()[0]).bit_length()))
    texts = only(texts, own)

    def tokens(batch: pa.RecordBatch) -> Iterator[np.ndarray]:
        for _, data, offsets in slices(batch):
            yield from token_sets(data, offsets, n)

    counts = spark.sparkContext.broadcast(cell_counts(texts, tokens, bits))
    rows = texts.mapInArrow(_rare(n, rule, counts), "key long, id long, payload binary").repartition(parts, "key").sortWithinPartitions("key", "id")
    edges = scratch.keep(rows.mapInArrow(_stars, STARS).select("a", "b"), f"{name}-edges")
    scratch.release()
    named = scratch.keep(components(edges, scratch, name), f"{name}-named")
    scratch.drop(f"{name}-edges")
    new = own.drop("cluster").join(named, "id").select("id", F.col("component").alias("cluster"), "n", "g")
    return scratch.keep(points.join(over, "cluster", "left_anti").select("id", "cluster", "n", "g").union(new), f"{name}-points")


LEAF_KEY = ["cluster", "band", "cell", "slot"]


def leaves(points: DataFrame, scratch: Scratch, name: str, leaf_points: int, leaf_tokens: int) -> DataFrame:
    """points with the leaf of their cluster's tree: a band of sizes, halved by as many group counts as its points need.

    Points that no count tells apart (a leaf still overfull) are dealt by hash.
    """
    many = F.greatest(F.count(F.lit(1)) / leaf_points, F.sum("n") / leaf_tokens)
    banded = points.withColumn("band", F.floor(F.log(F.col("n").cast("double")) / F.log(F.lit(1.05))))
    middle = [F.avg(F.col("g")[k]).alias(f"mid{k}") for k in range(COARSE)]
    shape = banded.groupBy("cluster", "band").agg(F.least(F.lit(COARSE), F.ceil(F.log2(F.greatest(many, F.lit(1.0))))).cast("int").alias("depth"), *middle)
    shape = scratch.keep(shape, f"{name}-shape")
    cell = sum((F.when((F.lit(k) < F.col("depth")) & (F.col("g")[k] > F.col(f"mid{k}")), 1 << k).otherwise(0) for k in range(COARSE)), F.lit(0))
    celled = scratch.keep(banded.join(shape, ["cluster", "band"]).withColumn("cell", cell).drop("depth", *(f"mid{k}" for k in range(COARSE))), f"{name}-celled")
    slots = scratch.keep(celled.groupBy("cluster", "band", "cell").agg(F.greatest(F.lit(1), F.ceil(many)).cast("long").alias("parts")), f"{name}-slots")
    return scratch.keep(celled.join(slots, ["cluster", "band", "cell"]).withColumn("slot", F.pmod(F.xxhash64("id"), F.col("parts"))).drop("parts"), name)


def node_pairs(placed: DataFrame, rule: Rule, scratch: Scratch, name: str) -> DataFrame:
    """(group, and the key of each side) of the pairs of leaves that boxes do not rule out; one side at least has "open" points."""
    tops = [F.max(F.col("g")[k]).alias(f"top{k}") for k in range(COARSE)]
    nodes = scratch.keep(placed.groupBy("open", *LEAF_KEY).agg(F.min("n").alias("least"), F.max("n").alias("most"), *tops), f"{name}-nodes")
    x, y = nodes.where("open").alias("x"), nodes.alias("y")
    bound = sum((F.least(f"x.top{k}", f"y.top{k}") for k in range(1, COARSE)), F.least("x.top0", "y.top0"))
    order = lambda t: F.struct(*(f"{t}.{k}" for k in LEAF_KEY[1:]))
    fits = (~F.col("y.open") | (order("x") <= order("y"))) & rule.enough(bound, F.col("x.least") + F.col("y.least")) & (F.col("x.most") * rule.den >= F.col("y.least") * rule.num) & (F.col("y.most") * rule.den >= F.col("x.least") * rule.num)
    pairs = x.join(y, F.col("x.cluster") == F.col("y.cluster")).where(fits)
    side = lambda t: F.struct(*(F.col(f"{t}.{k}") for k in ("open", *LEAF_KEY[1:])))
    sides = pairs.select("x.cluster", F.xxhash64("x.cluster", side("x"), side("y")).alias("group"), F.explode(F.array_distinct(F.array(side("x"), side("y")))).alias("side"))
    return scratch.keep(sides.select("group", "cluster", "side.*"), f"{name}-pairs")


def jaccard_components(docs: DataFrame, n: int = 5, num: int = 80, den: int = 100, key: str = "doc_id", text: str = "text", leaf_points: int = 1024, leaf_tokens: int = 1_000_000, unique: bool = False) -> DataFrame:
    """doc_id, n_shingles, component_id: documents connected by links of num/den or more.

    unique: ids are known to be different and not null. Otherwise rows are told apart by
    number, and a component is named by the least id of its rows.
    """
    spark = docs.sparkSession
    scratch, rule = Scratch(spark, "ngrams"), Rule(num, den)
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    given = docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text"))
    given = given.withColumnRenamed("doc_id", "row") if unique else numbered(given, "doc_id", "text")
    read = id_text(given, "row")
    heavy = spark.sparkContext.broadcast(heavy_cells(read, n))
    scratch.release()
    rows = read.mapInArrow(_emit(n, rule, heavy), "key long, id long, payload binary")
    rows = rows.repartition(parts, "key").sortWithinPartitions("key", "id")
    seen = scratch.keep(rows.mapInArrow(_stars, STARS), "seen")
    scratch.release()
    features = seen.where("kind = 0").select(F.col("a").alias("row"), "n", "d1", "d2", "g")
    classes = scratch.keep(features.groupBy("n", "d1", "d2").agg(F.min("row").alias("rep"), F.first("g").alias("g")), "classes")
    clusters = scratch.keep(components(seen.where("kind = 1").select("a", "b"), scratch, "cluster"), "clusters")
    points = scratch.keep(classes.where("n > 0").join(clusters, F.col("rep") == F.col("id")).select("id", F.col("component").alias("cluster"), "n", "g"), "points")

    texts = read.withColumnRenamed("row", "id")

    def verified(groups: DataFrame, name: str, rounds: int = 1, few: bool = False) -> DataFrame:
        """Links within the groups; each round moves the texts of some groups and lets go of them."""
        found = None
        for turn in range(rounds):
            some = groups if rounds == 1 else groups.where(F.pmod("group", F.lit(rounds)) == turn)
            met = texts.join(F.broadcast(some), "id") if few else some.join(only(texts, some).hint("merge"), "id")
            work = met.select("group", "id", "label", "text").repartition(parts, "group").sortWithinPartitions("group", "id")
            out = scratch.keep(work.mapInArrow(_verify(n, rule), "a long, b long"), f"{name}-{turn}")
            scratch.release()
            found = out if found is None else found.union(out)
        return found

    def rounds_of(groups: DataFrame) -> tuple[int, int]:
        """In how many rounds to move the texts of (group, id, n), so that a round has about as many tokens as all texts at most; and the rows."""
        rows, moved = groups.agg(F.count(F.lit(1)), F.coalesce(F.sum("n"), F.lit(0))).first()
        return max(1, -(-moved // max(1, classes.agg(F.sum("n")).first()[0]))), rows

    def large(name: str) -> tuple[DataFrame, int]:
        """Clusters of more than one leaf, and the number of their points."""
        many = F.greatest(F.count(F.lit(1)) / leaf_points, F.sum("n") / leaf_tokens)
        over = scratch.keep(points.groupBy("cluster").agg(many.alias("parts"), F.count(F.lit(1)).alias("size")).where("parts > 1").select("cluster", "size"), name)
        return over.select("cluster"), over.agg(F.sum("size")).first()[0] or 0

    over, size = large("large")
    before = 2 * size
    for turn in range(size and 8):
        if size * 4 > before * 3 or not size:  # of a dense cluster, little comes off
            break
        points = refined(points, over, texts, n, rule, scratch, f"rare-{turn}")
        before, (over, size) = size, large(f"large-{turn}")
    unknown = F.lit(None).cast("long").alias("label")
    groups = points.join(over, "cluster", "left_anti").select(F.xxhash64("cluster").alias("group"), "id", "n", unknown)
    if not size:
        found = verified(groups, "links")
    else:
        # First each leaf of a large cluster together with the middle point of its band, and the middle points together.
        placed = leaves(points.join(over, "cluster"), scratch, "placed", leaf_points, leaf_tokens)
        middle = placed.groupBy("cluster", "band").agg(*(F.avg(F.col("g")[k]).alias(f"mid{k}") for k in range(COARSE)))
        away = sum((F.abs(F.col("g")[k] - F.col(f"mid{k}")) for k in range(COARSE)), F.lit(0.0))
        pivots = scratch.keep(placed.join(middle, ["cluster", "band"]).groupBy("cluster", "band").agg(F.min(F.struct(away.alias("away"), "id", "n")).alias("best")).select("cluster", "band", "best.id", "best.n"), "pivots")
        leaf = F.xxhash64(*LEAF_KEY).alias("group")
        with_pivot = placed.select(*LEAF_KEY).distinct().join(pivots, ["cluster", "band"]).select(leaf, "id", "n")
        groups = groups.select("group", "id", "n").union(placed.select(leaf, "id", "n").union(with_pivot).distinct()).union(pivots.select(F.xxhash64("cluster", F.lit("pivots")).alias("group"), "id", "n"))
        groups = scratch.keep(groups.withColumn("label", unknown), "groups")
        first = verified(groups, "links-leaves", rounds_of(groups)[0])
        # What is connected now needs no more comparing: only points outside the largest part of
        # their cluster ("open") meet the leaves that their boxes leave over.
        named = scratch.keep(components(first, scratch, "parts"), "part")
        label = placed.select("id", "cluster", "n", "g").join(named, "id", "left").select("id", "cluster", "n", "g", F.coalesce("component", "id").alias("label"))
        label = scratch.keep(label, "labels")
        largest = label.groupBy("cluster", "label").agg(F.count(F.lit(1)).alias("size")).groupBy("cluster").agg(F.max(F.struct("size", "label"))["label"].alias("main"))
        marked = label.join(scratch.keep(largest, "main"), "cluster").withColumn("open", F.col("label") != F.col("main")).drop("main")
        again = leaves(marked, scratch, "marked", leaf_points, leaf_tokens)
        sides = node_pairs(again, rule, scratch, "marked")
        rest = scratch.keep(again.join(sides, ["open", *LEAF_KEY]).select("group", "id", "n", "label"), "rest")
        # A text is moved once for each pair of leaves, which may be many times. Usually few points are left; then no text is moved but theirs.
        rounds, rows = rounds_of(rest)
        second = verified(rest, "links-pairs", rounds, rows <= BROADCAST_POINTS * rounds)
        found = first.union(second)
    joined = scratch.keep(components(found, scratch, "joined"), "components")
    of = classes.join(joined, F.col("rep") == F.col("id"), "left").select("n", "d1", "d2", F.coalesce("component", "rep").alias("component"))
    of = scratch.keep(of, "of")
    out = features.drop("g").join(of, ["n", "d1", "d2"])
    out = out.select("row", F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.col("component")).otherwise(F.col("row")).alias("component"))
    if unique:
        return out.select(F.col("row").alias("doc_id"), "n_shingles", F.col("component").alias("component_id"))
    named = scratch.keep(out.join(given.select("row", "doc_id"), "row"), "named")
    least = named.groupBy("component").agg(F.min(id_order())["id"].alias("component_id"))
    return named.join(least, "component").select("doc_id", "n_shingles", "component_id")


def op1_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_components(table(spark, sf_dir, "documents"), n=3, num=90, den=100)
