"""Best-fit packing of token sequences by a grouping genetic algorithm on islands.

Documents become pieces of at most `capacity` tokens. Whole pieces are sequences of
their own; the rest are dealt by hash into pools of bounded size. A pool that best fit
decreasing does not pack into the fewest bins possible is evolved on several islands,
each of them a row of a shared table and a task of its own: a crossover injects the
best-filled bins of one parent into the other, drops bins that hold the same pieces, and
best-fits what those displaced, largest first, after it has tried to fill the bins that
stay by exchanging pieces; after every epoch the islands' best packings migrate in a
ring. Bins that stay unfilled give their pieces back to be dealt anew, so pools exchange
what they could not place, until the last round keeps everything.

Tokens come from the byte-level vocabulary file given as a parameter. A text is cut
where white space follows something else; distinct chunks of a slice are encoded once,
in one call.
With added=True, as the query and the pipeline have it, the file's added tokens are
recognised: a text is first cut at their literals, which get their own ids.

Defined results: null and empty texts are one piece that holds only the end mark;
repeated rows are packed each; an empty table gives an empty result; extra columns are
ignored.
"""

from __future__ import annotations

import bisect
import itertools
import json
import random
import re
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from geoagg.llm.common import Scratch, id_text, runs, table
from geoagg.llm.text import WHITE, slices, span_hashes

END = 2
#: Pieces of one pool, rounds of dealing, and the fill (of capacity) below which a bin is given back.
POOL, ROUNDS = 4096, 3
ISLANDS, POPULATION, EPOCHS, CROSSOVERS = 2, 3, 2, 4
#: Bytes of text whose distinct chunks are encoded together.
ENCODED_BYTES = 2 << 20
#: Stands between chunks that are encoded together; characters that no text should have.
BETWEEN = "\ufdd0\ufdd1\ufdd0"
#: White space beyond ASCII: such texts are encoded whole.
OTHER_SPACE = re.compile(rb"\xc2[\x85\xa0]|\xe1\x9a\x80|\xe2\x80[\x80-\x8a\xa8\xa9\xaf]|\xe2\x81\x9f|\xe3\x80\x80")
# Fixed value: how the vocabulary's byte-level tokenizer cuts a text.
CUT = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"

_encoder: dict[str, object] = {}
_added: dict[str, tuple[re.Pattern[bytes] | None, dict[bytes, int]]] = {}


def byte_alphabet() -> dict[str, int]:
    """Printable stand-ins of a byte-level vocabulary: visible bytes stand for themselves, the rest count on from 256."""
    visible = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in set(visible)]
    return {chr(b): b for b in visible} | {chr(256 + k): b for k, b in enumerate(hidden)}


def encoder(path: str):  # noqa: ANN201
    """Merge-rank encoder with the ids of the tokenizer file (ids of byte-level merges are their ranks)."""
    if path not in _encoder:
        import tiktoken

        model = json.load(open(path, encoding="utf-8"))  # noqa: SIM115
        special = {t["content"] for t in model.get("added_tokens", [])}
        letters = byte_alphabet()
        ranks = {bytes(letters[c] for c in word): k for word, k in model["model"]["vocab"].items() if word not in special}
        _encoder[path] = tiktoken.Encoding("packing", pat_str=CUT, mergeable_ranks=ranks, special_tokens={BETWEEN: max(ranks.values()) + 1_000})
    return _encoder[path]


def chunk_ids(coder, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:  # noqa: ANN001
    """Ids of all chunks in a row, and (begin, number) of each chunk's."""
    mark = BETWEEN.encode()
    joined = mark.join(texts)
    if joined.count(mark[:3]) != 2 * max(0, len(texts) - 1):  # a text has characters of the mark itself
        each = [np.array(coder.encode_ordinary(t.decode("utf-8", "replace")), np.uint32) for t in texts]
        n = np.array([e.size for e in each], np.int64)
        return np.concatenate([np.zeros(0, np.uint32), *each]), np.stack([np.cumsum(n) - n, n], 1)
    ids = coder.encode_to_numpy(joined.decode("utf-8", "replace"), allowed_special={BETWEEN}, disallowed_special=())
    cuts = np.flatnonzero(ids == coder._special_tokens[BETWEEN])  # noqa: SLF001
    begin = np.concatenate([[0], cuts + 1])[: len(texts)]
    return ids, np.stack([begin, np.append(cuts, ids.size)[: len(texts)] - begin], 1)


def added_tokens(path: str) -> tuple[re.Pattern[bytes] | None, dict[bytes, int]]:
    """Pattern of the file's added tokens (of two at one place the longer), and their ids."""
    if path not in _added:
        tokens = json.load(open(path, encoding="utf-8")).get("added_tokens", [])  # noqa: SIM115
        if any(t.get(flag) for t in tokens for flag in ("single_word", "lstrip", "rstrip")):
            raise ValueError(f"{path}: added tokens that depend on what is around them")
        ids = {t["content"].encode(): t["id"] for t in tokens}
        pattern = re.compile(b"|".join(map(re.escape, sorted(ids, key=len, reverse=True)))) if ids else None
        _added[path] = pattern, ids
    return _added[path]


def same_chunks(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """One place of each distinct chunk, and the number of every chunk's; equal by two hashes, that is 128 bits."""
    keys, at, chunk = np.unique(span_hashes(data, start, end), return_index=True, return_inverse=True)
    second = span_hashes(data, start, end, 1)
    if (second[at][chunk] == second).all():
        return at, chunk
    _, at, chunk = np.unique(np.stack([keys[chunk], second], 1), axis=0, return_index=True, return_inverse=True)
    return at, chunk.reshape(-1)


def encode(data: np.ndarray, offsets: np.ndarray, path: str, added: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Ids of all documents in a row (an end mark after each), and where each document begins.

    added: literals of the file's added tokens get their ids; otherwise they are text.
    """
    coder, n = encoder(path), offsets.size - 1
    docs = np.arange(n)
    white = WHITE[data]
    first = white.copy()
    first[1:] &= ~white[:-1]
    first[offsets[:-1][offsets[:-1] < data.size]] = True
    raw = data.tobytes()
    whole = np.zeros(n, bool)
    if OTHER_SPACE.search(raw):
        for m in OTHER_SPACE.finditer(raw):
            whole[np.searchsorted(offsets, m.start(), "right") - 1] = True
        for d in np.flatnonzero(whole):
            first[offsets[d] + 1 : offsets[d + 1]] = False
    pattern, literals = added_tokens(path) if added else (None, {})
    if pattern and pattern.search(raw):
        for low, high in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True):
            for m in pattern.finditer(raw, low, high):
                first[m.start() : m.end()] = False
                first[m.start()] = True
                if m.end() < high:
                    first[m.end()] = True
    start = np.flatnonzero(first)
    doc = np.searchsorted(offsets, start, "right") - 1
    end = np.append(start[1:], data.size)
    at, chunk = same_chunks(data, start, end)
    texts = [raw[a:b] for a, b in zip(start[at].tolist(), end[at].tolist(), strict=True)]
    flat, size = chunk_ids(coder, texts)
    for k, text in enumerate(texts) if literals else ():
        if text in literals:  # cut as a chunk of its own; its ids as text are passed over
            flat, at_end = np.append(flat, np.uint32(literals[text])), flat.size
            size[k] = at_end, 1
    # Chunk number -1 - the last - is the end mark of a document.
    begin, size = np.append(size[:, 0], flat.size), np.append(size[:, 1], 1)
    flat = np.append(flat, np.uint32(END)).astype("<u4")
    order = np.argsort(np.concatenate([doc, docs]), kind="stable")
    chunks = np.concatenate([chunk, np.full(n, at.size)])[order]
    lengths = size[chunks]
    ids = flat[np.repeat(begin[chunks] - (np.cumsum(lengths) - lengths), lengths) + np.arange(lengths.sum())]
    per_doc = np.bincount(np.concatenate([doc, docs])[order], lengths, minlength=n).astype(np.int64)
    return ids, np.concatenate([[0], np.cumsum(per_doc)])


def _pieces(path: str, capacity: int, added: bool) -> Callable:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for own, data, offsets in slices(batch, ENCODED_BYTES):
                ids, begin = encode(data, offsets, path, added)
                out: list[list] = [[], [], [], [], []]
                for k in range(len(own)):
                    a, b = int(begin[k]), int(begin[k + 1])
                    n = -(-(b - a) // capacity)
                    head = (b - a) - (n - 1) * capacity
                    for j in range(n):
                        lo = 0 if not j else head + (j - 1) * capacity
                        hi = head + j * capacity
                        for column, value in zip(out, (k, j, lo, hi - lo, zlib.crc32(ids[a + lo : a + hi].tobytes())), strict=True):
                            column.append(value)
                yield pa.RecordBatch.from_arrays([own.take(pa.array(out[0], pa.int64())), pa.array(out[1], pa.int32()), *(pa.array(x, pa.int64()) for x in out[2:])], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return run


Bin = tuple[int, ...]


def best_fit(bins: list[Bin], loose: list[int], size: list[int], capacity: int) -> list[Bin]:
    """Adds loose pieces to the bins, largest first, each to the fullest bin that has room."""
    stacks: list[list[list[int]]] = [[] for _ in range(capacity + 1)]
    rooms: list[int] = []  # rooms that some bin has, sorted
    done = []
    for b in bins:
        room = capacity - sum(size[i] for i in b)
        if room:
            if not stacks[room]:
                bisect.insort(rooms, room)
            stacks[room].append(list(b))
        else:
            done.append(b)
    for i in sorted(loose, key=size.__getitem__, reverse=True):
        at = bisect.bisect_left(rooms, size[i])
        if at < len(rooms):
            room = rooms[at]
            b = stacks[room].pop()
            if not stacks[room]:
                rooms.pop(at)
        else:
            room, b = capacity, []
        b.append(i)
        room -= size[i]
        if room:
            if not stacks[room]:
                bisect.insort(rooms, room)
            stacks[room].append(b)
        else:
            done.append(tuple(b))
    return done + [tuple(b) for r in rooms for b in stacks[r]]


def fitness(bins: list[Bin], size: list[int], capacity: int) -> tuple[int, float]:
    """Fewer bins first, then the fuller ones."""
    return -len(bins), sum((sum(size[i] for i in b) / capacity) ** 2 for b in bins)


def exchanged(kept: list[Bin], loose: list[int], size: list[int], capacity: int) -> tuple[list[Bin], list[int]]:
    """Bins with room swap one or two small pieces for a larger loose one that fills them better."""
    loose = sorted(loose, key=size.__getitem__)
    sizes = [size[i] for i in loose]
    out = []
    for b in kept:
        room = capacity - sum(size[i] for i in b)
        best: tuple[int, tuple[int, ...], int] | None = None
        if room and loose and len(b) <= 16:
            for count in (1, 2):
                for some in itertools.combinations(b, count):
                    gone = sum(size[i] for i in some)
                    at = bisect.bisect_right(sizes, room + gone) - 1
                    if at >= 0 and sizes[at] > gone and (best is None or sizes[at] - gone > best[0]):
                        best = sizes[at] - gone, some, at
        if best:
            _, some, at = best
            b = (*(i for i in b if i not in some), loose.pop(at))
            sizes.pop(at)
            for i in some:
                place = bisect.bisect_left(sizes, size[i])
                sizes.insert(place, size[i])
                loose.insert(place, i)
        out.append(b)
    return out, loose


def crossover(a: list[Bin], b: list[Bin], size: list[int], capacity: int, rng: random.Random) -> list[Bin]:
    """Whole well-filled bins of b go into a; what they displace is best-fitted."""
    full = sorted(b, key=lambda x: -sum(size[i] for i in x))
    low = rng.randrange(max(1, len(full) // 2))
    gift = full[low : low + max(1, len(full) // 3)]
    taken = {i for x in gift for i in x}
    kept, loose = list(gift), []
    for x in a:
        if taken.isdisjoint(x):
            kept.append(x)
        else:
            loose += [i for i in x if i not in taken]
    # The emptiest bins are opened again, which is where the gain is.
    kept.sort(key=lambda x: -sum(size[i] for i in x))
    for _ in range(max(1, len(kept) // 20)):
        if len(kept) > len(gift):
            loose += kept.pop()
    return best_fit(*exchanged(kept, loose, size, capacity), size, capacity)


def settlers(size: list[int], capacity: int, island: int) -> list[list[Bin]]:
    """The first people of an island: best fit decreasing, and best fits of a part in chance order first."""
    rng, every = random.Random(island), list(range(len(size)))
    people = [best_fit([], every, size, capacity)]
    for _ in range(POPULATION - 1):
        rng.shuffle(every)
        # The best fit of a shuffled part fixes its bins, the rest is fitted around them.
        some = len(every) // 8
        people.append(best_fit(best_fit([], every[:some], size, capacity), every[some:], size, capacity))
    return people


def epoch(people: list[list[Bin]], size: list[int], capacity: int, rng: random.Random, crossovers: int = CROSSOVERS) -> list[list[Bin]]:
    """People after so many crossovers on one island, the best first."""
    least = -(-sum(size) // capacity)
    rank = lambda p: fitness(p, size, capacity)
    people = sorted(people, key=rank, reverse=True)
    for _ in range(crossovers):
        if len(people[0]) <= least:
            break
        other = people[rng.randrange(1, len(people))]
        child = crossover(*((people[0], other) if rng.random() < 0.5 else (other, people[0])), size, capacity, rng)
        people = sorted([*people[:-1], child], key=rank, reverse=True)
    return people


_STATE = "pool long, island int, uids binary, sizes binary, people array<binary>, bins int, fill double, done boolean"


def _written(bins: list[Bin], n: int) -> bytes:
    """The bin of each piece."""
    out = np.empty(n, np.int32)
    for k, b in enumerate(bins):
        out[list(b)] = k
    return out.tobytes()


def _bins(value: bytes) -> list[Bin]:
    own = np.frombuffer(value, np.int32)
    order = np.argsort(own, kind="stable")
    return [tuple(x.tolist()) for x in np.split(order, np.flatnonzero(np.diff(own[order])) + 1)]


def _row(pool: int, island: int, uids: bytes, size: list[int], people: list[list[Bin]], capacity: int, last: bool) -> pa.RecordBatch:
    bins, fill = fitness(people[0], size, capacity)
    done = last or -bins <= -(-sum(size) // capacity)
    values = [pool, island, uids, np.array(size, np.int32).tobytes(), [_written(p, len(size)) for p in people], -bins, fill, done]
    kinds = [pa.int64(), pa.int32(), pa.binary(), pa.binary(), pa.list_(pa.binary()), pa.int32(), pa.float64(), pa.bool_()]
    return pa.RecordBatch.from_arrays([pa.array([v], k) for v, k in zip(values, kinds, strict=True)], ["pool", "island", "uids", "sizes", "people", "bins", "fill", "done"])


def _settle(capacity: int, islands: int) -> Callable:
    """A row for each island of a pool; one where best fit already reaches the fewest bins possible."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in runs(batches, "pool"):
            pool, uids, size = group.column("pool")[0].as_py(), group.column("uid").to_numpy().tobytes(), group.column("length").to_pylist()
            best = best_fit([], list(range(len(size))), size, capacity)
            if len(best) <= -(-sum(size) // capacity) or len(size) < 3:
                yield _row(pool, 0, uids, size, [best], capacity, True)
            else:
                for island in range(islands):
                    yield _row(pool, island, uids, size, settlers(size, capacity, island), capacity, False)

    return run


def _evolve(capacity: int, turn: int, last: bool) -> Callable:
    """Islands after one more epoch; the elite of the neighbour island takes the place of the least fit."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in batch.to_pylist():
                size, people = np.frombuffer(r["sizes"], np.int32).tolist(), [_bins(p) for p in r["people"]]
                if r["guest"] is not None:
                    people = [*people[:-1], _bins(r["guest"])]
                rng = random.Random(r["pool"] * 1_000_003 + r["island"] * 1_009 + turn)
                yield _row(r["pool"], r["island"], r["uids"], size, epoch(people, size, capacity, rng), capacity, last)

    return run


def _placed(capacity: int, last: bool) -> Callable:
    """(uid, length, sequence, offset) of the pieces of filled bins; sequence null: given back."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in batch.to_pylist():
                uid, size = np.frombuffer(r["uids"], np.int64), np.frombuffer(r["sizes"], np.int32).astype(np.int64)
                own = np.frombuffer(r["best"], np.int32)
                order = np.argsort(own, kind="stable")
                bins, length = own[order], size[order]
                first = np.concatenate([[True], bins[1:] != bins[:-1]])
                at = np.cumsum(length) - length
                offset = at - at[first][np.cumsum(first) - 1]
                keep = last | (np.bincount(bins, length)[bins] >= capacity - 1)
                name = np.minimum.reduceat(uid[order], np.flatnonzero(first))[np.cumsum(first) - 1]
                yield pa.RecordBatch.from_arrays([pa.array(uid[order]), pa.array(length), pa.array(name, mask=~keep), pa.array(offset, mask=~keep)], ["uid", "length", "sequence_id", "offset"])

    return run


def evolved(dealt: DataFrame, capacity: int, scratch: Scratch, name: str, islands: int = ISLANDS, epochs: int = EPOCHS) -> DataFrame:
    """(uids, sizes, best) of each pool of (pool, uid, length): the best packing that its islands find.

    Islands are rows of a table, so that each evolves in a task of its own; after every
    epoch the table is written and the elite of each island migrates to the next one.
    """
    parts = int(dealt.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    pools = dealt.repartition(parts, "pool").sortWithinPartitions("pool", "uid")
    state = scratch.keep(pools.mapInArrow(_settle(capacity, islands), _STATE), f"{name}-0")
    best = [state.where("done")]
    state = state.where("not done")
    for turn in range(epochs):
        if state.isEmpty():
            break
        guest = F.lit(None).cast("binary")
        if turn:
            moved = state.select("pool", F.pmod(F.col("island") + 1, F.lit(islands)).alias("island"), F.col("people")[0].alias("guest"))
            state = state.join(moved, ["pool", "island"])
        else:
            state = state.withColumn("guest", guest)
        state = scratch.keep(state.repartition(parts, "pool", "island").mapInArrow(_evolve(capacity, turn, turn == epochs - 1), _STATE), f"{name}-{turn + 1}")
        best.append(state.where("done"))
        # A pool is settled as soon as one of its islands is.
        state = state.join(state.where("done").select("pool").distinct(), "pool", "left_anti")
    every = best[0]
    for more in best[1:]:
        every = every.union(more)
    chosen = F.max(F.struct((-F.col("bins")).alias("few"), "fill", "island", F.col("people")[0].alias("best"), "uids", "sizes")).alias("x")
    return every.groupBy("pool").agg(chosen).select("x.uids", "x.sizes", "x.best")


def pack_documents(docs: DataFrame, tokenizer: str, capacity: int = 1024, key: str = "doc_id", text: str = "text", pool: int = POOL, rounds: int = ROUNDS, added: bool = False) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset of every piece; added: as in encode()."""
    spark = docs.sparkSession
    scratch = Scratch(spark, "packing")
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long"
    rows = id_text(docs, key, text).withColumnRenamed(key, "doc_id").mapInArrow(_pieces(tokenizer, capacity, added), schema)
    # The number is fixed once it is written; later reads see the same.
    pieces = scratch.keep(rows.withColumn("uid", F.monotonically_increasing_id()), "pieces")
    open_ = pieces.where(F.col("length") < capacity).select("uid", "length")
    placed = pieces.where(F.col("length") >= capacity).select("uid", F.col("uid").alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    for turn in range(rounds):
        last = turn == rounds - 1
        pools = max(1, -(-open_.count() // pool))
        dealt = open_.withColumn("pool", F.pmod(F.xxhash64("uid", F.lit(turn)), F.lit(pools)).cast("long"))
        best = evolved(dealt, capacity, scratch, f"islands-{turn}")
        found = scratch.keep(best.mapInArrow(_placed(capacity, last or pools == 1), "uid long, length long, sequence_id long, offset long"), f"round-{turn}")
        placed = placed.union(found.where("sequence_id is not null").select("uid", "sequence_id", "offset"))
        if pools == 1:
            break
        open_ = found.where("sequence_id is null").select("uid", "length")
    return pieces.join(placed, "uid").select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


def op10_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from geoagg import _tokenizer_assets

    return pack_documents(table(spark, sf_dir, "documents"), str(_tokenizer_assets.path("byte_bpe_50k.json")), added=True)
