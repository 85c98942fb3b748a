"""Dedup of byte strings by prefix-free parsing, distributed by trigger.

1. Dictionary. The trigger of a window is its least rolling gram hash; consecutive
   windows of one trigger are a phrase, the text that they span together. Equal windows
   have equal triggers, so phrases meet at the owner of their trigger, as 128-bit names,
   once a slice. A phrase that occurs more than once is repeated as a whole. Where a
   trigger has several phrases, or occurs twice in one, their windows have to be
   ordered, and one slice of each phrase is asked for its bytes.
2. Order. The owner parses those bytes once more and merges the suffix arrays of
   dictionary and parse into the order of all places (see prefix_free.py). Equal windows
   are neighbours in it; they are compared byte by byte before anything is removed.

Texts stay in their slices (see slices.py); a phrase crosses the shuffle at most once a
slice as a name, and once in all as bytes.

Defined results: null text has no bytes; texts shorter than a window keep everything;
rows are different documents whatever their ids (null ones too), so repeated rows of
`width` bytes or more lose everything; an empty table gives an empty result; extra
columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from geoagg.llm.common import Scratch, table
from geoagg.llm.prefix_free import repeated_windows
from geoagg.llm.slices import Question, Slice, by_range, packed, run_rounds, unpacked
from geoagg.llm.substring_dedup import covered
from geoagg.llm.text import U, mix, sliding_min, span_hashes

#: Bytes that are ordered at once, unless one trigger has more.
ORDERED_BYTES = 512 << 10
_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)
_POWERS = [np.ones(1, U), np.ones(1, U)]


def rolling(data: np.ndarray, width: int) -> np.ndarray:
    """Rolling hash of each string of so many bytes. It only chooses triggers: no two places are held to be equal for it."""
    if _POWERS[0].size <= data.size:
        for k, base in enumerate((_BASE, _INVERSE)):
            _POWERS[k] = np.full(data.size + (1 << 20), U(base), U)
            _POWERS[k][0] = U(1)
            np.multiply.accumulate(_POWERS[k], out=_POWERS[k])
    sums = np.zeros(data.size + 1, U)
    np.cumsum((data.astype(U) + U(1)) * _POWERS[0][: data.size], out=sums[1:])
    return mix((sums[width:] - sums[:-width]) * _POWERS[1][: data.size - width + 1])


@dataclass
class Phrases:
    """Phrases of a slice, and its distinct ones sorted by trigger and name."""

    start: np.ndarray
    windows: np.ndarray
    entry: np.ndarray
    trigger: np.ndarray
    names: tuple[np.ndarray, np.ndarray]
    #: 1: more than once in the slice; 2: windows may repeat within it.
    flags: np.ndarray
    sample: np.ndarray


class Order(Question):
    result_schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary"

    def __init__(self, width: int, gram: int, with_text: bool):
        self.width, self.gram, self.with_text = width, gram, with_text

    def phrases(self, part: Slice) -> Phrases:
        data, offsets, width = part.data, part.offsets, self.width
        none = np.zeros(0, np.int64)
        if data.size < width:
            return Phrases(none, none, none, none.view(U), (none.view(U), none.view(U)), none.astype(np.uint8), none)
        reach = width - self.gram
        grams = rolling(data, self.gram)
        trigger = sliding_min(grams, reach + 1)
        # Grams that are the least of some window: the largest such least value is their own.
        pad = np.full(reach, ~U(0))
        spots = np.flatnonzero(grams == ~sliding_min(np.concatenate([pad, ~trigger, pad]), reach + 1))
        room = np.repeat(offsets[1:], np.diff(offsets))[: trigger.size] - np.arange(trigger.size) >= width
        first, last = room.copy(), room.copy()
        first[1:] &= ~room[:-1] | (trigger[1:] != trigger[:-1])
        last[:-1] &= ~room[1:] | (trigger[1:] != trigger[:-1])
        start = np.flatnonzero(first)
        windows = np.flatnonzero(last) + 1 - start
        low, high = np.searchsorted(spots, start), np.searchsorted(spots, start + windows + reach)
        owner = np.repeat(np.arange(start.size), high - low)
        spot = spots[np.arange(owner.size) - np.repeat(np.cumsum(high - low) - high, high - low)]
        inner = np.bincount(owner[grams[spot] == trigger[start][owner]], minlength=start.size) > 1
        ends = start + windows - 1 + width
        a, b = (span_hashes(data, start, ends, lane, 1 << 16) for lane in (0, 1))
        v = mix(trigger[start] ^ U(_BASE))  # least hashes are small; key ranges are to be even
        order = np.lexsort((b, a, v))
        new = np.concatenate([[True], (v[order][1:] != v[order][:-1]) | (a[order][1:] != a[order][:-1]) | (b[order][1:] != b[order][:-1])]) if order.size else np.zeros(0, bool)
        entry = np.empty(start.size, np.int64)
        entry[order] = np.cumsum(new) - 1
        lead = order[new]
        flags = (np.bincount(entry, minlength=lead.size) > 1).astype(np.uint8) | inner[lead].astype(np.uint8) << 1
        return Phrases(start, windows, entry, v[lead], (a[lead], b[lead]), flags, lead)

    @staticmethod
    def said(p: Phrases, part: Slice, ranges: int) -> np.ndarray:
        """The owner's word on each distinct phrase: 1 it is repeated as a whole, 2 its bytes are wanted."""
        out = np.zeros(p.trigger.size, np.uint8)
        for owner, a, b in by_range(p.trigger, ranges):
            if owner in part.answers.get(0, {}):
                out[a:b] = unpacked(part.answers[0][owner], np.uint8)[0]
        return out

    def ask(self, turn: int, part: Slice, ranges: int) -> Iterator[tuple[int, bytes]]:
        p = self.phrases(part)
        if not turn:
            for owner, a, b in by_range(p.trigger, ranges):
                yield owner, packed(p.trigger[a:b], p.names[0][a:b], p.names[1][a:b], p.flags[a:b])
            return
        wanted = self.said(p, part, ranges) & 2 > 0
        for owner, a, b in by_range(p.trigger, ranges):
            own = p.sample[a:b][wanted[a:b]]
            if own.size:
                size = (p.windows[own] - 1 + self.width).astype(np.int64)
                v = p.trigger[a:b][wanted[a:b]]
                places = np.repeat(p.start[own] - (np.cumsum(size) - size), size) + np.arange(size.sum())
                yield owner, own.size.to_bytes(8, "little") + size.tobytes() + v.tobytes() + packed(part.data[places])

    def answer(self, turn: int, keys: list[bytes]) -> list[bytes | None]:
        if not turn:
            columns = [unpacked(k, U, U, U, np.uint8) for k in keys]
            v, a, b, flags = (np.concatenate([c[j] for c in columns]) for j in range(4))
            edge = np.cumsum([0, *(c[0].size for c in columns)])
            order = np.lexsort((b, a, v))
            x = [c[order] for c in (v, a, b)]
            group = np.concatenate([[True], x[0][1:] != x[0][:-1]])
            content = group | np.concatenate([[True], (x[1][1:] != x[1][:-1]) | (x[2][1:] != x[2][:-1])])
            of, own = np.cumsum(content) - 1, np.cumsum(group) - 1
            whole = (np.bincount(of) > 1) | (np.bincount(of, flags[order] & 1) > 0)
            mixed = (np.bincount(own, content) > 1) | (np.bincount(own, flags[order] & 2) > 0)
            word = np.zeros(v.size, np.uint8)
            word[order] = whole[of].astype(np.uint8) | ((mixed[own] & content).astype(np.uint8) << 1)
            return [packed(word[s:e]) if word[s:e].any() else None for s, e in zip(edge, edge[1:], strict=False)]
        sizes, triggers, pieces = [], [], []
        for k in keys:
            n = int.from_bytes(k[:8], "little")
            sizes.append(np.frombuffer(k[8 : 8 + 8 * n], np.int64))
            triggers.append(np.frombuffer(k[8 + 8 * n : 8 + 16 * n], U))
            pieces.append(unpacked(k[8 + 16 * n :], np.uint8)[0])
        edge = np.cumsum([0, *(p.size for p in pieces)])
        data, size, trigger = np.concatenate(pieces), np.concatenate(sizes), np.concatenate(triggers)
        pieces.clear()
        again = self.ordered(data, size, trigger)
        # One bit a window: the places of each phrase but for the last of its bytes.
        out = []
        for s, e, own in zip(edge, edge[1:], sizes, strict=False):
            window = np.repeat(np.cumsum(own), own) - np.arange(e - s) >= self.width
            out.append(np.packbits(again[s:e][window]).tobytes() if again[s:e].any() else None)
        return out

    def ordered(self, data: np.ndarray, size: np.ndarray, trigger: np.ndarray) -> np.ndarray:
        """Whether the window at each place is repeated. Equal windows have one trigger, so some triggers at a time are ordered."""
        out = np.zeros(data.size, bool)
        start = np.cumsum(size) - size
        order = np.argsort(trigger, kind="stable")
        ends = np.flatnonzero(np.append(trigger[order][1:] != trigger[order][:-1], True)) + 1
        total = np.cumsum(size[order])
        low = 0
        while low < order.size:
            reach = np.searchsorted(total[ends - 1], (total[low - 1] if low else 0) + ORDERED_BYTES, "right") - 1
            high = int(ends[max(reach, np.searchsorted(ends, low, "right"))])
            own = order[low:high]
            n = size[own]
            places = np.repeat(start[own] - (np.cumsum(n) - n), n) + np.arange(n.sum())
            out[places] = repeated_windows(data[places], np.concatenate([[0], np.cumsum(n)]), self.width)
            low = high
        return out

    def repeats(self, part: Slice, ranges: int) -> np.ndarray:
        """Starts of the slice's repeated windows."""
        p = self.phrases(part)
        said = self.said(p, part, ranges)
        whole = said[p.entry] & 1 > 0
        run = lambda start, n: np.repeat(start - (np.cumsum(n) - n), n) + np.arange(n.sum())
        out = [run(p.start[whole], p.windows[whole])]
        for owner, a, b in by_range(p.trigger, ranges):
            if owner in part.answers.get(1, {}):
                own = p.sample[a:b][said[a:b] & 2 > 0]
                at = run(p.start[own], p.windows[own])
                hit = np.unpackbits(np.frombuffer(part.answers[1][owner], np.uint8), count=at.size).astype(bool)
                out.append(at[hit])
        return np.unique(np.concatenate(out))

    def result(self, part: Slice, ranges: int) -> pa.RecordBatch:
        hit = covered(part.data.size, self.repeats(part, ranges), self.width)
        n, gone, spans, sha, left = [], [], [], [], []
        for a, b in zip(part.offsets.tolist(), part.offsets[1:].tolist(), strict=False):
            own = hit[a:b]
            rest = part.data[a:b][~own].tobytes()
            n.append(b - a)
            gone.append(b - a - len(rest))
            spans.append(int(own[:1].sum() + (own[1:] & ~own[:-1]).sum()))
            sha.append(hashlib.sha256(rest).hexdigest())
            left.append(rest if self.with_text else None)
        return pa.RecordBatch.from_arrays([part.ids, *(pa.array(x, pa.int64()) for x in (n, gone, spans)), pa.array(sha), pa.array(left, pa.binary())], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"])


def suffix_dedup(docs: DataFrame, width: int = 200, key: str = "doc_id", text: str = "text", with_text: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 and, if asked for, the bytes kept, of every row.

    Removes the bytes of each string of `width` bytes that also starts anywhere else.
    """
    out = run_rounds(docs, Order(width, max(1, width // 4), with_text), 2, Scratch(docs.sparkSession, "order"), key, text)
    return out if with_text else out.drop("kept")


def op8_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup(table(spark, sf_dir, "documents"))
