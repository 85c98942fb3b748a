"""Substring dedup over word windows by level-wise doubling.

Windows of a quarter of the width are looked at first, all over the corpus: one that is
alone at that length can not be part of a repeated longer one. A window of twice the
length is a candidate only where its first and its last half are repeated, and only
candidates are asked about at that length, and so on until the full width is reached or
no candidate survives. Lengths below the width are compared by 32-bit fingerprints
within key ranges, because a false candidate is found out at the next length; the full
width by 128 bits (of 64-bit hashes of the words), with the first place of each content.

A slice of documents sends each key once a length, or twice where it has it more than
once (see slices.py).

Defined results: null text has no words; texts shorter than a window keep everything;
rows of one id are different documents for what they hold, but no occurrence is earlier
than another at the same start of the same id, so repeated rows keep or lose the same
words; a null id comes before all others, any other id is valid; an empty table gives an
empty result; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from geoagg.llm.common import Scratch, table
from geoagg.llm.slices import Question, Slice, by_range, packed, run_rounds, unpacked
from geoagg.llm.text import U, span_hashes, window_hashes, word_hashes, words


def covered(size: int, start: np.ndarray, width: int) -> np.ndarray:
    """Which symbols the windows at these starts cover."""
    delta = np.zeros(size + 1, np.int32)
    delta[start] = 1  # starts differ
    delta[start + width] -= 1
    return np.cumsum(delta[:-1]) > 0


def fingerprints(keys: np.ndarray) -> np.ndarray:
    """The 32 bits below those that name the range."""
    return (keys >> U(16)).astype(np.uint32)


class Levels(Question):
    result_schema = "doc_id long, n_words long, n_removed long, kept_sha256 string, kept binary"

    def __init__(self, width: int, shortest: int, with_text: bool):
        self.with_text = with_text
        self.lengths = [width]
        while -(-self.lengths[0] // 2) >= shortest and self.lengths[0] > 1:
            self.lengths.insert(0, -(-self.lengths[0] // 2))

    def repeated(self, part: Slice, values: np.ndarray, before: np.ndarray, turn: int, ranges: int) -> np.ndarray:
        """Places at which the windows of this round's length may start: both halves are known to be repeated."""
        length = self.lengths[turn]
        size = max(0, values.size - length + 1)
        fits = np.repeat(before[1:], np.diff(before))[:size] - np.arange(size) >= length
        if turn:
            at = self.repeated(part, values, before, turn - 1, ranges)
            good = np.zeros(values.size, bool)
            if at.size and turn - 1 in part.answers:
                keys = window_hashes(values, self.lengths[turn - 1])[at]
                distinct, own, n = np.unique(keys, return_inverse=True, return_counts=True)
                sent = np.repeat(distinct, np.minimum(n, 2))
                bits = self.bits(sent, part.answers[turn - 1], ranges)
                good[at] = bits[np.searchsorted(sent, distinct)][own]
            shift = length - self.lengths[turn - 1]
            fits &= good[:size] & good[shift : shift + size]
        return np.flatnonzero(fits)

    @staticmethod
    def bits(sent: np.ndarray, answers: dict[int, bytes], ranges: int) -> np.ndarray:
        out = np.zeros(sent.size, bool)
        for owner, a, b in by_range(sent, ranges):
            if owner in answers:
                out[a:b] = np.unpackbits(np.frombuffer(answers[owner], np.uint8), count=b - a).astype(bool)
        return out

    def last(self, part: Slice, values: np.ndarray, before: np.ndarray, ranges: int) -> tuple[np.ndarray, ...]:
        """Candidates of full width (places, number of the content), and of each content the key, second hash, first (known, id, start)."""
        at = self.repeated(part, values, before, len(self.lengths) - 1, ranges)
        doc = np.searchsorted(before, at, "right") - 1
        known = part.ids.is_valid().to_numpy(zero_copy_only=False)[doc].astype(np.uint8)
        ids = part.ids.fill_null(0).to_numpy()[doc]
        start = (at - before[doc]).astype(np.int32)
        key, other = (window_hashes(values, self.lengths[-1], lane)[at] for lane in (0, 1))
        order = np.lexsort((start, ids, known, other, key))
        k, o = key[order], other[order]
        first = np.concatenate([[True], (k[1:] != k[:-1]) | (o[1:] != o[:-1])]) if k.size else np.zeros(0, bool)
        content = np.empty(at.size, np.int64)
        content[order] = np.cumsum(first) - 1
        lead = order[first]
        return at, content, key[lead], other[lead], known[lead], ids[lead], start[lead], known, ids, start

    def ask(self, turn: int, part: Slice, ranges: int) -> Iterator[tuple[int, bytes]]:
        values, before = word_hashes(part.data, part.offsets)
        if turn < len(self.lengths) - 1:
            keys = window_hashes(values, self.lengths[turn])[self.repeated(part, values, before, turn, ranges)]
            distinct, n = np.unique(keys, return_counts=True)
            sent = np.repeat(distinct, np.minimum(n, 2))
            prints = fingerprints(sent)
            for owner, a, b in by_range(sent, ranges):
                yield owner, prints[a:b].tobytes()
            return
        _, _, *columns = self.last(part, values, before, ranges)[:7]
        for owner, a, b in by_range(columns[0], ranges):
            yield owner, packed(*(c[a:b] for c in columns))

    def answer(self, turn: int, keys: list[bytes]) -> list[bytes | None]:
        if turn < len(self.lengths) - 1:
            each = [np.frombuffer(k, np.uint32) for k in keys]
            flat = np.concatenate(each)
            order = np.argsort(flat, kind="stable")
            x = flat[order]
            same = x[1:] == x[:-1]
            again = np.zeros(flat.size, bool)
            again[order] = np.concatenate([[False], same]) | np.concatenate([same, [False]])
        else:
            columns = [unpacked(k, U, U, np.uint8, np.int64, np.int32) for k in keys]
            each = [c[0] for c in columns]
            key, other, known, ids, start = (np.concatenate([c[j] for c in columns]) for j in range(5))
            order = np.lexsort((start, ids, known, other, key))
            place = [c[order] for c in (key, other, known, ids, start)]
            differs = lambda cs: np.concatenate([[True], np.logical_or.reduce([c[1:] != c[:-1] for c in cs])])
            lead = np.flatnonzero(differs(place[:2]))
            # The first place of a content, also where several slices have it (repeated rows), stays.
            run_ = np.cumsum(differs(place)) - 1
            content = np.cumsum(differs(place[:2])) - 1
            again = np.zeros(key.size, bool)
            again[order] = run_ != run_[lead][content]
        edge = np.cumsum([0, *(e.size for e in each)])
        return [np.packbits(again[a:b]).tobytes() if again[a:b].any() else None for a, b in zip(edge, edge[1:], strict=False)]

    def result(self, part: Slice, ranges: int) -> pa.RecordBatch:
        begins, ends, before = words(part.data, part.offsets)
        hit = np.zeros(begins.size, bool)
        values = span_hashes(part.data, begins, ends)
        if begins.size:
            at, content, key, _, lead_known, lead_id, lead_start, known, ids, start = self.last(part, values, before, ranges)
            late = self.bits(key, part.answers.get(len(self.lengths) - 1, {}), ranges)[content]
            # The slice's first place of a content stays unless there is an earlier one elsewhere.
            late |= (known != lead_known[content]) | (ids != lead_id[content]) | (start != lead_start[content])
            hit = covered(begins.size, at[late], self.lengths[-1])
        total = np.concatenate([[0], np.cumsum(hit)])
        kept = np.flatnonzero(~hit)
        cuts = np.searchsorted(kept, before)
        raw = part.data.tobytes()
        a, b = begins[kept].tolist(), ends[kept].tolist()
        sha, rest = [], []
        for low, high in zip(cuts.tolist(), cuts[1:].tolist(), strict=False):
            text = b" ".join([raw[x:y] for x, y in zip(a[low:high], b[low:high], strict=True)])
            sha.append(hashlib.sha256(text).hexdigest())
            rest.append(text if self.with_text else None)
        return pa.RecordBatch.from_arrays([part.ids, pa.array(np.diff(before)), pa.array(total[before[1:]] - total[before[:-1]]), pa.array(sha), pa.array(rest, pa.binary())], ["doc_id", "n_words", "n_removed", "kept_sha256", "kept"])


def substring_dedup(docs: DataFrame, width: int = 20, key: str = "doc_id", text: str = "text", with_text: bool = False, shortest: int = 5) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 and, if asked for, the words kept, of every row.

    Removes the words of each window that also starts earlier (smaller id, or earlier in
    the document). shortest: no length below it is tried.
    """
    question = Levels(width, shortest, with_text)
    out = run_rounds(docs, question, len(question.lengths), Scratch(docs.sparkSession, "levels"), key, text)
    return out if with_text else out.drop("kept")


def op3_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup(table(spark, sf_dir, "documents"))
