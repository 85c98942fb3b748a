"""Vectorised text primitives shared by the Arrow-side operators.

Every helper takes the raw UTF-8 buffer of many documents at once, so that splitting
into words and hashing any span costs a few numpy passes instead of a Python loop.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U = np.uint64

#: Bytes of text handled by one numpy pass.
SLICE_BYTES = 1 << 20

WHITE = np.zeros(256, bool)
WHITE[[0x20, *range(0x09, 0x0E)]] = True
#: Everything but ASCII letters, digits and bytes of non-ASCII characters.
NOT_ALNUM = np.zeros(256, bool)
NOT_ALNUM[[*range(0x00, 0x30), *range(0x3A, 0x61), *range(0x7B, 0x80)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def mix(x: np.ndarray) -> np.ndarray:
    """Finalising permutation of 64-bit values (public splitmix constants)."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U(27))
    x = x * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


#: Seeds of the two independent hash functions (lanes); both together are 128 bits.
LANES = (0x243F6A8885A308D3, 0x13198A2E03707344)
#: Longer spans are hashed by a keyed cryptographic function.
LONG_SPAN = 256
_TAIL = np.array([(1 << 8 * k) - 1 for k in range(9)], U)


def fold(state: np.ndarray, value: np.ndarray, lane: int = 0) -> np.ndarray:
    """The next state of a sequence hash; a permutation in either argument, and not linear in any."""
    return mix((state ^ value) * U(LANES[lane] | 1) + U(LANES[1 - lane]))


def span_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray, lane: int = 0, longest: int = LONG_SPAN) -> np.ndarray:
    """Hash of each span of bytes, eight bytes a step (cryptographic beyond the longest)."""
    size = end - start
    out = mix(size.astype(U) ^ U(LANES[lane]))
    if not start.size:
        return out
    padded = np.concatenate([data, np.zeros(8, np.uint8)])
    eights = np.ndarray(data.size + 1, "<u8", padded, strides=(1,))
    live, at, left = slice(None), start, np.minimum(size, longest)
    while at.size:
        out[live] = fold(out[live], eights[at] & _TAIL[np.minimum(left, 8)], lane)
        more = np.flatnonzero(left > 8)
        live = more if isinstance(live, slice) else live[more]
        at, left = at[more] + 8, left[more] - 8
    for k in np.flatnonzero(size > longest).tolist():
        digest = hashlib.blake2b(data[start[k] : end[k]].tobytes(), digest_size=8, key=LANES[lane].to_bytes(8, "little")).digest()
        out[k] = np.frombuffer(digest, "<u8")[0]
    return out


def window_hashes(values: np.ndarray, width: int, lane: int = 0) -> np.ndarray:
    """Hash of each stretch of so many neighbouring values, by doubling the length."""
    if values.size < width:
        return values[:0].astype(U)
    out, length = fold(np.full(1, U(width)), values.astype(U), lane), 1
    while length < width:
        step = min(length, width - length)
        out, length = fold(out[:-step], out[step:] * U(LANES[1 - lane] | 1), lane), length + step
    return out


def sequence_hash(values: np.ndarray) -> np.ndarray:
    """Hash of one whole sequence, as an array of one."""
    return window_hashes(values, values.size)


def slices(batch: pa.RecordBatch, limit: int = SLICE_BYTES) -> Iterator[tuple[pa.Array, np.ndarray, np.ndarray]]:
    """(ids, bytes, offsets) of runs of rows; columns: an id and binary text (null: empty)."""
    for row, data, offsets in row_slices(batch, limit):
        yield batch.column(0).slice(row, offsets.size - 1), data, offsets


def row_slices(batch: pa.RecordBatch, limit: int = SLICE_BYTES) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(number of the first row, bytes, offsets) of runs of rows."""
    text = batch.column(1)
    if text.null_count:
        text = text.fill_null(b"")
    text = text.cast(pa.large_binary())
    n = len(text)
    if not n:
        return
    offsets = np.frombuffer(text.buffers()[1], np.int64)[text.offset : text.offset + n + 1]
    data = np.frombuffer(text.buffers()[2] or b"", np.uint8)
    row = 0
    while row < n:
        end = max(row + 1, int(np.searchsorted(offsets, offsets[row] + limit, "right")) - 1)
        end = min(end, n)
        yield row, data[offsets[row] : offsets[end]], offsets[row : end + 1] - offsets[row]
        row = end


def words(data: np.ndarray, offsets: np.ndarray, separators: np.ndarray = WHITE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end of each word, and the number of words before each document."""
    if not data.size:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(offsets.size, np.int64)
    inside = ~separators[data]
    first, last = inside.copy(), inside.copy()
    first[1:] &= ~inside[:-1]
    last[:-1] &= ~inside[1:]
    cuts = offsets[(offsets > 0) & (offsets < data.size)]
    first[cuts] |= inside[cuts]
    last[cuts - 1] |= inside[cuts - 1]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def word_hashes(data: np.ndarray, offsets: np.ndarray, separators: np.ndarray = WHITE, lane: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hash of each word, and the number of words before each document."""
    starts, ends, before = words(data, offsets, separators)
    return span_hashes(data, starts, ends, lane), before


def signed(x: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(x).view(np.int64)


def sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    """Least value of each stretch of so many neighbours."""
    if x.size < width:
        return x[:0]
    step = 1
    while step * 2 <= width:
        x = np.minimum(x[:-step], x[step:])
        step *= 2
    rest = width - step
    return np.minimum(x[:-rest], x[rest:]) if rest else x
