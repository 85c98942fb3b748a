"""Prefix-free parsing: corpus order of highly repetitive bytes from two small suffix arrays.

Places whose next bytes hash to a trigger cut the texts into phrases that overlap by the
trigger, so that no suffix of a phrase (longer than a trigger) is a proper prefix of
another. The dictionary holds each distinct phrase once, the parse is the sequence of
phrases. A suffix of a text is ordered by the suffix of the phrase it starts in and then
by the parse that follows, so suffix arrays of the dictionary and of the parse give the
order of all places, and their cost follows the distinct content, not the copies.
"""

from __future__ import annotations

import numpy as np

from geoagg.llm.text import U, mix

#: Bytes of a trigger, and one place in so many is one.
TRIGGER, SPACING = 8, 24


def eights(data: np.ndarray) -> np.ndarray:
    """The eight bytes from each place on, as numbers (zeros beyond the end)."""
    return np.ndarray(data.size + 1, "<u8", np.concatenate([data, np.zeros(8, np.uint8)]), strides=(1,))


def suffix_ranks(symbols: np.ndarray, ends: np.ndarray, longest: int, first: int = 1) -> np.ndarray:
    """Rank of each place by its symbols up to its end, by prefix doubling; equal suffixes have equal ranks.

    symbols: ranks by the next `first` symbols; an end is below all symbols.
    """
    at = np.arange(symbols.size)
    rank = np.unique(symbols, return_inverse=True)[1]
    length = first
    while length < longest:
        later = at + length
        inside = later < ends
        follow = np.zeros(rank.size, np.int64)
        follow[inside] = rank[later[inside]] + 1
        rank = np.unique(rank * np.int64(rank.size + 1) + follow, return_inverse=True)[1]
        length *= 2
    return rank


def parse(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, text) of each phrase, in order; the end holds the next trigger."""
    n = data.size
    room = np.repeat(offsets[1:], np.diff(offsets)) - np.arange(n)
    cut = (mix(eights(data)[:n]) % U(SPACING) == U(0)) & (room > TRIGGER)
    cut[offsets[:-1][np.diff(offsets) > 0]] = True
    start = np.flatnonzero(cut)
    text = np.searchsorted(offsets, start, "right") - 1
    end = np.append(start[1:] + TRIGGER, n)
    return start, np.minimum(end, offsets[text + 1]), text


def corpus_order(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Places of the texts (bytes between offsets) in the order of their suffixes."""
    if not data.size:
        return np.zeros(0, np.int64)
    start, end, text = parse(data, offsets)
    raw = data.tobytes()
    known: dict[bytes, int] = {}
    phrase = np.array([known.setdefault(raw[a:b], len(known)) for a, b in zip(start.tolist(), end.tolist(), strict=True)])
    # The dictionary and the ranks of its suffixes.
    entries = list(known)
    size = np.array([len(e) for e in entries])
    base = np.cumsum(size) - size
    book = np.frombuffer(b"".join(entries), np.uint8)
    ends = np.repeat(base + size, size)
    seven = np.zeros(book.size, np.int64)
    for k in range(7):  # seven bytes at once, an end as 0
        inside = np.flatnonzero(np.arange(book.size) + k < ends)
        symbol = np.zeros(book.size, np.int64)
        symbol[inside] = book[inside + k].astype(np.int64) + 1
        seven = seven * 257 + symbol
    inner = suffix_ranks(seven, ends, int(size.max()), 7)
    # The parse, as ranks of whole phrases, and the ranks of its suffixes.
    last = np.searchsorted(text, text, "right")
    after = suffix_ranks(inner[base[phrase]], last, int(np.bincount(text).max()))
    # A place belongs to the phrase that starts last before it.
    own = np.repeat(np.arange(start.size), np.diff(np.append(start, data.size)))
    place = np.arange(data.size)
    following = np.where(own + 1 < last[own], after[np.minimum(own + 1, start.size - 1)] + 1, 0)
    return np.lexsort((following, inner[base[phrase[own]] + place - start[own]]))


def repeated_windows(data: np.ndarray, offsets: np.ndarray, width: int) -> np.ndarray:
    """Whether the window of so many bytes at each place (within its text) occurs at another place."""
    out = np.zeros(data.size, bool)
    room = np.repeat(offsets[1:], np.diff(offsets)) - np.arange(data.size)
    order = corpus_order(data, offsets)
    order = order[room[order] >= width]
    if order.size < 2:
        return out
    # Windows that are equal are neighbours in this order; their bytes decide.
    view = eights(data)
    a, b = order[:-1], order[1:]
    live = np.arange(a.size)
    for k in range(0, width, 8):
        differ = view[a[live] + k] ^ view[b[live] + k]
        if width - k < 8:
            differ &= U((1 << 8 * (width - k)) - 1)
        live = live[differ == 0]
    out[a[live]] = out[b[live]] = True
    return out
