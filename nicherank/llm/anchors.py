"""Runs of 200-byte windows by their smallest gram.

Two equal windows have the same smallest gram hash, so windows can be compared
in groups of one such hash (the anchor) without losing any pair: the idea of
minimisers, as used for counting long k-mers in genomes. Consecutive windows
with one anchor form a run; a run is described by its first window and its
number of windows, and its context is the bytes of all its windows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

from nicherank.llm.common import splitmix64

WINDOW = 200
GRAM = 32
#: Windows of one run, at most.
LONGEST = 512
#: Bytes that one numpy pass works on, about.
PASS = 1 << 20

_BYTE = splitmix64(np.arange(256, dtype=np.uint64))
_STEP = [np.uint64(int(x) | 1) for x in splitmix64(np.arange(1000, 1016, dtype=np.uint64))]


def gram_hashes(data: np.ndarray, gram: int = GRAM) -> np.ndarray:
    """Hashes of all grams (a power of two long), by doubling."""
    h, n, k = _BYTE[data], 1, 0
    while n < gram:
        h = h[:-n] * _STEP[k] + h[n:]
        h ^= h >> np.uint64(31)
        n, k = 2 * n, k + 1
    return splitmix64(h)


def sliding(values: np.ndarray, width: int, best) -> np.ndarray:
    """``best`` (minimum or maximum) of every ``width`` values, by doubling."""
    n = 1
    while 2 * n <= width:
        values = best(values[:-n], values[n:])
        n *= 2
    return best(values[: len(values) - (width - n)], values[width - n :]) if n < width else values


def runs(data: np.ndarray, ends: np.ndarray, window: int = WINDOW, gram: int = GRAM) -> tuple[np.ndarray, ...]:
    """Runs of the windows that lie inside one text.

    ``data`` is the concatenation of texts that end at ``ends``. Returns first
    window, number of windows, anchor, and how often the anchor's gram occurs
    in the context (a run with two occurrences can repeat a window itself).
    """
    none = np.zeros(0, np.int64)
    if len(data) < window:
        return none, none, none.astype(np.uint64), none
    h = gram_hashes(data, gram)
    w = window - gram + 1
    m = sliding(h, w, np.minimum)
    inside = np.zeros(len(data) + 1, np.int32)
    starts = np.concatenate([[0], ends[:-1]])
    long = ends - starts >= window
    np.add.at(inside, starts[long], 1)
    np.add.at(inside, ends[long] - window + 1, -1)
    ok = np.cumsum(inside)[: len(m)] > 0
    change = np.empty(len(m), bool)
    change[0] = True
    change[1:] = (m[1:] != m[:-1]) | (ok[1:] != ok[:-1])
    change[starts[starts < len(m)]] = True
    first = np.flatnonzero(change)
    count = np.diff(np.append(first, len(m)))
    keep = ok[first]
    first, count = first[keep], count[keep]
    if len(count) and count.max() > LONGEST:
        parts = -(-count // LONGEST)
        at = np.arange(parts.sum()) - np.repeat(np.cumsum(parts) - parts, parts)
        first, total = np.repeat(first, parts) + at * LONGEST, np.repeat(count, parts)
        count = np.minimum(total - at * LONGEST, LONGEST)
    if not len(first):
        return none, none, none.astype(np.uint64), none
    anchor = m[first]
    # grams that are the smallest of some window, by value and place
    padded = np.zeros(len(h) + w - 1, np.uint64)
    padded[w - 1 : w - 1 + len(m)] = np.where(ok, m, np.uint64(0))
    places = np.flatnonzero(sliding(padded, w, np.maximum) == h)
    values, number = np.unique(np.concatenate([h[places], anchor]), return_inverse=True)
    order = np.sort((number[: len(places)] << 40) | places)
    of = number[len(places) :] << 40
    seen = np.searchsorted(order, of | (first + count - 1 + window - gram), side="right") - np.searchsorted(order, of | first)
    return first, count, anchor, seen


def passes(texts: list[bytes], most: int = PASS, window: int = WINDOW) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """Texts in passes of bounded size: bytes, ends, row and offset of each
    part. A long text makes several parts that overlap by less than a window."""
    data: list[bytes] = []
    rows: list[int] = []
    offsets: list[int] = []
    held = 0
    for row, text in enumerate(texts):
        for at in range(0, max(1, len(text) - window + 1), most):
            part = text[at : at + most + window - 1] if len(text) > most else text
            data.append(part)
            rows.append(row)
            offsets.append(at)
            held += len(part)
            if held >= most:
                yield np.frombuffer(b"".join(data), np.uint8), np.cumsum([len(x) for x in data]), np.array(rows), np.array(offsets)
                data, rows, offsets, held = [], [], [], 0
    if data:
        yield np.frombuffer(b"".join(data), np.uint8), np.cumsum([len(x) for x in data]), np.array(rows), np.array(offsets)
