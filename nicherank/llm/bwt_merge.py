"""Merging Burrows-Wheeler transforms of shards by interleave refinement.

Strings are read as words of ``stride`` bytes: the suffix at byte ``i`` has the
word at ``i`` as its first symbol and the suffix at ``i + stride`` as its rest, so
that ``stride`` interleaved symbol sequences stand for one string and a prefix of
``depth * stride`` bytes is ``depth`` symbols long. Symbols are exact ranks of
words, those of long words being ranks of pairs of ranks of shorter ones.

Every shard has the sorted order of its own suffixes and, in that order, the
symbol before each suffix: its transform. Shards are merged without comparing a
suffix with another: an interleave says which shard each merged slot comes from.
One round reads the shards' transforms through the interleave and distributes
the slots stably by symbol, which makes an interleave that is right for one
symbol more. Slots whose prefixes begin to differ in a round get their common
prefix length from it. After ``depth`` rounds, slots with no boundary between
them share ``depth * stride`` bytes: a repeated interval.
"""

from __future__ import annotations

import numpy as np

#: Bytes of a short word, and how many make the word of a window that they divide.
STRIDE = 8
LONG = 5


class Shard:
    """Suffixes of some strings in sorted order (up to the depth), and the
    transform. The empty suffix of every sequence comes first; symbol 0 stands
    before the first suffix of a sequence."""

    __slots__ = ("order", "before", "empty")

    def __init__(self, order: np.ndarray, before: np.ndarray, empty: int):
        self.order, self.before, self.empty = order, before, empty


def numbered(words: np.ndarray, at: np.ndarray, n: int) -> np.ndarray:
    """Ranks (from 1) of the words at some of ``n`` places, and 0 elsewhere."""
    values, ranks = np.unique(words, return_inverse=True)
    out = np.zeros(n, np.uint16 if len(values) < (1 << 16) - 1 else np.uint32)
    out[at] = ranks + 1
    return out


def symbols(data: np.ndarray, ends_at: np.ndarray, words: int = 1) -> np.ndarray:
    """Rank (from 1) of the ``words`` short words at every position that has them
    whole, else 0. ``ends_at`` is the end of the string of each position."""
    n = len(data)
    left = ends_at - np.arange(n)
    padded = np.concatenate([data, np.zeros(STRIDE - 1, np.uint8)])
    short = np.lib.stride_tricks.sliding_window_view(padded, STRIDE).copy().view(np.uint64).reshape(-1)
    at = np.flatnonzero(left >= STRIDE)
    power = numbered(short[at], at, n)
    out, have, size = None, 0, 1
    while True:
        if words & size:
            if out is None:
                out = power
            else:
                at = np.flatnonzero(left >= (have + size) * STRIDE)
                out = numbered(out[at].astype(np.uint64) << np.uint64(32) | power[at + have * STRIDE], at, n)
            have += size
        if have == words:
            return out
        at = np.flatnonzero(left >= 2 * size * STRIDE)
        power = numbered(power[at].astype(np.uint64) << np.uint64(32) | power[at + size * STRIDE], at, n)
        size *= 2


def build_shard(ranks: np.ndarray, starts_at: np.ndarray, ends_at: np.ndarray, depth: int, offset: int = 0, stride: int = STRIDE) -> Shard:
    """Sort one shard's suffixes by ``depth`` symbols, last symbol first, and
    read off its transform."""
    padded = np.concatenate([ranks, np.zeros(stride * depth, ranks.dtype)])
    order = np.flatnonzero(ranks)
    last = order[np.where(order + stride < ends_at[order], padded[order + stride], 0) == 0]
    for h in range(depth - 1, -1, -1):
        place = order + h * stride
        key = np.where(place < ends_at[order], padded[place], 0) if h else ranks[order]
        order = order[np.argsort(key, kind="stable")]
    previous = order - stride
    before = np.where(previous >= starts_at[order], ranks[np.maximum(previous, 0)], 0)
    return Shard(np.concatenate([np.full(len(last), -1), order + offset]), np.concatenate([ranks[last], before]).astype(ranks.dtype), len(last))


def merge(shards: list[Shard], depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Suffixes of all shards in merged order (-1 for empty ones), and the
    number of symbols that each shares with the one before it (``depth`` stands
    for that or more)."""
    before = np.concatenate([s.before for s in shards])
    n, empty = len(before), sum(s.empty for s in shards)
    kind = np.uint8 if len(shards) < 256 else np.uint16
    top = np.repeat(np.arange(len(shards), dtype=kind), [s.empty for s in shards])
    source = np.concatenate([top, np.repeat(np.arange(len(shards), dtype=kind), [len(s.order) - s.empty for s in shards])])
    common = np.full(n, depth, np.int16)
    group = np.zeros(n, np.int32)
    chars = np.empty_like(before)
    split = np.empty(n, bool)
    for h in range(1, depth + 1):
        chars[np.argsort(source, kind="stable")] = before
        turn = np.argsort(chars, kind="stable")
        seen, was = chars[turn], group[turn]
        split[1:] = (seen[1:] != seen[:-1]) | (was[1:] != was[:-1])
        # the empty suffixes keep their place at the top, as one group
        split[:empty] = False
        split[[0, empty] if empty < n else [0]] = True
        source = np.concatenate([top, source[turn[empty:]]])
        common[split & (common == depth)] = h - 1
        group = np.cumsum(split, dtype=np.int32)
    order = np.empty(n, np.int64)
    order[np.argsort(source, kind="stable")] = np.concatenate([s.order for s in shards])
    return order, common


def repeated(texts: list[bytes], starts_of: list[int], weights: list[int], window: int, shards: int = 4) -> list[np.ndarray]:
    """For each text, which of its first ``starts_of`` windows occur again:
    among all these windows, counted with their texts' weights, twice or more."""
    if window % STRIDE:
        raise ValueError("the window must be a multiple of the stride")
    words = LONG if window % (LONG * STRIDE) == 0 else 1
    stride = words * STRIDE
    depth = window // stride
    sizes = np.array([len(t) for t in texts])
    ends = np.cumsum(sizes)
    starts = ends - sizes
    data = np.frombuffer(b"".join(texts), np.uint8)
    starts_at, ends_at = np.repeat(starts, sizes), np.repeat(ends, sizes)
    ranks = symbols(data, ends_at, words)
    cuts = np.searchsorted(ends, np.linspace(0, len(data), min(shards, len(texts)) + 1)[1:-1], side="right")
    bounds = np.unique([0, *cuts, len(texts)]).tolist()
    parts = []
    for a, b in zip(bounds, bounds[1:]):
        lo, hi = int(starts[a]), int(ends[b - 1])
        parts.append(build_shard(ranks[lo:hi], starts_at[lo:hi] - lo, ends_at[lo:hi] - lo, depth, lo, stride))
    order, common = merge(parts, depth)
    weight = np.zeros(len(data) + 1, np.int64)  # the last entry is for empty suffixes
    for s, n, w in zip(starts.tolist(), starts_of, weights):
        weight[s : s + n] = w
    own, interval = weight[order], np.cumsum(common < depth)
    again = (np.bincount(interval, own)[interval] >= 2) & (own > 0)
    hit = np.zeros(len(data), bool)
    hit[order[again]] = True
    return [hit[s : s + n] for s, n in zip(starts.tolist(), starts_of)]
