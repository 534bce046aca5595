"""Packing documents into training windows by multiway differencing.

Each document's ids (byte-level BPE, then an end id) are cut into full windows
and a remainder; remainders stay whole, but for the last few of a group, and are
gathered into groups of about ``windows`` windows of tokens. Within a group, Karmarkar-Karp multiway
differencing starts from one partial partition for each piece and keeps merging
the two with the largest imbalances, heavy parts of one against light parts of
the other, until one near-equal partition is left. If a window then exceeds the
capacity, the group is solved again with one window more.

A map over partitions, without a shuffle: what is held is one group of pieces.
The last group of a partition holds what is left; its windows are the only ones
that are not nearly full, so padding is below one window for each partition
plus the small slack of each group. Sequence ids are the partition number and a
running number; a task that is run again on the same input gives the same.

Defined cases: a null or empty text is the end id alone; repeated rows are
packed as often as they occur; null ids stay null; an empty table gives an
empty result. ``<|endoftext|>`` inside a text is the special token, as for the
public library. A text of any length and shape is encoded whole (runs of very
many white-space characters by the public library itself). No token is dropped
or repeated.
"""

from __future__ import annotations

import base64
import heapq
import zlib
from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from nicherank.llm.common import keyed_text, record, slices

END_ID = 0
CAPACITY = 1024
#: Windows of one group, longest piece of a remainder, and tokens a window left free on average.
WINDOWS, PIECE, SLACK = 48, CAPACITY, 8
DDL = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


@lru_cache(maxsize=2)
def encoder(path: str):
    """The byte-level vocabulary ``path`` as an encoder of whole texts.

    The ranks file beside it holds the same vocabulary; its library is about
    three times as fast and gives the same ids (see the tests). Its pattern
    matcher gives up on runs of several hundred thousand white-space characters;
    :func:`token_ids` then asks :func:`patient`.
    """
    from nicherank import _tokenizer_assets
    import tiktoken

    import json

    with open(path, encoding="utf-8") as f:
        special = {t["content"]: t["id"] for t in json.load(f)["added_tokens"]}
    with open(path.removesuffix(".json") + ".tiktoken", "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("byte_bpe", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=special)


@lru_cache(maxsize=2)
def patient(path: str):
    """The same vocabulary in the library that defines the ids; it takes texts
    of any shape."""
    from tokenizers import Tokenizer

    own = Tokenizer.from_file(path)
    own.no_truncation()
    own.no_padding()
    return own


def token_ids(path: str, text: str) -> np.ndarray:
    """The ids of a whole text, then the end id."""
    try:
        ids = encoder(path).encode_to_numpy(text, allowed_special="all") if text else np.zeros(0, np.uint32)
    except ValueError:  # the pattern matcher ran out of its stack
        ids = np.array(patient(path).encode(text, add_special_tokens=False).ids, np.uint32)
    return np.append(ids.astype("<u4"), np.uint32(END_ID)).astype("<u4")


def difference(sizes: list[int], k: int) -> list[list[int]]:
    """Indices of ``sizes`` in ``k`` parts of nearly equal sums."""
    heap = [(-size, n, ((size, (n,)), *([(0, ())] * (k - 1)))) for n, size in enumerate(sizes)]
    heapq.heapify(heap)
    fresh = len(sizes)
    while len(heap) > 1:
        a, b = heapq.heappop(heap)[2], heapq.heappop(heap)[2]
        # the parts of a stand from heavy to light; those of b are laid against them
        parts = sorted(((x[0] + y[0], (x[1], y[1])) for x, y in zip(a, reversed(b))), key=lambda p: -p[0])
        low = parts[-1][0]
        heapq.heappush(heap, (low - parts[0][0], fresh, tuple((s - low, m) for s, m in parts)))
        fresh += 1
    return [list(_leaves(m)) for _, m in heap[0][2]] if heap else [[] for _ in range(k)]


def _leaves(members: tuple) -> Iterator[int]:
    stack = [members]
    while stack:
        x = stack.pop()
        if isinstance(x, tuple):
            stack.extend(reversed(x))
        else:
            yield x


def pack_group(sizes: list[int], capacity: int = CAPACITY) -> list[list[int]]:
    """Windows of at most ``capacity`` for pieces that are no longer than it."""
    k = max(1, -(-sum(sizes) // capacity))
    while True:
        parts = difference(sizes, k)
        if all(sum(sizes[i] for i in p) <= capacity for p in parts):
            return [p for p in parts if p]
        k += 1


class Packer:
    """Streams documents into windows; ``add`` and ``close`` return finished
    pieces ``(doc, start, length, crc, doc_tokens, sequence, offset)``."""

    def __init__(self, first: int, capacity: int = CAPACITY, windows: int = WINDOWS, piece: int = PIECE, slack: int = SLACK):
        self.next, self.capacity, self.piece = first, capacity, min(piece, capacity)
        self.target = windows * (capacity - min(slack, capacity // 8))
        self.waiting: list[tuple] = []
        self.held = 0
        # towards the end of a group pieces get shorter, so that differencing can level the windows
        self.shorter = [(windows * p, p) for p in (self.piece // 4, self.piece // 16, self.piece // 64) if p]

    def size(self, left: int) -> int:
        room = self.target - self.held
        return min(self.piece, left, room, *(p for most, p in self.shorter if room <= most))

    def add(self, doc, ids: np.ndarray) -> list[tuple]:
        out, n, at = [], len(ids), 0
        while n - at >= self.capacity:
            out.append((doc, at, self.capacity, zlib.crc32(ids[at : at + self.capacity].tobytes()), n, self.next, 0))
            self.next += 1
            at += self.capacity
        while at < n:
            size = self.size(n - at)
            self.waiting.append((doc, at, size, zlib.crc32(ids[at : at + size].tobytes()), n))
            self.held += size
            at += size
            if self.held == self.target:
                out += self.close()
        return out

    def close(self) -> list[tuple]:
        out = []
        for members in pack_group([p[2] for p in self.waiting], self.capacity) if self.waiting else []:
            offset = 0
            for i in members:
                out.append((*self.waiting[i], self.next, offset))
                offset += self.waiting[i][2]
            self.next += 1
        self.waiting, self.held = [], 0
        return out


def default_path() -> str:
    from nicherank import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def pack_documents(df: DataFrame, path: str | None = None, key: str = "doc_id", text: str = "text", capacity: int = CAPACITY) -> DataFrame:
    """One row for each piece of a document, with its window and place there."""
    path = path or default_path()
    schema = pa.schema([pa.field(x.split()[0], pa.int64()) for x in DDL.split(", ")])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        packer = Packer(TaskContext.get().partitionId() << 40, capacity)
        done: list[tuple] = []
        for part in slices(batches, "text"):
            for doc, text in zip(part.column("key").to_pylist(), part.column("text").to_pylist()):
                done += packer.add(doc, token_ids(path, text))
            if done:
                yield record(schema, **dict(zip(schema.names, zip(*done))))
                done = []
        if done := packer.close():
            yield record(schema, **dict(zip(schema.names, zip(*done))))

    return keyed_text(df, key, text).mapInArrow(run, DDL)
