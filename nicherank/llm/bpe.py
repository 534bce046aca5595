"""BPE by backtracking over longest token matches, and offset-table decoding.

A piece of text is encoded left to right. At each position an Aho-Corasick
automaton gives the longest token that starts there; it may follow the token
before it only if the pair is compatible, that is if no merge of lower rank
would have bound symbols across their border. Otherwise shorter prefixes are
tried, and with none left the last token is given up; a position once given up
is never entered again, so the work is linear in the piece. The result is the
one that merging pairs by rank gives.

Decoding and the digests gather whole token strings through an offset table in
numpy.

Defined cases: a null or empty text has no ids; both digests are then those of
the empty string. Special tokens inside a text are found before anything else,
as the public library does by default. Repeated rows and ids, and null ids, are
kept as they are; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import re
from array import array
from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from nicherank.llm.common import keyed_text, record, slices

#: Unicode White_Space, as the vocabulary's normaliser understands ``\\s``.
WORDS = re.compile("[^\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]+")
#: Pieces of a lower-case printable ASCII word (the vocabulary's own pattern, restricted to ASCII).
ASCII_PIECES = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[a-z]+|[0-9]|[^a-z0-9]+")
PLAIN = re.compile(r"[!-~]+\Z")
#: A last symbol that carries the end-of-word mark is shifted out of the plane of byte symbols.
SHIFT = 0x1000
CACHED_WORDS = 500_000


class BacktrackingBpe:
    """Encoder for one list of merges.

    ``vocab`` maps token text to id, ``merges`` lists pairs by rank,
    ``end_mark`` is the suffix that closes a word (or None).
    """

    def __init__(self, vocab: dict[str, int], merges: Iterable[tuple[str, str]], end_mark: str | None = None):
        import ahocorasick

        def symbols(token: str) -> str:
            if end_mark and token.endswith(end_mark):
                token = token[: -len(end_mark)]
                return token[:-1] + chr(ord(token[-1]) + SHIFT)
            return token

        merges = list(merges)
        made = {a + b for a, b in merges}
        base = [t for t in vocab if t not in made]
        self.rank: dict[str, int] = {}
        self.ids: list[int] = []
        self.lengths: list[int] = []
        self.left: list[int] = []
        self.right: list[int] = []
        self.pairs: dict[int, int] = {}
        for t in base:
            self._add(symbols(t), vocab[t], -1, -1)
        for a, b in merges:
            whole = symbols(a + b)
            x, y = self.rank[symbols(a)], self.rank[symbols(b)]
            if whole not in self.rank:
                self._add(whole, vocab[a + b], x, y)
            self.pairs[x << 32 | y] = self.rank[whole]
        self.end_mark = end_mark
        self.compatible: dict[int, bool] = {}
        # the automaton reads words backwards: its longest match that ends at a place starts there in the word
        self.automaton = ahocorasick.Automaton()
        for text, rank in self.rank.items():
            self.automaton.add_word(text[::-1], (len(text), rank))
        self.automaton.make_automaton()
        self.shorter: list[int] = [-1] * len(self.ids)
        for text, rank in self.rank.items():
            for n in range(len(text) - 1, 0, -1):
                if (p := self.rank.get(text[:n])) is not None:
                    self.shorter[rank] = p
                    break

    def _add(self, text: str, token_id: int, left: int, right: int) -> None:
        self.rank[text] = len(self.ids)
        self.ids.append(token_id)
        self.lengths.append(len(text))
        self.left.append(left)
        self.right.append(right)

    def fits(self, a: int, b: int) -> bool:
        """Whether tokens of ranks ``a`` and ``b`` can stand side by side."""
        key = a << 32 | b
        known = self.compatible.get(key)
        if known is None:
            if len(self.compatible) > 1_000_000:
                self.compatible.clear()
            known = self.compatible[key] = self._fits(a, b)
        return known

    def _fits(self, a: int, b: int) -> bool:
        # undo merges on both sides of the border, youngest first; a merge
        # across the border that is older than what was undone would have won
        limit = len(self.ids)
        while True:
            if self.pairs.get(a << 32 | b, limit) < limit:
                return False
            if a > b:
                limit = a
                if self.left[a] < 0:
                    return True
                a = self.right[a]
            else:
                limit = b + 1
                if self.left[b] < 0:
                    # the right side is a single symbol; go on with the left one
                    if self.left[a] < 0:
                        return True
                    limit, a = a, self.right[a]
                else:
                    b = self.left[b]

    def encode(self, piece: str) -> list[int]:
        """Ids of one piece, given as byte-level symbols."""
        if not piece:
            return []
        if self.end_mark:
            piece = piece[:-1] + chr(ord(piece[-1]) + SHIFT)
        n = len(piece)
        if (whole := self.rank.get(piece)) is not None and n == 1:
            return [self.ids[whole]]
        longest = [-1] * n
        best = [0] * n
        for end, (size, rank) in self.automaton.iter(piece[::-1]):
            at = n - 1 - end
            if size > best[at]:
                best[at], longest[at] = size, rank
        if -1 in longest:
            raise ValueError("a symbol of the text is not in the vocabulary")
        open_ends = bytearray(b"\x01") * (n + 1)
        out: list[int] = []
        at, token = 0, longest[0]
        lengths, shorter = self.lengths, self.shorter
        while at < n:
            while True:
                end = at + lengths[token]
                if open_ends[end] and (not out or self.fits(out[-1], token)):
                    out.append(token)
                    at = end
                    token = longest[at] if at < n else -1
                    break
                if (less := shorter[token]) >= 0:
                    token = less
                    continue
                open_ends[at] = 0
                token = out.pop()
                at -= lengths[token]
                break
        return [self.ids[t] for t in out]


class OffsetTable:
    """Strings by number, joined by a gather: ``join(ids)`` is the
    concatenation of the strings with ``between`` inserted."""

    def __init__(self, strings: list[bytes], between: bytes = b" "):
        self.between = len(between)
        self.lengths = np.array([len(s) + len(between) for s in strings], np.int64)
        self.starts = np.concatenate([[0], np.cumsum(self.lengths)[:-1]])
        self.data = np.frombuffer(b"".join(s + between for s in strings), np.uint8)

    def join(self, ids: np.ndarray, most: int = 1 << 20) -> Iterator[bytes]:
        """The joined bytes, in parts of at most ``most`` ids."""
        for a in range(0, len(ids), most):
            part = ids[a : a + most]
            sizes = self.lengths[part]
            ends = np.cumsum(sizes)
            index = np.arange(ends[-1])
            index += np.repeat(self.starts[part] - (ends - sizes), sizes)
            out = self.data[index]
            yield (out[: len(out) - self.between] if a + most >= len(ids) else out).tobytes()


class WordTokenizer:
    """A word-level vocabulary file of the public tokenizers library: its
    normaliser and pre-tokeniser come from the library, its merges from
    :class:`BacktrackingBpe`."""

    def __init__(self, path: str):
        import json

        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.library = Tokenizer.from_file(path)
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.bpe = BacktrackingBpe(model["vocab"], map(tuple, model["merges"]), model["end_of_word_suffix"])
        names = {i: t for t, i in model["vocab"].items()} | {i: t for t, i in self.special.items()}
        strings = [names.get(i, "").encode() for i in range(max(names) + 1)]
        self.decoded = OffsetTable(strings)
        self.decimals = OffsetTable([str(i).encode() for i in range(len(strings))])
        self.split = re.compile("(" + "|".join(map(re.escape, self.special)) + ")")
        self.words: dict[str, bytes] = {}
        self.known_pieces: dict[str, bytes] = {}

    def pieces(self, word: str) -> list[str]:
        if PLAIN.match(word):
            return ASCII_PIECES.findall(word.lower())
        word = self.library.normalizer.normalize_str(word)
        return [p for p, _ in self.library.pre_tokenizer.pre_tokenize_str(word)]

    def _word(self, word: str) -> bytes:
        known = self.known_pieces
        ids = b"".join([known.get(p) or self._piece(p) for p in self.pieces(word)])
        if len(word) <= 64:
            if len(self.words) >= CACHED_WORDS:
                self.words.clear()
            self.words[word] = ids
        return ids

    def _piece(self, piece: str) -> bytes:
        ids = array("H", self.bpe.encode(piece)).tobytes()
        if len(piece) <= 64:
            if len(self.known_pieces) >= CACHED_WORDS:
                self.known_pieces.clear()
            self.known_pieces[piece] = ids
        return ids

    def encode(self, text: str) -> np.ndarray:
        parts = self.split.split(text) if any(s in text for s in self.special) else [text]
        out = []
        for part in parts:
            if (i := self.special.get(part)) is not None:
                out.append(np.uint16(i).tobytes())
                continue
            words = WORDS.findall(part)
            known = self.words
            out.append(b"".join([known.get(w) or self._word(w) for w in words]))
        return np.frombuffer(b"".join(out), np.uint16)

    def decode(self, ids: np.ndarray) -> bytes:
        return b"".join(self.decoded.join(ids))


@lru_cache(maxsize=2)
def tokenizer(path: str) -> WordTokenizer:
    """One tokenizer for each Python worker and file."""
    return WordTokenizer(path)


def default_path() -> str:
    from nicherank import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def encode_documents(df: DataFrame, path: str | None = None, key: str = "doc_id", text: str = "text", with_ids: bool = False) -> DataFrame:
    """Number of tokens and digests of ids and decoded text of each row; with
    ``with_ids`` also the ids and the decoded text. One map stage."""
    path = path or default_path()
    fields = [pa.field(key, pa.int64()), pa.field("n_tokens", pa.int64()), pa.field("ids_sha256", pa.string()), pa.field("decoded_sha256", pa.string())]
    ddl = f"`{key}` long, n_tokens long, ids_sha256 string, decoded_sha256 string"
    if with_ids:
        fields += [pa.field("ids", pa.list_(pa.int32())), pa.field("decoded", pa.string())]
        ddl += ", ids array<int>, decoded string"
    schema = pa.schema(fields)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = tokenizer(path)
        for part in slices(batches, "text"):
            rows: dict[str, list] = {f.name: [] for f in schema}
            for text in part.column("text").to_pylist():
                ids = own.encode(text)
                numbers, decoded = hashlib.sha256(), hashlib.sha256()
                for x in own.decimals.join(ids):
                    numbers.update(x)
                for x in own.decoded.join(ids):
                    decoded.update(x)
                rows["n_tokens"].append(len(ids))
                rows["ids_sha256"].append(numbers.hexdigest())
                rows["decoded_sha256"].append(decoded.hexdigest())
                if with_ids:
                    rows["ids"].append(ids.astype(np.int32))
                    rows["decoded"].append(own.decode(ids).decode())
            rows[key] = part.column("key").to_pylist()
            yield record(schema, **rows)

    return keyed_text(df, key, text).mapInArrow(run, ddl)
