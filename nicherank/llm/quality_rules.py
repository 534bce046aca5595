"""Quality rules from repetition coverage.

Per document: exact word, symbol, line and three-word-window counts, and the
share of word characters that lie inside duplicated word n-grams of several
lengths (rolling hashes in numpy) and inside duplicated lines. A document that
fails the base rules or exceeds a coverage limit is rejected.

Words are runs of bytes other than space and ``\\t\\n\\v\\f\\r``. Defined cases:
a null or empty text has no words, all counts 0, and fails the base rule of 50
words; repeated input rows give repeated output rows; a null id stays null; an
empty table gives an empty result; other input columns are ignored. Work and
memory are linear in one slice of text, so no document is truncated.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from nicherank.llm.common import byte_texts, keep_rows, keyed_text, record, slices

WHITE = b"\t\n\v\f\r "
SYMBOLS = b"#*$%&|<>"
#: Multiplier of the polynomial rolling hash over word numbers (odd).
BASE = np.uint64(0x9DDFEA08EB382D69)


@dataclass(frozen=True)
class RepetitionLimits:
    """Base rules, and the largest share of word characters (in hundredths)
    inside duplicated n-grams of each length and inside duplicated lines.

    The shares are the lowest multiples of 5 that no document of quality 1
    exceeds among the labelled ones of sf0.1 that pass the base rules and are
    not in the held-out fold (their largest: 25.5, 25.5, 17.7, and 12.7 in lines).
    Limits near ``max_repeat_words`` would reject next to nothing, as a repeated
    longer window lies inside repeated three-word windows."""

    min_words: int = 50
    max_repeat_words: int = 50
    ngram_shares: tuple[tuple[int, int], ...] = ((5, 30), (7, 30), (10, 20))
    line_share: int = 15


class _Numbers(dict):
    """Word → number, exact, with the code points of each word."""

    def __init__(self) -> None:
        super().__init__()
        self.chars: list[int] = []

    def __missing__(self, word: bytes) -> int:
        self[word] = n = len(self.chars)
        self.chars.append(len(word) if word.isascii() else len(word.decode("utf-8", "replace")))
        return n


_LEADS = np.array([(b & 0xC0) != 0x80 and b not in WHITE for b in range(256)])
_MARKS = np.array([b in SYMBOLS for b in range(256)])


def _covered(hashes: np.ndarray, n: int, n_words: int) -> np.ndarray | None:
    """Which words lie in a window whose hash occurs twice or more."""
    order = np.argsort(hashes, kind="stable")
    ranked = hashes[order]
    same = ranked[1:] == ranked[:-1]
    if not same.any():
        return None
    twice = np.zeros(len(hashes), bool)
    twice[order[1:][same]] = True
    twice[order[:-1][same]] = True
    steps = np.zeros(n_words + 1, np.int32)
    at = np.flatnonzero(twice)
    np.add.at(steps, at, 1)
    np.add.at(steps, at + n, -1)
    return np.cumsum(steps[:-1]) > 0


def rolling(numbers: np.ndarray, n: int) -> np.ndarray:
    """Polynomial hash (mod 2^64) of every window of ``n`` word numbers."""
    size = len(numbers) - n + 1
    values = (numbers.astype(np.uint64) + np.uint64(1)) * np.uint64(0xD6E8FEB86659FD93)
    values ^= values >> np.uint64(32)
    out = np.zeros(size, np.uint64)
    for j in range(n):
        out *= BASE
        out += values[j : j + size]
    return out


def measure(data: bytes, numbers: np.ndarray, chars: np.ndarray, lengths: Iterable[int]) -> tuple[list[int], list[int]]:
    """Exact counts of one text, and its covered characters per length and in
    duplicated lines."""
    tally = np.bincount(np.frombuffer(data, np.uint8), minlength=256)
    n_words, word_chars = len(numbers), int(tally[_LEADS].sum())
    lines = [x for x in data.split(b"\n") if x.strip(WHITE)]
    n_dup_lines, line_chars = 0, 0
    if len(set(lines)) < len(lines):
        seen: set[bytes] = set()
        for x in lines:
            if x in seen:
                n_dup_lines += 1
                line_chars += sum(len(w.decode("utf-8", "replace")) for w in x.split())
            seen.add(x)
    repeat, spans = 0, [0] * len(tuple(lengths))
    if n_words >= 3:
        # three numbers below 2^21 fit one word exactly; otherwise hash
        triples = (numbers[:-2] << 42) | (numbers[1:-1] << 21) | numbers[2:] if numbers.max() < 1 << 21 else rolling(numbers, 3)
        if (inside := _covered(triples, 3, n_words)) is not None:
            repeat = int(inside.sum())
            for k, n in enumerate(lengths):
                if n_words < n or (inside := _covered(rolling(numbers, n), n, n_words)) is None:
                    break  # without a duplicate of this length there is none of a longer one
                spans[k] = int(chars[inside].sum())
    return [n_words, word_chars, int(tally[_MARKS].sum()), n_dup_lines, repeat], [*spans, line_chars]


class RepetitionJudge:
    """Measures texts; keeps one word numbering for each worker task."""

    def __init__(self, limits: RepetitionLimits | None = None):
        self.limits = limits or RepetitionLimits()
        self.shares = sorted(self.limits.ngram_shares)
        self.lengths = [n for n, _ in self.shares]
        self.most = [*(m for _, m in self.shares), self.limits.line_share]
        self.numbers = _Numbers()

    def __call__(self, texts: list[bytes]) -> Iterator[tuple[list[int], list[int], bool, bool]]:
        """Counts, coverage in thousandths, base failure and verdict of each."""
        if len(self.numbers) > 300_000:
            self.numbers = _Numbers()
        ids = [np.fromiter(map(self.numbers.__getitem__, words), np.int64, len(words)) for words in (t.split() for t in texts)]
        chars = np.array(self.numbers.chars, np.int64)
        for data, own in zip(texts, ids):
            exact, spans = measure(data, own, chars[own], self.lengths)
            n_words, total = exact[0], max(1, exact[1])
            failed = n_words < self.limits.min_words or 100 * exact[4] > self.limits.max_repeat_words * n_words
            over = any(100 * s > most * total for s, most in zip(spans, self.most))
            yield exact, [1000 * s // total for s in spans], failed, not failed and not over


def repetition_quality(df: DataFrame, key: str = "doc_id", text: str = "text", limits: RepetitionLimits | None = None) -> DataFrame:
    """Counts, coverage in thousandths and verdict of each row (one map stage,
    no shuffle)."""
    counts = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
    covers = [f"covered_{n}_gram" for n in RepetitionJudge(limits).lengths] + ["covered_lines"]
    schema = pa.schema([pa.field(key, pa.int64()), *(pa.field(c, pa.int64()) for c in counts), pa.field("base_failed", pa.bool_()), pa.field("kept", pa.bool_()), *(pa.field(c, pa.int64()) for c in covers)])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        judge = RepetitionJudge(limits)
        for part in slices(batches, "text"):
            rows: dict[str, list] = {f.name: [] for f in schema}
            for exact, spans, failed, kept in judge(byte_texts(part.column("text"))):
                for name, value in zip([*counts, *covers], [*exact, *spans]):
                    rows[name].append(value)
                rows["base_failed"].append(failed)
                rows["kept"].append(kept)
            rows[key] = part.column("key").to_pylist()
            yield record(schema, **rows)

    return keyed_text(df, key, text).mapInArrow(run, ", ".join(f"`{f.name}` {'boolean' if pa.types.is_boolean(f.type) else 'long'}" for f in schema))


def keep_by_rules(df: DataFrame, text: str = "text", limits: RepetitionLimits | None = None) -> DataFrame:
    """The rows of ``df`` that the rules keep, with all columns."""
    judge = RepetitionJudge(limits)
    return keep_rows(df, text, lambda texts: [kept for *_, kept in judge(texts)])
