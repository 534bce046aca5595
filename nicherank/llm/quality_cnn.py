"""A byte-level convolutional quality classifier in numpy.

A text's UTF-8 bytes are embedded, and learned filters slide over overlapping
chunks that cover the whole text. Each filter is max-pooled within its chunk;
the largest and the mean pooled value over all chunks feed one small hidden
layer and a logistic output. Training is plain Adam on the driver over a
bounded, documented sample of labelled rows (``sample`` per label, chosen by a
hash of the id over all labelled rows; whole texts, as many as fit into
``sample_bytes``); scoring is one map stage.

Because of max-pooling, gradients reach only the windows that won, so a
training step costs little more than a forward pass.

Defined cases: a null or empty text is scored as one window of padding; a text
of any length is processed in blocks of bounded memory; labels other than 0 and
1 and unlabelled rows are not learned from; with no labelled row of one class
the score is the share of label 1 (0.5 with no labelled row at all); repeated
rows and null ids are kept, and of several texts with one id the smallest is
learned from; a labelled text longer than what ``sample_bytes`` leaves is scored
but not learned from.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nicherank.llm.common import byte_texts, keep_rows, keyed_text, record, slices


@dataclass(frozen=True)
class CnnSettings:
    width: int = 8
    embed: int = 6
    filters: int = 24
    hidden: int = 16
    #: A chunk is two steps long and starts one step after the chunk before it.
    step: int = 256
    sample: int = 1500
    #: Bytes of training texts that reach the driver, at most, for each label.
    sample_bytes: int = 64 << 20
    epochs: int = 14
    batch: int = 32
    rate: float = 0.01
    seed: int = 7


#: Windows convolved at once; a multiple of every step that is a power of two.
BLOCK = 1 << 14


class ByteCnn:
    def __init__(self, settings: CnnSettings, weights: dict[str, np.ndarray] | None = None, constant: float | None = None):
        self.s, self.constant = settings, constant
        rng, s = np.random.default_rng(settings.seed), settings
        self.w = weights or {
            "embed": rng.normal(0, 0.5, (257, s.embed)),
            "conv": rng.normal(0, (2 / (s.width * s.embed)) ** 0.5, (s.width * s.embed, s.filters)),
            "conv_bias": np.zeros(s.filters),
            "mix": rng.normal(0, (2 / (2 * s.filters)) ** 0.5, (2 * s.filters, s.hidden)),
            "mix_bias": np.zeros(s.hidden),
            "out": rng.normal(0, 0.1, s.hidden),
            "out_bias": np.zeros(1),
        }
        self.w = {k: v.astype(np.float32) for k, v in self.w.items()}

    def _bytes(self, text: bytes) -> np.ndarray:
        x = np.frombuffer(text, np.uint8)
        if len(x) < self.s.width:
            x = np.concatenate([x.astype(np.int16), np.full(self.s.width - len(x), 256, np.int16)])
        return x

    def pooled(self, text: bytes, where: bool = False) -> tuple[np.ndarray, np.ndarray | None]:
        """Chunk maxima of every filter; with ``where`` also the window that
        won each of them."""
        s, x = self.s, self._bytes(text)
        n = len(x) - s.width + 1
        steps, at = [], []
        for a in range(0, n, BLOCK):
            part = x[a : min(n, a + BLOCK) + s.width - 1]
            e = self.w["embed"][part]
            windows = np.lib.stride_tricks.sliding_window_view(e.reshape(-1), s.width * s.embed)[:: s.embed]
            y = windows @ self.w["conv"]
            starts = np.arange(0, len(y), s.step)
            steps.append(np.maximum.reduceat(y, starts, axis=0))
            if where:
                for k, b in enumerate(starts):
                    at.append(y[b : b + s.step].argmax(0) + a + b)
        m = np.concatenate(steps) + self.w["conv_bias"]
        if len(m) == 1:
            return m, np.array(at) if where else None
        second = m[1:] > m[:-1]
        chunks = np.where(second, m[1:], m[:-1])
        if not where:
            return chunks, None
        at = np.array(at)
        return chunks, np.where(second, at[1:], at[:-1])

    def score(self, text: bytes) -> float:
        if self.constant is not None:
            return self.constant
        c = np.maximum(self.pooled(text)[0], 0)
        f = np.concatenate([c.max(0), c.mean(0)])
        h = np.maximum(f @ self.w["mix"] + self.w["mix_bias"], 0)
        z = float(h @ self.w["out"] + self.w["out_bias"][0])
        return float(1 / (1 + np.exp(-np.clip(z, -40, 40))))

    def gradients(self, text: bytes, label: float, weight: float, g: dict[str, np.ndarray]) -> None:
        """Add the gradient of the weighted log loss of one text to ``g``."""
        s, w = self.s, self.w
        raw, at = self.pooled(text, True)
        c = np.maximum(raw, 0)
        top = c.argmax(0)
        f = np.concatenate([c.max(0), c.mean(0)])
        pre = f @ w["mix"] + w["mix_bias"]
        h = np.maximum(pre, 0)
        p = 1 / (1 + np.exp(-np.clip(h @ w["out"] + w["out_bias"][0], -40, 40)))
        dz = weight * (p - label)
        g["out"] += dz * h
        g["out_bias"] += dz
        dh = dz * w["out"] * (pre > 0)
        g["mix"] += np.outer(f, dh)
        g["mix_bias"] += dh
        df = w["mix"] @ dh
        dc = np.tile(df[s.filters :] / len(c), (len(c), 1))
        dc[top, np.arange(s.filters)] += df[: s.filters]
        dc *= raw > 0
        g["conv_bias"] += dc.sum(0)
        chunk, filt = np.nonzero(dc)
        if not len(chunk):
            return
        d, x = dc[chunk, filt].astype(np.float32), self._bytes(text)
        seen = x[at[chunk, filt][:, None] + np.arange(s.width)]
        e = w["embed"][seen].reshape(len(d), -1)
        np.add.at(g["conv"].T, filt, e * d[:, None])
        de = (w["conv"].T[filt] * d[:, None]).reshape(-1, s.embed)
        np.add.at(g["embed"], seen.reshape(-1), de)


def train(texts: list[bytes], labels: list[int], weights: list[float], settings: CnnSettings | None = None) -> ByteCnn:
    s = settings or CnnSettings()
    if len(set(labels)) < 2:
        total = sum(weights)
        return ByteCnn(s, constant=sum(w for w, y in zip(weights, labels) if y == 1) / total if total else 0.5)
    model, rng = ByteCnn(s), np.random.default_rng(s.seed)
    m = {k: np.zeros_like(v) for k, v in model.w.items()}
    v = {k: np.zeros_like(x) for k, x in model.w.items()}
    order, t = np.arange(len(texts)), 0
    scale = len(texts) / sum(weights)
    total = s.epochs * -(-len(texts) // s.batch)
    for _ in range(s.epochs):
        rng.shuffle(order)
        for a in range(0, len(order), s.batch):
            g = {k: np.zeros_like(x) for k, x in model.w.items()}
            part = order[a : a + s.batch]
            for i in part:
                model.gradients(texts[i], labels[i], weights[i] * scale / len(part), g)
            t += 1
            rate = s.rate * (1 - (t - 1) / total)
            for k, x in model.w.items():
                m[k] += 0.1 * (g[k] - m[k])
                v[k] += 0.001 * (g[k] ** 2 - v[k])
                x -= (rate * (m[k] / (1 - 0.9**t)) / (np.sqrt(v[k] / (1 - 0.999**t)) + 1e-7)).astype(np.float32)
    return model


def training_sample(docs: DataFrame, labels: DataFrame, settings: CnnSettings, key: str, text: str, label: str, fold: int | None = 1) -> tuple[list[bytes], list[int], list[float]]:
    """At most ``sample`` texts of each label from outside the held-out fold,
    with weights that restore the label shares of all such rows whose text is in
    ``docs``."""
    rows = labels.select(F.col(key).cast("long").alias("key"), F.col(label).cast("int").alias("label")).where(F.col("label").isin(0, 1) & F.col("key").isNotNull())
    if fold is not None:
        rows = rows.where(F.pmod(F.crc32(F.col("key").cast("string")), F.lit(3)) != fold)
    present = docs.select(F.col(key).cast("long").alias("key"))
    rows = rows.groupBy("key").agg(F.max("label").alias("label")).join(present, "key", "left_semi")
    counts = {r["label"]: r["n"] for r in rows.groupBy("label").agg(F.count("*").alias("n")).collect()}
    chosen: dict[int, int] = {}
    for y in (0, 1):  # at most twice the sample of ids and texts reach the driver
        chosen |= {r["key"]: y for r in rows.where(F.col("label") == y).orderBy(F.xxhash64("key"), "key").limit(settings.sample).select("key").collect()}
    if not chosen:
        return [], [], []
    # one text for each id, settled before anything is sent: an id may be repeated in any number of rows
    texts = keyed_text(docs, key, text).where(F.col("key").isin(list(chosen))).groupBy("key").agg(F.min("text").alias("text")).persist()
    left, fit = dict.fromkeys((0, 1), settings.sample_bytes), []
    for r in texts.select("key", F.octet_length("text").alias("size")).orderBy(F.xxhash64("key"), "key").collect():
        if r["size"] <= left[chosen[r["key"]]]:
            left[chosen[r["key"]]] -= r["size"]
            fit.append(r["key"])
    taken = [(r["key"], r["text"], chosen[r["key"]]) for r in texts.where(F.col("key").isin(fit)).collect()] if fit else []
    texts.unpersist()
    taken.sort(key=lambda r: r[0])
    share = {y: max(1, sum(r[2] == y for r in taken)) for y in (0, 1)}
    return [t.encode() for _, t, _ in taken], [y for _, _, y in taken], [counts[y] / share[y] for _, _, y in taken]


def score_quality(docs: DataFrame, labels: DataFrame, settings: CnnSettings | None = None, key: str = "doc_id", text: str = "text", label: str = "quality", fold: int | None = 1) -> DataFrame:
    """Train on the labelled rows outside the held-out fold, score every row."""
    settings = settings or CnnSettings()
    model = train(*training_sample(docs, labels, settings, key, text, label, fold), settings)
    schema = pa.schema([("key", pa.int64()), ("score", pa.float64())])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, "text"):
            yield record(schema, key=part.column("key"), score=[model.score(t) for t in byte_texts(part.column("text"))])

    scored = keyed_text(docs, key, text).mapInArrow(run, "key long, score double")
    held = F.coalesce(F.pmod(F.crc32(F.col("key").cast("string")), F.lit(3)) == (fold if fold is not None else -1), F.lit(False))
    return scored.select(F.col("key").alias(key), held.alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def keep_by_classifier(docs: DataFrame, labels: DataFrame, settings: CnnSettings | None = None, key: str = "doc_id", text: str = "text", label: str = "quality", fold: int | None = 1) -> DataFrame:
    """The rows of ``docs`` predicted to be good, with all columns."""
    settings = settings or CnnSettings()
    model = train(*training_sample(docs, labels, settings, key, text, label, fold), settings)
    return keep_rows(docs, text, lambda texts: [model.score(t) >= 0.5 for t in texts])
