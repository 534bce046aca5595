"""Exact removal of repeated byte strings by merged Burrows-Wheeler transforms.

Every byte covered by a ``WINDOW``-byte string that also starts elsewhere, in
the same or another text, is removed. Windows are compared in groups that hold
all their copies (see ``anchors``): each run of windows is a record of its
anchor, the digest of its context, and its place. Contexts whose anchor occurs
once are unique and leave early. Copies of one context are counted, not moved.
Where an anchor has several contexts, or one that may repeat inside itself, one
copy of each context travels with its count; a task splits the contexts it gets
into shards, builds each shard's transform, merges the transforms by interleave
refinement, and reads the repeated intervals off the common prefixes (see
``bwt_merge``). Only there are windows judged equal; a context with no rival
under its anchor is repeated as often as it is counted.

Groups are streamed in blocks. A group of more than ``CROWD`` different contexts
is split: by a second, independent anchor of each window, which equal windows
share as well, then by the smallest grams of both halves of the window, of its
quarters, and by grams that cover all its bytes. After each split equal pieces
are counted and one of them goes on, so that a group of the last split holds one
piece, but for windows whose 64-bit hashes meet. No task's share of a line that
very many documents have grows with their number.

Defined cases: a null or empty text, and one shorter than the window, has
nothing removed; matches never cross texts; repeated rows are repeats of each
other; null and repeated ids are told apart by a hash of the text; a text of
any length is worked on in overlapping parts; an empty table gives an empty
result. Text columns are returned without the code points that a cut went
through; digests are of the exact bytes.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nicherank.llm.anchors import GRAM, WINDOW, gram_hashes, passes, runs, sliding
from nicherank.llm.bwt_merge import repeated
from nicherank.llm.common import Written, byte_texts, checkpoint, slices, splitmix64

#: Different contexts of one group beyond which it is split.
CROWD = 512
#: Parts of the window whose smallest grams split a group, split by split.
SPLITS = (
    ((0, WINDOW),),
    ((0, 104), (96, WINDOW)),
    ((0, 56), (48, 104), (96, 152), (144, WINDOW)),
    tuple((a, a + GRAM) for a in range(0, WINDOW - GRAM + 1, (WINDOW - GRAM) // 6)),
)
#: Bytes of contexts that are transformed and merged at once, unless one group is larger.
BLOCK = 60_000
RECORD = "anchor long, digest long, doc long, tag long, place long"


def pack_place(first: np.ndarray, count: np.ndarray, twice: np.ndarray) -> np.ndarray:
    return (first << 10) | ((count - 1) << 1) | twice


def place_first(place: Column) -> Column:
    return F.shiftright(place, 10)


def place_count(place: Column) -> Column:
    return F.shiftright(place, 1).bitwiseAND(F.lit(511)) + 1


def find_runs(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """``(doc, tag, text)`` → one record for each run of windows."""
    from xxhash import xxh3_64_intdigest

    for part in slices(batches, "text"):
        texts = byte_texts(part.column("text"))
        doc, tag = part.column("doc").to_numpy(), part.column("tag").to_numpy()
        for data, ends, rows, offsets in passes(texts):
            first, count, anchor, seen = runs(data, ends)
            if not len(first):
                continue
            view = memoryview(data)
            digest = np.fromiter((xxh3_64_intdigest(view[a:b]) for a, b in zip(first.tolist(), (first + count + WINDOW - 1).tolist())), np.uint64, len(first))
            own = np.searchsorted(ends, first, side="right")
            begins = np.concatenate([[0], ends[:-1]])
            row = rows[own]
            yield pa.RecordBatch.from_arrays(
                [pa.array(x) for x in (anchor.view(np.int64), digest.view(np.int64), doc[row], tag[row], pack_place(first - begins[own] + offsets[own], count, (seen > 1).astype(np.int64)))],
                names=["anchor", "digest", "doc", "tag", "place"],
            )


def split_keys(context: bytes, split: int) -> np.ndarray:
    """For each window of a context, the key that ``SPLITS[split]`` gives it."""
    grams = splitmix64(gram_hashes(np.frombuffer(context, np.uint8)) ^ np.uint64(0x5851F42D4C957F2D + split))
    count = len(context) - WINDOW + 1
    key = np.zeros(count, np.uint64)
    for a, b in SPLITS[split]:
        key = splitmix64(key ^ sliding(grams, b - a - GRAM + 1, np.minimum)[a : a + count])
    return key


CHILD = "a long, b long, grp long, digest long, at int, n long, windows int, context binary"
_CHILD = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("grp", pa.int64()), ("digest", pa.int64()), ("at", pa.int32()), ("n", pa.int64()), ("windows", pa.int32()), ("context", pa.binary())])


def pieces(a: int, b: int, grp: int, n: int, context: bytes, split: int) -> Iterator[tuple]:
    """Rows of ``CHILD``: the runs of windows of context ``(a, b)`` with one key."""
    from xxhash import xxh3_64_intdigest

    key = split_keys(context, split)
    cuts = [0, *(np.flatnonzero(key[1:] != key[:-1]) + 1).tolist(), len(key)]
    groups = splitmix64(key ^ np.uint64(grp & (1 << 64) - 1)).view(np.int64)
    for x, y in zip(cuts, cuts[1:]):
        piece = context[x : y + WINDOW - 1]
        yield a, b, int(groups[x]), xxh3_64_intdigest(piece) - (1 << 63), x, n, y - x, piece


def _children(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(x, type=f.type) for x, f in zip(zip(*rows), _CHILD)], schema=_CHILD)


def cut_contexts(most: int):
    """``(packed, wanted)`` → the wanted contexts of each text, those of an
    anchor with more than ``most`` contexts in pieces."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        unpack = zstandard.ZstdDecompressor()
        for part in slices(batches, "packed", 1 << 20):
            out: list[tuple] = []
            for packed, wanted in zip(part.column("packed").to_pylist(), part.column("wanted").to_pylist()):
                text = unpack.decompress(packed)
                for w in wanted:
                    first, count = w["place"] >> 10, (w["place"] >> 1 & 511) + 1
                    context = text[first : first + count + WINDOW - 1]
                    n = min(w["n"], 1 << 31)
                    if w["rivals"] <= most:
                        out.append((w["anchor"], w["digest"], w["anchor"], w["digest"], 0, n, count, context))
                    else:
                        out += pieces(w["anchor"], w["digest"], w["anchor"], n, context, 0)
            if out:
                yield _children(out)

    return run


def cut_again(split: int):
    """Contexts ``(grp, digest, n, context)`` → their pieces under a later split."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, "context", 1 << 20):
            yield _children([p for row in zip(*(part.column(c).to_pylist() for c in ("grp", "digest", "n", "context"))) for p in pieces(row[0], row[1], row[0], row[2], row[3], split)])

    return run


def merged(contexts: DataFrame) -> DataFrame:
    """``(grp, digest, n, windows, context)`` → ``(grp, digest, lo, hi)``: ranges
    of repeated windows, by merged transforms."""
    dealt = contexts.select("grp", "digest", "n", "windows", "context").repartition("grp").sortWithinPartitions("grp")
    return dealt.mapInArrow(merge_blocks, "grp long, digest long, lo int, hi int")


def judged(children: DataFrame, split: int, store: Written) -> DataFrame:
    """Ranges ``(a, b, lo, hi)`` of repeated windows of the contexts whose pieces
    under ``SPLITS[split]`` are ``children``. Equal pieces are counted; crowded
    groups are split again."""
    distinct = children.groupBy("grp", "digest").agg(F.sum("n").alias("n"), F.first("windows").alias("windows"), F.first("context").alias("context"))
    distinct = store.table(f"distinct{split}", distinct.withColumn("n", F.least("n", F.lit(1 << 31))))
    crowd = distinct.groupBy("grp").agg(F.count("*").alias("k")).where(F.col("k") > CROWD).select("grp")
    if split + 1 < len(SPLITS) and crowd.limit(1).count():
        again = store.table(f"pieces{split + 1}", distinct.join(crowd, "grp", "left_semi").select("grp", "digest", "n", "context").mapInArrow(cut_again(split + 1), CHILD))
        deeper = judged(again, split + 1, store).withColumnsRenamed({"a": "grp", "b": "digest"})
        ranges = merged(distinct.join(crowd, "grp", "left_anti")).unionByName(deeper)
    else:
        ranges = merged(distinct)
    # a second join key makes Spark shuffle both sides anew, so that it can split a piece that very many contexts hold
    pair = F.xxhash64("grp", "digest").alias("pair")
    found = children.select("a", "b", "grp", "digest", "at", pair).join(ranges.select("*", pair), ["pair", "grp", "digest"])
    return found.select("a", "b", (F.col("at") + F.col("lo")).cast("int").alias("lo"), (F.col("at") + F.col("hi")).cast("int").alias("hi"))


def merge_blocks(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Contexts sorted by group → ranges of repeated windows of each context."""
    held: list[tuple] = []
    size = 0

    def solve() -> pa.RecordBatch | None:
        found: list[tuple] = []
        hits = repeated([h[4] for h in held], [h[3] for h in held], [h[2] for h in held], WINDOW)
        for (grp, digest, _n, _windows, _context), hit in zip(held, hits):
            edge = np.flatnonzero(np.diff(np.concatenate([[False], hit, [False]]).astype(np.int8)))
            found += [(grp, digest, a, b) for a, b in zip(edge[::2].tolist(), edge[1::2].tolist())]
        if not found:
            return None
        return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*found), (pa.int64(), pa.int64(), pa.int32(), pa.int32()))], names=["grp", "digest", "lo", "hi"])

    last = None
    for batch in batches:
        for row in zip(*(batch.column(c).to_pylist() for c in ("grp", "digest", "n", "windows", "context"))):
            if row[0] != last and size >= BLOCK:
                if (out := solve()) is not None:
                    yield out
                held, size = [], 0
            last = row[0]
            held.append(row)
            size += len(row[4])
    if held and (out := solve()) is not None:
        yield out


def _packed(df: DataFrame) -> DataFrame:
    """``df`` with ``__text`` compressed as ``__packed``."""
    schema = T.StructType([*(f for f in df.schema.fields if f.name != "__text"), T.StructField("__packed", T.BinaryType())])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        pack = zstandard.ZstdCompressor(level=1)
        for part in slices(batches, "__text"):
            data = pa.array([pack.compress(t) for t in byte_texts(part.column("__text"))], pa.binary())
            names = [n for n in part.schema.names if n != "__text"]
            yield pa.RecordBatch.from_arrays([*(part.column(n) for n in names), data], names=[*names, "__packed"])

    return df.mapInArrow(run, schema)


def with_spans(df: DataFrame, key: str, text: str) -> DataFrame:
    """``df`` with the text compressed (``__packed``) and ``__spans``: the
    starts and ends of byte strings to remove, in no order."""
    spark = df.sparkSession
    store = Written(spark)
    body = F.coalesce(F.col(text), F.lit(""))
    keys = df.withColumns({"__text": body, "__doc": F.coalesce(F.col(key).cast("long"), F.lit(-(1 << 63))), "__tag": F.xxhash64(body)})
    records = keys.select(F.col("__doc").alias("doc"), F.col("__tag").alias("tag"), F.col("__text").alias("text"))
    records = store.table("records", records.mapInArrow(find_runs, RECORD))
    # a second join key makes Spark shuffle both sides anew, so that it can split a hot anchor
    again = F.col("anchor").bitwiseXOR(F.lit(1)).alias("again")
    anchors = records.groupBy("anchor").agg(F.sum(F.lit(1) + F.col("place").bitwiseAND(F.lit(1))).alias("t")).where(F.col("t") > 1)
    shared = store.table("shared", records.select("*", again).join(anchors.select("anchor", again), ["anchor", "again"]).drop("again"))
    store.drop("records")

    contexts = shared.groupBy("anchor", "digest").agg(
        F.count("*").alias("n"), F.max(F.col("place").bitwiseAND(F.lit(1))).alias("twice"), *(F.first(c).alias(c) for c in ("doc", "tag", "place"))
    )
    contexts = store.table("contexts", contexts)
    rivals = contexts.groupBy("anchor").agg(F.count("*").alias("rivals"), F.max("twice").alias("any"))
    rated = contexts.select("*", again).join(rivals.select("*", again), ["anchor", "again"])
    open_ = (F.col("rivals") > 1) | (F.col("any") > 0)
    alone = rated.where(~open_ & (F.col("n") > 1)).select("anchor", "digest", F.lit(0).alias("lo"), place_count(F.col("place")).cast("int").alias("hi"))
    wanted = rated.where(open_).groupBy("doc", "tag").agg(F.collect_list(F.struct("anchor", "digest", "n", "place", "rivals")).alias("wanted"))

    other = [c for c in df.columns if c != text]
    packed = _packed(keys.select(*other, "__doc", "__tag", "__text"))
    once = packed.select(F.col("__doc").alias("doc"), F.col("__tag").alias("tag"), F.col("__packed").alias("packed"))
    cut = once.join(wanted, ["doc", "tag"]).select("packed", "wanted").mapInArrow(cut_contexts(CROWD), CHILD)
    if rivals.where(F.col("rivals") > CROWD).limit(1).count():
        # whole contexts stand for themselves; the pieces of crowded anchors are judged on their own
        cut = store.table("pieces", cut)
        whole = (F.col("a") == F.col("grp")) & (F.col("b") == F.col("digest"))
        ranges = merged(cut.where(whole)).withColumnsRenamed({"grp": "a", "digest": "b"}).unionByName(judged(cut.where(~whole), 0, store))
    else:
        ranges = merged(cut).withColumnsRenamed({"grp": "a", "digest": "b"})
    ranges = checkpoint(ranges.withColumnsRenamed({"a": "anchor", "b": "digest"}).unionByName(alone))
    for name in ("contexts", "pieces", *(f"{x}{k}" for x in ("pieces", "distinct") for k in range(len(SPLITS)))):
        store.drop(name)

    pair = F.xxhash64("anchor", "digest").alias("pair")
    at = place_first(F.col("place"))
    spans = (
        shared.select("*", pair).join(ranges.select("*", pair), ["pair", "anchor", "digest"])
        .select(F.col("doc").alias("__doc"), F.col("tag").alias("__tag"), F.struct((at + F.col("lo")).alias("lo"), (at + F.col("hi") + (WINDOW - 1)).alias("hi")).alias("span"))
        .groupBy("__doc", "__tag").agg(F.collect_set("span").alias("__spans"))
    )
    return packed.join(spans, ["__doc", "__tag"], "left")


def keep(text: bytes, spans: list[dict] | None) -> tuple[list[bytes], int, int]:
    """The parts that stay, the bytes removed, and in how many runs."""
    if not spans:
        return [text], 0, 0
    parts, at, removed, runs_ = [], 0, 0, 0
    end = -1
    for lo, hi in sorted((s["lo"], s["hi"]) for s in spans):
        if lo > end:
            parts.append(text[max(at, 0) : lo])
            runs_ += 1
            removed += hi - lo
            end = hi
        elif hi > end:
            removed += hi - end
            end = hi
        at = end
    parts.append(text[at:])
    return parts, removed, runs_


def repeat_digests(df: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Sizes, removals and the digest of what stays, for every row."""
    rows = with_spans(df.select(F.col(key).cast("long").alias(key), F.col(text).alias("text")), key, "text")

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        unpack = zstandard.ZstdDecompressor()
        for part in slices(batches, "packed", 1 << 20):
            out = []
            for packed, spans in zip(part.column("packed").to_pylist(), part.column("spans").to_pylist()):
                data = unpack.decompress(packed)
                parts, removed, runs_ = keep(data, spans)
                digest = hashlib.sha256()
                for p in parts:
                    digest.update(p)
                out.append((len(data), removed, runs_, digest.hexdigest()))
            columns = [pa.array(x, t) for x, t in zip(zip(*out), (pa.int64(), pa.int64(), pa.int64(), pa.string()))]
            yield pa.RecordBatch.from_arrays([part.column("k"), *columns], names=[key, "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    return rows.select(F.col(key).alias("k"), F.col("__packed").alias("packed"), F.col("__spans").alias("spans")).mapInArrow(run, f"`{key}` long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def remove_repeats(df: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``df`` with all its columns, repeated strings gone from its text. A null
    text becomes the empty text."""
    columns = df.columns
    # the row travels as one struct, so that no column of it can clash
    whole = df.select(F.struct(*(F.col(f"`{c}`") for c in columns if c != text)).alias("row"), F.col(key).cast("long").alias("key"), F.col(text).alias("body"))
    rows = with_spans(whole, "key", "body")
    schema = T.StructType([whole.schema["row"], T.StructField("kept", T.StringType())])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        unpack = zstandard.ZstdDecompressor()
        for part in slices(batches, "__packed", 1 << 20):
            kept = [b"".join(keep(unpack.decompress(p), s)[0]).decode("utf-8", "ignore") for p, s in zip(part.column("__packed").to_pylist(), part.column("__spans").to_pylist())]
            yield pa.RecordBatch.from_arrays([part.column("row"), pa.array(kept, pa.string())], names=["row", "kept"])

    done = rows.select("row", "__packed", "__spans").mapInArrow(run, schema)
    return done.select(*(F.col("kept").alias(text) if c == text else F.col("row").getField(c).alias(c) for c in columns))
