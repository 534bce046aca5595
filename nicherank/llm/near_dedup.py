"""Near-duplicate grouping by SuperMinHash, banding, verification, union-find.

A document's set holds the hashes of its distinct five-word shingles. Documents
with the same set are one class and are represented by their smallest id. A
SuperMinHash signature gives each shingle a random permutation of the slots and
ranks that grow along it, so one shingle never takes two slots with the same
rank; the slots stop changing after a few steps for a long text (early stop),
and the estimate has less variance than with independent hashes. Signatures are
cut into bands; classes that share a band are candidates.

Candidates are not all paired: in each bucket the members are first held
against the smallest one, by exact intersections of full sets, and verified
links are contracted by union-find. Only members of one bucket that are still in
different components are compared after that, again on full sets, inside their
bucket and in chunks of bounded rows and shingles, with a contraction after each
round: first every document in one of its buckets only, which connects most
that belong together while a set travels once; then each chunk of every bucket
with itself, which settles buckets of one chunk; then chunks of larger buckets
with each other, but for chunks of one component. In the last two rounds a pair
that shares several buckets is compared in the first of them. Every pair of
one bucket is therefore either verified, or refuted, or already connected.

With 24 bands of 3 slots two documents at similarity 0.75 share no band with
probability (1 - 0.75^3)^24 < 2e-6, and less above it.

Defined cases: a null or empty text, or one without words, has size 0 and is
its own component; a text of fewer than five words has one shingle, its whole
sequence; a text of any length is one set (a very long one a chunk of its own); rows that repeat an id are one node and each gets an output row; a null id is linked with nothing, has a null
component and is kept; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nicherank.llm.common import byte_texts, checkpoint, keyed_text, record, slices, splitmix64
from nicherank.llm.components import connected_components

BANDS, ROWS = 24, 3
SLOTS = BANDS * ROWS
WORDS = 5
#: Link if 100 * intersection >= PERCENT * union.
PERCENT = 75
BASE = np.uint64(0x9DDFEA08EB382D69)
#: Shingles that one numpy pass works on, about.
PASS = 400_000


class _Hashes(dict):
    """Word → 64-bit hash."""

    def __missing__(self, word: bytes) -> int:
        from xxhash import xxh3_64_intdigest

        if len(self) > 300_000:
            self.clear()
        self[word] = h = xxh3_64_intdigest(word)
        return h


_WORDS = _Hashes()


def shingle_set(text: bytes, n: int = WORDS) -> np.ndarray:
    """Sorted distinct hashes of the text's ``n``-word shingles."""
    words = text.lower().split()  # of bytes: ASCII letters and white space only
    size = len(words)
    if not size:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(_WORDS.__getitem__, words), np.uint64, size)
    n = min(n, size)
    out = np.full(size - n + 1, n, np.uint64)
    for j in range(n):
        out *= BASE
        out += h[j : size - n + 1 + j]
    return np.unique(splitmix64(out))


def superminhash(sets: list[np.ndarray], slots: int = SLOTS) -> np.ndarray:
    """Signatures (rows) of several non-empty sets at once.

    Step ``j`` gives every element of an unfinished set the ``j``-th entry of
    its own permutation of the slots and a rank in [j, j + 1). The permutation
    is never stored: its entry is found by following the swaps drawn before.
    """
    sizes = np.array([len(s) for s in sets])
    e = np.concatenate(sets)
    row = np.repeat(np.arange(len(sets)), sizes)
    out = np.full(len(sets) * slots, np.inf)
    drawn: list[np.ndarray] = []
    for j in range(slots):
        h = splitmix64(e ^ splitmix64(np.array([2 * j + 1]))[0])
        rank = (h >> np.uint64(11)).astype(np.float64) * 2.0**-53 + j
        h = splitmix64(h)
        at = j + ((h >> np.uint64(32)) * np.uint64(slots - j) >> np.uint64(32)).astype(np.int64)
        slot = at.copy()
        for i in range(j - 1, -1, -1):
            slot[drawn[i] == slot] = i
        np.minimum.at(out, row * slots + slot, rank)
        drawn.append(at)
        # a set is finished once no slot can be undercut by ranks of later steps
        busy = (out.reshape(-1, slots).max(1) > j + 1)[row]
        if not busy.all():
            if not busy.any():
                break
            e, row, drawn = e[busy], row[busy], [d[busy] for d in drawn]
    return out.reshape(-1, slots)


def band_hashes(signatures: np.ndarray, bands: int = BANDS) -> np.ndarray:
    """One 64-bit key for each band of each signature; keys of different bands differ."""
    v = np.ascontiguousarray(signatures).view(np.uint64).reshape(len(signatures), bands, -1)
    h = np.broadcast_to(np.arange(1, bands + 1, dtype=np.uint64) * BASE, v.shape[:2]).copy()
    for k in range(v.shape[2]):
        h = splitmix64(h ^ v[:, :, k])
    return h.view(np.int64)


SIGNED = "key long, n long, h1 long, h2 long, bands array<long>"


def sign(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """``(key, text)`` → set size, set digest (128 bits) and band keys."""
    schema = pa.schema([("key", pa.int64()), ("n", pa.int64()), ("h1", pa.int64()), ("h2", pa.int64()), ("bands", pa.list_(pa.int64()))])
    for part in slices(batches, "text"):
        sets = [shingle_set(t) for t in byte_texts(part.column("text"))]
        n = np.array([len(s) for s in sets])
        h1 = np.array([int(s.sum(dtype=np.uint64)) for s in sets], np.uint64).view(np.int64)
        h2 = np.array([int(splitmix64(s).sum(dtype=np.uint64)) for s in sets], np.uint64).view(np.int64)
        bands: list = [None] * len(sets)
        full = np.flatnonzero(n)
        ends = np.cumsum(n[full])
        a = 0
        while a < len(full):
            b = max(a + 1, int(np.searchsorted(ends, (ends[a - 1] if a else 0) + PASS)))
            for k, keys in zip(full[a:b], band_hashes(superminhash([sets[i] for i in full[a:b]]))):
                bands[k] = keys
            a = b
        yield record(schema, key=part.column("key"), n=n, h1=h1, h2=h2, bands=bands)


def verify(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """``(a, b, text_a, text_b)`` → the pairs that are similar enough."""
    last, known = None, np.zeros(0, np.uint64)
    for batch in batches:
        a, b = batch.column("a").to_pylist(), batch.column("b").to_pylist()
        keep = []
        left, right = batch.column("text_a"), byte_texts(batch.column("text_b"))
        for k, x in enumerate(a):
            if x != last:
                last, known = x, shingle_set(left[k].as_py().encode())
            other = shingle_set(right[k])
            both = len(np.intersect1d(known, other, assume_unique=True))
            keep.append(bool(both) and 100 * both >= PERCENT * (len(known) + len(other) - both))
        yield pa.RecordBatch.from_arrays([batch.column("a").filter(pa.array(keep)), batch.column("b").filter(pa.array(keep))], names=["a", "b"])


def verified(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    """Exact check of candidate pairs ``(a, b)`` of ids. Texts are shuffled once
    for both joins; a pair's own row carries one text."""
    right = pairs.join(texts.withColumnRenamed("key", "b"), "b").withColumnRenamed("text", "text_b")
    both = right.join(texts.withColumnRenamed("key", "a"), "a").withColumnRenamed("text", "text_a")
    return both.select("a", "b", "text_a", "text_b").mapInArrow(verify, "a long, b long")


#: Documents of one chunk of a bucket, and shingles of one, about. One task holds two chunks.
CHUNK, CHUNK_SHINGLES = 512, 1 << 20
#: Ids that are sent to every task to pick their texts, at most (8 bytes each).
PICKED = 1_000_000


def with_sets(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    schema = pa.schema([("rep", pa.int64()), ("bands", pa.list_(pa.int64())), ("shingles", pa.list_(pa.int64()))])
    for part in slices(batches, "text", 1 << 20):
        sets = [shingle_set(t) for t in byte_texts(part.column("text"))]
        yield record(schema, rep=part.column("key"), bands=list(band_hashes(superminhash(sets))), shingles=[s.view(np.int64) for s in sets])


def link_block(rows: pa.Table, first_only: bool) -> pa.Table:
    """Verified links that connect components within one block of a bucket.

    Rows of the lower chunk are held against those of the higher one (or the
    rows after them in the same chunk) that are in another component by now and
    (``first_only``) share no bucket of an earlier band; intersections are
    counted for all of them at once.
    """
    bucket, lo, hi = (rows.column(c)[0].as_py() for c in ("bucket", "lo", "hi"))
    chunk = rows.column("chunk").to_numpy()
    order = np.lexsort((rows.column("rep").to_numpy(), chunk))
    rows = rows.take(pa.array(order)).combine_chunks()
    chunk, rep, comp = chunk[order], rows.column("rep").to_numpy(), rows.column("comp").to_numpy().copy()
    n = len(rep)
    bands = rows.column("bands").combine_chunks().flatten().to_numpy().reshape(n, -1)
    shingles = rows.column("shingles").combine_chunks()
    sizes = np.diff(shingles.offsets.to_numpy()).astype(np.int64)
    ends = np.cumsum(sizes)
    _, word = np.unique(shingles.flatten().to_numpy(), return_inverse=True)
    mark = np.zeros(word.max(initial=0) + 1, bool)
    split = int((chunk == lo).sum())
    found: list[tuple[int, int]] = []
    for x in range(split if lo != hi else n):
        first = x + 1 if lo == hi else split
        y = first + np.flatnonzero((comp[first:] != comp[x]) & (100 * np.minimum(sizes[first:], sizes[x]) >= PERCENT * np.maximum(sizes[first:], sizes[x])))
        if first_only:
            y = y[bands[x][(bands[y] == bands[x]).argmax(1)] == bucket]
        if not len(y):
            continue
        own = word[ends[x] - sizes[x] : ends[x]]
        mark[own] = True
        hits = mark[np.concatenate([word[ends[k] - sizes[k] : ends[k]] for k in y])]
        mark[own] = False
        both = np.add.reduceat(hits, np.cumsum(sizes[y]) - sizes[y], dtype=np.int64)
        for k in y[100 * both >= PERCENT * (sizes[x] + sizes[y] - both)]:
            if comp[k] != comp[x]:
                found.append((int(rep[x]), int(rep[k])))
                comp[comp == comp[k]] = comp[x]
    return pa.table({"a": pa.array([a for a, _ in found], pa.int64()), "b": pa.array([b for _, b in found], pa.int64())})


def mixed_members(members: DataFrame, roots: DataFrame) -> DataFrame:
    """``bucket, rep, n, comp`` of the ``members`` (``bucket, rep, n``) of buckets
    that hold several components, with the number of ``chunks`` that their
    bucket needs."""
    placed = members.join(roots.withColumnRenamed("node", "rep"), "rep", "left").select("bucket", "rep", "n", F.coalesce("root", "rep").alias("comp"))
    tag = F.col("bucket").bitwiseXOR(F.lit(1)).alias("tag")
    chunks = F.ceil(F.greatest(F.count("*") / CHUNK, F.sum("n") / CHUNK_SHINGLES)).alias("chunks")
    mixed = placed.groupBy("bucket").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), chunks).where(F.col("lo") != F.col("hi"))
    # a second join key makes Spark shuffle both sides anew, so that it can split a hot bucket
    return placed.select("*", tag).join(mixed.select("bucket", "chunks", tag), ["bucket", "tag"]).drop("tag")


def linked(blocks: DataFrame, sets: DataFrame, first_only: bool) -> DataFrame:
    """Links found in blocks ``bucket, lo, hi, chunk, rep, comp``."""
    return blocks.join(sets, "rep").groupBy("bucket", "lo", "hi").applyInArrow(lambda rows: link_block(rows, first_only), "a long, b long")


def settle(shared: DataFrame, links: DataFrame, texts: DataFrame) -> DataFrame:
    """``(node, root)`` after all members of one bucket are compared that the
    stars left in different components (the pivots were held against all)."""
    roots = connected_components(links)
    open_ = checkpoint(mixed_members(shared.where(F.col("rep") != F.col("pivot")).select("bucket", "rep", "n"), roots))
    picked = open_.select(F.col("rep").alias("key")).distinct()
    if not (count := picked.count()):
        return roots
    sets = texts.join(F.broadcast(picked) if count <= PICKED else picked, "key").select("key", "text").mapInArrow(with_sets, "rep long, bands array<long>, shingles array<long>")
    sets = checkpoint(sets)

    def within(members: DataFrame) -> DataFrame:
        chunk = F.pmod(F.xxhash64("rep"), F.col("chunks")).alias("chunk")
        return members.select("bucket", "rep", "comp", chunk).select("*", F.col("chunk").alias("lo"), F.col("chunk").alias("hi"))

    one = open_.groupBy("rep", "comp").agg(F.min(F.struct("bucket", "chunks")).alias("at")).select("rep", "comp", "at.bucket", "at.chunks")
    links = checkpoint(links.unionByName(linked(within(one), sets, False)))
    roots = connected_components(links)
    open_ = checkpoint(mixed_members(open_.select("bucket", "rep", "n"), roots))
    if not open_.limit(1).count():
        return roots
    links = checkpoint(links.unionByName(linked(within(open_), sets, True)))
    roots = connected_components(links)
    if not open_.where("chunks > 1").limit(1).count():
        return roots
    open_ = checkpoint(mixed_members(open_.where("chunks > 1").select("bucket", "rep", "n"), roots))
    if not open_.limit(1).count():
        return roots
    # small components share chunks, as many as they fill; one that is larger than a chunk has chunks of its own, which need not meet
    parts = F.ceil(F.greatest(F.count("*") / CHUNK, F.sum("n") / CHUNK_SHINGLES)).alias("parts")
    own = open_.groupBy("bucket", "comp").agg(parts, F.count("*").alias("docs"), F.sum("n").alias("n"))
    shared_by = F.ceil(F.greatest(F.sum("docs") / CHUNK, F.sum("n") / CHUNK_SHINGLES)).alias("shared_by")
    small = own.where("parts = 1").groupBy("bucket").agg(shared_by)
    own = own.select("bucket", "comp", "parts").join(small, "bucket", "left")
    open_ = open_.join(own, ["bucket", "comp"])
    alone = F.col("parts") > 1
    label = F.when(alone, F.xxhash64("comp", F.pmod(F.xxhash64("rep"), F.col("parts")))).otherwise(F.xxhash64(F.lit(0), F.pmod(F.xxhash64("comp"), F.col("shared_by"))))
    dealt = checkpoint(open_.select("bucket", "rep", "comp", label.alias("chunk"), F.when(alone, F.col("comp")).alias("owner")))
    tag = F.col("bucket").bitwiseXOR(F.lit(1)).alias("tag")
    others = dealt.groupBy("bucket", F.col("chunk").alias("other")).agg(F.first("owner").alias("other_owner")).select("*", tag)
    pairs = dealt.select("*", tag).join(others, ["bucket", "tag"]).where(F.col("owner").isNull() | F.col("other_owner").isNull() | (F.col("owner") != F.col("other_owner")))
    blocks = pairs.select("bucket", "rep", "comp", "chunk", F.least("chunk", "other").alias("lo"), F.greatest("chunk", "other").alias("hi"))
    return connected_components(checkpoint(links.unionByName(linked(blocks, sets, True))))


def group_near_duplicates(df: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``(key, n_shingles, component_id, kept)`` for every row."""
    rows = keyed_text(df, key, text)
    signed = checkpoint(rows.mapInArrow(sign, SIGNED))
    nodes = signed.where(F.col("key").isNotNull() & (F.col("n") > 0))
    classes = nodes.groupBy("h1", "h2", "n").agg(F.min("key").alias("rep"))
    members = checkpoint(
        nodes.join(classes.select(F.col("rep").alias("key"), "h1", "h2", "n"), ["key", "h1", "h2", "n"])
        .select(F.col("key").alias("rep"), "n", F.explode(F.array_distinct("bands")).alias("bucket"))
    )
    buckets = members.groupBy("bucket").agg(F.min("rep").alias("pivot"), F.max("rep").alias("last")).where(F.col("pivot") != F.col("last"))
    # a second join key makes Spark shuffle both sides anew, so that it can split a hot bucket
    tag = F.col("bucket").bitwiseXOR(F.lit(1)).alias("tag")
    shared = checkpoint(members.select("*", tag).join(buckets.select("bucket", "pivot", tag), ["bucket", "tag"]).drop("tag"))
    sizes = nodes.groupBy("key").agg(F.min("n").alias("pivot_n"))
    stars = shared.where(F.col("rep") != F.col("pivot")).select("rep", "n", "pivot").distinct()
    fit = lambda x, y: F.lit(100) * F.least(x, y) >= F.lit(PERCENT) * F.greatest(x, y)
    pairs = stars.join(sizes.withColumnRenamed("key", "pivot"), "pivot").where(fit(F.col("n"), F.col("pivot_n"))).select(F.col("pivot").alias("a"), F.col("rep").alias("b"))
    texts = rows.where(F.col("key").isNotNull())
    links = checkpoint(verified(pairs, texts))
    roots = settle(shared, links, texts)

    placed_class = classes.join(roots.withColumnRenamed("node", "rep"), "rep", "left").select("h1", "h2", F.col("n").alias("n"), F.coalesce("root", "rep").alias("component"))
    digest = (F.col("h1").bitwiseXOR(F.col("h2"))).alias("tag")
    out = signed.select("key", "n", "h1", "h2", digest).join(placed_class.select("*", digest), ["h1", "h2", "n", "tag"], "left")
    component = F.when(F.col("key").isNotNull(), F.coalesce("component", "key"))
    return out.select(F.col("key").alias(key), F.col("n").alias("n_shingles"), component.alias("component_id"), F.coalesce(F.col("key") == component, F.lit(True)).alias("kept"))


def one_of_each(df: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``df`` with one document of each group: the one with the smallest id. Of
    rows that repeat both id and text (null or not) one stays; rows with one id
    and different texts are one document and stay together."""
    copies = group_near_duplicates(df, key, text).where(~F.col("kept")).select(F.col(key).alias("__copy")).distinct()
    left = df.join(copies, F.col(key) == F.col("__copy"), "left_anti")
    again = df.groupBy(key).agg(F.count("*").alias("__n")).where("__n > 1")
    if not again.limit(1).count():
        return left.select(df.columns)
    single = left.join(again, df[key].eqNullSafe(again[key]), "left_anti")
    several = left.join(again, df[key].eqNullSafe(again[key]), "left_semi").dropDuplicates([key, text])
    return single.select(df.columns).unionByName(several.select(df.columns))
