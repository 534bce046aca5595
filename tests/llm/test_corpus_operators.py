"""Operators that look across rows, and the pipeline, against brute force."""

import hashlib
import random
from collections import Counter

import numpy as np
import pytest

from nicherank.llm import anchors, bwt_merge, components, multi_index, near_dedup, suffix_dedup

DOCS = "doc_id long, text string, key string, grp long, rep string"


def docs(spark, rows):
    return spark.createDataFrame([(i, t, "k", 1, "r") for i, t in rows], DOCS)


def words(rng, n):
    return " ".join("".join(rng.choice("abcdefgh") for _ in range(rng.randint(1, 6))) for _ in range(n))


def corpus(seed):
    rng = random.Random(seed)
    line = words(rng, 70)
    out = [words(rng, rng.randint(1, 200)) for _ in range(40)]
    out += [f"{words(rng, 20)}\n{line}\n{words(rng, rng.randint(0, 40))}" for _ in range(15)]  # a shared passage
    base = words(rng, 150).split()
    for k in range(40):  # near copies at many distances, so that chains of links matter
        copy = list(base)
        for _ in range(rng.choice([0, 1, 3, 5, 8, 12])):
            copy[rng.randrange(len(copy))] = words(rng, 1)
        out.append(" ".join(copy))
    out += [out[0]] * 5 + ["", None, "one", "one", "ONE", " ", "ü" * 400, "ü" * 401, "ab" * 500]
    return list(enumerate(out))


def removal(texts, window=200):
    seen = Counter(t[k : k + window] for t in texts for k in range(len(t) - window + 1))
    out = []
    for t in texts:
        cover = np.zeros(len(t) + 1, int)
        for k in range(len(t) - window + 1):
            if seen[t[k : k + window]] > 1:
                cover[k] += 1
                cover[min(len(t), k + window)] -= 1
        gone = np.cumsum(cover[:-1]) > 0 if len(t) else np.zeros(0, bool)
        out.append((len(t), int(gone.sum()), int((np.diff(np.concatenate([[0], gone.astype(int)])) == 1).sum()), hashlib.sha256(np.frombuffer(t, np.uint8)[~gone].tobytes()).hexdigest()))
    return out


def test_repeat_removal_against_brute_force(spark):
    rows = corpus(1)
    want = dict(zip((i for i, _ in rows), removal([(t or "").encode() for _, t in rows])))
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in suffix_dedup.repeat_digests(docs(spark, rows)).collect()}
    assert got == want and sum(w[1] for w in want.values()) > 10000


@pytest.mark.parametrize("crowd", [2, 0])
def test_repeat_removal_with_crowds_and_odd_ids(spark, monkeypatch, crowd):
    monkeypatch.setattr(suffix_dedup, "CROWD", crowd)  # with 0 every group is split as often as it can be
    made = []
    table = suffix_dedup.Written.table
    monkeypatch.setattr(suffix_dedup.Written, "table", lambda self, name, df: made.append(name) or table(self, name, df))
    rng = random.Random(12)
    line = words(rng, 70)
    # windows that hold most of one line, with little of each text round it
    rows = [(None if i % 9 == 0 else i % 50, t) for i, t in corpus(2)] + [(100 + k, f"{words(rng, 30)}{'xyz'[k % 3]}{line[: 150 + k % 40]}{'xyz'[k % 2]}{words(rng, 30)}") for k in range(30)]
    want = Counter(removal([(t or "").encode() for _, t in rows]))
    got = Counter((r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in suffix_dedup.repeat_digests(docs(spark, rows)).collect())
    assert got == want
    assert "pieces" in made and (crowd or {"pieces1", "pieces2", "pieces3"} <= set(made))
    df = docs(spark, rows)
    kept = suffix_dedup.remove_repeats(df)
    assert kept.columns == df.columns and kept.count() == len(rows)
    assert suffix_dedup.repeat_digests(docs(spark, [])).count() == 0


def test_anchor_runs_hold_every_window_once(monkeypatch):
    rng = random.Random(3)
    texts = [words(rng, 150).encode() for _ in range(5)] + [b"ab" * 700, b"", b"x" * 199, b"y" * 200]
    for most in (1 << 20, 333):
        got = Counter()
        for data, ends, rows, offsets in anchors.passes(texts, most):
            first, count, anchor, seen = anchors.runs(data, ends)
            begin = np.concatenate([[0], ends[:-1]])
            for f, c in zip(first, count):
                own = int(np.searchsorted(ends, f, side="right"))
                for k in range(c):
                    got[int(rows[own]), int(f - begin[own] + offsets[own] + k)] += 1
        assert got == Counter((i, k) for i, t in enumerate(texts) for k in range(len(t) - 199))


def test_merged_transforms_find_exactly_the_repeats():
    rng = random.Random(5)
    for _ in range(150):
        w = rng.choice([8, 16, 24])
        alphabet = rng.choice([b"ab", b"a", b"\0a", bytes(range(256))])
        texts = []
        for _ in range(rng.randint(1, 8)):
            t = bytes(rng.choice(alphabet) for _ in range(rng.randint(w, w + 50)))
            if texts and rng.random() < 0.6:
                old = rng.choice(texts)
                t = old[rng.randrange(len(old)) :] + t
            texts.append(t)
        weights = [rng.choice([1, 1, 2]) for _ in texts]
        seen = Counter()
        for t, x in zip(texts, weights):
            for k in range(len(t) - w + 1):
                seen[t[k : k + w]] += x
        got = bwt_merge.repeated(texts, [len(t) - w + 1 for t in texts], weights, w, rng.randint(1, 4))
        for t, hit in zip(texts, got):
            assert hit.tolist() == [seen[t[k : k + w]] > 1 for k in range(len(t) - w + 1)]


def jaccard_groups(rows):
    sets, parent = {}, {}
    for i, t in rows:
        w = (t or "").encode().lower().split()
        n = min(5, len(w))
        sets[i] = frozenset(tuple(w[k : k + n]) for k in range(len(w) - n + 1)) if w else frozenset()
        parent[i] = i

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b]:
                both = len(sets[a] & sets[b])
                if 100 * both >= 75 * (len(sets[a]) + len(sets[b]) - both):
                    x, y = find(a), find(b)
                    parent[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in ids}


@pytest.mark.parametrize("chunk,shingles", [(512, 1 << 20), (3, 1 << 20), (512, 200)])
def test_near_duplicates_against_brute_force(spark, monkeypatch, chunk, shingles):
    monkeypatch.setattr(near_dedup, "CHUNK", chunk)
    monkeypatch.setattr(near_dedup, "CHUNK_SHINGLES", shingles)
    rows = corpus(7)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_dedup.group_near_duplicates(docs(spark, rows)).collect()}
    want = jaccard_groups(rows)
    assert got == want and len({c for _, c in want.values()}) < len(rows) - 20


def test_near_duplicates_edge_rows(spark):
    rows = [(None, "a b c d e f"), (1, "a b c d e f"), (1, "a b c d e f"), (2, None), (3, "")]
    got = [(r.doc_id, r.component_id, r.kept) for r in near_dedup.group_near_duplicates(docs(spark, rows)).collect()]
    assert sorted(got, key=str) == sorted([(None, None, True), (1, 1, True), (1, 1, True), (2, 2, True), (3, 3, True)], key=str)
    assert near_dedup.group_near_duplicates(docs(spark, [])).count() == 0


def test_one_of_each_with_repeated_and_null_ids(spark):
    text = "a b c d e f g h"
    rows = [(1, text), (1, text), (2, text), (3, "x y"), (3, "x y"), (3, "other words"), (None, "n"), (None, "n"), (None, None), (4, None), (5, "")]
    left = near_dedup.one_of_each(docs(spark, rows))
    assert left.columns == docs(spark, rows).columns
    want = [(1, text), (3, "x y"), (3, "other words"), (None, "n"), (None, None), (4, None), (5, "")]
    assert sorted(((r.doc_id, r.text) for r in left.collect()), key=str) == sorted(want, key=str)
    once = [(1, text), (2, text), (3, "x y")]
    assert sorted(r.doc_id for r in near_dedup.one_of_each(docs(spark, once)).collect()) == [1, 3]
    assert near_dedup.one_of_each(docs(spark, [])).count() == 0


def test_superminhash_estimates_with_less_variance():
    rng = np.random.default_rng(0)
    slots, errors, plain = 64, [], []
    for _ in range(60):
        shared = rng.integers(0, 1 << 62, 30).astype(np.uint64)
        a = np.unique(np.concatenate([shared, rng.integers(0, 1 << 62, 10).astype(np.uint64)]))
        b = np.unique(np.concatenate([shared, rng.integers(0, 1 << 62, 10).astype(np.uint64)]))
        s = near_dedup.superminhash([a, b], slots)
        errors.append((s[0] == s[1]).mean() - 0.6)
        plain.append(rng.binomial(slots, 0.6) / slots - 0.6)
    assert abs(np.mean(errors)) < 0.02 and np.std(errors) < 0.06
    one = near_dedup.superminhash([a[:1]], slots)[0]
    assert sorted(np.floor(one).astype(int)) == list(range(slots))  # a permutation of the slots


def test_components(spark):
    rng = random.Random(8)
    pairs = [(k, k + 1) for k in range(100, 160)] + [(rng.randrange(100), rng.randrange(100)) for _ in range(60)]
    got = {r.node: r.root for r in components.connected_components(spark.createDataFrame([*pairs, (None, 3)], "a long, b long")).collect()}
    sets = components.UnionFind()
    for a, b in pairs:
        sets.union(a, b)
    want = {x: sets.find(x) for x in list(sets.parent) if sets.find(x) != x}
    assert got == want


def test_multi_index_recall_ties_and_bad_vectors(spark):
    rng = np.random.default_rng(3)
    x = rng.normal(size=(900, 16))
    x[100:400] = x[100]  # a vector that a third of all rows share
    rows = [(i, [float(v) for v in r]) for i, r in enumerate(x)]
    rows += [(1000, None), (1001, []), (1002, [0.0] * 16), (1003, [float("nan")] * 16), (1004, [1.0] * 15), (1005, [None] * 16), (1006, [float("inf")] * 16), (1007, rows[5][1])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    ask = df.where("vec_id % 100 = 0")
    got = multi_index.MultiIndex(df, multi_index.IndexSettings(candidates=500, centroids=8)).search(ask)
    found = {}
    for r in got.collect():
        found.setdefault(r.query_id, {})[r.rank] = (r.vec_id, r.score)
    good = [r for r in rows if r[0] < 900 or r[0] == 1007]
    want = multi_index.brute_force(np.array([i for i, _ in good]), np.array([v for _, v in good]), [k for k in range(0, 900, 100)])
    assert set(found) == set(want)
    hits = sum(len({i for i, _ in want[q]} & {i for i, _ in found[q].values()}) for q in want)
    assert hits / (10 * len(want)) >= 0.9
    assert [found[100][k + 1][0] for k in range(10)] == list(range(101, 111))  # ties by id, all at distance 0
    assert all(found[q][k][1] <= found[q][k + 1][1] for q in found for k in range(1, 10))
    named = df.limit(4).selectExpr("*", "1 as block", "2 as part", "3 as slice", "4 as cell", "5 as query_id", "6 as rank", "7 as score")
    few = multi_index.MultiIndex(named).search(named.where("vec_id = 0"))
    assert few.count() == 3
    assert multi_index.MultiIndex(df.limit(0)).search(ask).count() == 0


def test_registered_search_has_the_recall(spark):
    from nicherank.llm.queries import op3_inverted_multi_index

    sf = "/root/testdata/sf0.1"
    rows = spark.read.parquet(f"{sf}/embeddings.parquet").collect()
    ids, x = np.array([r.vec_id for r in rows]), np.array([r.embedding for r in rows], float)
    want = multi_index.brute_force(ids, x, [i for i in ids if i % 100 == 0])
    found = {}
    for r in op3_inverted_multi_index(spark, sf).collect():
        found.setdefault(r.query_id, set()).add(r.vec_id)
    assert sum(len(found[q] & {i for i, _ in w}) for q, w in want.items()) / (10 * len(want)) >= 0.9


def test_pipeline_stages(spark, sf, tmp_path):
    import corpus_pipeline

    docs_ = spark.read.parquet(f"{sf}/documents.parquet")
    columns, sizes = docs_.columns, [docs_.count()]
    ids = {r.doc_id for r in docs_.select("doc_id").collect()}
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs_, sf)
        out.write.parquet(str(tmp_path / name))
        before, docs_ = docs_, spark.read.parquet(str(tmp_path / name))
        sizes.append(docs_.count())
        if k < 4:
            assert docs_.columns == columns and {r.doc_id for r in docs_.select("doc_id").collect()} <= ids
        if name == "near_duplicates":
            groups = jaccard_groups([(r.doc_id, r.text) for r in before.collect()])
            assert {r.doc_id for r in docs_.collect()} == {i for i, (_, c) in groups.items() if c == i}
        if name == "repeated_strings":
            want = removal([r.text.encode() for r in before.orderBy("doc_id").collect()])
            left = [len(r.text.encode()) for r in docs_.orderBy("doc_id").collect()]
            assert all(abs(n - gone - m) <= 6 for (n, gone, _, _), m in zip(want, left))
            assert all(r.n_chars == len(r.text) for r in docs_.collect())
    assert sizes[0] > sizes[1] >= sizes[2] >= sizes[3] == sizes[4] > 0 and sizes[5] >= sizes[4]


def test_pipeline_stages_on_odd_tables(spark, sf):
    import corpus_pipeline

    schema = "doc_id long, text string, lang string, source string, n_chars int, key string, body string, row string, __text string"
    rng = random.Random(31)
    good = [" ".join("".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 7))) for _ in range(90)) for _ in range(3)]
    rows = [(1, good[0]), (1, good[0]), (2, good[0]), (None, good[1]), (None, None), (4, None), (5, ""), (6, good[2])]
    df = spark.createDataFrame([(i, t, None, None, None, "k", "b", "r", "x") for i, t in rows], schema)
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, df, sf)
        if name == "packing":
            pieces = out.collect()
            assert {r.doc_id for r in pieces} == {1, None, 4, 5, 6, 2}
            assert sum(r.length for r in pieces if r.doc_id == 5) == 1
        else:
            assert out.columns == df.columns
            left = [(r.doc_id, r.text) for r in out.collect()]
            if name == "quality_rules":
                assert sorted(left, key=str) == sorted([r for r in rows if r[1]], key=str)
            if name == "near_duplicates":
                assert sorted(left, key=str) == sorted([(1, good[0]), (None, good[1]), (None, None), (4, None), (5, ""), (6, good[2])], key=str)
            if name == "repeated_strings":
                assert sorted(left, key=str) == sorted([(i, "" if t == good[0] or not t else t) for i, t in rows], key=str)
        assert stage(spark, df.limit(0), sf).count() == 0


@pytest.mark.parametrize("window,rounds", [(200, 5), (80, 2), (48, 6)])
def test_long_windows_are_merged_in_few_rounds(monkeypatch, window, rounds):
    """Symbols of five words where they divide the window, and the windows that a plain count finds."""
    depths, plain = [], bwt_merge.merge
    monkeypatch.setattr(bwt_merge, "merge", lambda shards, depth: depths.append(depth) or plain(shards, depth))
    rng = random.Random(window)
    core = bytes(rng.choice(b"ab") for _ in range(window + 30))
    texts = [core + b"x" * 70, b"y" * 13 + core[7:], b"z" * (2 * window), bytes(rng.choice(b"ab") for _ in range(window)), core[: window - 1] + b"q" + core]
    got = bwt_merge.repeated(texts, [len(t) - window + 1 for t in texts], [1, 1, 1, 2, 1], window)
    count = {}
    for t, n in zip(texts, [1, 1, 1, 2, 1]):
        for i in range(len(t) - window + 1):
            count[t[i : i + window]] = count.get(t[i : i + window], 0) + n
    assert [g.tolist() for g in got] == [[count[t[i : i + window]] > 1 for i in range(len(t) - window + 1)] for t in texts]
    assert depths == [rounds]
