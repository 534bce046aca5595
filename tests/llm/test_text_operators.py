"""Operators that work row by row: brute force, round trips, edge rows."""

import hashlib
import random
import re
import time
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest

from nicherank.llm import bpe, chat_format, html_extract, packing, quality_cnn, quality_rules, url_filters

WORD = re.compile(rb"[^\x20\x09-\x0D]+")
#: Extra columns whose names clash with those used inside the operators.
DOCS = "doc_id long, text string, key string, n string, __text string"


def docs(spark, texts, first=0):
    return spark.createDataFrame([(i + first, t, "k", "n", "x") for i, t in enumerate(texts)], DOCS)


TEXTS = [None, "", " ", "one", "a b\na b\n\na b", "x " * 5000, "Ünïcödé wörter  \n über\tall " * 30, "same text here", "same text here", "the cat sat on the mat " * 20, "#*$ | <b> & %"]


def test_quality_rules_against_brute_force(spark):
    got = {r.doc_id: r for r in quality_rules.repetition_quality(docs(spark, TEXTS)).collect()}
    assert len(got) == len(TEXTS)
    for i, t in enumerate(TEXTS):
        data = (t or "").encode()
        words = WORD.findall(data)
        windows = Counter(tuple(words[k : k + 3]) for k in range(len(words) - 2))
        inside = set()
        for k in range(len(words) - 2):
            if windows[tuple(words[k : k + 3])] > 1:
                inside |= {k, k + 1, k + 2}
        seen, dup = set(), 0
        for line in (t or "").split("\n"):
            if WORD.search(line.encode()):
                dup += line in seen
                seen.add(line)
        r = got[i]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == (
            len(words), sum(len(w.decode()) for w in words), sum(c in "#*$%&|<>" for c in t or ""), dup, len(inside))
        assert r.base_failed == (len(words) < 50 or 100 * len(inside) > 50 * len(words))
        assert not (r.base_failed and r.kept)


def test_quality_rules_keeps_columns_and_empty(spark):
    df = docs(spark, ["w%d x%d" % (k, k) * 1 for k in range(3)] + [" ".join(f"w{k}" for k in range(80))])
    kept = quality_rules.keep_by_rules(df)
    assert kept.columns == df.columns and [r.doc_id for r in kept.collect()] == [3]
    assert quality_rules.repetition_quality(docs(spark, [])).count() == 0


def test_quality_rules_reject_beyond_the_base(spark):
    words = [f"word{k}" for k in range(200)]
    passage = " ".join(words[:36])
    once, twice = " ".join(words), " ".join([passage, *words[36:164], passage])  # 72 of 200 words repeat
    line = " ".join(words[:20])
    lined = "\n".join([line, " ".join(words[20:100]), line])  # a sixth of the words stands in a repeated line
    got = [(r.base_failed, r.kept) for r in quality_rules.repetition_quality(docs(spark, [once, twice, lined])).orderBy("doc_id").collect()]
    assert got == [(False, True), (False, False), (False, False)]
    assert [r.doc_id for r in quality_rules.keep_by_rules(docs(spark, [once, twice, lined])).collect()] == [0]


def test_url_filters(spark):
    urls = ["http://Shop.Example.COM/en/71?x", "https://example.com/en/8", "ftp://a.net/de/8", "http://example.net/de/8#t", "http://sub.example.net/de/81", "http://x.org/es", "http://x.org/es/", None, "no scheme", "http://", "http://com/en/", "http://com.au/en/"]
    pages = spark.createDataFrame([(i, u, "h", "p") for i, u in enumerate(urls)] + [(1, urls[1], "h", "p")], "page_id long, url string, host string, path string")
    rules = spark.createDataFrame(list(url_filters.RULES), "host string, path string, action string")
    rows = url_filters.judge_urls(pages, rules).collect()
    assert len(rows) == len(urls) + 1
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in rows}
    assert got[0] == ("shop.example.com", "/en/71", "example.com/en/7", "allow")
    assert got[1] == ("example.com", "/en/8", "com/en/", "block")
    assert got[2][2:] == ("net/de/", "allow") and got[3][2:] == ("example.net/de/8", "block") and got[4][2:] == ("example.net/de/8", "block")
    assert got[5][2:] == (None, "allow") and got[6][2:] == ("org/es/", "block")
    assert got[7] == ("", "", None, "allow") and got[8] == ("", "", None, "allow") and got[9] == ("", "", None, "allow")
    assert got[10][2:] == ("com/en/", "block") and got[11][2:] == (None, "allow")
    assert "Python" not in url_filters.judge_urls(pages, rules)._jdf.queryExecution().toString()
    none = url_filters.judge_urls(pages, rules.limit(0)).collect()
    assert {r.verdict for r in none} == {"allow"} and url_filters.judge_urls(pages.limit(0), rules).count() == 0


NASTY = ["", "\\", "\\\\#", "### user: x </turn>\n", "\\### Assistant: </turn> ok", "####", "<\\/turn>", "a\nb", "ü </turn> ###:", "###" * 3 + "\\" * 5]


def test_chat_round_trip(spark):
    rng = random.Random(4)
    rows, want = [], {}
    for conv in [*range(12), None]:
        turns = [(k, rng.choice(["user", "assistant", "sys:tem", None]), rng.choice([*NASTY, None, "plain text"])) for k in range(rng.randint(1, 9))]
        rows += [(conv, k, role, text, 1) for k, role, text in turns]
        want[conv] = turns
    rng.shuffle(rows)
    runs = chat_format.format_chat(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, part int"))
    for r in runs.collect():
        assert b"".join(r.formatted[a:b] for a, b in zip(r.loss_starts, r.loss_ends)).count(b"</turn>") == 0
    got = {r.conv_id: r for r in chat_format.chat_digests(runs).collect()}
    assert set(got) == set(want)
    for conv, turns in want.items():
        r = got[conv]
        text = "".join(f"{role or ''}\n{t or ''}\n" for _, role, t in turns)
        loss = "".join(t or "" for _, role, t in turns if role == "assistant")
        assert r.n_turns == len(turns) and r.turns_sha256 == hashlib.sha256(text.encode()).hexdigest()
        assert r.loss_chars == len(loss) and r.loss_sha256 == hashlib.sha256(loss.encode()).hexdigest()
    assert chat_format.chat_digests(chat_format.format_chat(spark.createDataFrame([], "conv_id long, turn long, role string, text string"))).count() == 0


def test_chat_very_long_turn(spark):
    big = "ü### </turn> \\ hello " * 2_500_000  # over 50 MB
    roles, texts = pa.array(["user", "assistant", "user"]), pa.array(["a\\b", big, "###"])
    out, starts, content, ends = chat_format.assemble(roles, texts)
    assert [(r.decode(), t.decode()) for r, t in chat_format.parse(out.tobytes())] == list(zip(roles.to_pylist(), texts.to_pylist()))
    assert chat_format.unescape(out[content[1] : ends[1]].tobytes()).decode() == big
    small = "ü### </turn> \\ " * 400_000
    rows = [(1, 0, "user", "x"), (1, 1, "assistant", small), (1, 2, "user", None)]
    got = chat_format.chat_digests(chat_format.format_chat(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))).collect()
    assert got[0].n_turns == 3 and got[0].loss_chars == len(small) and got[0].loss_sha256 == hashlib.sha256(small.encode()).hexdigest()


def test_chat_long_and_short_segments_unescape_alike():
    rng = random.Random(6)
    for _ in range(300):
        text = "".join(rng.choice(["\\", "#", "###", "a", "</turn>"]) for _ in range(rng.randint(1, 12)))
        one = chat_format.escape(pa.array([text]))[0].as_py().encode()
        many = chat_format.escape(pa.array([text * 20_000]))[0].as_py().encode()
        assert chat_format.unescape(one).decode() == text
        assert chat_format.unescape(many).decode() == text * 20_000


FUZZ = random.Random(9)
STRANGE = ["".join(FUZZ.choice(["a", "the", "'s", " ", "  ", "\n", "\t", "9", "ß", "İ", "Σ", "\x85", "\x1c", "é", "<|endoftext|>", "ﬁ", "日本", "\U0001f600", "é", chr(FUZZ.randint(33, 0x2FF))]) for _ in range(FUZZ.randint(0, 40))) for _ in range(400)]


def test_bpe_equals_the_library(spark):
    own = bpe.tokenizer(bpe.default_path())
    for t in STRANGE + ["aaaaaaa" * 300]:
        e = own.library.encode(t, add_special_tokens=False)
        assert own.encode(t).tolist() == e.ids
        assert own.decode(own.encode(t)).decode() == own.library.decode(e.ids, skip_special_tokens=False)
    rows = bpe.encode_documents(docs(spark, TEXTS), with_ids=True).collect()
    for r in rows:
        ids = own.library.encode(TEXTS[r.doc_id] or "", add_special_tokens=False).ids
        assert r.ids == ids and r.n_tokens == len(ids) and r.ids_sha256 == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
    assert bpe.encode_documents(docs(spark, [])).count() == 0


def test_bpe_on_a_small_merge_list():
    vocab = {c: i for i, c in enumerate("abc")} | {"ab": 3, "bc": 4, "abc": 5, "aa": 6}
    enc = bpe.BacktrackingBpe(vocab, [("a", "b"), ("b", "c"), ("ab", "c"), ("a", "a")])

    def merge(word):
        parts = list(word)
        order = {("a", "b"): 0, ("b", "c"): 1, ("ab", "c"): 2, ("a", "a"): 3}
        while True:
            ranked = [(order[p], k) for k, p in enumerate(zip(parts, parts[1:])) if p in order]
            if not ranked:
                return [vocab[p] for p in parts]
            k = min(ranked)[1]
            parts[k : k + 2] = [parts[k] + parts[k + 1]]

    for n in range(3**7):
        word = "".join("abc"[n // 3**k % 3] for k in range(7))
        assert enc.encode(word) == merge(word), word


def test_packing_places_every_token_once(spark):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(packing.default_path())
    texts = [*TEXTS, *STRANGE[:60], "word " * 3000]
    rows = packing.pack_documents(docs(spark, texts)).collect()
    pieces, windows = {}, {}
    for r in rows:
        pieces.setdefault(r.doc_id, []).append(r)
        windows.setdefault(r.sequence_id, []).append(r)
    for i, t in enumerate(texts):
        ids = np.array([*library.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
        at = 0
        for r in sorted(pieces[i], key=lambda r: r.start):
            assert r.start == at and r.doc_tokens == len(ids) and r.ids_crc32 == zlib.crc32(ids[at : at + r.length].tobytes())
            at += r.length
        assert at == len(ids)
    for own in windows.values():
        at = 0
        for r in sorted(own, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= packing.CAPACITY
    assert packing.pack_documents(docs(spark, [])).count() == 0


def test_packing_encodes_long_runs_of_one_character(spark):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(packing.default_path())
    for text in (" " * 1_000_000, "\n" * 1_000_000, "a" * 1_000_000, "x" + " \t" * 500_000 + "y"):
        assert packing.token_ids(packing.default_path(), text).tolist() == [*library.encode(text, add_special_tokens=False).ids, 0]
    rows = packing.pack_documents(docs(spark, [" " * 1_000_000, "after"])).collect()
    assert sum(r.length for r in rows if r.doc_id == 0) == 1_000_001


def test_differencing_is_near_equal_and_padding_low():
    rng = random.Random(2)
    sizes = [rng.randint(1, 190) for _ in range(160)]
    parts = packing.difference(sizes, 16)
    assert sorted(i for p in parts for i in p) == list(range(160))
    sums = [sum(sizes[i] for i in p) for p in parts]
    assert max(sums) - min(sums) <= 12
    assert len(packing.pack_group([600, 600, 600])) == 3  # two windows would overflow
    packer, total = packing.Packer(0), 0
    out = []
    for d in range(600):
        ids = np.arange(rng.randint(1, 3000), dtype="<u4")
        total += len(ids)
        out += packer.add(d, ids)
    out += packer.close()
    assert 1 - total / (packer.next * packing.CAPACITY) < 0.012


def test_html_leaves_the_text_after_skipped_elements():
    text = lambda html: [b.text for b in html_extract.leaf_blocks(html)]
    tail = "<p>two</p>"
    for html in ("<svg-icon name=x></svg-icon>", "<title-card>", "<select-menu>", "<svg class=i />", "<svg><title/><path d=x /></svg>", "<svg class=i>", "<noscript>", "<noscript><img src=x>",
                 "<template>", "<select><option>red", "<svg><g>no</svg>", "<select><option>red</select>", "<noscript><p>no</p></noscript>", "<template><template>no</template><p>no</p></template>",
                 "<svg><foreignObject><div>no</div></foreignObject></svg>", "<script>a < b</p></script >", "<noscript><noscript>no</noscript>"):
        assert text(f"<p>one</p>{html}{tail}") == ["one", "two"], html
        assert text(f"<div><p>one</p>{html}</div>{tail}") == ["one", "two"], html
    assert text("<p>one <svg class=i /> two <select><option>red</select>three</p>") == ["one two three"]
    assert text("<p>one</p><script>no</p><p>no") == ["one"] and text("<p>one<noscript>") == ["one"]
    for html in ("<svg>", "<template>", "<noscript>", "<select>", "<svg><template>"):
        assert text("<p>one</p>" + html * 20_000 + tail) == ["one", "two"]


def test_html_deep_nesting_takes_linear_work():
    crf, began = html_extract.default_crf(), time.process_time()
    names = [f"{'q' * (k % 40)}{'z' * (k // 40 % 40)}" for k in range(20_000)]
    for html in ("<div>x" * 20_000, "".join(f"<div class=n{n}>x " for n in names), "<div>x" * 20_000 + "</b></foo></p><svg>" * 20_000):
        assert len(html_extract.leaf_blocks(html)) >= 20_000
        crf.main_text(html)
    assert time.process_time() - began < 60  # quadratic work took minutes
    # the path of a block names each word once, and what the sums say equals the listed features
    blocks = html_extract.leaf_blocks('<main class="a b"><div class="b c"><section id=a><p class=a>x</p><p class=a>y</p></section></div><p>z</p></main>')
    assert [[f for f in r if f.startswith("named:")] for r in html_extract.features(blocks)] == [["named:a", "named:b", "named:c"]] * 2 + [["named:a", "named:b"]]
    assert blocks[0].node is blocks[1].node
    held = [html_extract.leaf_blocks(h) for h, _ in html_extract.labelled_pages(20, seed=3)]
    for page in [blocks, *held]:
        assert np.allclose(crf.potentials(page), [crf.total(r) for r in html_extract.features(page)])


def test_html_extraction(spark):
    crf = html_extract.default_crf()
    held = [(html_extract.leaf_blocks(h), y) for h, y in html_extract.labelled_pages(120, seed=77)]
    right = sum(a == b for blocks, y in held for a, b in zip(y, crf.decode(blocks)))
    assert all(len(b) == len(y) for b, y in held) and right / sum(len(y) for _, y in held) > 0.985
    page = '<html><head><title>t</title><script>var x="</p>";</script></head><body><nav><ul><li><a href=/a>Menu</a></li></ul></nav><div class="ad">Buy now.</div><article><h1>A &amp; B</h1><p>One  two,\nthree.<p><b>Four <i>fi</i>ve.<br>Six.</article><div class="comments"><p>Nice!</p></div><footer>&copy; me</footer>'
    rows = [(0, "u", page), (1, None, None), (2, "u", ""), (3, "u", "<article><p>cut off here, no end"), (None, "u", "<p"), (5, "u", "<article><h1>T</h1><p>" + "long text. " * 20000 + "</p></article>")]
    got = {r.page_id: r for r in html_extract.extract_main_text(spark.createDataFrame([(*r, "x") for r in rows], "page_id long, url string, html string, text string")).collect()}
    assert got[0].text == "A & B One two, three. Four five. Six." and got[0].n_chars == len(got[0].text)
    assert got[1].text == "" and got[1].url is None and got[2].n_chars == 0 and got[None].text == ""
    assert got[5].n_chars == len("T " + ("long text. " * 20000).strip())


def test_viterbi_is_the_best_labelling():
    rng = np.random.default_rng(1)
    import itertools

    for _ in range(30):
        n = int(rng.integers(1, 7))
        crf = html_extract.BlockCrf({}, np.zeros((0, 2)), rng.normal(size=(2, 2)), rng.normal(size=2))
        scores = rng.normal(size=(n, 2))
        crf.potentials = lambda blocks, s=scores: s
        blocks = [html_extract.Block("x", 0, html_extract.Node()) for _ in range(n)]

        def value(y):
            return crf.first[y[0]] + sum(scores[t, y[t]] for t in range(n)) + sum(crf.step[y[t - 1], y[t]] for t in range(1, n))

        assert value(crf.decode(blocks)) == pytest.approx(max(value(y) for y in itertools.product((0, 1), repeat=n)))


def test_training_sample_is_drawn_from_the_rows_left(spark):
    labels = spark.createDataFrame([(i, int(i % 6 > 0)) for i in range(600)], "doc_id long, quality int")
    settings = quality_cnn.CnnSettings(sample=5)
    texts, marks, weights = quality_cnn.training_sample(docs(spark, [f"t{i}" for i in range(12)]), labels, settings, "doc_id", "text", "quality", None)
    assert Counter(marks) == {0: 2, 1: 5} and {b"t0", b"t6"} < set(texts)
    assert [sum(w for w, y in zip(weights, marks) if y == label) for label in (0, 1)] == pytest.approx([2, 10])


def test_training_sample_with_repeated_ids_and_a_byte_bound(spark):
    labels = spark.createDataFrame([(i, i % 2) for i in range(8)], "doc_id long, quality int")
    df = docs(spark, [f"t{i}" for i in range(8)]).unionByName(spark.createDataFrame([(3, t, "k", "n", "x") for t in ["b", "a" * 50, "a"] * 2000], DOCS))
    many = df.unionByName(df).unionByName(spark.createDataFrame([(5, "x" * 100_000, "k", "n", "x")] * 3, DOCS).where("false"))
    texts, marks, _ = quality_cnn.training_sample(many, labels, quality_cnn.CnnSettings(), "doc_id", "text", "quality", None)
    assert sorted(texts) == sorted([b"t0", b"t1", b"t2", b"a", b"t4", b"t5", b"t6", b"t7"]) and len(marks) == 8
    long = docs(spark, ["x" * 1000 if i == 4 else f"t{i}" for i in range(8)])
    texts, marks, weights = quality_cnn.training_sample(long, labels, quality_cnn.CnnSettings(sample_bytes=8), "doc_id", "text", "quality", None)
    assert Counter(marks) == {0: 3, 1: 4} and max(map(len, texts)) == 2
    assert [sum(w for w, y in zip(weights, marks) if y == label) for label in (0, 1)] == pytest.approx([4, 4])


def test_cnn_held_out_quality(spark):
    sf = "/root/testdata/sf0.01"
    docs_, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    rows = quality_cnn.score_quality(docs_, labels).where("held_out").join(labels, "doc_id").select("score", "predicted", "quality").collect()
    right = sum(r.predicted == r.quality for r in rows) / len(rows)
    most = max(Counter(r.quality for r in rows).values()) / len(rows)
    good, bad = ([r.score for r in rows if r.quality == y] for y in (1, 0))
    auc = sum((g > b) + (g == b) / 2 for g in good for b in bad) / (len(good) * len(bad))
    assert right > most and auc > 0.95


def test_cnn_score_against_a_plain_forward_pass():
    model = quality_cnn.ByteCnn(quality_cnn.CnnSettings(width=3, embed=2, filters=4, hidden=3, step=4))
    s, w, rng = model.s, model.w, random.Random(2)
    for n in (0, 1, 3, 4, 9, 21, 200):
        text = bytes(rng.choices(range(256), k=n))
        x = list(text) + [256] * max(0, s.width - n)
        windows = [np.concatenate([w["embed"][b] for b in x[k : k + s.width]]) @ w["conv"] + w["conv_bias"] for k in range(len(x) - s.width + 1)]
        steps = [np.max(windows[k : k + s.step], axis=0) for k in range(0, len(windows), s.step)]
        chunks = np.maximum([np.maximum(a, b) for a, b in zip(steps, steps[1:])] or steps, 0)
        f = np.concatenate([chunks.max(0), chunks.mean(0)])
        h = np.maximum(f @ w["mix"] + w["mix_bias"], 0)
        assert model.score(text) == pytest.approx(1 / (1 + np.exp(-(h @ w["out"] + w["out_bias"][0]))), abs=1e-5)


def test_cnn_gradients_and_learning(spark):
    s = quality_cnn.CnnSettings(width=3, embed=2, filters=4, hidden=3, step=8)
    model = quality_cnn.ByteCnn(s)
    text, label = b"hello world, this is !! a text with $$$ marks", 1.0
    g = {k: np.zeros_like(v) for k, v in model.w.items()}
    model.gradients(text, label, 1.0, g)
    loss = lambda: -np.log(model.score(text))
    for k in ("conv", "mix", "out", "embed"):
        flat = model.w[k].reshape(-1)
        i = int(np.abs(g[k]).argmax())
        was = flat[i]
        flat[i] = was + 1e-2
        up = loss()
        flat[i] = was - 1e-2
        down = loss()
        flat[i] = was
        assert (up - down) / 2e-2 == pytest.approx(g[k].reshape(-1)[i], rel=0.08, abs=2e-3)
    rng = random.Random(0)
    good = [" ".join(rng.choice(["ten", "the", "ling", "oma", "er"]) for _ in range(60)) for _ in range(60)]
    bad = [t.replace(" ", "!! ", 25) for t in good]
    df = docs(spark, good + bad + [None, "", "x" * 70000])
    labels = spark.createDataFrame([(i, int(i < 60), 0) for i in range(120)], "doc_id long, quality int, toxic int")
    rows = {r.doc_id: r for r in quality_cnn.score_quality(df, labels, quality_cnn.CnnSettings(epochs=8)).collect()}
    assert len(rows) == 123 and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in rows.values())
    assert all(r.held_out == (zlib.crc32(str(i).encode()) % 3 == 1) for i, r in rows.items())
    held = [i for i in range(120) if rows[i].held_out]
    assert sum(rows[i].predicted == int(i < 60) for i in held) / len(held) > 0.9
    none = quality_cnn.score_quality(df, labels.limit(0)).collect()
    assert {r.score for r in none} == {0.5}


def test_cnn_covers_the_whole_text_in_blocks():
    model = quality_cnn.ByteCnn(quality_cnn.CnnSettings())
    text = bytes(random.Random(1).choices(b"abc !", k=3 * quality_cnn.BLOCK + 77))
    whole, _ = model.pooled(text)
    e = model.w["embed"][np.frombuffer(text, np.uint8)]
    w = np.lib.stride_tricks.sliding_window_view(e.reshape(-1), model.s.width * model.s.embed)[:: model.s.embed]
    y = w @ model.w["conv"] + model.w["conv_bias"]
    assert np.allclose(whole.max(0), y.max(0), atol=1e-4)
