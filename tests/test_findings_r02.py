"""Findings of the second round: each test failed before its finding was settled."""

import random

import duckdb
import numpy as np
import pytest

import __spark_entry__ as entry
from nicherank.operators import aggregate, index, search, strips
from nicherank.schema import CubeSpec


def against_duckdb(spark, sf, name):
    con = duckdb.connect()
    con.sql(f"CREATE VIEW lineitem AS SELECT * FROM '{sf}/lineitem.parquet'")
    df = entry.queries()[name](spark, sf)
    want = con.sql(entry.oracle_sql()[name])
    assert sorted(df.columns) == sorted(want.columns)
    assert sorted(map(tuple, df.select(want.columns).collect()), key=repr) == sorted(want.fetchall(), key=repr)
    return df


def test_join_outer(spark, sf):
    against_duckdb(spark, sf, "join_outer")


@pytest.mark.parametrize("name", ["join_cross", "udtf_masks"])
def test_short_lists_come_from_a_table(spark, sf, name):
    assert against_duckdb(spark, sf, name).inputFiles()


def test_few_others_in_a_large_bucket_meet_its_documents_once(spark, monkeypatch):
    """A chunk of few documents per bucket is one chunk, however large the bucket."""
    from nicherank.llm import near_dedup

    rng = random.Random(3)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(6))
    base = [word() for _ in range(200)]
    near = [" ".join([*base[:-3], word(), word(), word()]) for _ in range(60)]
    # alike enough for common buckets, too little for links
    far = [" ".join([*base[:150], *(word() for _ in range(50))]) for _ in range(5)]
    blocks = []
    plain = near_dedup.linked
    monkeypatch.setattr(near_dedup, "CHUNK", 8)
    monkeypatch.setattr(near_dedup, "linked", lambda rows, sets, first_only: (blocks.append(rows), plain(rows, sets, first_only))[1])
    df = spark.createDataFrame(list(enumerate(near + far)), "doc_id long, text string")
    got = {r.doc_id: r.component_id for r in near_dedup.group_near_duplicates(df).collect()}
    assert got == {i: 0 if i < 60 else i for i in range(65)}
    assert len(blocks) == 3
    copies = [r["count"] for r in blocks[2].where("rep < 60").groupBy("bucket", "rep").count().collect()]
    assert copies and set(copies) == {1}


@pytest.mark.parametrize("values,frequent", [(1, 1 << 20), (3, 130), (100, 1 << 20)])
@pytest.mark.parametrize("agg,relation,thin", [("sum", ">", None), ("max", ">=", 4), ("min", "<", 2), ("count", ">", (2, 3)), ("sum", "<", 2)])
def test_strips_without_an_exchange_of_pairs(spark, monkeypatch, values, frequent, agg, relation, thin):
    """With all, some or no dimensions that split: the strips of a plain aggregate, and no row is expanded to its cuboids in a plan."""
    monkeypatch.setattr(strips, "SPLIT_VALUES", values)
    monkeypatch.setattr(strips, "GROUP_ROWS", frequent)
    rng = random.Random(values)
    data = [(rng.choice([None, "p", "q"]), rng.choice("uvwxyz"), rng.choice([None, "k", "l", "m"]), rng.choice([None, *range(9)]), rng.choice([None, *range(-3, 20)])) for _ in range(400)]
    df = spark.createDataFrame(data, "a string, b string, c string, obj long, score long")
    spec = CubeSpec((("a", "a"), ("b", "b"), ("c", "c")), "obj", None if agg == "count" else "score", agg, relation)
    got = index.build_index(df, spec, 12, 5, thin)
    assert "explode" not in got._jdf.queryExecution().optimizedPlan().toString()
    want = index.strip_cells(index.iceberg_cube(df, spec, 5), spec, 12, thin)
    assert sorted(map(tuple, got.collect()), key=repr) == sorted(map(tuple, want.collect()), key=repr)
    assert got.count() and got.schema["strip"].dataType.simpleString() == want.schema["strip"].dataType.simpleString()


def test_strip_sums_beyond_64_bits_are_an_error():
    big = np.array([1 << 61] * 4)
    assert strips.totals(big, np.array([0, 2]), "sum").tolist() == [1 << 62] * 2
    with pytest.raises(OverflowError):
        strips.totals(big, np.array([0]), "sum")


def test_index_of_several_sizes_is_built_once(spark, sf, monkeypatch):
    built, plain = [], index.build_index
    monkeypatch.setattr(index, "build_index", lambda *a: built.append(a) or plain(*a))
    against_duckdb(spark, sf, "exp_index_answers")
    assert len(built) == 1


def test_index_sizes_of_six_dimensions(spark, sf):
    against_duckdb(spark, sf, "exp_index_sizes")


@pytest.mark.parametrize("name", ["exp_lineitem_p1_r1_indexed", "exp_lineitem_p1_r30_indexed", "exp_lineitem_p1_r30_pruned", "lineitem_low_card_indexed", "lineitem_partkey_indexed"])
def test_long_tables_are_dealt_by_object_once(spark, sf, monkeypatch, name):
    """Waves over a long table add up by cell and object without an exchange of pairs."""
    monkeypatch.setattr(aggregate, "FEW_BYTES", 0)
    monkeypatch.setattr(aggregate, "PART_ROWS", 2000)
    plans, plain = [], search.key_strengths
    monkeypatch.setattr(search, "key_strengths", lambda *a: (out := plain(*a), plans.append(out._jdf.queryExecution().executedPlan().toString()))[0])
    against_duckdb(spark, sf, name)
    assert all("Exchange hashpartitioning(key" not in p.split("InMemoryTableScan")[0] for p in plans)


def test_rows_of_one_large_object_are_not_sent_to_one_task(spark, monkeypatch):
    monkeypatch.setattr(aggregate, "PART_ROWS", 100)
    rows = spark.range(1000).selectExpr("id as s", "if(id < 200, 0, id) as obj")
    assert aggregate.by_object(rows) is rows
    assert aggregate.by_object(rows.where("s >= 150")).rdd.getNumPartitions() == 9


def test_recoded_rows_are_those_that_are_encoded(spark, sf):
    from nicherank.operators.encode import codes_of_all
    from nicherank.schema import normalize
    from nicherank.sources.tables import facts

    df, spec = facts(spark, sf, "LI6")
    rows = normalize(df, spec)
    every, own = codes_of_all(rows, spec), codes_of_all(rows.where("obj = 7"), spec)
    key = lambda frame: sorted(map(tuple, frame.select("packed", "obj", "s").collect()))
    assert key(own.recode(every.encode(rows), every)) == key(own.encode(rows))


def test_few_edges_are_contracted_at_once(spark, monkeypatch):
    """One checkpoint instead of two for each round, and the components of the rounds."""
    from nicherank.llm import components

    rng, calls, plain = random.Random(5), [], components.checkpoint
    monkeypatch.setattr(components, "checkpoint", lambda df: calls.append(df) or plain(df))
    pairs = [(rng.randrange(300), rng.randrange(300)) for _ in range(200)] + [(k, k + 1) for k in range(400, 440)] + [(None, 1), (2, None), (3, 3)]
    edges = spark.createDataFrame(pairs, "a long, b long").repartition(5)
    got = sorted(map(tuple, components.connected_components(edges).collect()))
    assert len(calls) == 1
    monkeypatch.setattr(components, "FEW_EDGES", 0)
    assert got == sorted(map(tuple, components.connected_components(edges).collect()))
    assert len(calls) >= 3 and (440, 400) in got
    assert components.connected_components(edges.where("a < 0")).count() == 0


@pytest.mark.parametrize("largest", [40, 1 << 20])
@pytest.mark.parametrize("agg,relation,thin", [("sum", ">", 4), ("max", ">=", None), ("min", "<", (2, 3)), ("count", ">", 4)])
def test_index_of_coded_rows_sends_blocks(spark, monkeypatch, largest, agg, relation, thin):
    """Rows go through a shuffle once by object, in two columns, and to the index as blocks; the strips are those of a plain aggregate."""
    monkeypatch.setattr(strips, "SPLIT_VALUES", 4)
    monkeypatch.setattr(strips, "GROUP_ROWS", 300)
    monkeypatch.setattr(strips, "DEAL_ROWS", 64)
    monkeypatch.setattr(aggregate, "FEW_BYTES", 0)
    monkeypatch.setattr(aggregate, "PART_ROWS", largest)
    rng = random.Random(largest)
    data = [(rng.choice([None, "p", "q"]), rng.choice("uvwxyz"), rng.choice([None, "k", "l", "m"]), rng.choice([None, *range(9)]), rng.choice([None, *range(-3, 20), 1 << 40])) for _ in range(400)]
    df = spark.createDataFrame(data, "a string, b string, c string, obj long, score long").repartition(3)
    spec = CubeSpec((("a", "a"), ("b", "b"), ("c", "c")), "obj", None if agg == "count" else "score", agg, relation)
    coded, held = search.coded_rows(df, spec), []
    assert coded.dealt == (largest > 40) and coded.held.columns == ["word", "obj"]
    got = index.build_index(df, spec, 12, 5, thin, coded, held)
    plan = held[0]._jdf.queryExecution().optimizedPlan().toString() + got._jdf.queryExecution().analyzed().toString()
    assert "block" in plan and "FlatMapGroups" not in plan
    want = index.strip_cells(index.iceberg_cube(df, spec, 5), spec, 12, thin)
    assert sorted(map(tuple, got.collect()), key=repr) == sorted(map(tuple, want.collect()), key=repr)
    for frame in (*held, coded.held):
        frame.unpersist()


def test_blocks_hold_all_rows():
    import pyarrow as pa

    ints = [0, -1, 1 << 62, -(1 << 63), 5]
    table = pa.table({"packed": pa.array(ints, pa.int64()), "obj": pa.array(["x", None, "", "y", "x"]), "s": pa.array([None, *ints[1:]], pa.int64())})
    assert strips.rows_of(strips.block(table)).equals(table)
    many = pa.table({"packed": pa.array(np.arange(10_000) % 97), "obj": pa.array(np.arange(10_000) * 7919 % 60_000), "s": pa.array(np.arange(10_000) * 31 % 90_000)})
    assert strips.rows_of(strips.block(many)).equals(many) and len(strips.block(many)) < 10_000 * 10


@pytest.mark.parametrize("agg,relation", [("sum", ">"), ("max", ">="), ("min", "<"), ("count", ">=")])
@pytest.mark.parametrize("obj", ["long", "string"])
def test_waves_on_rows_dealt_by_object_count_in_parts(spark, monkeypatch, agg, relation, obj):
    """Answers of the exhaustive search, of several waves that leave objects out, without pairs of cell and object in any plan."""
    from nicherank.functions.measures import rank_minus_penalty

    monkeypatch.setattr(aggregate, "FEW_BYTES", 0)
    monkeypatch.setattr(aggregate, "PART_ROWS", 150)
    rng = random.Random(11)
    data = [(rng.choice([None, "p", "q"]), rng.choice("uvw"), rng.choice([None, "k", "l"]), rng.choice([None, 7, *range(9)]), rng.choice([None, *range(20)])) for _ in range(600)]
    df = spark.createDataFrame(data, "a string, b string, c string, obj long, score long").selectExpr("a", "b", "c", f"cast(obj as {obj}) as obj", "score").repartition(3)
    spec = CubeSpec((("a", "a"), ("b", "b"), ("c", "c")), "obj", None if agg == "count" else "score", agg, relation)
    target = 7 if obj == "long" else "7"
    want = list(map(tuple, search.scan_all(df, spec, target, 5, rank_minus_penalty()).collect()))
    monkeypatch.setattr(search, "key_strengths", lambda *a: pytest.fail("pairs of cell and object"))
    coded = search.coded_rows(df, spec)
    assert coded.dealt and coded.held.rdd.getNumPartitions() >= 4
    for order, width in (("dfs", None), ("best_first", 2), ("bottom_up", 3)):
        s = search.Search(df, spec, target, 5, rank_minus_penalty(), order=order, wave_width=width, coded=coded)
        assert list(map(tuple, s.run().collect())) == want
    coded.held.unpersist()


def test_counts_in_parts_are_exact():
    """Against plain Python: cells, objects ahead, parents without a strength, and a sum beyond 64 bits."""
    import pyarrow as pa

    from nicherank.operators import parts
    from nicherank.operators.encode import Codes

    rng = random.Random(2)
    codes = Codes(CubeSpec((("a", "a"), ("b", "b")), "obj", "s"), [{"x": 1, "y": 2, "z": 3}, {"u": 1}])
    rows = [(rng.randrange(4) | rng.randrange(2) << codes.shifts[1], rng.choice([None, 3, 5, 6]), rng.randrange(9)) for _ in range(80)]
    table = pa.table({"packed": [r[0] for r in rows], "obj": pa.array([r[1] for r in rows], pa.int64()), "s": [r[2] for r in rows], "other": [r[1] not in (None, 5) for r in rows]})
    cells = [(0, 0, [150, None]), (1, 2, [20, 30]), (1, 3, [1, None]), (3, 2 | 1 << codes.shifts[1], [8, 0])]
    run = parts.part_function(parts.cuboids(cells, codes), [codes.field(1), codes.field(2)], "sum", ">")
    want = []
    for mask, key, (tm, up) in cells:
        inside = [r for r in rows if r[0] & codes.field(mask) == key]
        m = {o: sum(r[2] for r in inside if r[1] == o) for o in {r[1] for r in inside}}
        ahead = lambda least: sum(m[o] > least for o in m if o not in (None, 5)) if least is not None else 0  # noqa: B023, E731
        want.append((key, ahead(tm), len(m), len(inside), ahead(up)))
    assert [tuple(r.values()) for r in run(table).to_pylist()] == want
    big = table.set_column(2, "s", pa.array([1 << 61] * 80))
    with pytest.raises(OverflowError, match="ARITHMETIC_OVERFLOW"):
        run(big)


def test_blocks_of_rows_in_order_hold_steps():
    import pyarrow as pa

    rng = np.random.default_rng(4)
    obj = np.sort(rng.integers(0, 60_000, 20_000))
    table = pa.table({"obj": pa.array(obj), "s": pa.array(rng.integers(0, 9, 20_000))})
    assert strips.rows_of(strips.block(table)).equals(table)
    assert len(strips.block(table.select(["obj"]))) < 20_000
    ends = pa.table({"obj": pa.array([-(1 << 63), -1, 0, (1 << 63) - 1])})
    assert strips.rows_of(strips.block(ends)).equals(ends)
    none = pa.table({"obj": pa.array([], pa.int64())})
    assert strips.rows_of(strips.block(none)).equals(none)


def test_objects_next_to_each_other_share_a_part(spark, monkeypatch):
    """Unless they have too many rows for that; all rows of an object stay in one part."""
    from nicherank.operators import parts

    rows = spark.range(4000).selectExpr("id % 400 as obj", "id % 7 as packed", "id as s")
    for most, near in ((1 << 20, 64), (100, 1)):
        monkeypatch.setattr(aggregate, "PART_ROWS", most)
        out, held, dealt = parts.kept_by_object(rows, 3)
        places = [tuple(r) for r in out.selectExpr("spark_partition_id() as p", "obj").distinct().collect()]
        assert dealt and len(places) == 400 and len({(p, o // 64) for p, o in places}) == 7 if near > 1 else len({(p, o // 64) for p, o in places}) > 7
        assert sorted(map(tuple, out.select("obj", "packed", "s").collect())) == sorted((k % 400, k % 7, k) for k in range(4000))
        held.unpersist()
