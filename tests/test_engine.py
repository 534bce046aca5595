"""The Spark operators against the single-process reference, DuckDB and plan checks."""

import random

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from nicherank.functions import measures as M
from nicherank.operators import index as I
from nicherank.operators import lattice as L
from nicherank.operators import screening, search
from nicherank.plans.localref import footprint_ranks, local_search
from nicherank.schema import CubeSpec, normalize, validate
from nicherank.sources import sinks, tables
from nicherank.sqlapi import answer_view

SCHEMA = "a string, b string, c string, obj long, score long"
SPEC = CubeSpec((("a", "a"), ("b", "b"), ("c", "c")), "obj", "score")


def rows(seed, n=300):
    rng = random.Random(seed)
    return [(rng.choice([None, "p", "q"]), rng.choice("xyz"), rng.choice([None, "k", "l", "m"]), rng.randrange(9), rng.randrange(20)) for _ in range(n)]


def answer(df):
    return [tuple(r) for r in df.collect()]


def expected(data, target, r, appeal, agg="sum", relation=">"):
    best, _ = local_search(data, 3, target, r, appeal, agg, relation, False, False)
    n = len(data)
    return [(L.gid(m, 3), *dims, rank, objects, tuples, pytest.approx(round(appeal.python(rank, tuples, objects, 3 - m.bit_count(), n), 9))) for (m, dims), rank, objects, tuples in best]


@pytest.mark.parametrize("appeal", [M.inverse_rank(), M.iceberg(20), M.percentile(), M.rank_minus_penalty(), M.smooth(9)], ids=lambda a: a.name)
def test_methods_agree_with_the_reference(spark, appeal):
    data = rows(1)
    df = spark.createDataFrame(data, SCHEMA)
    want = expected(data, 4, 6, appeal)
    assert answer(search.scan_all(df, SPEC, 4, 6, appeal)) == want
    assert answer(search.enumerate_full_cube(df, SPEC, 4, 6, appeal)) == want
    for kw in ({"objects": False}, {"cells": False}, {}, {"order": "best_first"}, {"wave_width": 1}, {"order": "bottom_up", "objects": False}, {"bound": "union", "objects": False}, {"bound": "partial_sum"}):
        assert answer(search.Search(df, SPEC, 4, 6, appeal, **kw).run()) == want, kw


@pytest.mark.parametrize("agg,relation", [("max", ">="), ("min", "<"), ("count", ">"), ("sum", "<"), ("avg", ">")])
def test_aggregates_and_relations(spark, agg, relation):
    data = rows(2)
    spec = CubeSpec(SPEC.dims, "obj", None if agg == "count" else "score", agg, relation)
    df = spark.createDataFrame(data, SCHEMA)
    got = {(r["mask"], tuple(r[c] for c in spec.names)): r["rnk"] for r in search.ranked_footprint(df, spec, [3]).collect()}
    if agg != "avg":
        assert got == {k: v[0] for k, v in footprint_ranks(data, 3, 3, agg, relation).items()}
    out = answer(search.prune_cells_objects(df, spec, 3, 4, M.iceberg(10)))
    assert out == answer(search.scan_all(df, spec, 3, 4, M.iceberg(10)))


def test_slow_path_without_codes(spark, monkeypatch):
    data = rows(3)
    df = spark.createDataFrame(data, SCHEMA)
    want = answer(search.scan_all(df, SPEC, 2, 8, M.inverse_rank()))
    monkeypatch.setattr(search, "codes_of", lambda fp, spec: None)
    monkeypatch.setattr(search, "number_values", lambda found, spec: None)
    assert answer(search.scan_all(df, SPEC, 2, 8, M.inverse_rank())) == want
    s = search.Search(df, SPEC, 2, 8, M.inverse_rank())
    assert answer(s.run()) == want and s.counters.notes
    monkeypatch.setattr(search, "DRIVER_CELLS", 1)
    assert answer(search.Search(df, SPEC, 2, 8, M.inverse_rank()).run()) == want


def test_edges(spark):
    one = spark.createDataFrame([("p", "x", None, 1, 5)], SCHEMA)
    assert len(answer(search.prune_cells_objects(one, SPEC, 1, 50, M.inverse_rank()))) == 8
    for df, target in ((one.limit(0), 1), (one, 99)):
        assert answer(search.scan_all(df, SPEC, target, 3, M.inverse_rank())) == []
        assert answer(search.prune_cells_objects(df, SPEC, target, 3, M.inverse_rank())) == []
    same = spark.createDataFrame([("p", "x", "k", o, 1) for o in range(5)], SCHEMA)
    assert {r[4] for r in answer(search.prune_cells_objects(same, SPEC, 2, 9, M.inverse_rank()))} == {1}
    wide = CubeSpec(tuple((f"x{i}", "a") for i in range(10)), "obj", "score")
    assert len(answer(search.prune_cells_objects(same, wide, 2, 5, M.inverse_rank(), order="best_first"))) == 5


def test_validation(spark):
    with pytest.raises(ValueError):
        validate(spark.createDataFrame([("p", "x", None, 1, -5)], SCHEMA), SPEC)
    with pytest.raises(ValueError):
        validate(spark.createDataFrame([("p", "x", None, 1, 1 << 62)] * 2, SCHEMA), SPEC)
    with pytest.raises(ValueError):
        validate(spark.range(1).select(F.lit(0.5).alias("d"), "id"), CubeSpec((("d", "d"),), "id", "id"))
    validate(spark.createDataFrame(rows(1), SCHEMA), SPEC)
    with pytest.raises(ValueError):
        CubeSpec(SPEC.dims, "obj", None, "sum")


@pytest.mark.parametrize("k,thin,minsig", [(3, None, 1), (9, None, 1), (6, 2, 20), (9, 3, 40)])
def test_index_bounds_hold_the_rank(spark, tmp_path, k, thin, minsig):
    data = rows(5)
    df = spark.createDataFrame(data, SCHEMA)
    path = str(tmp_path / "index")
    sinks.save_index(I.build_index(df, SPEC, k, minsig, thin), path)
    index = sinks.load_index(spark, path)
    true = footprint_ranks(data, 3, 4)
    fp = L.footprint(normalize(df, SPEC), SPEC, [4])
    for r in I.index_bounds(fp, index, SPEC, minsig).collect():
        rank, _, tuples = true[r["mask"], tuple(r[c] for c in SPEC.names)]
        assert r["rank_lo"] <= rank and (r["rank_hi"] is None or rank <= r["rank_hi"]) and tuples <= r["sig_hi"]
        if thin is None and r["rank_hi"] is not None and rank <= k:
            assert r["rank_lo"] == r["rank_hi"] == rank
    for appeal in (M.iceberg(max(20, minsig)), M.rank_minus_penalty()):
        assert answer(search.indexed(df, SPEC, 4, 5, appeal, index, minsig)) == expected(data, 4, 5, appeal)


def test_complete_index_answers_alone(spark):
    data = rows(6)
    df = spark.createDataFrame(data, SCHEMA)
    s = search.Search(df, SPEC, 4, 5, M.inverse_rank(), index=I.build_index(df, SPEC, 9, 1), minsig=1, weight="index")
    assert answer(s.run()) == expected(data, 4, 5, M.inverse_rank())
    assert s.counters.cells_aggregated == 0 and "index alone" in s.counters.notes[-1]


def test_object_dropping_leaves_answers(spark):
    df = tables.zipf_facts(spark, 4000, 60, (4, 5, 6), seed=3)
    spec = CubeSpec((("x0", "x0"), ("x1", "x1"), ("x2", "x2")), "obj", "score")
    want = answer(search.scan_all(df, spec, 2, 6, M.iceberg(30)))
    s = search.Search(df, spec, 2, 6, M.iceberg(30), wave_width=1)
    assert answer(s.run()) == want and s.counters.objects_dropped > 0
    few, many = (search.Search(df, spec, 2, r, M.iceberg(30), objects=False) for r in (1, 20))
    few.run(), many.run()
    assert few.counters.cells_aggregated <= many.counters.cells_aggregated


def test_dropped_objects_still_count_as_rows(spark):
    spec = CubeSpec((("a", "a"), ("b", "b")), "obj", None, "count")
    tail = [("p", "x", 1)] * 2 + [("p", "x", o) for o in range(100, 200)] + [("p", "y", 2)] * 10 + [("q", "x", 3)] * 10
    df = spark.createDataFrame(tail, "a string, b string, obj long")
    appeal = M.rank_minus_penalty()
    want = answer(search.scan_all(df, spec, 1, 1, appeal))
    s = search.Search(df, spec, 1, 1, appeal, order="best_first")
    assert answer(s.run()) == want and s.counters.objects_dropped > 0
    assert want[0][1:6] == ("p", "x", 1, 101, 102)


@pytest.mark.parametrize("appeal", [M.rank_minus_penalty(), M.iceberg(40)], ids=lambda a: a.name)
def test_best_first_on_a_long_tail(spark, appeal):
    df = tables.zipf_facts(spark, 3000, 900, (3, 4, 5), seed=3)
    spec = CubeSpec((("x0", "x0"), ("x1", "x1"), ("x2", "x2")), "obj", "score")
    dropped = 0
    for target in (2, 9):
        want = answer(search.scan_all(df, spec, target, 3, appeal))
        s = search.Search(df, spec, target, 3, appeal, order="best_first")
        assert answer(s.run()) == want
        dropped += s.counters.objects_dropped
    assert dropped > 0


def test_screening(spark, sf):
    df, spec = tables.facts(spark, "/root/testdata/sf0.01", "CONV")
    kept, report = screening.screen_dimensions(df, spec, auto_unit=False)
    assert [n for n, _ in kept.dims] == ["role", "turn"]
    assert {r["dim"]: r["keep"] for r in report} == {"role": True, "turn": True, "control": False, "month": False}
    assert {r["dim"]: r["keep"] for r in screening.kruskal_decisions(df, spec)}["role"]
    fd = spark.createDataFrame([(f"g{o % 3}", "x", None, o, (o % 3) * 10 + k) for o in range(12) for k in range(4)], SCHEMA)
    assert screening.determined_by_object(fd, SPEC) == ["a", "b", "c"]
    answer_view(df, kept, 3, 3, M.inverse_rank(), "best_cells")
    assert spark.sql("SELECT role FROM best_cells").count() == 3


def test_plans(spark, sf):
    df, spec = tables.facts(spark, sf, "LI4")
    fp = L.footprint(normalize(df, spec), spec, [7])._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(l_suppkey), EqualTo(l_suppkey,7)]" in fp and "l_orderkey" not in fp.split("== Physical Plan ==")[1]
    strips = I.strip_cells(I.full_cube(df, spec), spec, 3)._jdf.queryExecution().toString()
    assert "WindowGroupLimit" in strips and "Python" not in strips
    ranked = search.ranked_footprint(df, spec, [7])._jdf.queryExecution().toString()
    assert "BroadcastHashJoin" in ranked and "Python" not in ranked


def test_streaming_refresh_equals_batch(spark, sf, tmp_path):
    from nicherank.streaming import refresh

    events = spark.read.parquet(f"{sf}/events.parquet")
    events.repartition(3).write.parquet(str(tmp_path / "in"))
    spec = CubeSpec((("type", "event_type"), ("day", "cast(ts as date)")), "user_id", tables.cents("value"))
    stream = refresh.event_stream(spark, str(tmp_path / "in"), events.schema, watermark="60 days")
    got = refresh.refresh_from_stream(stream, spec, str(tmp_path / "state"))
    want = I.full_cube(events, spec)
    cols = ["mask", "d0", "d1", "obj", "m", "c"]
    assert got.select(cols).exceptAll(want.select(cols)).count() == 0 and got.count() == want.count()
    q = refresh.windowed_counts(refresh.distinct_events(stream)).writeStream.format("memory").queryName("daily").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.sql("SELECT * FROM daily").columns == ["start", "event_type", "n", "cents"]


def test_sources_and_sinks(spark, tmp_path):
    df = tables.from_rows(spark, rows(1, 20), SCHEMA)
    sinks.report(df, str(tmp_path / "csv"))
    sinks.report(df, str(tmp_path / "json"), "json")
    assert tables.load_csv(spark, str(tmp_path / "csv"), SCHEMA).count() == tables.load_json(spark, str(tmp_path / "json"), SCHEMA).count() == 20
    assert sinks.as_view(df, "given").count() == spark.table("given").count()
    z = tables.zipf_facts(spark, 5000, 100, skew=1.2)
    top = z.groupBy("obj").count().orderBy(F.desc("count")).first()
    assert top["obj"] == 1 and top["count"] > 500


CHECKED = ["fp_subtree_min", "rank_ge", "strength_avg", "appeal_custom", "topk_prune_cells_partial_sum", "topk_indexed_thin", "index_bounds", "group_avg_gain", "kruskal", "asof_events", "win_session", "lineitem_p1"]


@pytest.mark.parametrize("name", CHECKED)
def test_queries_against_duckdb(spark, sf, name):
    con = duckdb.connect()
    for t in "nation customer supplier part orders lineitem events documents pages conversations".split():
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = entry.queries()[name](spark, sf)
    want = con.sql(entry.oracle_sql()[name])
    assert sorted(df.columns) == sorted(want.columns)
    round9 = lambda row: tuple(round(x, 9) if isinstance(x, float) else x for x in row)
    assert sorted((round9(r) for r in df.select(want.columns).collect()), key=repr) == sorted((round9(r) for r in want.fetchall()), key=repr)


def test_entry(spark):
    out = entry.entry(spark)
    assert out.count() == 10 and out.columns[0] == "gid"
    assert set(entry.oracle_sql()) <= set(entry.queries())


def odd_rows(seed, low=-20, nulls=True, n=250):
    rng = random.Random(seed)
    return [(rng.choice([None, "p", "q"]), rng.choice("xyz"), rng.choice([None, "k", "l"]), rng.randrange(8), None if nulls and rng.random() < 0.15 else rng.randrange(low, 20)) for _ in range(n)]


@pytest.mark.parametrize("low", [-20, 0])
def test_negative_and_null_scores(spark, low):
    data = odd_rows(41, low)
    df = spark.createDataFrame(data, SCHEMA)
    facts_ = [r for r in data if r[4] is not None]
    for appeal in (M.rank_minus_penalty(), M.iceberg(15)):
        want = expected(facts_, 3, 6, appeal)
        for kw in ({}, {"order": "best_first"}, {"wave_width": 2}):
            s = search.Search(df, SPEC, 3, 6, appeal, **kw)
            assert answer(s.run()) == want, kw
            assert any("negative" in x for x in s.counters.notes) == (low < 0)


def test_sums_beyond_64_bits(spark):
    data = [("p", "x", "k", o, (1 << 61) + o) for o in range(4) for _ in range(6)]
    df = spark.createDataFrame(data, SCHEMA)
    for out in (search.scan_all(df, SPEC, 1, 3, M.inverse_rank()), search.prune_cells_objects(df, SPEC, 1, 3, M.inverse_rank())):
        assert [r[4] for r in answer(out)] == [3, 3, 3]


def test_factors_hold_in_every_path(spark, monkeypatch):
    data = rows(11)
    df = spark.createDataFrame(data, SCHEMA)
    w = spark.createDataFrame([(2, None, v, None, f) for v, f in (("x", 40.0), ("y", 30.0))], "mask int, d0 string, d1 string, d2 string, w double")
    want = answer(search.scan_all(df, SPEC, 4, 6, M.inverse_rank(), w))
    assert want != answer(search.scan_all(df, SPEC, 4, 6, M.inverse_rank()))
    index = I.build_index(df, SPEC, 4, 5)
    for kw in ({}, {"order": "best_first"}, {"index": index, "minsig": 5, "weight": "index"}):
        assert answer(search.Search(df, SPEC, 4, 6, M.inverse_rank(), weights=w, **kw).run()) == want, kw
    below = w.withColumn("w", -F.col("w"))
    assert answer(search.Search(df, SPEC, 4, 6, M.inverse_rank(), weights=below).run()) == answer(search.scan_all(df, SPEC, 4, 6, M.inverse_rank(), below))
    monkeypatch.setattr(search, "DRIVER_CELLS", 1)
    assert answer(search.Search(df, SPEC, 4, 6, M.inverse_rank(), weights=w).run()) == want


def test_index_bounds_beyond_the_drivers_cap(spark, monkeypatch):
    data = rows(12)
    df = spark.createDataFrame(data, SCHEMA)
    index = I.build_index(df, SPEC, 4, 5)
    for appeal in (M.inverse_rank(), M.iceberg(20), M.rank_minus_penalty()):
        want = expected(data, 4, 2, appeal)
        s = search.Search(df, SPEC, 4, 2, appeal, index=index, minsig=5, weight="index")
        assert answer(s.run()) == want
        monkeypatch.setattr(search, "DRIVER_CELLS", s.counters.cells_in_footprint - 1)
        assert answer(search.Search(df, SPEC, 4, 2, appeal, index=index, minsig=5, weight="index").run()) == want
        monkeypatch.undo()


def test_long_tail_drops_most_objects_at_the_first_step(spark):
    df, spec = tables.facts(spark, "/root/testdata/sf0.01", "SKEW")
    objects = df.select(F.expr(spec.obj)).distinct().count()
    p3 = M.iceberg(1000)
    s = search.Search(df, spec, 10, 10, p3)
    assert answer(s.run()) == answer(search.scan_all(df, spec, 10, 10, p3))
    assert s.counters.objects_dropped > objects / 2
    plain = search.Search(df, spec, 10, 10, p3, objects=False)
    plain.run()
    assert s.counters.objects_aggregated < 0.8 * plain.counters.objects_aggregated


def test_order_uses_the_exact_appeal(spark):
    fine = M.Appeal("fine", lambda r, t, o, level, n: F.lit(1e-12) * t / r, lambda r, t, o, level, n: 1e-12 * t / r, "")
    df = spark.createDataFrame(rows(13), SCHEMA)
    got = answer(search.scan_all(df, SPEC, 4, 8, fine))
    assert got == answer(search.prune_cells_objects(df, SPEC, 4, 8, fine))
    exact = [r[6] / r[4] for r in got]
    assert exact == sorted(exact, reverse=True) and len({r[7] for r in got}) == 1


def test_index_refresh_rebuilds_touched_strips(spark):
    old, new = rows(21, 200), rows(22, 12)
    a, b = spark.createDataFrame(old, SCHEMA), spark.createDataFrame(new, SCHEMA)
    base = I.full_cube(a, SPEC)
    state = I.refresh_strengths(base, b, SPEC)
    got = I.refresh_index(I.build_index(a, SPEC, 5, 10, 3), state, b, SPEC, 5, 10, 3)
    want = I.build_index(a.unionByName(b), SPEC, 5, 10, 3)
    as_set = lambda x: {(r.mask, r.d0, r.d1, r.d2, r.tuple_count, r.obj_count, tuple((e.r, e.v) for e in r.strip)) for r in x.collect()}
    assert as_set(got) == as_set(want)


def test_strips_against_a_grouped_python_aggregate(spark):
    import pandas as pd

    df = spark.createDataFrame(rows(23), SCHEMA)
    cube = I.full_cube(df, SPEC)

    @F.pandas_udf("array<long>")
    def top(m: pd.Series) -> list:
        return sorted(m.tolist(), reverse=True)[:4]

    want = {tuple(r)[:4]: list(r[4]) for r in cube.groupBy("mask", *SPEC.names).agg(top("m")).collect()}
    got = {(r.mask, r.d0, r.d1, r.d2): [e.v for e in r.strip] for r in I.strip_cells(cube, SPEC, 4).collect()}
    assert got == want


def test_ten_dimensions(spark):
    df, spec = tables.facts(spark, "/root/testdata/sf0.001", "LI10")
    p = M.iceberg(200)
    assert answer(search.prune_cells_objects(df, spec, 7, 10, p)) == answer(search.scan_all(df, spec, 7, 10, p))
