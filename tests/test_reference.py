"""Worked examples, properties, and edge cases of the ranking engine, without Spark where possible."""

import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from nicherank.functions import measures as M
from nicherank.functions.statmath import chi2_tail, f_critical
from nicherank.operators import lattice as L
from nicherank.operators.index import kept_ranks
from nicherank.operators.screening import is_spurious
from nicherank.plans.localref import ROW_CAP, footprint_ranks, local_search

#: Location, year, object, score in hundredths.
SMALL = [("NY", "2008", "T1", 50), ("WA", "2008", "T1", 80), ("WA", "2007", "T2", 100), ("WA", "2008", "T2", 100), ("NY", "2007", "T3", 30), ("WA", "2007", "T3", 60), ("WA", "2008", "T3", 70)]
#: b, c, object, score.
ROWS = [("b", "c", "t6", 5), ("b", "z", "t6", 2), ("y", "c", "t6", 2), ("y", "z", "t6", 3), ("b", "c", "t3", 6), ("y", "c", "t3", 2), ("y", "z", "t3", 2), ("b", "c", "t1", 1), ("b", "z", "t1", 3), ("y", "c", "t1", 5), ("b", "c", "t7", 3), ("b", "z", "t7", 3), ("y", "c", "t7", 1), ("b", "z", "t4", 3), ("y", "c", "t4", 1), ("b", "c", "t5", 1), ("b", "z", "t5", 1), ("y", "c", "t5", 1), ("b", "z", "t2", 2), ("y", "c", "t2", 1)]


def test_two_dimension_example():
    for x in (30, 50, 79):
        rows = [("NY", "2008", "T1", x), *SMALL[1:]]
        got = footprint_ranks(rows, 2, "T1")
        assert {k: v[:2] for k, v in got.items()} == {(0, (None, None)): (3, 3), (1, ("NY", None)): (1, 2), (1, ("WA", None)): (3, 3), (2, (None, "2008")): (1, 3), (3, ("NY", "2008")): (1, 1), (3, ("WA", "2008")): (2, 3)}
    best, _ = local_search(SMALL, 2, "T1", 3, M.percentile())
    assert [c for c, *_ in best] == [(2, (None, "2008")), (1, ("NY", None)), (3, ("WA", "2008"))]


def test_row_level_example():
    got = {k: v[:2] for k, v in footprint_ranks(ROWS, 2, "t7").items()}
    assert got == {(0, (None, None)): (4, 7), (1, ("b", None)): (2, 7), (3, ("b", "c")): (3, 5), (2, (None, "c")): (4, 7), (3, ("b", "z")): (1, 6), (2, (None, "z")): (2, 7), (1, ("y", None)): (4, 7), (3, ("y", "c")): (4, 7)}


def test_score_level_example():
    strengths = {"abc": {"t3": 6, "t6": 5, "t7": 3, "t1": 1, "t5": 1}, "a": {"t6": 12, "t3": 10, "t1": 7, "t7": 7, "t4": 3, "t5": 3, "t2": 2}}
    bound = 1 + sum(v > 4 for o, v in strengths["abc"].items() if o != "t7")
    assert bound == 3 and M.inverse_rank().python(bound, 1, 1, 0, 1) < 1 / 2
    assert {o for o, v in strengths["a"].items() if v <= 3} == {"t4", "t5", "t2"}


def test_penalty_bands():
    p = M.rank_minus_penalty()
    for tuples, penalty in ((1024, 1), (513, 1), (512, 2), (511, 2), (257, 2), (256, 4), (1, 1024)):
        assert p.python(1, tuples, 1, 0, 1024) == -1 - penalty


def test_lattice():
    assert [L.dfs_order(3)[k] for k in range(8)] == [0, 1, 3, 7, 5, 2, 6, 4]
    assert L.gid(0, 4) == 15 and L.gid(1, 4) == 7 and L.tree_parent(0b1011) == 0b0011
    assert all(L.in_subtree(m, L.tree_parent(m)) for m in range(16)) and not L.in_subtree(0b10, 0b1)
    assert sorted(L.wave_order(4, "bottom_up")) == list(range(16))
    assert is_spurious(0b101, [2]) and not is_spurious(0b011, [2])


def test_strip_ranks():
    assert kept_ranks(50, 5) == [10, 20, 30, 40, 50] and kept_ranks(7, 3) == [3, 5, 7] and kept_ranks(4, None) == [1, 2, 3, 4]


def test_distribution_tails():
    for df1, df2, value in ((1, 10, 4.965), (4, 10**7, 2.372), (2, 30, 3.316), (10, 20, 2.348)):
        assert f_critical(df1, df2) == pytest.approx(value, abs=2e-3)
    assert f_critical(99, 436) == pytest.approx(1.281, abs=2e-3)
    assert chi2_tail(3.841, 1) == pytest.approx(0.05, abs=1e-4) and chi2_tail(18.307, 10) == pytest.approx(0.05, abs=1e-4)


rows_st = st.lists(st.tuples(st.sampled_from([None, "a", "b"]), st.sampled_from(["x", "y", "z"]), st.sampled_from([None, "k"]), st.integers(0, 6), st.integers(0, 9)), min_size=1, max_size=50)
APPEALS = [M.inverse_rank(), M.iceberg(3), M.percentile(), M.rank_minus_penalty(), M.smooth(4), M.level_weight()]


@settings(max_examples=120, deadline=None)
@given(rows_st, st.sampled_from(APPEALS), st.integers(1, 5), st.sampled_from([("sum", ">"), ("count", ">"), ("max", ">="), ("min", "<")]))
def test_pruned_equals_exhaustive(rows, appeal, r, how):
    target = rows[0][3]
    agg, relation = how
    full, work = local_search(rows, 3, target, r, appeal, agg, relation, cells=False, objects=False)
    for cells, objects in ((True, False), (False, True), (True, True)):
        got, less = local_search(rows, 3, target, r, appeal, agg, relation, cells, objects and "objects" not in appeal.reads)
        assert got == full
        assert less.cells_aggregated <= work.cells_aggregated and less.objects_aggregated <= work.objects_aggregated


def test_reference_refuses_large_inputs():
    with pytest.raises(ValueError):
        footprint_ranks([("a", "o", 1)] * (ROW_CAP + 1), 1, "o")


def test_more_results_need_no_fewer_cells():
    rng = random.Random(3)
    rows = [(str(rng.randrange(4)), str(rng.randrange(3)), str(rng.randrange(3)), rng.randrange(12), rng.randrange(50)) for _ in range(400)]
    work = [local_search(rows, 3, 5, r, M.rank_minus_penalty())[1] for r in (1, 5, 10, 20)]
    assert [w.cells_aggregated for w in work] == sorted(w.cells_aggregated for w in work)
