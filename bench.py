"""Headline queries and experiments at ``$BENCH_SF_DIR`` on ``local[$BENCH_CPUS]``; one JSON line.

Each method answers the same question; a time is the median over
``BENCH_TARGETS`` targets of one warm run each (``BENCH_RUNS`` for the headline
target). ``value`` sums the headline queries; ``queries`` also holds the
experiments: time over R for both data sets, index thickness, number of rows,
dimensions, objects and cardinality, with all three methods. ``measures`` holds
work counters, sizes, ratios, and whether all methods gave one answer.
"""

from __future__ import annotations

import json
import os
import shutil
import statistics
import sys
import tempfile
import time
from pathlib import Path

from pyspark.sql import SparkSession


def session() -> SparkSession:
    cpus = os.environ.get("BENCH_CPUS", str(os.cpu_count() or 4))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("nicherank-bench").config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "12g"))
        .config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


HEADLINE = (
    "lineitem_p1_r10_exhaustive lineitem_p1_r10_pruned index_build_thin8 lineitem_p1_r10_indexed lineitem_p3_r10_exhaustive lineitem_p3_r10_pruned lineitem_p3_r10_indexed "
    "lineitem_p1_r1_indexed lineitem_p1_r20_indexed partkey_p1_r10_exhaustive partkey_p1_r10_pruned lowcard_p1_r10_pruned highcard_p1_r10_pruned events_p2_r10_exhaustive "
    "events_p2_r10_pruned orders_p1_r3_exhaustive screen_lineitem index_sizes"
).split()


def main() -> None:
    sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
    from nicherank.functions import measures as M
    from nicherank.operators import index as I
    from nicherank.operators import screening
    from nicherank.operators import search as Q
    from nicherank.queries import FIVE, TEN
    from nicherank.sources.tables import facts

    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    runs, few = int(os.environ.get("BENCH_RUNS", "3")), int(os.environ.get("BENCH_TARGETS", "2"))
    spark = session()
    times: dict[str, float] = {}
    measures: dict[str, float] = {}
    answers: dict[tuple, list] = {}
    store = tempfile.mkdtemp(prefix="nicherank-bench-")

    def timed(name: str, run, over=range(1)) -> list:
        took, out = [], []
        for x in over:
            began = time.perf_counter()
            out.append(run(x))
            took.append(time.perf_counter() - began)
        times[name] = round(statistics.median(took), 3)
        return out

    def search(where: str, spec_name: str, target, r: int, appeal, **kw):
        """One pruned or indexed search; its answer must be the one known."""
        df, spec = facts(spark, where, spec_name)
        s = Q.Search(df, spec, target, r, appeal, objects="auto", **kw)
        check((where, spec_name, target, r, appeal.name), s.run())
        return s.counters

    def exhaustive(where: str, spec_name: str, target, r: int, appeal) -> None:
        df, spec = facts(spark, where, spec_name)
        check((where, spec_name, target, r, appeal.name), Q.scan_all(df, spec, target, r, appeal))

    def check(question: tuple, out) -> None:
        rows = [tuple(x) for x in out.collect()]
        known = answers.setdefault(question[:3] + question[4:], rows)
        n = min(len(rows), len(known))
        measures["same_answer"] = float(measures.get("same_answer", 1.0) and rows[:n] == known[:n])
        if len(rows) > len(known):
            answers[question[:3] + question[4:]] = rows

    def build(where: str, spec_name: str, k: int, minsig: int, thin: int, name: str):
        df, spec = facts(spark, where, spec_name)

        def make(_):
            path = f"{store}/{name}"
            I.save_index(I.build_index(df, spec, k, minsig, thin), path)
            spark.catalog.clearCache()
            out = I.load_index(spark, path).persist()
            out.count()
            measures[f"{name}_bytes_on_disk"] = sum(f.stat().st_size for f in Path(path).rglob("*.parquet"))
            return out

        return timed(name, make)[0]

    p1, p2, p3 = M.rank_minus_penalty(), M.iceberg(100), M.iceberg(1000)
    best = {"order": "best_first"}
    df, spec = facts(spark, sf_dir, "LI6")
    for _ in range(2):  # warm-up
        exhaustive(sf_dir, "LI4", 7, 30, p1)
        search(sf_dir, "LI4", 7, 30, p1, **best)
    again = [7] * runs
    exhaustive(sf_dir, "LI6", 7, 30, p1)
    timed("lineitem_p1_r10_exhaustive", lambda t: exhaustive(sf_dir, "LI6", t, 10, p1), again)
    work = timed("lineitem_p1_r10_pruned", lambda t: search(sf_dir, "LI6", t, 10, p1, **best), again)[0]
    measures |= {"pruned_cells": work.cells_aggregated, "footprint_cells": work.cells_in_footprint}
    thin = build(sf_dir, "LI6", 96, 1000, 8, "index_build_thin8")
    by_index = {"index": thin, "minsig": 1000, "weight": "index"}
    work = timed("lineitem_p1_r10_indexed", lambda t: search(sf_dir, "LI6", t, 10, p1, **best, **by_index), again)[0]
    measures["indexed_cells"] = work.cells_aggregated
    timed("lineitem_p3_r10_exhaustive", lambda t: exhaustive(sf_dir, "LI6", t, 10, p3), again)
    timed("lineitem_p3_r10_pruned", lambda t: search(sf_dir, "LI6", t, 10, p3), again)
    work = timed("lineitem_p3_r10_indexed", lambda t: search(sf_dir, "LI6", t, 10, p3, **by_index), again)[0]
    measures["indexed_p3_cells"] = work.cells_aggregated
    # time over R, other targets
    five = FIVE[:few]
    timed("lineitem_p1_five_exhaustive", lambda t: exhaustive(sf_dir, "LI6", t, 30, p1), five)
    for r in (1, 10, 20, 30):
        if r != 20:
            timed(f"lineitem_p1_five_r{r}_pruned", lambda t, r=r: search(sf_dir, "LI6", t, r, p1, **best), five)
        work = timed("lineitem_p1_r{}_indexed".format(r) if r in (1, 20) else f"lineitem_p1_five_r{r}_indexed", lambda t, r=r: search(sf_dir, "LI6", t, r, p1, **best, **by_index), five)
        measures[f"lineitem_r{r}_indexed_cells"] = statistics.mean(w.cells_aggregated for w in work)
    thin.unpersist()
    # index thickness against time
    for k in (2, 4, 16, 32):
        index = build(sf_dir, "LI6", 96, 1000, k, f"index_build_thin{k}")
        timed(f"lineitem_p3_r10_thin{k}", lambda t: search(sf_dir, "LI6", t, 10, p3, index=index, minsig=1000, weight="index"), five[:1])
        index.unpersist()
    # the events over R and both measures
    ten = TEN[:few]
    index = build(sf_dir, "EV6", 10, 100, 10, "events_index_build")
    for name, appeal, kw in (("p2", p2, {}), ("p1", p1, best)):
        timed(f"events_{name}_r10_exhaustive", lambda t: exhaustive(sf_dir, "EV6", t, 20, appeal), [7, *ten])
        for r in (1, 10, 20):
            for method, more in (("pruned", {}), ("indexed", {"index": index, "minsig": 100, "weight": "index"})):
                work = timed(f"events_{name}_r{r}_{method}", lambda t, r=r, more=more: search(sf_dir, "EV6", t, r, appeal, **kw, **more), [7, *ten])
                measures[f"events_{name}_r{r}_{method}_cells"] = statistics.mean(w.cells_aggregated for w in work)
                measures[f"events_{name}_r{r}_{method}_objects"] = statistics.mean(w.objects_aggregated for w in work)
    index.unpersist()
    # objects, cardinality: three methods each
    for key, name in (("partkey", "LI6P"), ("lowcard", "LILOW"), ("highcard", "LIHIGH")):
        timed(f"{key}_p1_r10_exhaustive", lambda t: exhaustive(sf_dir, name, t, 10, p1), [7])
        timed(f"{key}_p1_r10_pruned", lambda t: search(sf_dir, name, t, 10, p1, **best), [7])
        index = build(sf_dir, name, 96, 1000, 8, f"{key}_index_build")
        timed(f"{key}_p1_r10_indexed", lambda t: search(sf_dir, name, t, 10, p1, **best, index=index, minsig=1000, weight="index"), [7])
        index.unpersist()
    # dimensions
    for d, name in ((2, "LI2"), (4, "LI4"), (8, "LI8")):
        timed(f"d{d}_p3_r10_exhaustive", lambda t: exhaustive(sf_dir, name, t, 10, p3), [7])
        timed(f"d{d}_p3_r10_pruned", lambda t: search(sf_dir, name, t, 10, p3), [7])
    timed("d10_p3_r10_pruned", lambda t: search(sf_dir, "LI10", t, 10, p3), [7])
    # rows: the smaller tables beside the one above
    for size in ("sf0.001", "sf0.01"):
        where = f"{os.path.dirname(sf_dir.rstrip('/'))}/{size}"
        if os.path.isdir(where) and where != sf_dir.rstrip("/"):
            timed(f"{size}_p1_r10_exhaustive", lambda t: exhaustive(where, "LI6", t, 10, p1), [7, 7])
            timed(f"{size}_p1_r10_pruned", lambda t: search(where, "LI6", t, 10, p1, **best), [7, 7])
    timed("orders_p1_r3_exhaustive", lambda t: exhaustive(sf_dir, "ORD5", t, 3, p1), [827] * runs)
    # a long tail: what object dropping saves

    def skewed(t):
        s = Q.Search(*facts(spark, sf_dir, "SKEW"), t, 10, p3)
        s.run()
        return s.counters

    measures["skew_objects_dropped"] = timed("skew_p3_r10_pruned", skewed, [10])[0].objects_dropped
    timed("screen_lineitem", lambda _: screening.f_ratio(df, spec).collect(), again)
    sizes = {x["structure"]: x["bytes"] for x in timed("index_sizes", lambda _: I.index_sizes(df, spec, 96, 1000, (2, 8, 32)).collect())[0]}
    measures |= {f"bytes_{k}": v for k, v in sizes.items()}

    def ratio(key: str, slow: str, fast: str) -> None:
        measures[f"speedup_{key}"] = round(times[slow] / times[fast], 2)

    for a in ("p1", "p3"):
        for b in ("pruned", "indexed"):
            ratio(f"{a}_{b}", f"lineitem_{a}_r10_exhaustive", f"lineitem_{a}_r10_{b}")
    for r in (1, 20):
        ratio(f"p1_r{r}_indexed", "lineitem_p1_five_exhaustive", f"lineitem_p1_r{r}_indexed")
    for name in ("p2", "p1"):
        for r in (1, 10, 20):
            for method in ("pruned", "indexed"):
                ratio(f"events_{name}_r{r}_{method}", f"events_{name}_r10_exhaustive", f"events_{name}_r{r}_{method}")
    for key in ("partkey", "lowcard", "highcard"):
        for method in ("pruned", "indexed"):
            ratio(f"{key}_{method}", f"{key}_p1_r10_exhaustive", f"{key}_p1_r10_{method}")
    shutil.rmtree(store, ignore_errors=True)
    print(json.dumps({"metric": "nicherank_headline_total", "value": round(sum(times[k] for k in HEADLINE), 3), "unit": "sec", "queries": times, "sf": os.path.basename(sf_dir.rstrip("/")), "measures": measures}))
    spark.stop()


if __name__ == "__main__":
    main()
