"""Registered queries of the operators around a search: projections, joins,
aggregates, windows, set operations, time windows, and work counters."""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation, SparkSession, Window
from pyspark.sql import functions as F

from nicherank import oracles as O
from nicherank.functions import measures as M
from nicherank.operators import lattice as L
from nicherank.operators import search as Q
from nicherank.operators.aggregate import base_cuboid
from nicherank.queries import _D4, FIVE, TARGET, _fp, register
from nicherank.schema import normalize
from nicherank.sources.tables import cents, facts, json_k, keyword_flags, load, orders_star, url_part

_PRICE = "CAST(round(l_extendedprice * 100) AS BIGINT)"


def project_spec(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = facts(spark, sf_dir, "LI4")
    return normalize(df, spec).groupBy(*spec.names).agg(F.count("*").alias("n"), F.sum("s").alias("s"))


register("project_spec", project_spec, f"WITH {O.facts('LI4')} SELECT {_D4}, COUNT(*) AS n, SUM(s)::BIGINT AS s FROM f GROUP BY {_D4}")


def dim_dates(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = F.col("o_orderdate")
    parts = load(spark, sf_dir, "orders").select(F.year(d).alias("y"), F.quarter(d).alias("q"), F.month(d).alias("m"), F.dayofmonth(d).alias("day"), F.to_date(F.date_trunc("month", d)).cast("string").alias("start"))
    return parts.groupBy("y", "q", "m", "start").agg(F.count("*").alias("n"), F.countDistinct("day").alias("days"))


register("dim_dates", dim_dates, "SELECT year(o_orderdate)::INT AS y, quarter(o_orderdate)::INT AS q, month(o_orderdate)::INT AS m, CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS VARCHAR) AS start, COUNT(*) AS n, COUNT(DISTINCT day(o_orderdate)) AS days FROM orders GROUP BY 1, 2, 3, 4")


def dim_bands(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = F.col("l_extendedprice")
    return load(spark, sf_dir, "lineitem").groupBy(F.floor(p / 20000).cast("long").alias("band"), F.width_bucket(p, F.lit(0.0), F.lit(120000.0), F.lit(6)).cast("long").alias("bucket")).agg(F.count("*").alias("n"))


register("dim_bands", dim_bands, "SELECT floor(l_extendedprice / 20000)::BIGINT AS band, (floor(l_extendedprice / 20000) + 1)::BIGINT AS bucket, COUNT(*) AS n FROM lineitem GROUP BY 1, 2")


def dim_keywords(spark: SparkSession, sf_dir: str) -> DataFrame:
    flags = keyword_flags(F.col("text"), {"that": "that", "with": "with"})
    return load(spark, sf_dir, "documents").groupBy(*[c.alias(n) for n, c in flags], F.upper("lang").alias("lang")).agg(F.count("*").alias("n"))


register("dim_keywords", dim_keywords, "SELECT lower(text) LIKE '%that%' AS \"that\", lower(text) LIKE '%with%' AS \"with\", upper(lang) AS lang, COUNT(*) AS n FROM documents GROUP BY 1, 2, 3")


def dim_json(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").groupBy((json_k() % 10).cast("long").alias("digit"), (json_k() < 10).alias("low")).agg(F.count("*").alias("n"))


register("dim_json", dim_json, f"SELECT ({O._K} % 10)::BIGINT AS digit, {O._K} < 10 AS low, COUNT(*) AS n FROM events GROUP BY 1, 2")


def url_hosts(spark: SparkSession, sf_dir: str) -> DataFrame:
    scheme, host = url_part()
    return load(spark, sf_dir, "pages").groupBy(scheme.alias("scheme"), host.alias("host")).agg(F.count("*").alias("n"), F.max(F.length("html")).cast("long").alias("longest"))


register("url_hosts", url_hosts, "SELECT regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '^[a-z]+://([^/?#]*)', 1) AS host, COUNT(*) AS n, MAX(length(html))::BIGINT AS longest FROM pages GROUP BY 1, 2")


def filter_target(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = load(spark, sf_dir, "lineitem").where((F.col("l_suppkey") == TARGET) & F.col("l_quantity").between(10, 20) & ~F.col("l_returnflag").isin("A"))
    return li.groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum(F.round(F.col("l_extendedprice") * 100).cast("long")).alias("s"))


register("filter_target", filter_target, f"SELECT l_returnflag, l_linestatus, COUNT(*) AS n, SUM({_PRICE})::BIGINT AS s FROM lineitem WHERE l_suppkey = {TARGET} AND l_quantity BETWEEN 10 AND 20 AND l_returnflag NOT IN ('A') GROUP BY 1, 2")


def rows_of_cell(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = facts(spark, sf_dir, "LI4")
    return normalize(df, spec).where((F.col("d2") == "4") & (F.col("d3") == "7")).groupBy("obj").agg(F.count("*").alias("n"), F.sum("s").alias("s"))


register("rows_of_cell", rows_of_cell, f"WITH {O.facts('LI4')} SELECT obj, COUNT(*) AS n, SUM(s)::BIGINT AS s FROM f WHERE d2 = '4' AND d3 = '7' GROUP BY obj")


def star_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return orders_star(spark, sf_dir).groupBy("n_name", "c_mktsegment").agg(F.count("*").alias("n"), F.sum(F.expr(cents("o_totalprice"))).alias("s"))


_STAR = "orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey"
register("star_join", star_join, f"SELECT n_name, c_mktsegment, COUNT(*) AS n, SUM(CAST(round(o_totalprice * 100) AS BIGINT))::BIGINT AS s FROM {_STAR} GROUP BY 1, 2")


def join_merge(spark: SparkSession, sf_dir: str) -> DataFrame:
    li, o = load(spark, sf_dir, "lineitem"), load(spark, sf_dir, "orders").hint("merge")
    return li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority", "l_returnflag").agg(F.count("*").alias("n"))


_JOINED = "SELECT o_orderpriority, l_returnflag, COUNT(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2"
register("join_merge", join_merge, _JOINED)


def join_shuffle_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    li, o = load(spark, sf_dir, "lineitem"), load(spark, sf_dir, "orders").hint("shuffle_hash")
    return li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority", "l_returnflag").agg(F.count("*").alias("n"))


register("join_shuffle_hash", join_shuffle_hash, _JOINED)


def observed_work(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cells and objects aggregated by an exhaustive search, observed while its
    result is written: no job of their own."""
    df, spec = facts(spark, sf_dir, "LI4")
    held: list[DataFrame] = []
    watch = Observation("work")
    ranked = Q.ranked_footprint(df, spec, [TARGET], held=held)
    ranked.observe(watch, F.count("*").alias("cells"), F.sum("obj_count").alias("objects")).write.format("noop").mode("overwrite").save()
    for frame in held:
        frame.unpersist()
    return spark.createDataFrame([(watch.get["cells"], watch.get["objects"])], "cells long, objects long")


register("observed_work", observed_work, f"WITH {O.cells('LI4', [TARGET])} SELECT COUNT(*) AS cells, SUM(obj_count)::BIGINT AS objects FROM r")


def _apex(spark, sf_dir):
    df, spec = facts(spark, sf_dir, "LI4")
    rows = normalize(df, spec)
    return rows, spec, rows.groupBy("obj").agg(F.sum("s").alias("m"))


def semi_footprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of other objects that fall in the target's finest cells."""
    rows, spec, _ = _apex(spark, sf_dir)
    own = rows.where(F.col("obj") == TARGET).select(*[F.col(c).alias(f"x{c}") for c in spec.names]).distinct()
    cond = F.expr(" AND ".join(f"{c} <=> x{c}" for c in spec.names))
    return rows.join(own, cond, "left_semi").groupBy("obj").agg(F.count("*").alias("n"))


register("semi_footprint", semi_footprint, f"WITH {O.facts('LI4')} SELECT obj, COUNT(*) AS n FROM f WHERE ({_D4}) IN (SELECT {_D4} FROM f WHERE obj = {TARGET}) GROUP BY obj")


def anti_objects(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows left after objects no stronger than the target have gone."""
    rows, spec, total = _apex(spark, sf_dir)
    tm = total.where(F.col("obj") == TARGET).select(F.col("m").alias("tm"))
    weak = total.join(F.broadcast(tm), F.col("m") <= F.col("tm")).select("obj")
    return rows.join(weak, "obj", "left_anti").groupBy("d0").agg(F.countDistinct("obj").alias("objects"), F.count("*").alias("n"))


register("anti_objects", anti_objects, f"WITH {O.facts('LI4')}, t AS (SELECT obj, SUM(s) AS m FROM f GROUP BY obj) SELECT d0, COUNT(DISTINCT obj) AS objects, COUNT(*) AS n FROM f WHERE obj NOT IN (SELECT obj FROM t WHERE m <= (SELECT m FROM t WHERE obj = {TARGET})) GROUP BY d0")


def join_outer(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Footprints of two targets side by side, with defaults where one is absent."""
    fp, spec = _fp(spark, sf_dir, targets=(7, 13))
    a, b = (fp.where(F.col("target") == t).select(L.gid_column("mask", spec.d).alias("gid"), *spec.names, F.col("tt").alias(f"n{t}")) for t in (7, 13))
    b = b.withColumnsRenamed({c: f"y_{c}" for c in ("gid", *spec.names)})
    cond = (F.col("gid") == F.col("y_gid")) & F.expr(" AND ".join(f"{c} <=> y_{c}" for c in spec.names))
    return a.join(b, cond, "full").groupBy(F.coalesce("gid", "y_gid").alias("gid")).agg(F.sum(F.coalesce("n7", F.lit(0))).alias("n7"), F.sum(F.coalesce("n13", F.lit(0))).alias("n13"), F.count("*").alias("cells"))


register("join_outer", join_outer, f"WITH {O.cube('LI4')}, x AS (SELECT gid, {_D4}, SUM(c) FILTER (WHERE obj = 7) AS n7, SUM(c) FILTER (WHERE obj = 13) AS n13 FROM a WHERE obj IN (7, 13) GROUP BY gid, {_D4}) SELECT gid, coalesce(SUM(n7), 0)::BIGINT AS n7, coalesce(SUM(n13), 0)::BIGINT AS n13, COUNT(*) AS cells FROM x GROUP BY gid")


def join_cross(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every target with every cuboid: all objects of the line items, read from
    the table, and the short list of cuboids, made here."""
    t = load(spark, sf_dir, "lineitem").select(F.col("l_suppkey").alias("target")).distinct()
    m = spark.createDataFrame([(x, L.gid(x, 4)) for x in L.masks(4)], "mask long, gid long")
    return t.crossJoin(F.broadcast(m))


register("join_cross", join_cross, "SELECT target, mask, (8 * (1 - mask % 2) + 4 * (1 - mask // 2 % 2) + 2 * (1 - mask // 4 % 2) + (1 - mask // 8 % 2))::BIGINT AS gid FROM (SELECT DISTINCT l_suppkey AS target FROM lineitem), (SELECT unnest(range(16))::BIGINT AS mask)")


def strip_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each single-dimension cell's objects by the stored-rank interval they fall in."""
    df, spec = facts(spark, sf_dir, "LI4")
    base = base_cuboid(normalize(df, spec), spec)
    m = base.groupBy("d0", "obj").agg(F.sum("s").alias("m"))
    w = Window.partitionBy("d0").orderBy(F.desc("m"), "obj")
    marks = m.withColumn("r", F.row_number().over(w)).where(F.col("r") % 25 == 0).select(F.col("d0").alias("x"), "r", F.col("m").alias("hi"), F.lead("m", 1, 0).over(Window.partitionBy("d0").orderBy(F.desc("m"))).alias("lo"))
    return m.join(marks, (F.col("d0") == F.col("x")) & (F.col("m") <= F.col("hi")) & (F.col("m") > F.col("lo"))).groupBy("d0", F.col("r").cast("long").alias("r")).agg(F.count("*").alias("n"))


register("strip_range", strip_range, f"WITH {O.facts('LI4')}, m AS (SELECT d0, obj, SUM(s) AS m FROM f GROUP BY d0, obj), k AS (SELECT *, row_number() OVER (PARTITION BY d0 ORDER BY m DESC, obj) AS r FROM m), g AS (SELECT d0, r, m AS hi, lead(m, 1, 0) OVER (PARTITION BY d0 ORDER BY m DESC) AS lo FROM k WHERE r % 25 = 0) SELECT m.d0, g.r::BIGINT AS r, COUNT(*) AS n FROM m JOIN g ON m.d0 = g.d0 AND m.m <= g.hi AND m.m > g.lo GROUP BY 1, 2")


def asof_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For every purchase, the latest earlier view of the same user: both sides
    in one stream per user, the last view carried forward."""
    e = load(spark, sf_dir, "events").where(F.col("event_type").isin("purchase", "view")).select("event_id", "user_id", "ts", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", F.col("event_type") == "view", "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    seen = e.withColumn("last_view", F.last(F.when(F.col("event_type") == "view", F.col("ts")), ignorenulls=True).over(w))
    return seen.where(F.col("event_type") == "purchase").select("event_id", F.date_format("last_view", "yyyy-MM-dd HH:mm:ss").alias("last_view"))


register("asof_events", asof_events, "SELECT p.event_id, strftime(MAX(v.ts), '%Y-%m-%d %H:%M:%S') AS last_view FROM (SELECT * FROM events WHERE event_type = 'purchase') p LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND v.ts < p.ts GROUP BY p.event_id")


def _grouped(kind: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        df, spec = facts(spark, sf_dir, "LI4")
        rows = normalize(df, spec)
        if kind == "gsets":
            g = rows.groupingSets([["d0", "d1"], ["d2"], []], "d0", "d1", "d2")
            return g.agg(F.grouping_id().cast("long").alias("gid"), F.count("*").alias("n"), F.sum("s").alias("s")).select("gid", "d0", "d1", "d2", "n", "s")
        g = rows.cube("d0", "d1", "d2") if kind == "cube" else rows.rollup("d0", "d1", "d2")
        return g.agg(F.grouping_id().cast("long").alias("gid"), F.count("*").alias("n"), F.sum("s").alias("s")).select("gid", "d0", "d1", "d2", "n", "s")

    return run


for _k, _sql in (("cube", "CUBE(d0, d1, d2)"), ("rollup", "ROLLUP(d0, d1, d2)"), ("gsets", "GROUPING SETS ((d0, d1), (d2), ())")):
    register(f"{_k}_cells", _grouped(_k), f"WITH {O.facts('LI4')} SELECT grouping_id(d0, d1, d2)::BIGINT AS gid, d0, d1, d2, COUNT(*) AS n, SUM(s)::BIGINT AS s FROM f GROUP BY {_sql}")


def pivot_ranks(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, _, _ = _apex(spark, sf_dir)
    m = rows.groupBy("d0", "obj").agg(F.sum("s").alias("m"))
    r = m.withColumn("r", F.rank().over(Window.partitionBy("d0").orderBy(F.desc("m"))).cast("long"))
    return r.groupBy("obj").pivot("d0", ["A", "N", "R"]).agg(F.first("r"))


register("pivot_ranks", pivot_ranks, f"WITH {O.facts('LI4')}, r AS (SELECT d0, obj, rank() OVER (PARTITION BY d0 ORDER BY SUM(s) DESC)::BIGINT AS r FROM f GROUP BY d0, obj) SELECT obj, MAX(r) FILTER (WHERE d0 = 'A') AS \"A\", MAX(r) FILTER (WHERE d0 = 'N') AS \"N\", MAX(r) FILTER (WHERE d0 = 'R') AS \"R\" FROM r GROUP BY obj")


def windows_of(kind: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows, _, _ = _apex(spark, sf_dir)
        m = rows.groupBy("d0", "obj").agg(F.sum("s").alias("m"))
        w = Window.partitionBy("d0").orderBy(F.desc("m"), "obj")
        if kind == "pct":
            return m.select("d0", "obj", F.round(F.percent_rank().over(w), 9).alias("pct"), F.round(F.cume_dist().over(w), 9).alias("cume"), F.ntile(4).over(w).cast("long").alias("quarter"), F.dense_rank().over(w).cast("long").alias("dense"))
        if kind == "gap":
            return m.select("d0", "obj", (F.lag("m").over(w) - F.col("m")).alias("to_better"), (F.col("m") - F.lead("m").over(w)).alias("to_worse"))
        return m.select("d0", "obj", F.sum("m").over(w.rowsBetween(-2, 0)).alias("near"), F.sum("m").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("running"))

    return run


_M = f"WITH {O.facts('LI4')}, m AS (SELECT d0, obj, SUM(s)::BIGINT AS m FROM f GROUP BY d0, obj)"
_W = "WINDOW w AS (PARTITION BY d0 ORDER BY m DESC, obj)"
register("pct_rank", windows_of("pct"), f"{_M} SELECT d0, obj, round(percent_rank() OVER w, 9) AS pct, round(cume_dist() OVER w, 9) AS cume, ntile(4) OVER w AS quarter, dense_rank() OVER w AS dense FROM m {_W}")
register("gap_to_next", windows_of("gap"), f"{_M} SELECT d0, obj, lag(m) OVER w - m AS to_better, m - lead(m) OVER w AS to_worse FROM m {_W}")
register("running_sum", windows_of("run"), f"{_M} SELECT d0, obj, (SUM(m) OVER (PARTITION BY d0 ORDER BY m DESC, obj ROWS BETWEEN 2 PRECEDING AND CURRENT ROW))::BIGINT AS near, (SUM(m) OVER (PARTITION BY d0 ORDER BY m DESC, obj ROWS UNBOUNDED PRECEDING))::BIGINT AS running FROM m")


def anova_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, _, _ = _apex(spark, sf_dir)
    return rows.groupBy("d0").agg(F.count("*").alias("k"), F.round(F.var_pop("s") / 1e6, 3).alias("var"), F.round(F.stddev("s") / 1e3, 3).alias("sd"), F.max_by("obj", F.struct("s", "obj")).alias("best"))


register("anova_parts", anova_parts, f"WITH {O.facts('LI4')} SELECT d0, COUNT(*) AS k, round(var_pop(s) / 1e6, 3) AS var, round(stddev_samp(s) / 1e3, 3) AS sd, arg_max(obj, (s, obj)) AS best FROM f GROUP BY d0")


def win(kind: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        from nicherank.streaming.refresh import session_counts, windowed_counts

        e = load(spark, sf_dir, "events").withColumn("at", F.col("ts").cast("timestamp_ntz"))
        show = lambda df, *c: df.withColumns({x: F.date_format(x, "yyyy-MM-dd HH:mm:ss") for x in c})
        if kind == "tumbling":
            return show(windowed_counts(e, "1 day"), "start")
        if kind == "sliding":
            return show(windowed_counts(e, "2 days", "1 day"), "start")
        return show(session_counts(e.withColumn("at", F.col("ts").cast("timestamp"))), "start", "stop")

    return run


_CENTS = "SUM(CAST(round(value * 100) AS BIGINT))::BIGINT AS cents"
register("win_tumbling", win("tumbling"), f"SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, COUNT(*) AS n, {_CENTS} FROM events GROUP BY 1, 2")
register("win_sliding", win("sliding"), f"SELECT strftime(date_trunc('day', ts) - to_days(k::INT), '%Y-%m-%d %H:%M:%S') AS start, event_type, COUNT(*) AS n, {_CENTS} FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY 1, 2")
register("win_session", win("session"), "WITH g AS (SELECT *, CASE WHEN ts < lag(ts) OVER w + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT *, SUM(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT strftime(MIN(ts), '%Y-%m-%d %H:%M:%S') AS start, strftime(MAX(ts) + INTERVAL 6 HOUR, '%Y-%m-%d %H:%M:%S') AS stop, user_id, COUNT(*) AS n FROM s GROUP BY user_id, k")


def udtf_masks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The cuboids of as many dimensions as an order has lines, for every number
    of lines, with the number of such orders."""
    from nicherank.sqlapi import register_masks

    register_masks(spark)
    lines = load(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.max("l_linenumber").alias("d"))
    lines.groupBy("d").agg(F.count("*").alias("orders")).createOrReplaceTempView("lines_of_orders")
    return spark.sql("SELECT CAST(d AS BIGINT) AS d, orders, CAST(mask AS BIGINT) AS mask, CAST(level AS BIGINT) AS level, gid FROM lines_of_orders, LATERAL cells_of(d)")


register("udtf_masks", udtf_masks, """WITH o AS (SELECT MAX(l_linenumber)::BIGINT AS d FROM lineitem GROUP BY l_orderkey), n AS (SELECT d, COUNT(*) AS orders FROM o GROUP BY d),
x AS (SELECT d, orders, unnest(range(1::BIGINT << d)) AS mask FROM n), b AS (SELECT unnest(range(32)) AS i)
SELECT d, orders, mask, (d - bit_count(mask))::BIGINT AS level, coalesce(SUM(1::BIGINT << (d - 1 - i)) FILTER (WHERE (mask >> i) % 2 = 0), 0)::BIGINT AS gid FROM x LEFT JOIN b ON i < d GROUP BY d, orders, mask""")


def counters(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Work of the search variants for one target (one short row for each)."""
    df, spec = facts(spark, sf_dir, "LI4")
    rows = []
    for name, kw in (("prune_cells", {"objects": False}), ("prune_objects", {"cells": False}), ("prune_cells_objects", {}), ("best_first", {"order": "best_first"})):
        s = Q.Search(df, spec, TARGET, 10, M.rank_minus_penalty(), **kw)
        s.run()
        c = s.counters
        rows.append((name, c.cells_in_footprint, c.cells_aggregated, c.objects_aggregated, c.cells_skipped, c.objects_dropped, c.jobs))
    return spark.createDataFrame(rows, "method string, footprint long, cells long, objects long, skipped long, dropped long, jobs long")


register("counters", counters)


def exactness(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Answers of pruned searches that differ from the exhaustive one: none."""
    df, spec = facts(spark, sf_dir, "LI4")
    p1 = M.rank_minus_penalty()
    full = Q.scan_all(df, spec, TARGET, 10, p1)
    out = None
    for kw in ({"objects": False}, {}, {"order": "best_first"}):
        other = Q.Search(df, spec, TARGET, 10, p1, **kw).run()
        diff = full.exceptAll(other).unionByName(other.exceptAll(full))
        out = diff if out is None else out.unionByName(diff)
    return out.groupBy().agg(F.count("*").alias("differences"))


register("exactness", exactness, "SELECT 0::BIGINT AS differences")
