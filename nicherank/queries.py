"""The registered queries: every method, variant, baseline, measure and
workload over the given tables, each with the statement that checks it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nicherank import oracles as O
from nicherank.functions import measures as M
from nicherank.functions.measures import Appeal
from nicherank.operators import index as I
from nicherank.operators import lattice as L
from nicherank.operators import screening as S
from nicherank.operators import search as Q
from nicherank.operators.aggregate import base_cuboid, counted, rank_cells, relevant, sized, strengths
from nicherank.schema import CubeSpec, normalize
from nicherank.sources.tables import facts

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

#: The target of the small and medium line-item workloads, and five of the experiments.
TARGET, FIVE = 7, [0, 13, 42, 7, 91]
CUSTOMERS = [1242, 827, 522, 37, 1376]


def register(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql is not None:
        ORACLES[name] = sql


def spec_of(name: str, **change) -> CubeSpec:
    from dataclasses import replace

    from nicherank.sources.tables import SPECS

    return replace(SPECS[name][1], **change)


def rank_query(name: str, target, agg: str | None = None, relation: str = ">", columns: tuple[str, ...] = ("rnk", "obj_count", "tuple_count")) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        df, spec = facts(spark, sf_dir, name)
        spec = spec_of(name, relation=relation, **({"agg": agg} if agg else {}))
        out = Q.ranked_footprint(df, spec, [target])
        out = out.withColumn("gid", L.gid_column("mask", spec.d)).withColumn("level", L.level_column(F.col("mask"), spec.d).cast("long"))
        return out.select("gid", *spec.names, *columns)

    return run


def top_query(name: str, target, r: int, appeal: Appeal, method: str = "scan_all", **kw) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        df, spec = facts(spark, sf_dir, name)
        return getattr(Q, method)(df, spec, target, r, appeal, **kw)

    return run


def top_sql(name: str, target, r: int, appeal: Appeal) -> str:
    return O.topk(name, target, r, appeal.sql, spec_of(name).agg, ">", appeal.zero_is_out)


def both(key: str, name: str, target, r: int, appeal: Appeal, method: str = "scan_all", **kw) -> None:
    register(key, top_query(name, target, r, appeal, method, **kw), top_sql(name, target, r, appeal))


# --- footprint ---------------------------------------------------------------


def _fp(spark, sf_dir, name="LI4", targets=(TARGET,)):
    df, spec = facts(spark, sf_dir, name)
    return L.footprint(normalize(df, spec), spec, list(targets)), spec


def fp_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    fp, spec = _fp(spark, sf_dir)
    return fp.select(L.gid_column("mask", spec.d).alias("gid"), *spec.names, "tm", F.col("tt").alias("n_rows"))


def fp_subtree_min(spark: SparkSession, sf_dir: str) -> DataFrame:
    fp, spec = _fp(spark, sf_dir)
    return L.subtree_min(fp, spec).select(L.gid_column("mask", spec.d).alias("gid"), *spec.names, "lowest")


def fp_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    fp, spec = _fp(spark, sf_dir)
    return L.edges(fp, spec).groupBy(L.gid_column("mask", spec.d).alias("gid"), L.gid_column("parent_mask", spec.d).alias("parent_gid")).agg(F.count("*").alias("n_edges"))


_D4 = ", ".join(O.names("LI4"))
_OWN = f"WITH {O.cube('LI4')}, t AS (SELECT gid, {_D4}, m AS tm, c FROM a WHERE obj = {TARGET})"
register("fp_cells", fp_cells, f"{_OWN} SELECT gid, {_D4}, tm, c AS n_rows FROM t")
#: A descendant in the depth-first tree agrees up to the last valued dimension; gid holds stars.
register("fp_subtree_min", fp_subtree_min, f"""{_OWN}, v AS (SELECT *, CASE WHEN gid & 1 = 0 THEN 4 WHEN gid & 2 = 0 THEN 3 WHEN gid & 4 = 0 THEN 2 WHEN gid & 8 = 0 THEN 1 ELSE 0 END AS last FROM t)
SELECT x.gid, x.d0, x.d1, x.d2, x.d3, MIN(y.tm) AS lowest FROM v x JOIN v y ON (y.gid >> (4 - x.last)) = (x.gid >> (4 - x.last))
AND (x.last < 1 OR x.d0 IS NOT DISTINCT FROM y.d0) AND (x.last < 2 OR x.d1 IS NOT DISTINCT FROM y.d1) AND (x.last < 3 OR x.d2 IS NOT DISTINCT FROM y.d2) AND (x.last < 4 OR x.d3 IS NOT DISTINCT FROM y.d3)
GROUP BY ALL""")
register("fp_edges", fp_edges, f"{_OWN}, b(bit) AS (VALUES (1), (2), (4), (8)) SELECT gid, (gid | bit)::BIGINT AS parent_gid, COUNT(*) AS n_edges FROM t, b WHERE gid & bit = 0 GROUP BY ALL")


def _pair(spark, sf_dir, op: str) -> DataFrame:
    fp, spec = _fp(spark, sf_dir, targets=(7, 13))
    a, b = (fp.where(F.col("target") == t).select(L.gid_column("mask", spec.d).alias("gid"), *spec.names) for t in (7, 13))
    return {"union": lambda: a.unionByName(b).distinct(), "intersect": lambda: a.intersect(b), "except": lambda: a.exceptAll(b)}[op]()


for _op in ("union", "intersect", "except"):
    register(f"fp_{_op}", lambda spark, sf_dir, op=_op: _pair(spark, sf_dir, op), f"WITH {O.cube('LI4')} SELECT gid, {_D4} FROM a WHERE obj = 7 {_op.upper()} SELECT gid, {_D4} FROM a WHERE obj = 13")

# --- ranks, strengths, weights -----------------------------------------------

for _name, _rel in (("gt", ">"), ("ge", ">="), ("lt", "<"), ("le", "<=")):
    register(f"rank_{_name}", rank_query("LI4", TARGET, relation=_rel), O.ranks("LI4", TARGET, relation=_rel))
for _agg in ("sum", "count", "max", "min", "avg"):
    register(f"strength_{_agg}", rank_query("LI4", TARGET, _agg if _agg != "count" else None), O.ranks("LI4", TARGET, _agg)) if _agg != "count" else register("strength_count", rank_query("EV6", TARGET), O.ranks("EV6", TARGET, "count"))
register("strength_const", rank_query("CONST", TARGET), O.ranks("CONST", TARGET, "const"))
for _col in ("tuple_count", "obj_count", "level"):
    register({"tuple_count": "sig_tuples", "obj_count": "sig_objects", "level": "sig_level"}[_col], rank_query("LI4", TARGET, columns=(_col,)), O.ranks("LI4", TARGET, columns=_col))


def sig_objects_hll(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = facts(spark, sf_dir, "LI4")
    rows = normalize(df, spec)
    fp = L.footprint(rows, spec, [TARGET]).select("mask", *spec.names)
    cells_ = relevant(counted(rows), spec, fp, 10_000)
    return cells_.groupBy("mask", *spec.names).agg(F.approx_count_distinct("obj", 0.02).alias("obj_count")).select(L.gid_column("mask", spec.d).alias("gid"), *spec.names, "obj_count")


register("sig_objects_hll", sig_objects_hll)

P1, P2, P3 = M.rank_minus_penalty(), M.iceberg(100), M.iceberg(1000)
CUSTOM = M.product(
    "custom", (lambda r: F.lit(1.0) / F.sqrt(r), lambda r: 1.0 / r**0.5, "1.0 / sqrt({x})"), (lambda t: F.log1p(t), lambda t: __import__("math").log1p(t), "ln(1.0 + {x})")
)
for _key, _appeal in (("iceberg", M.iceberg(100)), ("percentile", M.percentile()), ("inverse", M.inverse_rank()), ("p1", P1), ("p2", P2), ("p3", P3), ("smooth", M.smooth(50)), ("level", M.level_weight()), ("custom", CUSTOM)):
    both(f"appeal_{_key}", "LI4", TARGET, 12, _appeal)


both("appeal_custom_arrow", "LI4", TARGET, 12, M.arrow(CUSTOM))


def appeal_weighted(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = facts(spark, sf_dir, "LI4")
    weights = spark.createDataFrame([(1, f, None, None, None, w) for f, w in (("A", 2.0), ("N", 0.5))], "mask int, d0 string, d1 string, d2 string, d3 string, w double")
    return Q.scan_all(df, spec, TARGET, 12, M.inverse_rank(), weights)


def appeal_weighted_pruned(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = facts(spark, sf_dir, "LI4")
    weights = spark.createDataFrame([(1, f, None, None, None, w) for f, w in (("A", 2.0), ("N", 0.5))], "mask int, d0 string, d1 string, d2 string, d3 string, w double")
    return Q.prune_cells_objects(df, spec, TARGET, 12, M.inverse_rank(), weights=weights)


for _query in (appeal_weighted, appeal_weighted_pruned):
    register(_query.__name__, _query, O.topk("LI4", TARGET, 12, "1.0::DOUBLE / rnk * CASE WHEN gid = 7 AND d0 = 'A' THEN 2.0 WHEN gid = 7 AND d0 = 'N' THEN 0.5 ELSE 1.0 END"))


def global_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = facts(spark, sf_dir, "ORD5")
    return Q.global_rank(df, spec, CUSTOMERS)


register("global_rank", global_rank, f"WITH {O.facts('ORD5')}, t AS (SELECT obj, SUM(s) AS m FROM f GROUP BY obj) SELECT x.obj AS target, (1 + COUNT(*) FILTER (WHERE y.m > x.m))::BIGINT AS rnk, COUNT(*)::BIGINT AS obj_count FROM t x, t y WHERE x.obj IN ({', '.join(map(str, CUSTOMERS))}) GROUP BY x.obj")


def top_pct(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = facts(spark, sf_dir, "ORD5")
    return M.with_top_pct(Q.scan_all(df, spec, CUSTOMERS[1], 5, M.iceberg(20)))


register("top_pct", top_pct, f"SELECT *, round(100.0::DOUBLE * rnk / obj_count, 9) AS top_pct FROM ({top_sql('ORD5', CUSTOMERS[1], 5, M.iceberg(20))})")

# --- search methods: one answer, many ways -----------------------------------

_ICE = M.iceberg(100)
both("topk_enumerate", "LI4", TARGET, 10, _ICE, "enumerate_full_cube")
both("topk_scan_all", "LI4", TARGET, 10, _ICE)
both("topk_prune_cells", "LI4", TARGET, 10, _ICE, "prune_cells")
both("topk_prune_cells_union", "LI4", TARGET, 10, P1, "prune_cells", bound="union")
both("topk_prune_cells_partial_sum", "LI4", TARGET, 10, P1, "prune_cells", bound="partial_sum")
both("topk_prune_objects", "LI4", TARGET, 10, _ICE, "prune_objects")
both("topk_prune_cells_objects", "LI4", TARGET, 10, _ICE, "prune_cells_objects")
both("topk_alive_only", "EV6", TARGET, 10, _ICE, "prune_cells_objects", alive_only=True)
both("topk_best_first", "LI4", TARGET, 10, P1, "prune_cells_objects", order="best_first")
both("topk_bottom_up", "LI4", TARGET, 10, P1, "prune_cells", order="bottom_up")
both("topk_alive_off", "EV6", TARGET, 10, _ICE, "prune_cells_objects", alive_only=False)
both("topk_narrow_waves", "LI4", TARGET, 10, _ICE, "prune_cells_objects", wave_width=2)
#: Scores below zero and missing ones: the first are searched exhaustively, rows of the second are no facts.
for _name in ("NET4", "GAPS"):
    both(f"topk_{_name.lower()}_scan_all", _name, TARGET, 10, P1)
    both(f"topk_{_name.lower()}_pruned", _name, TARGET, 10, P1, "prune_cells_objects", order="best_first")
    both(f"topk_{_name.lower()}_iceberg", _name, TARGET, 10, _ICE, "prune_cells_objects")
#: Counts of objects with a long tail: most objects leave at the first step.
for _method in ("scan_all", "prune_cells", "prune_objects", "prune_cells_objects"):
    both(f"topk_skew_{_method}", "SKEW", 10, 10, P3, _method)
both("topk_dfs_narrow", "PG3", "m.ththth.example.net", 5, M.inverse_rank(), "prune_cells_objects", wave_width=1)


def estimated(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = facts(spark, sf_dir, "LI4")
    return Q.prune_cells_objects(df, spec, TARGET, 10, P1, weight="estimate")


#: Ranks are exact, weights the product of the values' shares; a cell has no fewer rows than the target alone.
_SHARES = ", ".join(f"p{i} AS (SELECT d{i} AS v, COUNT(*) / (SELECT n FROM n) AS p FROM f GROUP BY d{i})" for i in range(4))
_GUESS = "(SELECT n FROM n)" + "".join(f" * CASE WHEN gid & {1 << 3 - i} = 0 THEN p{i}.p ELSE 1.0::DOUBLE END" for i in range(4))
_GUESSED = " ".join(f"LEFT JOIN p{i} ON r.d{i} = p{i}.v" for i in range(4))


def estimated_sql(r: int) -> str:
    d = ", ".join("r." + c for c in O.names("LI4"))
    return (
        f"WITH {O.cells('LI4', [TARGET])}, n AS (SELECT COUNT(*)::DOUBLE AS n FROM f), {_SHARES}, own AS (SELECT gid, {_D4}, c AS tt FROM a WHERE obj = {TARGET}), "
        f"e AS (SELECT r.gid, {d}, r.rnk, r.obj_count, r.tuple_count AS exact, CASE WHEN r.gid = 15 THEN r.tuple_count ELSE greatest(tt, round({_GUESS.replace('gid', 'r.gid')})::BIGINT) END AS tuple_count FROM r JOIN own ON {O.same('LI4', 'r', 'own')} {_GUESSED}), "
        f"p AS (SELECT *, {P1.sql.replace('n //', '(SELECT COUNT(*) FROM f) //')} AS appeal, {P1.sql.replace('n //', '(SELECT COUNT(*) FROM f) //').replace('tuple_count', 'exact')} AS true_appeal FROM e)"
        f", best AS (SELECT * FROM p ORDER BY {O.order('LI4', 'p.appeal DESC, rnk, tuple_count DESC')} LIMIT {r}), truly AS (SELECT * FROM p ORDER BY {O.order('LI4', 'true_appeal DESC, rnk, exact DESC')} LIMIT {r}) "
    )


register("topk_estimated_weight", estimated, estimated_sql(10) + f"SELECT gid, {_D4}, rnk, obj_count, tuple_count, round(appeal, 9) AS appeal FROM best")


def weight_estimate_top(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many of the best R cells stay the same when weights are estimated."""
    df, spec = facts(spark, sf_dir, "LI4")
    rows = []
    for r in (3, 10, 20):
        exact, guess = ({tuple(x)[: spec.d + 1] for x in Q.prune_cells_objects(df, spec, TARGET, r, P1, weight=w).collect()} for w in ("exact", "estimate"))
        rows.append((r, len(exact & guess)))
    return spark.createDataFrame(rows, "r long, same long")


register("weight_estimate_top", weight_estimate_top, " UNION ALL ".join(f"SELECT * FROM ({estimated_sql(r)} SELECT {r}::BIGINT AS r, COUNT(*)::BIGINT AS same FROM best JOIN truly ON {O.same('LI4', 'best', 'truly')})" for r in (3, 10, 20)))


def with_index(name: str, target, r: int, appeal: Appeal, k: int, minsig: int, thin: int | None = None, weight: str = "index") -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        df, spec = facts(spark, sf_dir, name)
        coded, held = Q.coded_rows(df, spec), []
        index = I.build_index(df, spec, k, minsig, thin, coded, held)
        out = Q.indexed(df, spec, target, r, appeal, index, minsig, weight, coded=coded)
        for frame in [*held, *([coded.held] if coded is not None else [])]:
            frame.unpersist()
        return out

    return run


register("topk_index_weight", with_index("LI4", TARGET, 10, P1, 10, 100), top_sql("LI4", TARGET, 10, P1))
register("topk_indexed", with_index("LI4", TARGET, 10, _ICE, 10, 100, weight="exact"), top_sql("LI4", TARGET, 10, _ICE))
register("topk_indexed_thin", with_index("LI4", TARGET, 10, _ICE, 50, 100, 5), top_sql("LI4", TARGET, 10, _ICE))
register("topk_index_only", with_index("EV6", TARGET, 5, P2, 1000, 100), top_sql("EV6", TARGET, 5, P2))


def child_rank_bound(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For every footprint cell: its rank and the best bound its children give
    (objects ahead within one child are ahead in the parent)."""
    df, spec = facts(spark, sf_dir, "LI4")
    rows = normalize(df, spec)
    fp = L.footprint(rows, spec, [TARGET]).persist()
    n = fp.count()
    m = strengths(relevant(base_cuboid(rows, spec), spec, fp.select("mask", *spec.names), n), spec).persist()
    ranked = rank_cells(m, spec, fp, n)
    parts = []
    for i, c in enumerate(spec.names):
        bit = 1 << i
        child = m.where(F.col("mask").bitwiseAND(F.lit(bit)) != 0).withColumn("pmask", F.col("mask").bitwiseXOR(F.lit(bit)))
        up = fp.select(F.col("mask").alias("xm"), *[F.col(x).alias(f"x{x}") for x in spec.names], "tm")
        cond = F.col("pmask") == F.col("xm")
        for x in spec.names:
            if x != c:
                cond = cond & F.col(x).eqNullSafe(F.col(f"x{x}"))
        ahead = F.sum(F.when((F.col("m") > F.col("tm")) & (F.col("obj") != TARGET), 1).otherwise(0)) + 1
        per = child.join(sized(up, n), cond).groupBy("pmask", "mask", *spec.names).agg(ahead.alias("bound"))
        parts.append(per.select("pmask", *[F.lit(None).cast("string").alias(x) if x == c else F.col(x) for x in spec.names], "bound"))
    bounds = parts[0]
    for p in parts[1:]:
        bounds = bounds.unionByName(p)
    # only the footprint's own cells count as children
    best = bounds.groupBy(F.col("pmask").alias("mask"), *spec.names).agg(F.max("bound").alias("bound"))
    b = best.withColumnsRenamed({c: f"b{c}" for c in ("mask", *spec.names)})
    cond = F.col("mask") == F.col("bmask")
    for x in spec.names:
        cond = cond & F.col(x).eqNullSafe(F.col(f"b{x}"))
    out = ranked.join(b, cond, "left")
    return out.select(L.gid_column("mask", spec.d).alias("gid"), *spec.names, "rnk", F.coalesce("bound", F.lit(1)).cast("long").alias("rank_lo"))


register("child_rank_bound", child_rank_bound, f"""WITH {O.cells('LI4', [TARGET])},
ch AS (SELECT a.gid AS cg, a.d0, a.d1, a.d2, a.d3, a.obj, a.m FROM a JOIN r ON {O.same('LI4', 'a', 'r')}),
x AS (SELECT r.gid, r.d0, r.d1, r.d2, r.d3, ch.cg, ch.d0 e0, ch.d1 e1, ch.d2 e2, ch.d3 e3, 1 + COUNT(*) FILTER (WHERE ch.m > r.tm AND ch.obj <> {TARGET}) AS b
 FROM r JOIN ch ON bit_count(xor(r.gid, ch.cg)) = 1 AND (r.gid & ch.cg) = ch.cg AND (r.gid & 8 <> 0 OR r.d0 IS NOT DISTINCT FROM ch.d0) AND (r.gid & 4 <> 0 OR r.d1 IS NOT DISTINCT FROM ch.d1) AND (r.gid & 2 <> 0 OR r.d2 IS NOT DISTINCT FROM ch.d2) AND (r.gid & 1 <> 0 OR r.d3 IS NOT DISTINCT FROM ch.d3)
 GROUP BY ALL)
SELECT r.gid, r.d0, r.d1, r.d2, r.d3, r.rnk, coalesce(MAX(x.b), 1)::BIGINT AS rank_lo FROM r LEFT JOIN x ON {O.same('LI4', 'r', 'x')} GROUP BY r.gid, r.d0, r.d1, r.d2, r.d3, r.rnk""")


def ancestor_weight_bound(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For every footprint cell but the apex: its rows and the least rows among
    its parents (no cell has more rows than any cell above it)."""
    df, spec = facts(spark, sf_dir, "LI4")
    rows = normalize(df, spec)
    fp = L.footprint(rows, spec, [TARGET]).drop("tm", "tt").persist()
    cells_ = relevant(counted(rows), spec, fp.select("mask", *spec.names), fp.count()).groupBy("mask", *spec.names).agg(F.sum("c").alias("tuple_count"))
    up = cells_.withColumnsRenamed({c: f"u{c}" for c in ("mask", *spec.names, "tuple_count")})
    e = L.edges(fp, spec)
    cond = F.col("parent_mask") == F.col("umask")
    for i, c in enumerate(spec.names):
        cond = cond & F.when(F.col("parent_mask").bitwiseAND(F.lit(1 << i)) != 0, F.col(c)).eqNullSafe(F.col(f"u{c}"))
    least = e.join(up, cond).groupBy("mask", *spec.names).agg(F.min("utuple_count").alias("sig_hi"))
    l = least.withColumnsRenamed({c: f"l{c}" for c in ("mask", *spec.names)})
    cond = F.col("mask") == F.col("lmask")
    for c in spec.names:
        cond = cond & F.col(c).eqNullSafe(F.col(f"l{c}"))
    return cells_.join(l, cond).select(L.gid_column("mask", spec.d).alias("gid"), *spec.names, "tuple_count", "sig_hi")


register("ancestor_weight_bound", ancestor_weight_bound, f"""WITH {O.cells('LI4', [TARGET])}
SELECT c.gid, c.d0, c.d1, c.d2, c.d3, c.tuple_count, MIN(p.tuple_count) AS sig_hi FROM r c JOIN r p ON bit_count(xor(c.gid, p.gid)) = 1 AND (p.gid & c.gid) = c.gid
AND (p.gid & 8 <> 0 OR p.d0 IS NOT DISTINCT FROM c.d0) AND (p.gid & 4 <> 0 OR p.d1 IS NOT DISTINCT FROM c.d1) AND (p.gid & 2 <> 0 OR p.d2 IS NOT DISTINCT FROM c.d2) AND (p.gid & 1 <> 0 OR p.d3 IS NOT DISTINCT FROM c.d3)
GROUP BY c.gid, c.d0, c.d1, c.d2, c.d3, c.tuple_count""")

# --- index -------------------------------------------------------------------


def _index(spark, sf_dir, k, minsig, thin=None):
    df, spec = facts(spark, sf_dir, "LI4")
    return I.build_index(df, spec, k, minsig, thin), spec


def index_rows(k: int, minsig: int, thin: int | None = None) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        index, spec = _index(spark, sf_dir, k, minsig, thin)
        return index.select(L.gid_column("mask", spec.d).alias("gid"), *spec.names, "tuple_count", "obj_count", F.posexplode("strip").alias("at", "e")).select("gid", *spec.names, "tuple_count", "obj_count", F.col("e.r").cast("long").alias("r"), F.col("e.v").alias("v"))

    return run


def _strip_sql(k: int, minsig: int, keep: str) -> str:
    return (
        f"WITH {O.cube('LI4')}, w AS (SELECT gid, {_D4}, SUM(c)::BIGINT AS tuple_count, COUNT(*)::BIGINT AS obj_count FROM a GROUP BY gid, {_D4} HAVING SUM(c) >= {minsig}), "
        f"s AS (SELECT a.*, row_number() OVER (PARTITION BY gid, {_D4} ORDER BY m DESC, obj)::BIGINT AS r FROM a) "
        f"SELECT w.gid, {', '.join('w.' + c for c in O.names('LI4'))}, w.tuple_count, w.obj_count, s.r, s.m AS v FROM w JOIN s ON {O.same('LI4', 'w', 's')} WHERE s.r <= {k} AND ({keep})"
    )


register("index_full", index_rows(10, 100), _strip_sql(10, 100, "true"))
register("index_thin", index_rows(50, 100, 5), _strip_sql(50, 100, "s.r % 10 = 0 OR s.r = least(50, w.obj_count)"))
register("explode_strip", index_rows(3, 500), _strip_sql(3, 500, "true"))


def index_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    index, spec = _index(spark, sf_dir, 50, 100, 5)
    fp, _ = _fp(spark, sf_dir)
    out = I.index_bounds(fp, index, spec, 100)
    return out.select(L.gid_column("mask", spec.d).alias("gid"), *spec.names, "rank_lo", "rank_hi", "sig_hi")


register("index_bounds", index_bounds, f"""WITH {O.cells('LI4', [TARGET])}, s AS (SELECT *, row_number() OVER (PARTITION BY gid, {_D4} ORDER BY m DESC, obj) AS k, COUNT(*) OVER (PARTITION BY gid, {_D4}) AS total FROM a),
z AS (SELECT r.gid, r.d0, r.d1, r.d2, r.d3, r.tuple_count, r.obj_count, MAX(CASE WHEN s.m > r.tm THEN s.k END) AS lo, MIN(CASE WHEN s.m <= r.tm THEN s.k END) AS hi
 FROM r JOIN s ON {O.same('LI4', 'r', 's')} AND s.k <= 50 AND (s.k % 10 = 0 OR s.k = least(50, s.total)) GROUP BY ALL)
SELECT gid, d0, d1, d2, d3, CASE WHEN tuple_count >= 100 THEN coalesce(lo, 0) + 1 ELSE 1 END::BIGINT AS rank_lo, CASE WHEN tuple_count >= 100 THEN coalesce(hi, obj_count) END::BIGINT AS rank_hi, CASE WHEN tuple_count >= 100 THEN tuple_count ELSE 99 END::BIGINT AS sig_hi FROM z""")


def index_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = facts(spark, sf_dir, "LI4")
    return I.index_sizes(df, spec, 48, 100, (4, 8, 16))


register("index_sizes", index_sizes, f"""WITH {O.cube('LI4')}, w AS (SELECT gid, {_D4}, COUNT(*) AS o FROM a GROUP BY gid, {_D4} HAVING SUM(c) >= 100),
k(t) AS (VALUES (4), (8), (16))
SELECT 'iceberg' AS structure, COUNT(*) AS cells, SUM(o)::BIGINT AS entries, (8 * SUM(o))::BIGINT AS bytes FROM w
UNION ALL SELECT 'thin_' || t, COUNT(*), SUM(least(o, 48) // (48 // t) + CASE WHEN least(o, 48) % (48 // t) <> 0 THEN 1 ELSE 0 END)::BIGINT, (8 * SUM(least(o, 48) // (48 // t) + CASE WHEN least(o, 48) % (48 // t) <> 0 THEN 1 ELSE 0 END))::BIGINT FROM w, k GROUP BY t""")


def iceberg(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = facts(spark, sf_dir, "LI4")
    return I.iceberg_cube(df, spec, 500).select(L.gid_column("mask", spec.d).alias("gid"), *spec.names, "obj", "m", "c")


register("iceberg_cube", iceberg, f"WITH {O.cube('LI4')}, w AS (SELECT gid, {_D4} FROM a GROUP BY gid, {_D4} HAVING SUM(c) >= 500) SELECT a.* FROM a JOIN w ON {O.same('LI4', 'a', 'w')}")


def full_cube_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = facts(spark, sf_dir, "PG3")
    return I.full_cube(df, spec).select(L.gid_column("mask", spec.d).alias("gid"), *spec.names, "obj", "m", "c")


register("full_cube_small", full_cube_small, f"WITH {O.cube('PG3', 'count')} SELECT * FROM a")

# --- several targets ---------------------------------------------------------


def multi_target(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = facts(spark, sf_dir, "LI4")
    return Q.multi_target(df, spec, FIVE, 3, _ICE).withColumn("place", F.col("place").cast("long"))


register("multi_target", multi_target, O.many_topk("LI4", FIVE, 3, _ICE.sql, "sum", True))


def group_query(combine: str, cells_: str = "union") -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        df, spec = facts(spark, sf_dir, "LI4")
        return Q.group_search(df, spec, FIVE, 8, combine, cells_, 50)

    return run


def group_sql(value: str, having: str = "") -> str:
    return (
        f"WITH {O.cells('LI4', FIVE)}, g AS (SELECT target, rnk AS g FROM r WHERE gid = 15), p AS (SELECT gid, {_D4}, COUNT(*)::BIGINT AS members, first(tuple_count) AS tuple_count, {value} AS exact FROM r JOIN g USING (target) WHERE tuple_count >= 50 GROUP BY gid, {_D4} {having}) "
        f"SELECT gid, {_D4}, members, tuple_count, round(exact, 9) AS value FROM p ORDER BY {O.order('LI4', 'exact DESC, members DESC, tuple_count DESC')} LIMIT 8"
    )


register("group_avg_gain", group_query("avg_gain"), group_sql("SUM(g - rnk) / COUNT(*)::DOUBLE"))
register("group_avg_rank", group_query("avg_rank", "intersection"), group_sql("-SUM(rnk) / COUNT(*)::DOUBLE", "HAVING COUNT(*) = 5"))
register("group_best", group_query("best"), group_sql("-MIN(rnk)::DOUBLE"))
register("group_worst", group_query("worst", "intersection"), group_sql("-MAX(rnk)::DOUBLE", "HAVING COUNT(*) = 5"))


def rank_every_object(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = facts(spark, sf_dir, "LI4")
    return Q.rank_every_object(df, spec, 500)


register("rank_every_object", rank_every_object, f"WITH {O.cube('LI4')}, w AS (SELECT gid, {_D4} FROM a GROUP BY gid, {_D4} HAVING SUM(c) >= 500) SELECT a.gid, {', '.join('a.' + c for c in O.names('LI4'))}, a.obj, a.m, rank() OVER (PARTITION BY a.gid, {', '.join('a.' + c for c in O.names('LI4'))} ORDER BY a.m DESC)::BIGINT AS rnk FROM a JOIN w ON {O.same('LI4', 'a', 'w')}")

# --- screening ---------------------------------------------------------------


def anova(name: str, unit: str = "row", transform: str | tuple = "none") -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        df, spec = facts(spark, sf_dir, name)
        return S.f_ratio(df, spec, unit, transform).select("dim", "theta", "n", F.round("f", 6).alias("f"))

    return run


def anova_sql(name: str, labels: list[str], x: str = "s", unit: str = "row") -> str:
    parts = []
    for i, label in enumerate(labels):
        src = f"SELECT {x}::DOUBLE AS x, d{i} AS v FROM f" if unit == "row" else f"SELECT SUM(s)::DOUBLE AS x, d{i} AS v FROM f GROUP BY obj, d{i}"
        parts.append(
            f"SELECT '{label}' AS dim, COUNT(*)::BIGINT AS theta, SUM(k)::BIGINT AS n, round((SUM(t * t / k) - pow(SUM(t), 2) / SUM(k)) / (COUNT(*) - 1) / (SUM(w) / (SUM(k) - COUNT(*))), 6) AS f FROM (SELECT v, COUNT(*) AS k, SUM(x) AS t, var_pop(x) * COUNT(*) AS w FROM ({src}) GROUP BY v)"
        )
    return f"WITH {O.facts(name)} " + " UNION ALL ".join(parts)


_CONV = ["role", "turn", "control", "month"]
_ORD = ["year", "status", "priority", "segment", "nation"]
register("anova_rows", anova("CONV"), anova_sql("CONV", _CONV))
register("anova_objects", anova("ORD5", "object"), anova_sql("ORD5", _ORD, unit="object"))
register("anova_power", anova("CONV", transform="log"), anova_sql("CONV", _CONV, "ln(1 + s)"))


def kruskal(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = facts(spark, sf_dir, "CONV")
    return S.kruskal(df, spec).select("dim", "theta", "n", F.round("h", 6).alias("h"))


register("kruskal", kruskal, f"WITH {O.facts('CONV')}, m AS (SELECT *, rank() OVER (ORDER BY s) + (COUNT(*) OVER (PARTITION BY s) - 1) / 2.0 AS mid, COUNT(*) OVER () AS total FROM f), t AS (SELECT SUM(k * k * k - k)::DOUBLE AS ties FROM (SELECT COUNT(*)::DOUBLE AS k FROM f GROUP BY s)) " + " UNION ALL ".join(
    f"SELECT '{x}' AS dim, COUNT(*)::BIGINT AS theta, SUM(k)::BIGINT AS n, round((12.0::DOUBLE / (SUM(k) * (SUM(k) + 1)) * SUM(q * q / k) - 3 * (SUM(k) + 1)) / (1 - (SELECT ties FROM t) / (SUM(k)::DOUBLE * SUM(k) * SUM(k) - SUM(k))), 6) AS h FROM (SELECT d{i}, COUNT(*)::DOUBLE AS k, SUM(mid)::DOUBLE AS q FROM m GROUP BY d{i})" for i, x in enumerate(_CONV)))


def screen_dims(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = facts(spark, sf_dir, "CONV")
    _, report = S.screen_dimensions(df, spec, auto_unit=False)
    return spark.createDataFrame([(r["dim"], r["theta"], round(r["f"], 6), r["keep"]) for r in report], "dim string, theta long, f double, keep boolean")


#: The critical value of F for many rows is the 0.95 quantile of chi-square over its degrees of
#: freedom, here by the cube-root normal approximation: independent of the engine's own numeric code.
_DF = "(theta - 1)"
_CRITICAL = f"pow(1 - 2.0 / (9 * {_DF}) + 1.6448536 * sqrt(2.0 / (9 * {_DF})), 3)"
register("screen_dims", screen_dims, f"SELECT dim, theta, f, f >= {_CRITICAL} AS keep FROM ({anova_sql('CONV', _CONV)})")


def screen_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The dimensions of the order lines, and a price band that cannot fail to matter."""
    df, spec = facts(spark, sf_dir, "BAND")
    _, report = S.screen_dimensions(df, spec, auto_unit=False)
    return spark.createDataFrame([(r["dim"], r["theta"], round(r["f"], 6), r["keep"]) for r in report], "dim string, theta long, f double, keep boolean")


_BAND = ["shipdate", "quantity", "discount", "tax", "linenumber", "returnflag", "band"]
register("screen_lineitem", screen_lineitem, f"SELECT dim, theta, f, f >= {_CRITICAL} AS keep FROM ({anova_sql('BAND', _BAND)})")


def screen_objects(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A dimension that is a property of the object is judged on objects' totals."""
    df, spec = facts(spark, sf_dir, "ORD5")
    _, report = S.screen_dimensions(df, spec)
    return spark.createDataFrame([(r["dim"], r["theta"], r["n"], round(r["f"], 6)) for r in report if r["dim"] in ("segment", "nation")], "dim string, theta long, n long, f double")


register("screen_objects", screen_objects, f"SELECT * FROM ({anova_sql('ORD5', _ORD, unit='object')}) WHERE dim IN ('segment', 'nation')")


def weight_estimate_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Estimated against exact rows of every footprint cell."""
    df, spec = facts(spark, sf_dir, "LI4")
    rows = normalize(df, spec)
    n = rows.count()
    out = Q.ranked_footprint(df, spec, [TARGET])
    guess = F.lit(float(n))
    for i, c in enumerate(spec.names):
        share = rows.groupBy(c).agg((F.count("*") / F.lit(float(n))).alias(f"p{i}")).withColumnRenamed(c, f"v{i}")
        out = out.join(share, F.col(c) == F.col(f"v{i}"), "left")
        guess = guess * F.when(F.col("mask").bitwiseAND(F.lit(1 << i)) != 0, F.col(f"p{i}")).otherwise(F.lit(1.0))
    return out.select(L.gid_column("mask", spec.d).alias("gid"), *spec.names, "tuple_count", F.round(guess, 6).alias("estimate"))


register("weight_estimate_error", weight_estimate_error, f"WITH {O.cells('LI4', [TARGET])}, n AS (SELECT COUNT(*)::DOUBLE AS n FROM f), {_SHARES} SELECT gid, {_D4}, tuple_count, round({_GUESS}, 6) AS estimate FROM r {_GUESSED}")

# --- workloads ---------------------------------------------------------------

for _c in CUSTOMERS:
    both(f"case_orders_{_c}", "ORD5", _c, 3, P1)
both("case_events_p1", "EV6", TARGET, 3, P1)
both("case_events_p2", "EV6", TARGET, 3, P2)
both("case_documents", "DOC6", "src7", 5, M.iceberg(20))
both("pages_hosts", "PG3", "m.ththth.example.net", 5, M.inverse_rank())
both("lineitem_p1", "LI6", TARGET, 10, P1, "prune_cells_objects", order="best_first")
both("lineitem_p3", "LI6", TARGET, 10, P3, "prune_cells_objects")
both("lineitem_partkey", "LI6P", TARGET, 10, P1, "prune_cells_objects", order="best_first")
both("lineitem_low_card", "LILOW", TARGET, 10, P1, "prune_cells_objects", order="best_first")
both("lineitem_high_card", "LIHIGH", TARGET, 10, P1, "prune_cells_objects", order="best_first")
both("lineitem_d8", "LI8", TARGET, 10, P3, "prune_cells_objects")
#: With the index, and exhaustively beside the pruned ones.
for _key, _spec in (("partkey", "LI6P"), ("low_card", "LILOW"), ("high_card", "LIHIGH")):
    both(f"lineitem_{_key}_scan_all", _spec, TARGET, 10, P1)
    register(f"lineitem_{_key}_indexed", with_index(_spec, TARGET, 10, P1, 96, 100, 8), top_sql(_spec, TARGET, 10, P1))
#: Fewer and more dimensions; 2^10 cuboids are beyond what one statement can check, tests hold them against the exhaustive search.
both("lineitem_d2", "LI2", TARGET, 10, P3, "prune_cells_objects")
both("lineitem_d4", "LI4", TARGET, 10, P3, "prune_cells_objects")
register("lineitem_d10", top_query("LI10", TARGET, 10, P3, "prune_cells_objects"))

TEN = [7, 19, 33, 48, 60, 77, 91, 104, 120, 139]


def experiment(name: str, targets: list, r: int, appeal: Appeal, method: str, k: int = 0, minsig: int = 0, thin: int | None = None, order: str = "dfs") -> Query:
    """The best cells of every target by one method; the index is built once."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        df, spec = facts(spark, sf_dir, name)
        if method == "exhaustive":
            return Q.multi_target(df, spec, targets, r, appeal).withColumn("place", F.col("place").cast("long"))
        coded, held, rows = Q.coded_rows(df, spec), [], []
        index = I.build_index(df, spec, k, minsig, thin, coded, held) if method == "indexed" else None
        for t in targets:
            s = Q.Search(df, spec, t, r, appeal, order=order, objects="auto", index=index, minsig=minsig, weight="index" if index is not None else "exact", coded=coded)
            out = s.run()
            rows += [(t, place, *x) for place, x in enumerate(out.collect(), 1)]
        for frame in [*held, *([coded.held] if coded is not None else [])]:
            frame.unpersist()
        return spark.createDataFrame(rows, f"target {dict(df.select(spec.obj).dtypes).popitem()[1]}, place long, {Q.answer_schema(spec)}")

    return run


#: The time experiments: ten users of the events over R and both measures, five suppliers of the order lines.
for _m, _appeal, _order in (("p2", P2, "dfs"), ("p1", P1, "best_first")):
    for _r in (1, 10, 20):
        for _method in ("exhaustive", "pruned", "indexed"):
            register(f"exp_events_{_m}_r{_r}_{_method}", experiment("EV6", TEN, _r, _appeal, _method, 10, 100, 10, _order), O.many_topk("EV6", TEN, _r, _appeal.sql, "count", _appeal.zero_is_out))
for _r in (1, 30):
    for _method in ("exhaustive", "pruned", "indexed"):
        register(f"exp_lineitem_p1_r{_r}_{_method}", experiment("LI6", FIVE, _r, P1, _method, 96, 100, 8, "best_first"), O.many_topk("LI6", FIVE, _r, P1.sql))


def exp_index_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = facts(spark, sf_dir, "LI6")
    return I.index_sizes(df, spec, 96, 100, (2, 4, 8, 16, 32))


def exp_index_answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Indexes of five sizes, all from one pass, give one answer."""
    df, spec = facts(spark, sf_dir, "LI6")
    rows, thins = [], (2, 4, 8, 16, 32)
    every = I.build_index(df, spec, 96, 100, thins)
    for thin in thins:
        rows += [(thin, *x) for x in Q.indexed(df, spec, TARGET, 10, P2, I.thinner(every, 96, thin), 100).collect()]
    every.unpersist()
    return spark.createDataFrame(rows, f"thin long, {Q.answer_schema(spec)}")


_D6 = ", ".join(O.names("LI6"))
_KEPT = "SUM(least(o, 96) // (96 // t) + CASE WHEN least(o, 96) % (96 // t) <> 0 THEN 1 ELSE 0 END)"
register("exp_index_sizes", exp_index_sizes, f"""WITH {O.cube('LI6')}, w AS (SELECT gid, {_D6}, COUNT(*) AS o FROM a GROUP BY gid, {_D6} HAVING SUM(c) >= 100), k(t) AS (VALUES (2), (4), (8), (16), (32))
SELECT 'iceberg' AS structure, COUNT(*) AS cells, SUM(o)::BIGINT AS entries, (8 * SUM(o))::BIGINT AS bytes FROM w
UNION ALL SELECT 'thin_' || t, COUNT(*), {_KEPT}::BIGINT, (8 * {_KEPT})::BIGINT FROM w, k GROUP BY t""")
register("exp_index_answers", exp_index_answers, f"SELECT * FROM (VALUES (2::BIGINT), (4), (8), (16), (32)) k(thin), ({top_sql('LI6', TARGET, 10, P2)})")
