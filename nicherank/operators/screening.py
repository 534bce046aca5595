"""Which dimensions have anything to do with the score: one-way analysis of
variance for each of them, its power-transformed and rank-based forms."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from nicherank.functions.statmath import chi2_tail, f_critical
from nicherank.schema import CubeSpec, normalize

TRANSFORMS = {"none": lambda s: s, "log": lambda s: F.log1p(s), "sqrt": lambda s: F.sqrt(s)}


def _unpivot(rows: DataFrame, spec: CubeSpec) -> DataFrame:
    pairs = F.array(*[F.struct(F.lit(name).alias("dim"), F.col(f"d{i}").alias("value")) for i, (name, _) in enumerate(spec.dims)])
    return rows.select(F.explode(pairs).alias("p"), "x", "obj").select("p.dim", "p.value", "x", "obj")


def f_ratio(df: DataFrame, spec: CubeSpec, unit: str = "row", transform: str | tuple = "none") -> DataFrame:
    """``dim, theta, n, ss_between, ss_within, f``. ``unit='object'`` takes one
    score for each object and value (for dimensions that objects determine)."""
    rows = normalize(df, spec)
    change = TRANSFORMS[transform] if isinstance(transform, str) else (lambda s: F.pow(s, F.lit(float(transform[1]))))
    if unit == "object":
        long = _unpivot(rows.withColumn("x", F.col("s")), spec).groupBy("dim", "value", "obj").agg(F.sum("x").alias("x")).withColumn("x", change(F.col("x").cast("double")))
    else:
        long = _unpivot(rows.withColumn("x", change(F.col("s").cast("double"))), spec)
    groups = long.groupBy("dim", "value").agg(F.count("x").alias("k"), F.sum("x").alias("sum"), (F.var_pop("x") * F.count("x")).alias("within"))
    out = groups.groupBy("dim").agg(
        F.count("*").alias("theta"), F.sum("k").alias("n"), (F.sum(F.col("sum") * F.col("sum") / F.col("k")) - F.pow(F.sum("sum"), F.lit(2.0)) / F.sum("k")).alias("ss_between"), F.sum("within").alias("ss_within"),
    )
    return out.withColumn("f", F.when((F.col("theta") > 1) & (F.col("n") > F.col("theta")), (F.col("ss_between") / (F.col("theta") - 1)) / (F.col("ss_within") / (F.col("n") - F.col("theta")))))


def determined_by_object(df: DataFrame, spec: CubeSpec) -> list[str]:
    """Dimensions with one value for each object."""
    rows = normalize(df, spec)
    per = rows.groupBy("obj").agg(*[F.count_distinct(F.coalesce(c, F.lit("\0"))).alias(c) for c in spec.names])
    most = per.agg(*[F.max(c).alias(c) for c in spec.names]).first()
    return [name for (name, _), c in zip(spec.dims, spec.names) if most[c] == 1]


def screen_dimensions(df: DataFrame, spec: CubeSpec, alpha: float = 0.05, transform: str | tuple = "none", auto_unit: bool = True) -> tuple[CubeSpec, list[dict]]:
    """The spec without the dimensions whose F ratio stays below its critical
    value, and the report (one short row for each dimension)."""
    by_object = set(determined_by_object(df, spec)) if auto_unit and spec.agg == "sum" else set()
    report, ratios = [], {r["dim"]: r for r in f_ratio(df, spec, transform=transform).collect()}
    if by_object:
        ratios |= {r["dim"]: r for r in f_ratio(df, spec, "object", transform).collect() if r["dim"] in by_object}
    for name, _ in spec.dims:
        r = ratios[name]
        critical = f_critical(r["theta"] - 1, r["n"] - r["theta"], alpha) if r["f"] is not None else None
        report.append({"dim": name, "theta": r["theta"], "n": r["n"], "f": r["f"], "critical": critical, "keep": r["f"] is not None and r["f"] >= critical, "unit": "object" if name in by_object else "row"})
    dropped = [r["dim"] for r in report if not r["keep"]]
    return (spec.without(dropped) if len(dropped) < spec.d else spec), report


def is_spurious(mask: int, spurious: list[int]) -> bool:
    """Whether a cell has a value in one of the spurious dimensions (by number)."""
    return any(mask >> i & 1 for i in spurious)


def kruskal(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """``dim, theta, n, h`` with mid-ranks and tie correction. Ranks come from
    counts of distinct scores and a running sum over those, not from a sort of
    all rows in one task: the running sum is over per-range totals first."""
    rows = normalize(df, spec).withColumn("x", F.col("s"))
    scores = rows.groupBy("x").agg(F.count("*").alias("k"))
    parts = scores.repartitionByRange("x").withColumn("part", F.spark_partition_id()).persist()
    before = parts.groupBy("part").agg(F.sum("k").alias("total")).withColumn("offset", F.coalesce(F.sum("total").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    inside = F.sum("k").over(Window.partitionBy("part").orderBy("x"))
    ranks = parts.join(F.broadcast(before.select("part", "offset")), "part").select("x", "k", (F.col("offset") + inside - F.col("k") + (F.col("k") + 1) / 2.0).alias("mid"))
    ties = scores.agg(F.sum(F.col("k").cast("double") * F.col("k") * F.col("k") - F.col("k")).alias("ties"), F.sum("k").alias("total"))
    long = _unpivot(rows, spec).join(ranks.select("x", "mid"), "x")
    groups = long.groupBy("dim", "value").agg(F.count("*").alias("k"), F.sum("mid").alias("sum"))
    out = groups.groupBy("dim").agg(F.count("*").alias("theta"), F.sum("k").alias("n"), F.sum(F.col("sum") * F.col("sum") / F.col("k")).alias("q"))
    n = F.col("n").cast("double")
    h = (F.lit(12.0) / (n * (n + 1)) * F.col("q") - 3 * (n + 1)) / (1 - F.col("ties") / (n * n * n - n))
    return out.join(F.broadcast(ties)).select("dim", "theta", "n", h.alias("h"))


def kruskal_decisions(df: DataFrame, spec: CubeSpec, alpha: float = 0.05) -> list[dict]:
    out = []
    for r in kruskal(df, spec).collect():
        p = chi2_tail(r["h"], r["theta"] - 1) if r["theta"] > 1 else 1.0
        out.append({"dim": r["dim"], "theta": r["theta"], "h": r["h"], "p": p, "keep": p < alpha})
    return out
