"""The given tables, star joins over them, and the cube specifications that the
experiments use. Every derived dimension is a Column expression, so filters and
column pruning reach the scans."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nicherank.schema import CubeSpec


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load_csv(spark: SparkSession, path: str, schema: str, header: bool = True) -> DataFrame:
    return spark.read.schema(schema).option("header", header).csv(path)


def load_json(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).json(path)


def from_rows(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def zipf_facts(spark: SparkSession, n: int, objects: int, dims: tuple[int, ...] = (10, 20, 50), skew: float = 1.0, seed: int = 0, parts: int | None = None) -> DataFrame:
    """Facts whose objects are drawn with weights that fall with their number
    (inverse-power long tail); hash arithmetic only, the same on every run."""
    u = lambda salt: (F.pmod(F.xxhash64("id", F.lit(seed), F.lit(salt)), F.lit(1 << 40)).cast("double") + 0.5) / float(1 << 40)
    if abs(skew - 1.0) < 1e-9:
        obj = F.floor(F.exp(u(1) * F.log(F.lit(float(objects) + 1))))
    else:
        top = float(objects + 1) ** (1 - skew)
        obj = F.floor(F.pow(u(1) * F.lit(top - 1) + 1, F.lit(1 / (1 - skew))))
    base = spark.range(0, n, 1, parts) if parts else spark.range(n)
    cols = [F.floor(u(10 + i) * F.lit(k)).cast("int").alias(f"x{i}") for i, k in enumerate(dims)]
    return base.select(F.least(F.lit(objects), F.greatest(F.lit(1), obj)).cast("long").alias("obj"), *cols, (F.floor(u(2) * 1000) + 1).cast("long").alias("score"))


def cents(name: str) -> str:
    return f"cast(round({name} * 100) as bigint)"


def hundredths(name: str) -> str:
    return f"cast(round({name} * 100) as int)"


def keyword_flags(text: Column, words: dict[str, str]) -> list[tuple[str, Column]]:
    """Boolean dimensions: whether the lower-cased text has a word (a pattern)."""
    return [(name, F.lower(text).rlike(pattern)) for name, pattern in words.items()]


def json_k(props: str = "props") -> Column:
    return F.get_json_object(F.col(props), "$.k").cast("int")


def url_part(url: str = "url") -> tuple[Column, Column]:
    """Scheme and host of a url."""
    return F.regexp_extract(F.col(url), "^([a-z]+)://", 1), F.regexp_extract(F.col(url), "^[a-z]+://([^/?#]*)", 1)


def lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "lineitem")


def lineitem_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate", "o_orderpriority", "o_orderstatus")
    return lineitem(spark, sf_dir).join(orders, F.col("l_orderkey") == F.col("o_orderkey"))


def lineitem_star(spark: SparkSession, sf_dir: str) -> DataFrame:
    part = load(spark, sf_dir, "part").select("p_partkey", "p_retailprice", "p_size", "p_brand")
    return lineitem_orders(spark, sf_dir).join(part, F.col("l_partkey") == F.col("p_partkey"))


def lineitem_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lineitem(spark, sf_dir).join(load(spark, sf_dir, "supplier"), F.col("l_suppkey") == F.col("s_suppkey"))


def orders_star(spark: SparkSession, sf_dir: str) -> DataFrame:
    o, c, n = (load(spark, sf_dir, t) for t in ("orders", "customer", "nation"))
    return o.join(c, F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey"))


def table(name: str) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: load(spark, sf_dir, name)


def control_dims(keys: tuple[str, ...], values: int = 100, month: str | None = None) -> tuple[tuple[str, str], ...]:
    """Dimensions that can have nothing to do with a score, as controls of the
    screening: one of ``values`` arbitrary values for each row, by arithmetic on
    its keys, and a month."""
    factors = (7919, 104729, 1299709, 15485863)
    mixed = " + ".join(f"{k} * {f}" for k, f in zip(keys, factors))
    return (("control", f"({mixed}) % {values}"), *((("month", month),) if month else ()))


def with_control_dims(spec: CubeSpec, keys: tuple[str, ...], values: int = 100, month: str | None = None) -> CubeSpec:
    return replace(spec, dims=(*spec.dims, *control_dims(keys, values, month)))


_PRICE = cents("l_extendedprice")
_LI4 = (("returnflag", "l_returnflag"), ("linenumber", "l_linenumber"), ("tax", hundredths("l_tax")), ("discount", hundredths("l_discount")))
_LI6 = (
    ("shipdate", "cast(l_shipdate as date)"), ("quantity", hundredths("l_quantity")), ("discount", hundredths("l_discount")),
    ("tax", hundredths("l_tax")), ("linenumber", "l_linenumber"), ("returnflag", "l_returnflag"),
)
_MORE = (("linestatus", "l_linestatus"), ("orderdate", "cast(o_orderdate as date)"), ("orderpriority", "o_orderpriority"), ("orderstatus", "o_orderstatus"))
_K = "cast(get_json_object(props, '$.k') as int)"

#: name → (source, spec)
SPECS: dict[str, tuple[Callable[[SparkSession, str], DataFrame], CubeSpec]] = {
    "LI4": (lineitem, CubeSpec(_LI4, "l_suppkey", _PRICE)),
    "LI6": (lineitem, CubeSpec(_LI6, "l_suppkey", _PRICE)),
    "LI6P": (lineitem, CubeSpec(_LI6, "l_partkey", _PRICE)),
    "LI8": (lineitem_orders, CubeSpec((*_LI6, *_MORE[:1], *_MORE[2:3]), "l_suppkey", _PRICE)),
    "LI10": (lineitem_orders, CubeSpec((*_LI6, *_MORE), "l_suppkey", _PRICE)),
    "LILOW": (lineitem, CubeSpec((_LI4[2], _LI4[1], _LI4[0], _LI4[3], ("linestatus", "l_linestatus"), _LI6[1]), "l_suppkey", _PRICE)),
    "LIHIGH": (lineitem_star, CubeSpec((_LI6[0], ("orderdate", "cast(o_orderdate as date)"), ("retailprice", hundredths("p_retailprice")), ("size", "p_size"), _LI6[1], ("brand", "p_brand")), "l_suppkey", _PRICE)),
    "ORD5": (orders_star, CubeSpec((("year", "year(o_orderdate)"), ("status", "o_orderstatus"), ("priority", "o_orderpriority"), ("segment", "c_mktsegment"), ("nation", "n_name")), "o_custkey", cents("o_totalprice"))),
    "EV6": (table("events"), CubeSpec((("type", "event_type"), ("day", "cast(ts as date)"), ("low", f"{_K} < 10"), ("high", f"{_K} >= 90"), ("third", f"{_K} % 3 = 0"), ("seventh", f"{_K} % 7 = 0")), "user_id", None, "count")),
    "DOC6": (table("documents"), CubeSpec((("lang", "lang"), ("band", "cast(floor(n_chars / 1000) as int)"), *((w, f"array_contains(split(lower(text), ' '), '{w}')") for w in ("that", "with", "this", "from"))), "source", None, "count")),
    "SKEW": (lineitem, CubeSpec(_LI4, "100000 div (1 + (l_orderkey * 7919 + l_linenumber * 104729) % 100000)", None, "count")),
    "NET4": (lineitem, CubeSpec(_LI4, "l_suppkey", "cast(round(l_extendedprice * 100) as bigint) - 3000000")),
    "GAPS": (lineitem, CubeSpec(_LI4, "l_suppkey", "case when l_linenumber % 3 = 0 or l_suppkey % 4 = 0 and l_tax > 0.02 then null else cast(round(l_extendedprice * 100) as bigint) end")),
    "LI2": (lineitem, CubeSpec(_LI6[:2], "l_suppkey", _PRICE)),
    "BAND": (lineitem, CubeSpec((*_LI6, ("band", "cast(floor(l_extendedprice / 20000) as int)")), "l_suppkey", _PRICE)),
    "PG3": (table("pages"), CubeSpec((("scheme", "regexp_extract(url, '^([a-z]+)://', 1)"), ("band", "cast(floor(length(html) / 2000) as int)"), ("lang", "regexp_extract(html, '<html lang=\"([a-z]+)\"', 1)")), "regexp_extract(url, '^[a-z]+://([^/?#]*)', 1)", None, "count")),
    "CONST": (lineitem_supplier, CubeSpec(_LI4, "l_suppkey", "cast(round((s_acctbal + 1000) * 100) as bigint)", "const")),
    "CONV": (table("conversations"), CubeSpec((("role", "role"), ("turn", "turn"), *control_dims(("conv_id", "turn"), 100, "conv_id % 12")), "conv_id", "length(text)")),
}


def facts(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, CubeSpec]:
    source, spec = SPECS[name]
    return source(spark, sf_dir), spec
