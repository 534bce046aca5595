"""DuckDB statements that say independently what each query must return."""

from __future__ import annotations

#: name → (dimensions, object, score, from). The SQL twin of ``sources.tables.SPECS``.
_H = "CAST(CAST(round({} * 100) AS INT) AS VARCHAR)".format
_LI4 = ["l_returnflag", "CAST(l_linenumber AS VARCHAR)", _H("l_tax"), _H("l_discount")]
_LI6 = ["CAST(CAST(l_shipdate AS DATE) AS VARCHAR)", _H("l_quantity"), _H("l_discount"), _H("l_tax"), "CAST(l_linenumber AS VARCHAR)", "l_returnflag"]
_PRICE = "CAST(round(l_extendedprice * 100) AS BIGINT)"
_K = "CAST(regexp_extract(props, '\"k\": *([0-9]+)', 1) AS INT)"
_LO = "lineitem JOIN orders ON l_orderkey = o_orderkey"
_B = "CAST({} AS VARCHAR)".format

FACTS = {
    "LI4": (_LI4, "l_suppkey", _PRICE, "lineitem"),
    "LI6": (_LI6, "l_suppkey", _PRICE, "lineitem"),
    "LI6P": (_LI6, "l_partkey", _PRICE, "lineitem"),
    "LI8": ([*_LI6, "l_linestatus", "o_orderpriority"], "l_suppkey", _PRICE, _LO),
    "LILOW": ([_LI4[2], _LI4[1], _LI4[0], _LI4[3], "l_linestatus", _LI6[1]], "l_suppkey", _PRICE, "lineitem"),
    "LIHIGH": ([_LI6[0], "CAST(CAST(o_orderdate AS DATE) AS VARCHAR)", _H("p_retailprice"), _B("p_size"), _LI6[1], "p_brand"], "l_suppkey", _PRICE, _LO + " JOIN part ON l_partkey = p_partkey"),
    "ORD5": ([_B("year(o_orderdate)"), "o_orderstatus", "o_orderpriority", "c_mktsegment", "n_name"], "o_custkey", "CAST(round(o_totalprice * 100) AS BIGINT)", "orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey"),
    "EV6": (["event_type", "CAST(CAST(ts AS DATE) AS VARCHAR)", _B(f"{_K} < 10"), _B(f"{_K} >= 90"), _B(f"{_K} % 3 = 0"), _B(f"{_K} % 7 = 0")], "user_id", "1", "events"),
    "DOC6": (["lang", _B("n_chars // 1000"), *(_B(f"list_contains(string_split(lower(text), ' '), '{w}')") for w in ("that", "with", "this", "from"))], "source", "1", "documents"),
    "SKEW": (_LI4, "(100000 // (1 + (l_orderkey * 7919 + l_linenumber * 104729) % 100000))::BIGINT", "1", "lineitem"),
    "NET4": (_LI4, "l_suppkey", f"{_PRICE} - 3000000", "lineitem"),
    "GAPS": (_LI4, "l_suppkey", f"CASE WHEN l_linenumber % 3 = 0 OR l_suppkey % 4 = 0 AND l_tax > 0.02 THEN NULL ELSE {_PRICE} END", "lineitem"),
    "LI2": (_LI6[:2], "l_suppkey", _PRICE, "lineitem"),
    "BAND": ([*_LI6, _B("CAST(floor(l_extendedprice / 20000) AS INT)")], "l_suppkey", _PRICE, "lineitem"),
    "PG3": (["regexp_extract(url, '^([a-z]+)://', 1)", _B("length(html) // 2000"), "regexp_extract(html, '<html lang=\"([a-z]+)\"', 1)"], "regexp_extract(url, '^[a-z]+://([^/?#]*)', 1)", "1", "pages"),
    "CONST": (_LI4, "l_suppkey", "CAST(round((s_acctbal + 1000) * 100) AS BIGINT)", "lineitem JOIN supplier ON l_suppkey = s_suppkey"),
    "CONV": (["role", _B("turn"), _B("(conv_id * 7919 + turn * 104729) % 100"), _B("conv_id % 12")], "conv_id", "length(text)", "conversations"),
}


def names(spec: str) -> list[str]:
    return [f"d{i}" for i in range(len(FACTS[spec][0]))]


def facts(spec: str) -> str:
    dims, obj, score, source = FACTS[spec]
    cols = ", ".join(f"{e} AS d{i}" for i, e in enumerate(dims))
    return f"f AS (SELECT * FROM (SELECT {cols}, {obj} AS obj, CAST({score} AS BIGINT) AS s FROM {source}) WHERE s IS NOT NULL)"


def cube(spec: str, agg: str = "sum") -> str:
    d = names(spec)
    m = {"sum": "CAST(SUM(s) AS BIGINT)", "count": "COUNT(*)", "max": "MAX(s)", "const": "MAX(s)", "min": "MIN(s)", "avg": "AVG(s)"}[agg]
    return f"{facts(spec)}, a AS (SELECT CAST(grouping_id({', '.join(d)}) AS BIGINT) AS gid, {', '.join(d)}, obj, {m} AS m, COUNT(*) AS c FROM f GROUP BY obj, CUBE({', '.join(d)}))"


def same(spec: str, x: str, y: str) -> str:
    return " AND ".join([f"{x}.gid = {y}.gid", *(f"{x}.{c} IS NOT DISTINCT FROM {y}.{c}" for c in names(spec))])


def literal(v: object) -> str:
    return f"'{v}'" if isinstance(v, str) else str(v)


def cells(spec: str, targets: list, agg: str = "sum", relation: str = ">") -> str:
    """CTE ``r``: target, gid, d.., tm, rnk, obj_count, tuple_count, level."""
    d = ", ".join(f"a.{c}" for c in names(spec))
    level = "bit_count(a.gid::BIGINT)::BIGINT"
    return (
        f"{cube(spec, agg)}, t AS (SELECT obj AS target, gid, {', '.join(names(spec))}, m AS tm FROM a WHERE obj IN ({', '.join(map(literal, targets))})), "
        f"r AS (SELECT t.target, a.gid, {d}, t.tm, (1 + COUNT(*) FILTER (WHERE a.m {relation} t.tm AND a.obj <> t.target))::BIGINT AS rnk, COUNT(*)::BIGINT AS obj_count, SUM(a.c)::BIGINT AS tuple_count, {level} AS level "
        f"FROM a JOIN t ON {same(spec, 'a', 't')} GROUP BY t.target, a.gid, {d}, t.tm)"
    )


def order(spec: str, first: str = "appeal DESC, rnk, tuple_count DESC") -> str:
    return f"{first}, gid, " + ", ".join(f"{c} NULLS FIRST" for c in names(spec))


def topk(spec: str, target, r: int, appeal: str, agg: str = "sum", relation: str = ">", zero_out: bool = False) -> str:
    expr = appeal.replace("n //", "(SELECT COUNT(*) FROM f) //")
    return (
        f"WITH {cells(spec, [target], agg, relation)}, p AS (SELECT *, {expr} AS appeal FROM r) "
        f"SELECT gid, {', '.join(names(spec))}, rnk, obj_count, tuple_count, round(appeal, 9) AS appeal FROM p {'WHERE appeal <> 0' if zero_out else ''} ORDER BY {order(spec, 'p.appeal DESC, rnk, tuple_count DESC')} LIMIT {r}"
    )


def ranks(spec: str, target, agg: str = "sum", relation: str = ">", columns: str = "rnk, obj_count, tuple_count") -> str:
    return f"WITH {cells(spec, [target], agg, relation)} SELECT gid, {', '.join(names(spec))}, {columns} FROM r"


def many_topk(spec: str, targets: list, r: int, appeal: str, agg: str = "sum", zero_out: bool = False) -> str:
    """The best cells of several targets."""
    expr, d = appeal.replace("n //", "(SELECT COUNT(*) FROM f) //"), ", ".join(names(spec))
    return (
        f"WITH {cells(spec, targets, agg)}, p AS (SELECT *, {expr} AS appeal FROM r), "
        f"q AS (SELECT *, row_number() OVER (PARTITION BY target ORDER BY {order(spec)})::BIGINT AS place FROM p {'WHERE appeal <> 0' if zero_out else ''}) "
        f"SELECT target, place, gid, {d}, rnk, obj_count, tuple_count, round(appeal, 9) AS appeal FROM q WHERE place <= {r}"
    )
