"""URL rules by hashed host-suffix and path-prefix expressions.

Every distinct URL is expanded into ``host suffix + path prefix`` expressions;
a short prefix of each expression's SHA-256 is equi-joined with the rules'
prefixes, the full digest confirms a hit, and the longest rule decides. Only
DataFrame functions run here. The join is left to Catalyst: a rule list below
the broadcast threshold is broadcast, a longer one is shuffled, and a hot
expression is split by adaptive execution.

Path prefixes are taken at the lengths that the rules' paths have (each rule
path is matched as a plain character prefix), host suffixes at label
boundaries. Defined cases: a null url, or one without ``://``, has empty host
and path and matches no rule; repeated or null page ids keep one output row per
input row; an empty rule list gives the default verdict; ties between equally
long rules go to ``block``, then to the greater rule text. The verdicts are
joined back on a digest besides host and path: with that third key both sides
are shuffled anew, so that adaptive execution can split a URL that a large
share of the pages has.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Hex digits of the digest that are joined on (32 bits).
PREFIX_HEX = 8


def url_host(url: Column) -> Column:
    after = F.when(F.instr(url, "://") > 0, F.substring(url, F.instr(url, "://") + 3, F.length(url)))
    return F.coalesce(F.translate(F.regexp_extract(after, r"^([^/?#]*)", 1), UPPER, LOWER), F.lit(""))


def url_path(url: Column) -> Column:
    after = F.when(F.instr(url, "://") > 0, F.substring(url, F.instr(url, "://") + 3, F.length(url)))
    return F.coalesce(F.regexp_extract(after, r"^[^/?#]*([^?#]*)", 1), F.lit(""))


def host_suffixes(host: Column) -> Column:
    """The host and every suffix of it that starts after a dot."""
    labels = F.split(host, r"\.", -1)
    return F.when(host == "", F.array().cast("array<string>")).otherwise(
        F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels) - i + 1), "."))
    )


def path_prefixes(path: Column, lengths: Column) -> Column:
    fit = F.filter(lengths, lambda n: n <= F.length(path))
    return F.transform(fit, lambda n: F.substring(path, F.lit(1), n))


def prepare_rules(rules: DataFrame) -> DataFrame:
    """``(host, path, action)`` → digests; the host is compared in lower case."""
    host = F.translate(F.coalesce("host", F.lit("")), UPPER, LOWER)
    path = F.coalesce("path", F.lit(""))
    digest = F.sha2(F.concat(host, F.lit("\n"), path), 256)
    return rules.where(host != "").select(
        digest.alias("rule_digest"), F.substring(digest, 1, PREFIX_HEX).alias("rule_prefix"),
        F.concat(host, path).alias("rule_text"), F.length(path).alias("path_len"), F.length(F.concat(host, path)).alias("rule_len"),
        F.lower("action").alias("action"),
    )


def judge_urls(pages: DataFrame, rules: DataFrame, default: str = "allow", key: str = "page_id", url: str = "url") -> DataFrame:
    """Host, path, deciding rule and verdict for each row of ``pages``."""
    ready = prepare_rules(rules)
    rows = pages.select(F.col(key).alias("page_id"), url_host(F.col(url)).alias("host"), url_path(F.col(url)).alias("path"))
    lengths = ready.agg(F.array_sort(F.collect_set("path_len"))).scalar()  # bounded by the longest rule path
    distinct = rows.where(F.col("host") != "").groupBy("host", "path").agg(F.lit(1).alias("one")).drop("one")
    expressions = (
        distinct.select("host", "path", F.explode(host_suffixes(F.col("host"))).alias("suffix"))
        .withColumn("lengths", lengths)
        .select("host", "path", "suffix", F.explode(path_prefixes(F.col("path"), F.col("lengths"))).alias("start"))
        .withColumn("digest", F.sha2(F.concat("suffix", F.lit("\n"), "start"), 256))
        .withColumn("rule_prefix", F.substring("digest", 1, PREFIX_HEX))
        .select("host", "path", "digest", "rule_prefix")
    )
    hits = expressions.join(ready, "rule_prefix").where(F.col("digest") == F.col("rule_digest"))
    order = F.struct("rule_len", (F.col("action") == "block").alias("b"))
    best = hits.groupBy("host", "path").agg(F.max(F.struct(order.alias("o"), "action", "rule_text")).alias("top"))
    tag = F.xxhash64("host", "path")
    judged = rows.withColumn("tag", tag).join(best.withColumn("tag", tag), ["tag", "host", "path"], "left")
    return judged.select(
        "page_id", "host", "path", F.col("top.rule_text").alias("rule"), F.coalesce(F.col("top.action"), F.lit(default)).alias("verdict")
    )


#: The fixed rule list of the registered query: host, path, action.
RULES: Sequence[tuple[str, str, str]] = (
    ("com", "/en/", "block"),
    ("example.com", "/en/7", "allow"),
    ("net", "/de/", "allow"),
    ("example.net", "/de/8", "block"),
    ("org", "/es/", "block"),
)
