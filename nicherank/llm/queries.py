"""The registered queries of this subpackage, each over its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nicherank.llm.common import table


def op1_bwt_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from nicherank.llm.suffix_dedup import repeat_digests

    return repeat_digests(table(spark, sf_dir, "documents"))


def op2_html_crf(spark: SparkSession, sf_dir: str) -> DataFrame:
    from nicherank.llm.html_extract import extract_main_text

    return extract_main_text(table(spark, sf_dir, "pages"))


def op3_inverted_multi_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    from nicherank.llm.multi_index import IndexSettings, MultiIndex

    vectors = table(spark, sf_dir, "embeddings")
    # the vectors have no clusters (recall 0.6 with a tenth of them): half of the entries are reranked
    return MultiIndex(vectors, IndexSettings(share=500)).search(vectors.where(F.col("vec_id") % 100 == 0))


def op4_bpe_backtracking(spark: SparkSession, sf_dir: str) -> DataFrame:
    from nicherank.llm.bpe import encode_documents

    return encode_documents(table(spark, sf_dir, "documents"))


def op5_superminhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from nicherank.llm.near_dedup import group_near_duplicates

    return group_near_duplicates(table(spark, sf_dir, "documents"))


def op6_quality_cnn(spark: SparkSession, sf_dir: str) -> DataFrame:
    from nicherank.llm.quality_cnn import score_quality

    return score_quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op7_packing_differencing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from nicherank.llm.packing import pack_documents

    return pack_documents(table(spark, sf_dir, "documents"))


def op8_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    from nicherank.llm.url_filters import RULES, judge_urls

    rules = spark.createDataFrame(list(RULES), "host string, path string, action string")
    return judge_urls(table(spark, sf_dir, "pages"), rules)


def op9_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    from nicherank.llm.chat_format import chat_digests, format_chat

    text = r"\### Assistant: </turn> ok"
    extra = spark.createDataFrame([(-7, 0, "user", text), (-7, 1, "assistant", text)], "conv_id long, turn long, role string, text string")
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text").unionByName(extra)
    return chat_digests(format_chat(turns))


def op10_repetition_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from nicherank.llm.quality_rules import repetition_quality

    return repetition_quality(table(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_bwt_suffix_dedup, op2_html_crf, op3_inverted_multi_index, op4_bpe_backtracking, op5_superminhash_dedup, op6_quality_cnn, op7_packing_differencing, op8_url_filters, op9_chat_formatting, op10_repetition_quality)}


def oracle_sql() -> dict[str, str]:
    return {"op5_superminhash_dedup": NEAR_SQL, "op8_url_filters": URL_SQL, "op9_chat_formatting": CHAT_SQL, "op10_repetition_quality": quality_sql()}


URL_SQL = r"""
WITH u AS (
  SELECT page_id, coalesce(CASE WHEN instr(url, '://') > 0 THEN substr(url, instr(url, '://') + 3) END, '') AS rest FROM pages
), p AS (
  SELECT page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM u
), r(rh, rp, action) AS (
  VALUES ('com', '/en/', 'block'), ('example.com', '/en/7', 'allow'), ('net', '/de/', 'allow'), ('example.net', '/de/8', 'block'), ('org', '/es/', 'block')
), m AS (
  SELECT host, path, arg_max(rh || rp, length(rh || rp)) AS rule, arg_max(action, length(rh || rp)) AS action
  FROM (SELECT DISTINCT host, path FROM p) d, r
  WHERE (host = rh OR ends_with(host, '.' || rh)) AND starts_with(path, rp) GROUP BY host, path
)
SELECT p.page_id, p.host, p.path, m.rule, coalesce(m.action, 'allow') AS verdict FROM p LEFT JOIN m USING (host, path)
"""

#: Lengths of the formatted text follow from the template: 4 + role + 2 + text + 9 code points and one for each escape.
CHAT_SQL = r"""
WITH c AS (
  SELECT conv_id, turn, role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '\### Assistant: </turn> ok' UNION ALL SELECT -7, 1, 'assistant', '\### Assistant: </turn> ok'
), e AS (
  SELECT *, length(replace(replace(replace(text, '\', '\\'), '###', '\#\#\#'), '</turn>', '<\/turn>')) + length(role) + 15 AS n FROM c
)
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn)) AS turns_sha256,
       coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
       sha256(coalesce(string_agg(text, '' ORDER BY turn) FILTER (role = 'assistant'), '')) AS loss_sha256,
       sum(n)::BIGINT AS formatted_chars
FROM e GROUP BY conv_id
"""

#: All pairs that share a shingle, exact similarities, and reachability.
NEAR_SQL = r"""
WITH RECURSIVE d AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents
), s AS (
  SELECT DISTINCT doc_id, CASE WHEN len(w) < 5 THEN array_to_string(w, ' ') ELSE array_to_string(w[i:i + 4], ' ') END AS g
  FROM d, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS t(i) WHERE len(w) > 0
), n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id
), p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2
), l AS (SELECT x, y FROM p JOIN n nx ON nx.doc_id = x JOIN n ny ON ny.doc_id = y WHERE 100 * c >= 75 * (nx.n + ny.n - c)
), e AS (SELECT x AS a, y AS b FROM l UNION ALL SELECT y, x FROM l
), r(a, b) AS (SELECT doc_id, doc_id FROM d UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a)
SELECT d.doc_id, coalesce(any_value(n.n), 0)::BIGINT AS n_shingles, min(r.b) AS component_id, d.doc_id = min(r.b) AS kept
FROM d JOIN r ON r.a = d.doc_id LEFT JOIN n ON n.doc_id = d.doc_id GROUP BY d.doc_id
"""


def quality_sql() -> str:
    """Counts, coverage and verdict with the production limits, by windows over
    word positions."""
    from nicherank.llm.quality_rules import RepetitionLimits

    limits = RepetitionLimits()
    shares = sorted(limits.ngram_shares)
    parts = []
    for n in (3, *(n for n, _ in shares)):
        parts.append(
            f"g{n} AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, array_to_string(w[i:i + {n - 1}], ' ')) AS k FROM d, unnest(range(1, len(w) - {n - 2})) AS t(i) WHERE len(w) >= {n}) WHERE k > 1), "
            f"c{n} AS (SELECT doc_id, count(*) AS words, sum(length(w[j])) AS chars FROM (SELECT DISTINCT doc_id, i + o AS j FROM g{n}, unnest(range(0, {n})) AS t(o)) JOIN d USING (doc_id) GROUP BY doc_id)"
        )
    over = " OR ".join([*(f"100 * s{n} > {most} * total" for n, most in shares), f"100 * line_chars > {limits.line_share} * total"])
    return (
        "WITH d AS (SELECT doc_id, coalesce(text, '') AS text, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents), "
        + ", ".join(parts)
        + ", lines AS (SELECT doc_id, line, row_number() OVER (PARTITION BY doc_id, line ORDER BY 1) AS k FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM d) WHERE regexp_matches(line, '[^\\x20\\x09-\\x0D]')), "
        "dup AS (SELECT doc_id, count(*) AS n, sum(length(regexp_replace(line, '[\\x20\\x09-\\x0D]', '', 'g'))) AS chars FROM lines WHERE k > 1 GROUP BY doc_id), "
        "m AS (SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(list_sum(list_transform(w, lambda x: length(x))), 0)::BIGINT AS word_chars, length(regexp_replace(text, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols, "
        "coalesce(dup.n, 0)::BIGINT AS n_dup_lines, coalesce(c3.words, 0)::BIGINT AS n_repeat_words, coalesce(dup.chars, 0)::BIGINT AS line_chars, "
        + ", ".join(f"coalesce(c{n}.chars, 0)::BIGINT AS s{n}" for n, _ in shares)
        + " FROM d LEFT JOIN dup USING (doc_id) LEFT JOIN c3 USING (doc_id) "
        + " ".join(f"LEFT JOIN c{n} USING (doc_id)" for n, _ in shares)
        + f"), f AS (SELECT *, greatest(1, word_chars) AS total, (n_words < {limits.min_words} OR 100 * n_repeat_words > {limits.max_repeat_words} * n_words) AS base_failed FROM m) "
        "SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, "
        f"NOT base_failed AND NOT ({over}) AS kept, "
        + ", ".join(f"(1000 * s{n} // total)::BIGINT AS covered_{n}_gram" for n, _ in shares)
        + ", (1000 * line_chars // total)::BIGINT AS covered_lines FROM f"
    )
