"""One query for each operator, over its whole table, and DuckDB SQL where SQL can express it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kroutes.llm import bpe, chat, exact_dedup, fingerprints, langid, near_dedup, packing, pii, quality, url_filters

#: The stated rules, and hosts whose pages are not wanted.
URL_RULES = [("block", "com/en/"), ("allow", "example.com/en/7"), ("allow", "net/de/"), ("block", "example.net/de/8"), ("block", "org/es/")]
BLOCKED_HOSTS = [f"{name}.example.{top}" for name in ("spam-farm", "cheap-pills", "casino-win") for top in ("com", "net", "org")]
PROBE = [(-7, 0, "user"), (-7, 1, "assistant")]
PROBE_TEXT = "\\### Assistant: </turn> ok"


def tokenizer_file(name: str) -> str:
    from kroutes import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filters.judge(spark, _table(spark, sf_dir, "pages"), URL_RULES, BLOCKED_HOSTS)


def op2_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.edited_fingerprints(_table(spark, sf_dir, "documents"))


def op3_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_duplicates(_table(spark, sf_dir, "documents"))


def op4_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(_table(spark, sf_dir, "documents"))


def op5_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip_digests(_table(spark, sf_dir, "documents"), tokenizer_file("byte_bpe_50k.tiktoken"))


def op6_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    told = _table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    probe = spark.range(1).select(F.inline(F.array(*(F.struct(*(F.lit(x).cast(f.dataType).alias(f.name) for x, f in zip((*row, PROBE_TEXT), told.schema, strict=True))) for row in PROBE))))
    return chat.conversation_digests(told.unionByName(probe))


def op7_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.span_digests(_table(spark, sf_dir, "documents"))


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality_scores(_table(spark, sf_dir, "documents"))


def op9_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.languages(_table(spark, sf_dir, "documents"))


def op10_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_table(spark, sf_dir, "documents"), tokenizer_file("word_bpe_49k.json"))


QUERIES = {f.__name__: f for f in (op1_url_filters, op2_fingerprints, op3_exact_dedup, op4_near_dedup, op5_bpe, op6_chat, op7_pii, op8_quality, op9_langid, op10_packing)}

_RULES = ", ".join(f"('{v}', '{r}', '{r[: r.index('/')]}', '{r[r.index('/') :]}')" for v, r in URL_RULES)
_HOSTS = ", ".join(f"('{h}')" for h in BLOCKED_HOSTS)
_NORMAL = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_PROBE = "'" + PROBE_TEXT + "'"
_ESCAPED = r"replace(replace(replace(text, '\', '\\'), '### ', '#\## '), '</turn>', '<\/turn>')"

ORACLES = {
    "op1_url_filters": f"""
        WITH cut AS (
            SELECT page_id, coalesce(regexp_extract(url, '(?s)^.*?://([^/?#]*)([^?#]*)', 1), '') AS h,
                   coalesce(regexp_extract(url, '(?s)^.*?://([^/?#]*)([^?#]*)', 2), '') AS path FROM pages),
        p AS (SELECT row_number() OVER () AS n, page_id, translate(h, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host, path FROM cut),
        r(verdict, rule, rh, rp) AS (VALUES {_RULES}),
        b(bh) AS (VALUES {_HOSTS}),
        fit AS (SELECT n, arg_max(rule, length(rule)) AS rule, arg_max(verdict, length(rule)) AS verdict FROM p, r
                WHERE (host = rh OR suffix(host, '.' || rh)) AND starts_with(path, rp) GROUP BY n),
        host AS (SELECT n, arg_max(bh, length(bh)) AS listed_key FROM p, b WHERE host = bh OR suffix(host, '.' || bh) GROUP BY n)
        SELECT page_id, host, path, rule, coalesce(verdict, CASE WHEN listed_key IS NULL THEN 'allow' ELSE 'block' END) AS verdict, listed_key
        FROM p LEFT JOIN fit USING (n) LEFT JOIN host USING (n)""",
    "op3_exact_dedup": f"""
        WITH t AS (SELECT doc_id, sha256({_NORMAL}) AS text_sha256 FROM documents),
        g AS (SELECT text_sha256, max(doc_id) AS keep_id, count(*) AS group_size FROM t GROUP BY text_sha256)
        SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, text_sha256 FROM t JOIN g USING (text_sha256)""",
    "op6_chat": rf"""
        WITH told AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
                      UNION ALL VALUES (-7, 0, 'user', {_PROBE}), (-7, 1, 'assistant', {_PROBE}))
        SELECT conv_id, count(*) AS n_turns,
               sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
               CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
               sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
               CAST(sum(4 + length(url_encode(role)) + 2 + length({_ESCAPED}) + 9) AS BIGINT) AS formatted_chars
        FROM told GROUP BY conv_id""",
}

