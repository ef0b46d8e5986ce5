"""The registered queries of the text operators: each applies one operator, with production
parameters, to a whole table and derives the columns asked for."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, chat, decontamination, fingerprints, html_main, ngram_lm, quality, simhash, substring_dedup, url_filter

URL_RULES = [("allow", "com/"), ("block", "example.com/en/"), ("allow", "www.example.com/en/"), ("block", "net/es/"), ("block", "net/fr/")]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer_path() -> str:
    from pairbits import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op1_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.edit_probe(table(spark, sf_dir, "documents"))


def op2_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.digest(table(spark, sf_dir, "documents"))


def op3_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontamination.find(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op4_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.digest(table(spark, sf_dir, "documents"), tokenizer_path())


def op5_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    return url_filter.judge(pages, URL_RULES).select("page_id", "host", "path", "rule", "verdict")


def op7_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = simhash.group(table(spark, sf_dir, "documents"))
    return out.select("doc_id", F.lpad(F.lower(F.hex("fingerprint")), 16, "0").alias("fingerprint"), "component_id")


def op9_html_main(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = html_main.extract(table(spark, sf_dir, "pages").select("page_id", "url", "html"))
    return out.withColumn("n_chars", F.length("text").cast("long"))


def crc_remainder(id_col: str, n: int):
    return F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(n))


def op10_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    held_out = F.coalesce(crc_remainder("doc_id", 10) == 0, F.lit(False))
    return ngram_lm.train_test(docs, held_out, order=3).select("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score", "perplexity")


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    held_out = F.coalesce(crc_remainder("doc_id", 4) == 2, F.lit(False))
    model = quality.fit(docs, table(spark, sf_dir, "labels"), learn_from=~held_out)
    out = quality.score(docs.withColumn("held_out", held_out), model)
    return out.select("doc_id", "held_out", "score", F.when(F.col("score") >= quality.THRESHOLD, 1).otherwise(0).alias("predicted"))


def op8_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The mask as text: start-end, joined by commas."""
    out = chat.rotate(table(spark, sf_dir, "conversations"))
    ranges = F.transform("mask", lambda r: F.concat(r["start"].cast("string"), F.lit("-"), r["end"].cast("string")))
    return out.select("conv_id", "perspective", "n_messages", "rendered", F.array_join(ranges, ",").alias("mask"))


QUERIES = {f.__name__: f for f in (op1_fingerprints, op2_substring_dedup, op3_decontamination, op4_bpe, op5_url_filter, op6_quality, op7_simhash, op8_chat, op9_html_main, op10_lm_scoring)}

_HOST = r"translate(regexp_extract(url, '(?s)://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

ORACLES = {
    "op5_url_filter": rf"""
WITH parts AS (
  SELECT page_id, coalesce({_HOST}, '') AS host, coalesce(regexp_extract(url, '(?s)://[^/?#]*([^?#]*)', 1), '') AS path FROM pages),
rules(verdict, rhost, rpath) AS (VALUES {', '.join(f"('{v}', '{r[: r.index('/')]}', '{r[r.index('/'):]}')" for v, r in URL_RULES)}),
fits AS (
  SELECT p.page_id, p.host, p.path, r.rhost || r.rpath AS rule, r.verdict,
         row_number() OVER (PARTITION BY p.page_id ORDER BY length(r.rhost || r.rpath) DESC NULLS LAST, length(r.rhost) DESC) AS k
  FROM parts p LEFT JOIN rules r
    ON (p.host = r.rhost OR ends_with(p.host, '.' || r.rhost)) AND starts_with(p.path, r.rpath))
SELECT page_id, host, path, rule, coalesce(verdict, 'allow') AS verdict FROM fits WHERE k = 1""",
    "op8_chat": """
WITH m AS (
  SELECT conv_id, turn, coalesce(role, 'unknown') AS speaker, coalesce(text, '') AS said FROM conversations),
parties AS (SELECT DISTINCT conv_id, speaker AS perspective FROM m WHERE speaker <> 'system'),
placed AS (
  SELECT m.conv_id, p.perspective, turn, speaker, said, speaker IS NOT DISTINCT FROM p.perspective AS mine,
         '<|im_start|>' || CASE WHEN speaker = 'system' THEN 'system' WHEN speaker IS NOT DISTINCT FROM p.perspective THEN 'assistant'
                                ELSE 'user name=' || speaker END || chr(10) AS head
  FROM m LEFT JOIN parties p ON m.conv_id IS NOT DISTINCT FROM p.conv_id),
ordered AS (
  SELECT *, head || said || '<|im_end|>' || chr(10) AS piece,
         row_number() OVER (PARTITION BY conv_id, perspective ORDER BY turn NULLS FIRST, speaker, said) AS place FROM placed),
summed AS (
  SELECT *, coalesce(sum(length(piece)) OVER (PARTITION BY conv_id, perspective ORDER BY place ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)
            + length(head) AS start FROM ordered)
SELECT conv_id, perspective, count(*) AS n_messages, string_agg(piece, '' ORDER BY place) AS rendered,
       coalesce(string_agg(CASE WHEN mine THEN CAST(CAST(start AS BIGINT) AS VARCHAR) || '-' || CAST(CAST(start + length(said) + 10 AS BIGINT) AS VARCHAR) END, ',' ORDER BY place), '') AS mask
FROM summed GROUP BY conv_id, perspective""",
}
