"""The queries of the operators, for the driver's registry."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from walkprox.llm.common import table


def op1_embedding_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    from walkprox.llm.embedding_forest import near_vectors

    return near_vectors(table(spark, sf_dir, "embeddings"), threshold=0.9)


def op2_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    from walkprox.llm.secrets import scan_secrets

    return scan_secrets(table(spark, sf_dir, "documents"), "byte_bpe_50k.tiktoken")


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from walkprox.llm.quality import quality_rules

    return quality_rules(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), balance=("lang", "source")).drop("score")


def op4_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from walkprox.llm.ngram_join import ngram_join

    return ngram_join(table(spark, sf_dir, "documents"), width=5, threshold=0.8)


def op5_token_file(spark: SparkSession, sf_dir: str) -> DataFrame:
    from walkprox.llm.token_store import token_file

    return token_file(table(spark, sf_dir, "documents"), "byte_bpe_50k.json")


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from walkprox.llm.token_counts import count_tokens

    return count_tokens(table(spark, sf_dir, "documents"), "byte_bpe_50k.json", limit=512)


def op7_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from walkprox.llm.substring_dedup import remove_repeats

    return remove_repeats(table(spark, sf_dir, "documents"), length=100)


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from walkprox.llm.packing import pack_documents

    return pack_documents(table(spark, sf_dir, "documents"), "byte_bpe_50k.json", capacity=1024)


def op9_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    from walkprox.llm.html_text import extract_pages

    return extract_pages(table(spark, sf_dir, "pages"))


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from walkprox.llm.mixing import MixTarget, mix_sources

    mixed = mix_sources(table(spark, sf_dir, "documents"), MixTarget(repetition=2.0), block_tokens=1 << 18)
    return mixed.withColumn("weight", F.round("weight", 9))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (op1_embedding_forest, op2_secret_scan, op3_quality_rules, op4_ngram_join, op5_token_file, op6_token_counts, op7_substring_dedup, op8_packing, op9_html_text, op10_mixing)}

#: The other operators' results rest on tokenizers, 64-bit hashes or byte strings that SQL lacks; tests/llm holds them against brute force.
ORACLE_SQL: dict[str, str] = {
    "op10_mixing": r"""
WITH d AS (SELECT doc_id, coalesce(source, '') AS source, len(regexp_extract_all(coalesce(text, ''), '[^ \t-\r]+'))::BIGINT AS n_tokens FROM documents),
tot AS (SELECT source, sum(n_tokens)::BIGINT AS tokens FROM d GROUP BY 1),
a AS (SELECT max(tokens) AS most, CASE WHEN max(tokens) = min(tokens) THEN 1.0 ELSE greatest(0, ceil((1 - ln(2.0) / ln(max(tokens) / min(tokens))) * 1048576)) / 1048576.0 END AS a FROM tot WHERE tokens > 0),
b AS (SELECT source, tokens, pow(tokens, a) / sum(pow(tokens, a)) OVER () AS weight, greatest(tokens, floor(pow(tokens / most, a - 1.0) * tokens + 1e-6)::BIGINT) AS budget FROM tot, a WHERE tokens > 0 UNION ALL SELECT source, tokens, 0.0, 0 FROM tot WHERE tokens = 0),
n AS (SELECT greatest(1, ceil(sum(budget) / 262144)::BIGINT) AS blocks FROM b),
e AS (SELECT doc_id, d.source, n_tokens, tokens, budget, weight, unnest(range(0, CASE WHEN tokens = 0 THEN 1 ELSE (budget - 1) // tokens + 1 END)) AS epoch FROM d JOIN b ON d.source = b.source),
u AS (SELECT *, ('0x' || substr(md5('7:' || epoch || ':' || coalesce(doc_id::VARCHAR, 'null')), 1, 15))::BIGINT AS order_key FROM e),
s AS (SELECT *, epoch * tokens + coalesce(sum(n_tokens) OVER (PARTITION BY source, epoch ORDER BY order_key RANGE BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start FROM u)
SELECT doc_id, source, n_tokens, epoch::BIGINT AS epoch, least(blocks - 1, floor((CASE WHEN budget > 0 THEN start::DOUBLE / budget ELSE order_key / 1152921504606846976.0 END) * blocks)::BIGINT) AS block, order_key, round(weight, 9) AS weight FROM s, n WHERE start < budget OR epoch = 0"""
}
