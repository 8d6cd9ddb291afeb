"""The corpus pipeline: quality rules, near-copy removal, secret redaction, source mixing, packing.

Each stage takes ``(spark, docs, sf_dir)`` and returns a DataFrame; all but the last
return the columns of ``documents``. ``run`` writes each stage's rows to the shared
folder and reads them again for the next.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from walkprox.llm.common import stored, table
from walkprox.llm.mixing import MixTarget, repeat_rows
from walkprox.llm.ngram_join import drop_near_copies
from walkprox.llm.packing import pack_documents
from walkprox.llm.quality import quality_rules
from walkprox.llm.secrets import redact_secrets


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the base rules and the log-likelihood ratio, balanced by language and source; the others go."""
    names = {f"_in_{i}": c for i, c in enumerate(docs.columns)}
    own = docs.select("doc_id", "text", "lang", "source", *[F.col(c).alias(k) for k, c in names.items()])
    judged = quality_rules(own, table(spark, sf_dir, "labels"), balance=("lang", "source"), carry=tuple(names))
    return judged.where("kept").select(*[F.col(k).alias(c) for k, c in names.items()])


def near_copy_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies."""
    return drop_near_copies(docs, width=5, threshold=0.8)


def secret_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with secrets replaced by a mark."""
    return redact_secrets(docs)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document at least once; those of small sources up to twice on average."""
    return repeat_rows(docs, MixTarget(repetition=2.0))


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents' tokens in sequences of 1024."""
    return pack_documents(docs, "byte_bpe_50k.json", capacity=1024)


STAGES = [("quality_rules", quality_stage), ("ngram_join", near_copy_stage), ("secret_scan", secret_stage), ("mixing", mixing_stage), ("packing", packing_stage)]

#: The stages' hashes and tokenizers have no SQL form; tests/llm compares the pipeline with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = stored(docs, f"pipeline-{name}")
    return docs
