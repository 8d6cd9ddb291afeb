"""Token counts by a map-side two-tier lookup.

Tier one is a compact table of frequent pre-tokens and their
numbers of ids, broadcast to all executors; tier two is the cache of each Python
worker, which encodes a missed pre-token once with the tokenizers library. No
pre-token is ever shuffled: the one pass over the documents is a narrow map.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from walkprox.llm.pretokens import Pretokens, WordTable, encoder, text_slices, vocabulary_path


def frequent_pretokens(docs: DataFrame, vocabulary: str, *, text_col: str = "text", id_col: str = "doc_id", sample_rows: int = 2_000, entries: int = 50_000) -> tuple[list[str], np.ndarray]:
    """Frequent pre-tokens and their numbers of ids, at most ``entries`` of them.

    It is only an accelerator: counts are exact whatever it holds. So it is fitted
    on a bounded sample (about ``sample_rows`` documents drawn by a hash of the key),
    of which each task hands on its most frequent pre-tokens only.
    """
    path = vocabulary_path(vocabulary)
    rows = max(1, docs.count())
    drawn = docs.where(F.pmod(F.xxhash64(id_col, F.lit("frequent")), F.lit(1 << 20)) < F.lit(max(1, int((1 << 20) * min(1.0, sample_rows / rows)))))

    def top(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, seen, size = encoder(path), Counter(), {}
        for batch in batches:
            for _, texts in text_slices(batch.column(0)):
                for _, parts in enc._pieces(texts):
                    if parts is None:
                        continue
                    tokens, _ = enc.split(parts)
                    short = np.flatnonzero(tokens.short)
                    place, first, often = np.unique(enc._words(tokens)[short], return_index=True, return_counts=True)
                    for text, k, n in zip(tokens.text(short[first]), enc.lengths[place].tolist(), often.tolist(), strict=True):
                        seen[text] += n
                        size[text] = k
        best = seen.most_common(entries)
        yield pa.RecordBatch.from_arrays([pa.array([t for t, _ in best], pa.string()), pa.array([n for _, n in best], pa.int64()), pa.array([size[t] for t, _ in best], pa.int64())], names=["t", "n", "k"])

    best = drawn.select(text_col).mapInArrow(top, "t string, n long, k long").groupBy("t").agg(F.sum("n").alias("n"), F.first("k").alias("k")).orderBy(F.desc("n"), "t").limit(entries).toArrow()
    return best["t"].to_pylist(), best["k"].to_numpy().astype(np.int32)


def lookup(texts: list[str], sizes: np.ndarray) -> tuple[WordTable, np.ndarray]:
    """A table of the texts and the size of each; of two texts with one hash the first is held."""
    joined = "".join(texts)
    ends = np.cumsum(np.fromiter(map(len, texts), np.int64, len(texts)))
    tokens = Pretokens(joined, np.frombuffer(joined.encode("utf-32-le"), np.uint32), np.concatenate([[0], ends[:-1]]).astype(np.int64), ends)
    at = np.sort(np.unique(tokens.hashes, return_index=True)[1])
    table = WordTable(10)
    table.add(tokens.hashes[at], *tokens.words(at), np.diff(ends, prepend=0)[at])
    return table, sizes[at]


def count_tokens(docs: DataFrame, vocabulary: str = "byte_bpe_50k.json", *, id_col: str = "doc_id", text_col: str = "text", limit: int = 512, two_tier: bool = True) -> DataFrame:
    """One row per document: its key, ``n_bytes`` (UTF-8), ``n_tokens`` and ``over_limit`` (more than ``limit``).

    Ids are those of ``encode(text, add_special_tokens=False)``. A null text counts
    as empty; repeated rows and null keys are kept, each with a row of its own; an
    empty table gives an empty result; other columns are ignored.
    """
    path = vocabulary_path(vocabulary)
    spark = docs.sparkSession
    tier = spark.sparkContext.broadcast(frequent_pretokens(docs, vocabulary, text_col=text_col, id_col=id_col)) if two_tier else None
    held: dict[str, tuple[WordTable, np.ndarray]] = {}

    def known() -> tuple[WordTable, np.ndarray] | None:
        if tier is not None and tier.value[0] and "t" not in held:
            held["t"] = lookup(*tier.value)
        return held.get("t")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path)
        for batch in batches:
            n = np.zeros(batch.num_rows, np.int64)
            for at, texts in text_slices(batch.column(1)):
                n[at : at + len(texts)] = enc.counts(texts, known())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(n)], names=["key", "n_bytes", "n_tokens"])

    slim = docs.select(F.col(id_col).alias("key"), F.col(text_col).alias("text"), F.coalesce(F.octet_length(text_col), F.lit(0)).cast("long").alias("n_bytes"))
    kind = slim.schema["key"].dataType.simpleString()
    return slim.mapInArrow(count, f"key {kind}, n_bytes long, n_tokens long").select(F.col("key").alias(id_col), "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))
