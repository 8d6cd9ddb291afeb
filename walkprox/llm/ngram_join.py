"""Jaccard join of documents on word n-grams: MinHash banding, then exact verification.

Texts of equal n-gram sets are one class from the start, whatever their number; two
64-bit sums name a set. The classes' band hashes (their numbers chosen for a target
recall) are shuffled; members of a bucket are tied to its smallest, never to each
other, and the ties' components hold all candidates. Pairs that share a band are
verified on their full sets: a component of one block is one group, and of a larger
one each bucket is, split into pairs of blocks, where a pair counts in the first band
that it shares. Tasks return counts and spanning edges, not pairs.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from walkprox.llm.common import release, shuffle_partitions, stored
from walkprox.llm.components import UnionFind, connected_components
from walkprox.llm.pretokens import text_slices
from walkprox.llm.shingles import band_hashes, choose_bands, set_keys, shingle_sets


def _signatures(docs: DataFrame, id_col: str, text_col: str, width: int, bands: int, rows: int) -> DataFrame:
    """``key, t, s1, s2, n, bands``; the two sums name the set and are null for a text without a word, ``t`` is a hash of the text."""

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at, texts in text_slices(batch.column(1), 1 << 20):
                sets, sizes = shingle_sets(texts, width)
                full = np.flatnonzero(sizes)
                none = sizes == 0
                s1, s2 = np.zeros((2, len(texts)), np.uint64)
                flat, stops = np.zeros(0, np.uint64), np.zeros(len(texts) + 1, np.int32)
                if len(full):
                    s1[full], s2[full] = set_keys(sets, sizes[full])
                    flat = band_hashes(sets, sizes[full], bands, rows).ravel()
                    stops[1:] = np.cumsum(np.where(none, 0, bands))
                listed = pa.ListArray.from_arrays(pa.array(stops), pa.array(flat.view(np.int64)))
                own = [batch.column(i).slice(at, len(texts)) for i in (0, 2)]
                yield pa.RecordBatch.from_arrays([*own, pa.array(s1.view(np.int64), mask=none), pa.array(s2.view(np.int64), mask=none), pa.array(sizes), listed], names=["key", "t", "s1", "s2", "n", "bands"])
        release()

    slim = docs.select(F.col(id_col).cast("long").alias("key"), F.col(text_col).alias("text"), text_name(text_col).alias("t"))
    return slim.mapInArrow(sign, "key long, t long, s1 long, s2 long, n long, bands array<long>")


def text_name(text_col: str) -> Column:
    """A hash of the text, which with the key names a row."""
    return F.xxhash64(F.coalesce(F.col(text_col), F.lit("")))


def _sets(docs: DataFrame, wanted: DataFrame, id_col: str, text_col: str, width: int) -> DataFrame:
    """``s1, s2, shingles`` of the rows that stand for the wanted classes."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, texts in text_slices(batch.column(0), 1 << 20):
                sets, sizes = shingle_sets(texts, width)
                sizes = sizes[sizes > 0]
                if len(sizes):
                    stops = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)
                    yield pa.RecordBatch.from_arrays([*(pa.array(x.view(np.int64)) for x in set_keys(sets, sizes)), pa.ListArray.from_arrays(pa.array(stops), pa.array(sets.view(np.int64)))], names=["s1", "s2", "shingles"])
        release()

    slim = docs.select(F.col(id_col).cast("long").alias("key"), text_name(text_col).alias("t"), F.col(text_col).alias("text"))
    slim = slim.join(wanted.select(F.col("rep").alias("r"), F.col("rep_t").alias("rt")), F.expr("key <=> r AND t = rt"), "left_semi").select("text")
    return slim.mapInArrow(cut, "s1 long, s2 long, shingles array<long>")


def _verify_blocks(left: pd.DataFrame, right: pd.DataFrame, same: bool, threshold: float, band: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Rows ``i`` of left and ``j`` of right that share a band and reach the threshold; for one block, ``j < i``.

    From ``band`` 0 on, only pairs that share this band and none before it.
    """
    every = np.unique(np.concatenate([*right["shingles"]]))
    place = [np.searchsorted(every, s) for s in right["shingles"]]
    sizes = np.array([len(s) for s in right["shingles"]])
    starts, flat = np.cumsum(sizes) - sizes, np.concatenate(place)
    marks = np.zeros(len(every) + 1, np.int32)
    bands = np.stack(right["bands"].to_numpy())
    for i, (s, b) in enumerate(zip(left["shingles"], left["bands"], strict=True)):
        upto = i if same else len(right)
        equal = bands[:upto] == b
        shares = np.flatnonzero(equal.any(axis=1) if band < 0 else equal[:, band] & ~equal[:, :band].any(axis=1))
        n = len(s)
        shares = shares[(sizes[shares] >= threshold * n - 1e-9) & (threshold * sizes[shares] <= n + 1e-9)]
        if not len(shares):
            continue
        at = place[i] if same else np.minimum(np.searchsorted(every, s), len(every) - 1)
        if not same:
            at = at[every[at] == s]
        marks[at] = 1
        if len(shares) * 2 > upto:
            common = np.add.reduceat(marks[flat], starts)[shares]
        else:
            picked = np.concatenate([place[j] for j in shares])
            common = np.add.reduceat(marks[picked], np.cumsum(sizes[shares]) - sizes[shares])
        marks[at] = 0
        linked = shares[common >= threshold * (n + sizes[shares] - common) - 1e-9]
        if len(linked):
            yield np.full(len(linked), i), linked


def _judged(docs: DataFrame, id_col: str, text_col: str, width: int, threshold: float, recall: float, most_hashes: int, block_rows: int) -> tuple[DataFrame, DataFrame]:
    """The rows' signatures, and ``s1, s2, rep, rep_t, n_links, head, head_t`` of each class: the rows that stand for it and for its component."""
    bands, rows = choose_bands(threshold, recall, most_hashes)
    signed = stored(_signatures(docs, id_col, text_col, width, bands, rows), "ngram-signatures")
    # a row with a key stands for its class before one without
    place = F.struct(F.col("key").isNull().alias("none"), "key", "t")
    classes = signed.where(F.col("s1").isNotNull()).groupBy("s1", "s2").agg(F.min(place).alias("rep"), F.count("*").alias("copies"), F.first("bands").alias("bands"))
    # numbered as written, so the numbers hold for all who read them
    classes = stored(classes.select(F.monotonically_increasing_id().alias("cls"), "s1", "s2", F.col("rep.key").alias("rep"), F.col("rep.t").alias("rep_t"), "copies", "bands"), "ngram-classes")
    buckets = classes.select("cls", F.posexplode("bands").alias("band", "h"))
    least = buckets.groupBy("band", "h").agg(F.min("cls").alias("b"), F.count("*").alias("m")).where("m > 1")
    ties = buckets.join(least, ["band", "h"]).select(F.col("cls").alias("a"), "b").where("a != b").distinct()
    candidates = stored(connected_components(ties).withColumnRenamed("node", "cls"), "ngram-candidates")
    large = stored(candidates.groupBy("component").agg(F.count("*").alias("size")).where(F.col("size") > block_rows), "ngram-large")
    bins = 4 * shuffle_partitions(docs.sparkSession)
    # a component of one block shares a bin with others
    small = candidates.join(large, "component", "left_anti").select("cls", "component", F.pmod(F.xxhash64("component"), F.lit(bins)).alias("g"), *[F.lit(-1).alias(c) for c in ("band", "i", "j", "block")])
    dealt = small
    if large.limit(1).count():
        own = candidates.join(large, "component").join(classes.select("cls", "bands"), "cls").select("cls", "component", F.posexplode("bands").alias("band", "h"))
        size = own.groupBy("band", "h").agg(F.count("*").alias("m")).where("m > 1")
        own = own.join(size, ["band", "h"]).withColumn("blocks", F.ceil(F.col("m") / block_rows).cast("int")).withColumn("block", F.pmod(F.xxhash64("cls"), F.col("blocks")).cast("int"))
        own = own.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
        dealt = small.unionByName(own.select("cls", "component", F.col("h").alias("g"), "band", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "block"))
    sets = _sets(docs, candidates.join(classes, "cls"), id_col, text_col, width)
    bodies = sets.join(classes.select("s1", "s2", "cls", "copies", "bands"), ["s1", "s2"]).select("cls", "copies", "bands", "shingles")

    def verify(pdf: pd.DataFrame) -> pd.DataFrame:
        # a repeated row brings its class's set again
        pdf = pdf.drop_duplicates(["cls", "component"]).sort_values(["component", "block", "cls"], ignore_index=True)
        links, roots = np.zeros(len(pdf), np.int64), np.arange(len(pdf))
        copies, band = pdf["copies"].to_numpy(), int(pdf["band"].iat[0])
        for _, own in pdf.groupby("component" if band < 0 else "band", sort=False):
            same = own["i"].iat[0] == own["j"].iat[0]
            left, right = (own, own) if same else (own[own["block"] == own["i"]], own[own["block"] == own["j"]])
            if not len(left) or not len(right):
                continue
            union = UnionFind(len(left) + (0 if same else len(right)))
            shift = 0 if same else len(left)
            l_at, r_at = left.index.to_numpy(), right.index.to_numpy()
            for i, j in _verify_blocks(left.reset_index(drop=True), right.reset_index(drop=True), same, threshold, band):
                links[l_at[i[0]]] += copies[r_at[j]].sum()
                links[r_at[j]] += copies[l_at[i[0]]]
                for k in j.tolist():
                    union.union(int(i[0]), k + shift)
            at = l_at if same else np.concatenate([l_at, r_at])
            roots[at] = at[[union.find(x) for x in range(len(at))]]
        out = pd.DataFrame({"cls": pdf["cls"], "links": links, "root": pdf["cls"].to_numpy()[roots]})
        return out[(out["links"] > 0) | (out["root"] != out["cls"])]

    grouped = dealt.join(bodies, "cls").groupBy("g", "band", "i", "j")
    found = stored(grouped.applyInPandas(verify, "cls long, links long, root long"), "ngram-links")
    links = found.groupBy("cls").agg(F.sum("links").alias("links"))
    tied = stored(connected_components(found.select(F.col("cls").alias("a"), F.col("root").alias("b"))).withColumnRenamed("node", "cls"), "ngram-components")
    facts = classes.select("cls", "s1", "s2", "rep", "rep_t", "copies").join(links, "cls", "left").join(tied, "cls", "left")
    heads = facts.where(F.col("component").isNotNull()).groupBy("component").agg(F.min(F.struct(F.col("rep").isNull().alias("none"), "rep", "rep_t")).alias("head"))
    facts = facts.join(heads, "component", "left")
    alone = F.col("head").isNull()
    return signed, facts.select(
        "s1", "s2", "rep", "rep_t", (F.col("copies") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"),
        F.when(alone, F.col("rep")).otherwise(F.col("head.rep")).alias("head"), F.when(alone, F.col("rep_t")).otherwise(F.col("head.rep_t")).alias("head_t"),
    )


def ngram_join(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", width: int = 5, threshold: float = 0.8, recall: float = 0.999995, most_hashes: int = 128, block_rows: int = 4096) -> DataFrame:
    """One row per document: key, ``class_id``, ``n_links``, ``component_id``, ``kept``.

    Documents link when their sets of ``width``-word shingles have a Jaccard similarity of
    ``threshold`` or more; a text of fewer words is one shingle. ``class_id`` is the
    smallest key with the same set, ``n_links`` the number of other documents linked,
    ``component_id`` the smallest key reachable by links. A null, empty or blank text
    links with nothing and stays by itself. Keys are integers; a row with a null key
    links like others and stands for its class only where no row with a key does.
    Repeated rows are copies of each other, and rows of one key with different texts are judged each.
    An empty table gives none.
    """
    signed, facts = _judged(docs, id_col, text_col, width, threshold, recall, most_hashes, block_rows)
    out = signed.select("key", "s1", "s2").join(facts, ["s1", "s2"], "left")
    nothing = F.col("s1").isNull()
    return out.select(
        F.col("key").alias(id_col),
        F.when(nothing, F.col("key")).otherwise(F.col("rep")).alias("class_id"),
        F.when(nothing, F.lit(0)).otherwise(F.col("n_links")).cast("long").alias("n_links"),
        F.when(nothing, F.col("key")).otherwise(F.col("head")).alias("component_id"),
        F.when(nothing, F.lit(True)).otherwise(F.expr("key <=> head")).alias("kept"),
    )


def drop_near_copies(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", width: int = 5, threshold: float = 0.8, recall: float = 0.999995, most_hashes: int = 128, block_rows: int = 4096) -> DataFrame:
    """One document of each group that ``ngram_join`` links, judged row by row, whatever the keys.

    Of a group the row of the smallest key stays; of rows with one key, or of such without, the one with the
    smallest hash of its text. Of fully repeated rows one stays. Texts without a word all stay.
    """
    signed, facts = _judged(docs, id_col, text_col, width, threshold, recall, most_hashes, block_rows)
    rows = signed.where(F.col("s1").isNotNull()).join(facts.select("s1", "s2", "head", "head_t"), ["s1", "s2"])
    gone = rows.where(~F.expr("key <=> head AND t = head_t")).select(F.col("key").alias("_gone"), F.col("t").alias("_gone_t")).distinct()
    names = {f"_in_{i}": c for i, c in enumerate(docs.columns)}
    inside = docs.select(*[F.col(c).alias(k) for k, c in names.items()], F.col(id_col).cast("long").alias("_key"), text_name(text_col).alias("_t"))
    left = inside.join(gone, F.expr("_key <=> _gone AND _t = _gone_t"), "left_anti")
    if signed.where(F.col("s1").isNotNull()).groupBy("key", "t").count().where("count > 1").limit(1).count():
        twice = signed.where(F.col("s1").isNotNull()).groupBy("key", "t").count().where("count > 1").select(F.col("key").alias("_two"), F.col("t").alias("_two_t"))
        again = F.expr("_key <=> _two AND _t = _two_t")
        left = left.join(twice, again, "left_anti").unionByName(left.join(twice, again, "left_semi").dropDuplicates(["_key", "_t"]))
    return left.select(*[F.col(k).alias(c) for k, c in names.items()])
