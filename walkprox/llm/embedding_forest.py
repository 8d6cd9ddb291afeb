"""Near copies among embeddings by a forest of random-projection trees.

A tree splits along random directions, fitted on a bounded sample, where the fewest
comparisons remain and nearly none of the sample's own links part; a vector near a
split goes to both sides (spill), to as many leaves as it takes. A dense cell that
no direction splits that way stays whole. All vectors are then sent to their leaves,
compared within leaves in double precision, and the links of all trees are united. A
pair counts in the first leaf that it shares, so leaf tasks return counts and
spanning edges, never pairs. Equal vectors are one from the start; a leaf too large
for one task is compared block against block.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from walkprox.llm.common import stored
from walkprox.llm.components import connected_components


class Forest:
    """Directions and cells of all trees. A cell is cut where the fewest comparisons remain, and only where few of the
    sample's own links part; a dense cell that every direction would tear stays whole, whatever its size."""

    #: Where a cell may be cut: shares of its sample on the left.
    CUTS = np.arange(0.1, 0.91, 0.1)
    #: Most part of a cell's sampled links that a cut may tear, and most part of its comparisons that may remain.
    MOST_TORN, MOST_LEFT = 0.02, 0.9

    def __init__(self, sample: np.ndarray, rows: int, *, trees: int, leaf_rows: int, spill: float, seed: int, threshold: float):
        rng = np.random.default_rng(seed)
        dim = sample.shape[1]
        by_rows = max(0, int(np.ceil(np.log2(max(1, rows) / leaf_rows))))
        self.depth, self.spill, self.trees = 2 * by_rows, spill, trees
        self.directions = rng.standard_normal((trees, max(1, self.depth), dim))
        self.directions /= np.linalg.norm(self.directions, axis=2, keepdims=True)
        self.links = sample_links(sample, threshold, rng) if self.depth else np.zeros((2, 0), np.int64)
        least = max(16, int(leaf_rows * len(sample) / max(1, rows)))
        #: Per node: level of its direction (the depth for a leaf), threshold, left child (the right one follows), leaf number.
        self.level, self.cut, self.child, self.leaf = [], [], [], []
        self.roots, leaves = [], 0
        for t in range(trees):
            projected = self.directions[t, : self.depth] @ sample.T
            self.roots.append(self._node())
            open_cells = [(self.roots[-1], 0, np.arange(len(sample)), self.links)]
            while open_cells:
                at, level, own, pairs = open_cells.pop(0)
                best = None
                while len(own) > least and level < self.depth and (best := self._best(projected[level], own, pairs)) is None:
                    level += 1
                if best is None:
                    self.leaf[at], leaves = leaves, leaves + 1
                    continue
                self.level[at], self.cut[at], self.child[at] = level, best, self._node()
                self._node()
                right, ends = projected[level, own] > best, projected[level][pairs]
                for side in (0, 1):
                    inside = (ends > best - spill).all(axis=0) if side else (ends <= best + spill).all(axis=0)
                    open_cells.append((self.child[at] + side, level + 1, own[right == bool(side)], pairs[:, inside]))
        self.level, self.cut, self.child, self.leaf = np.array(self.level), np.array(self.cut), np.array(self.child), np.array(self.leaf, np.int32)

    def _node(self) -> int:
        for column, value in ((self.level, self.depth), (self.cut, 0.0), (self.child, -1), (self.leaf, -1)):
            column.append(value)
        return len(self.level) - 1

    def _best(self, projected: np.ndarray, own: np.ndarray, pairs: np.ndarray) -> float | None:
        values = np.sort(projected[own])
        cuts = np.unique(np.quantile(values, self.CUTS))
        ends = np.sort(projected[pairs], axis=0)
        torn = np.array([np.count_nonzero((ends[0] < c - self.spill) & (ends[1] > c + self.spill)) for c in cuts])
        left = np.searchsorted(values, cuts + self.spill, "right") / len(values)
        right = 1 - np.searchsorted(values, cuts - self.spill) / len(values)
        cost = np.where(torn <= 1 + self.MOST_TORN * pairs.shape[1], left**2 + right**2, np.inf)
        return float(cuts[cost.argmin()]) if cost.min() <= self.MOST_LEFT else None

    def leaves(self, x: np.ndarray, t: int) -> tuple[np.ndarray, np.ndarray]:
        """Row and leaf of every place that the rows of x have in tree t; leaves are numbered through all trees."""
        row, at = np.arange(len(x)), np.full(len(x), self.roots[t], np.int64)
        for level in range(self.depth):
            here = np.flatnonzero(self.level[at] == level)
            if not len(here):
                continue
            gap = (x @ self.directions[t, level])[row[here]] - self.cut[at[here]]
            both, first = np.abs(gap) <= self.spill, self.child[at[here]]
            at[here] = first + (gap > 0)
            row, at = np.concatenate([row, row[here][both]]), np.concatenate([at, first[both] + (gap[both] <= 0)])
        return row, self.leaf[at]


def sample_links(sample: np.ndarray, threshold: float, rng: np.random.Generator, most: int = 8, step: int = 256) -> np.ndarray:
    """Pairs of sampled rows that link, at most so many of each row: what a cut is judged by."""
    narrow, out = sample.astype(np.float32), [np.zeros((2, 0), np.int64)]
    for a in range(0, len(sample), step):
        for i, near in enumerate(narrow[a : a + step] @ narrow.T >= threshold, a):
            near[i] = False
            if len(j := np.flatnonzero(near)):
                j = rng.choice(j, most, replace=False) if len(j) > most else j
                out.append(np.stack([np.full(len(j), i), j]))
    return np.concatenate(out, axis=1)


def normalised(vectors: list) -> tuple[np.ndarray, np.ndarray]:
    """Unit vectors of one length in double precision, and which are finite and not zero."""
    out, good = np.zeros((len(vectors), len(vectors[0]))), np.ones(len(vectors), bool)
    for i, v in enumerate(vectors):
        if None in v:
            good[i] = False
        else:
            out[i] = v
    with np.errstate(all="ignore"):
        good &= np.isfinite(out).all(axis=1)
        out[~good] = 0
        scale = np.abs(out).max(axis=1, initial=0)
        good &= scale > 0
        out /= np.where(scale > 0, scale, 1)[:, None]
        out /= np.maximum(np.linalg.norm(out, axis=1), 1e-300)[:, None]
    return out, good


def unit_bytes(vectors: list) -> list[bytes | None]:
    """Each vector's unit vector as bytes; None for a null, empty or zero one and one that holds null or is not finite."""
    out: list[bytes | None] = [None] * len(vectors)
    by_length: dict[int, list[int]] = {}
    for i, v in enumerate(vectors):
        if v is not None and len(v):
            by_length.setdefault(len(v), []).append(i)
    for rows in by_length.values():
        x, good = normalised([vectors[i] for i in rows])
        for i, u, g in zip(rows, x, good, strict=True):
            if g:
                out[i] = u.tobytes()
    return out


#: So many lengths of vectors, the most common ones, have a forest; vectors of another length are compared block against block.
MOST_FORESTS = 8


def _unseen(left: np.ndarray, right: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Rows against rows, in rectangles, without those of which all pairs share an earlier leaf; left, right: rows by earlier leaves."""
    todo = [(np.arange(len(left)), np.arange(len(right)))]
    while todo:
        p, q = todo.pop()
        if not len(p) or not len(q):
            continue
        both = left[p].sum(axis=0, dtype=np.int64) * right[q].sum(axis=0, dtype=np.int64)
        if both.max(initial=0) * 4 < len(p) * len(q):
            yield p, q
            continue
        k = both.argmax()
        mine, other = left[p, k], right[q, k]
        todo += [(p[~mine], q), (p[mine], q[~other])]


def _linked(x: np.ndarray, y: np.ndarray, lx: np.ndarray, ly: np.ndarray, threshold: float, step: int = 512) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs at the threshold that share no earlier leaf; lx, ly: whether each row is in each of these leaves."""
    pad = -lx.shape[1] % 64
    bx, by = (np.packbits(np.pad(k, ((0, 0), (0, pad))), axis=1).view(np.uint64) for k in (lx, ly))
    for p, q in _unseen(lx, ly):
        for a in range(0, len(p), step):
            i, j = np.nonzero(x[p[a : a + step]] @ y[q].T >= threshold)
            i, j = p[i + a], q[j]
            new = np.ones(len(i), bool)
            for s in range(0, len(i), 1 << 18):
                for w in range(bx.shape[1]):
                    new[s : s + (1 << 18)] &= (bx[i[s : s + (1 << 18)], w] & by[j[s : s + (1 << 18)], w]) == 0
            yield i[new], j[new]


def _merged(parent: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """The flat forest of parents after the edges i, j: the larger root hangs below the smaller one until no edge joins two trees."""
    while True:
        apart = parent[i] != parent[j]
        i, j = i[apart], j[apart]
        if not len(i):
            return parent
        np.minimum.at(parent, np.maximum(parent[i], parent[j]), np.minimum(parent[i], parent[j]))
        while (parent[parent] != parent).any():
            parent = parent[parent]


def _membership(lists: list[bytes], before: int) -> np.ndarray:
    """Rows by those leaves of a smaller number that at least two of them have."""
    sizes = np.array([len(b) // 4 for b in lists])
    flat, row = np.frombuffer(b"".join(lists), np.int32), np.repeat(np.arange(len(lists)), sizes)
    flat, row = flat[flat < before], row[flat < before]
    kinds, at, often = np.unique(flat, return_inverse=True, return_counts=True)
    place = np.cumsum(often > 1) - 1
    out = np.zeros((len(lists), int((often > 1).sum())), bool)
    held = often[at] > 1
    out[row[held], place[at[held]]] = True
    return out


def near_vectors(vectors: DataFrame, *, id_col: str = "vec_id", vector_col: str = "embedding", threshold: float = 0.9, trees: int = 10, leaf_rows: int = 512, spill: float = 0.02, sample_rows: int = 20_000, block_rows: int = 4096, seed: int = 11) -> DataFrame:
    """One row per vector: key, ``n_links``, ``component_id``, ``kept``.

    Vectors link when their cosine, in double precision, is at least ``threshold``; found
    are those that share a leaf in one of the trees. The trees' thresholds are fitted on
    a hash sample of about ``sample_rows`` vectors; every vector is indexed, with all
    the leaves that it reaches. Vectors of different lengths never link; each of the most common lengths
    has trees of its own, and vectors of any other length meet all those of their length. A vector that is null, empty, zero or
    holds null or non-finite components links with nothing. Repeated rows and equal
    vectors link with each other; a null key gets a row, counts as a link of others, and never names a
    component that has another key. An empty table gives none.
    """
    spark = vectors.sparkSession
    raw = vectors.select(F.col(id_col).cast("long").alias("key"), F.col(vector_col).alias("v"))

    def unit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(unit_bytes(batch.column(1).to_pylist()), pa.binary())], names=["key", "x"])

    units = raw.mapInArrow(unit, "key long, x binary").withColumn("cls", F.when(F.col("x").isNotNull(), F.xxhash64("x")))
    units = stored(units, "forest-units")
    classes = stored(units.where(F.col("x").isNotNull()).groupBy("cls").agg(F.min("key").alias("rep"), F.count("*").alias("copies"), F.first("x").alias("x")), "forest-classes")
    lengths = classes.groupBy((F.octet_length("x") / 8).cast("int").alias("dim")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "dim").limit(MOST_FORESTS).collect()
    forests, leaves = {}, 0
    for dim, rows in lengths:
        drawn = F.pmod(F.xxhash64("cls", F.lit(seed)), F.lit(1 << 20)) < F.lit(max(1, int((1 << 20) * min(1.0, sample_rows / rows))))
        own = classes.where(drawn & (F.octet_length("x") == 8 * dim)).orderBy("cls").select("x").toArrow()["x"].to_pylist()
        sample = np.stack([np.frombuffer(b, "<f8") for b in own]) if own else np.zeros((0, dim))
        forest = Forest(sample, rows, trees=trees, leaf_rows=leaf_rows, spill=spill, seed=seed, threshold=threshold)
        forests[dim] = (forest, leaves)
        leaves += int(forest.leaf.max(initial=0)) + 1
    held = spark.sparkContext.broadcast(forests)

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            vectors = batch.column(2).to_pylist()
            size = np.array([len(v) // 8 for v in vectors], np.int64)
            for dim in np.unique(size).tolist():
                at = np.flatnonzero(size == dim)
                if dim in held.value:
                    f, base = held.value[dim]
                    x = np.frombuffer(b"".join([vectors[i] for i in at]), "<f8").reshape(len(at), dim)
                    found = [f.leaves(x, t) for t in range(f.trees)]
                    row, leaf = (np.concatenate(k) for k in zip(*found, strict=True))
                    leaf = leaf + base
                else:
                    # one leaf a length, below all others
                    row, leaf = np.arange(len(at)), np.full(len(at), -dim)
                order = np.lexsort((leaf, row))
                leaf, stops = np.ascontiguousarray(leaf[order], np.int32), np.searchsorted(row[order], np.arange(len(at) + 1))
                blobs = [leaf[a:b].tobytes() for a, b in zip(stops, stops[1:], strict=False)]
                own = batch.take(pa.array(at))
                yield pa.RecordBatch.from_arrays([own.column(0), own.column(1), own.column(2), pa.array(blobs, pa.binary()), pa.ListArray.from_arrays(pa.array(stops.astype(np.int32)), pa.array(leaf))], names=["cls", "copies", "x", "lists", "leaves"])

    placed = stored(classes.select("cls", "copies", "x").mapInArrow(place, "cls long, copies long, x binary, lists binary, leaves array<int>"), "forest-places")
    slots = placed.select("cls", "copies", "x", "lists", F.explode("leaves").alias("leaf"))
    sizes = slots.groupBy("leaf").agg(F.count("*").alias("size")).where("size > 1")
    dealt = slots.join(sizes, "leaf").withColumn("blocks", F.ceil(F.col("size") / block_rows).cast("int")).withColumn("block", F.pmod(F.xxhash64("cls", F.lit("block")), F.col("blocks")).cast("int"))
    dealt = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    dealt = dealt.select("leaf", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "block", "cls", "copies", "x", "lists")

    def compare(pdf: pd.DataFrame) -> pd.DataFrame:
        leaf, first, second = int(pdf["leaf"].iat[0]), int(pdf["i"].iat[0]), int(pdf["j"].iat[0])
        pdf = pdf.sort_values("cls", ignore_index=True)
        x = np.frombuffer(b"".join(pdf["x"]), "<f8").reshape(len(pdf), -1)
        seen = _membership(pdf["lists"].tolist(), leaf)
        copies, block = pdf["copies"].to_numpy(), pdf["block"].to_numpy()
        left, right = np.flatnonzero(block == first), np.flatnonzero(block == second)
        links, roots = np.zeros(len(pdf), np.int64), np.arange(len(pdf))
        for i, j in _linked(x[left], x[right], seen[left], seen[right], threshold):
            i, j = left[i], right[j]
            if first == second:
                up = j < i
                i, j = i[up], j[up]
            np.add.at(links, i, copies[j])
            np.add.at(links, j, copies[i])
            roots = _merged(roots, i, j)
        out = pd.DataFrame({"cls": pdf["cls"], "links": links, "root": pdf["cls"].to_numpy()[roots]})
        return out[links > 0]

    found = stored(dealt.groupBy("leaf", "i", "j").applyInPandas(compare, "cls long, links long, root long"), "forest-links")
    links = found.groupBy("cls").agg(F.sum("links").alias("links"))
    tied = connected_components(found.select(F.col("cls").alias("a"), F.col("root").alias("b"))).withColumnRenamed("node", "cls")
    facts = classes.select("cls", "rep", "copies").join(links, "cls", "left").join(tied, "cls", "left").withColumn("component", F.coalesce("component", "cls"))
    heads = facts.groupBy("component").agg(F.min("rep").alias("head"))
    facts = facts.join(heads, "component").select("cls", (F.col("copies") - 1 + F.coalesce("links", F.lit(0))).alias("links"), "head")
    out = units.select("key", "cls").join(facts, "cls", "left")
    alone = F.col("cls").isNull()
    return out.select(
        F.col("key").alias(id_col),
        F.when(alone, F.lit(0)).otherwise(F.col("links")).cast("long").alias("n_links"),
        F.when(alone, F.col("key")).otherwise(F.col("head")).alias("component_id"),
        F.when(alone, F.lit(True)).otherwise(F.expr("key <=> head")).alias("kept"),
    )
