"""What proximities are used for: top-k queries, communities, link prediction, labels, neighbour graphs."""

from __future__ import annotations

import heapq
import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from walkprox.functions.rng import u01
from walkprox.operators.graph import Graph, degrees
from walkprox.plans.iterate import kept


def ranked(scores: DataFrame, digits: int = 9) -> DataFrame:
    """Scores with ``rank`` per query: by value rounded, then by id."""
    w = Window.partitionBy("query_id").orderBy(F.desc(F.round("r", digits)), "id")
    return scores.withColumn("rank", F.row_number().over(w).cast("long"))


def top_k(scores: DataFrame, k: int) -> DataFrame:
    return ranked(scores).where(F.col("rank") <= k)


def top_k_query(scores: DataFrame, k: int = 20) -> DataFrame:
    """The k best nodes of each query, itself left out."""
    return top_k(scores.where("id != query_id"), k)


def non_neighbours(g: Graph, scores: DataFrame) -> DataFrame:
    known = g.edges.select(F.col("src").alias("query_id"), F.col("dst").alias("id"))
    return scores.where("id != query_id").join(known, ["query_id", "id"], "left_anti")


def predict_links(g: Graph, scores: DataFrame, k: int = 10) -> DataFrame:
    return top_k(non_neighbours(g, scores), k)


def sample_queries(g: Graph, most: int, seed: int = 1) -> DataFrame:
    """Up to ``most`` nodes drawn by a hash: the stated queries of an experiment."""
    return g.nodes.orderBy(u01(seed, F.col("id")), "id").limit(most)


def time_split(rows: DataFrame, ts: str, cut: str) -> tuple[DataFrame, DataFrame]:
    at = F.lit(cut).cast("timestamp")
    return rows.where(F.col(ts) < at), rows.where(F.col(ts) >= at)


def _prefix_edges(g: Graph, order: DataFrame) -> DataFrame:
    """Weight that enters each query's prefix at each rank: an edge enters with the later of its ends. Only edges between nodes of a prefix move."""
    some = order.select("id").distinct()
    both = g.edges.where("src < dst").select("src", "dst", "w").join(some.withColumnRenamed("id", "src"), "src", "left_semi").join(some.withColumnRenamed("id", "dst"), "dst", "left_semi")
    a = order.select("query_id", F.col("id").alias("src"), F.col("rank").alias("ra"))
    b = order.select("query_id", F.col("id").alias("dst"), F.col("rank").alias("rb"))
    return both.join(a, "src").join(b, ["query_id", "dst"]).groupBy("query_id", F.greatest("ra", "rb").alias("rank")).agg(F.sum("w").alias("enter"))


def _reached(pdf: pd.DataFrame) -> pd.DataFrame:
    """Of one query's set, given by edges inside, the nodes joined to the query."""
    query, near = pdf["query_id"].iloc[0], {}
    for a, b in zip(pdf["src"], pdf["dst"]):
        near.setdefault(a, []).append(b)
        near.setdefault(b, []).append(a)
    seen, front = {query}, [query]
    while front:
        front = [v for u in front for v in near.get(u, ()) if not (v in seen or seen.add(v))]
    return pd.DataFrame({"query_id": [query] * len(seen), "id": list(seen)})


def joined_to_query(g: Graph, found: DataFrame) -> DataFrame:
    """The found sets without nodes that no path inside the set joins to their query. Sets are of bounded size; the query is always in."""
    own = found.select("query_id", "id")
    inner = g.edges.select("src", "dst").join(own.withColumnRenamed("id", "src"), "src").join(own.withColumnRenamed("id", "dst"), ["query_id", "dst"]).select("query_id", "src", "dst")
    queries = own.select("query_id").distinct()
    kind = g.nodes.schema["id"].dataType.simpleString()
    every = inner.unionByName(queries.select("query_id", F.col("query_id").alias("src"), F.col("query_id").alias("dst")))
    return found.join(every.groupBy("query_id").applyInPandas(_reached, f"query_id {kind}, id {kind}"), ["query_id", "id"], "left_semi")


def community_sweep(g: Graph, scores: DataFrame, max_size: int | None = None) -> DataFrame:
    """``query_id, id, rank, conductance``: per query, the prefix of nodes by mass over degree with the least cut. The graph is undirected."""
    deg = degrees(g).select("id", F.col("w_out").alias("d"))
    total = float(deg.agg(F.coalesce(F.sum("d"), F.lit(0.0))).first()[0])
    order = ranked(scores.where("r > 0").join(deg.where("d > 0"), "id").withColumn("r", F.col("r") / F.col("d")))
    order = order.where(F.col("rank") <= max_size) if max_size else order
    w = Window.partitionBy("query_id").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
    run = order.join(_prefix_edges(g, order), ["query_id", "rank"], "left").withColumn("vol", F.sum("d").over(w)).withColumn("inside", F.sum(F.coalesce("enter", F.lit(0.0))).over(w))
    room = F.least(F.col("vol"), F.lit(total) - F.col("vol"))
    run = run.withColumn("conductance", F.when(room > 0, (F.col("vol") - 2 * F.col("inside")) / room))
    best = run.where(F.col("conductance").isNotNull()).groupBy("query_id").agg(F.min(F.struct(F.round("conductance", 9).alias("c"), F.col("rank").alias("k"))).alias("b"))
    return order.join(best, "query_id").where(F.col("rank") <= F.col("b")["k"]).select("query_id", "id", "rank", F.col("b")["c"].alias("conductance"))


def community_query_biased(g: Graph, scores: DataFrame, floor: float = 1e-6, max_size: int | None = None, connected: bool = True) -> DataFrame:
    """``query_id, id, rank, density``: the prefix of nodes by mass with the most edge weight per cost, a node costing the inverse of its mass.

    ``connected`` leaves what the prefix's own edges join to the query.
    """
    order = ranked(scores)
    order = order.where(F.col("rank") <= max_size) if max_size else order
    w = Window.partitionBy("query_id").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
    run = order.join(_prefix_edges(g, order), ["query_id", "rank"], "left")
    run = run.withColumn("density", F.sum(F.coalesce("enter", F.lit(0.0))).over(w) / F.sum(1 / F.greatest(F.col("r"), F.lit(floor))).over(w))
    best = run.groupBy("query_id").agg(F.min(F.struct((-F.round("density", 9)).alias("d"), F.col("rank").alias("k"))).alias("b"))
    found = order.join(best, "query_id").where(F.col("rank") <= F.col("b")["k"]).select("query_id", "id", "rank", (-F.col("b")["d"]).alias("density"))
    return joined_to_query(g, kept(found)) if connected else found


def _peel(pdf: pd.DataFrame) -> pd.DataFrame:
    """Greedy removal within one query's candidates; the best set on the way stands."""
    query = pdf["query_id"].iloc[0]
    ranks = dict(zip(pdf["src"], pdf["rs"])) | dict(zip(pdf["dst"], pdf["rd"]))
    cost = dict(zip(pdf["src"], pdf["cs"])) | dict(zip(pdf["dst"], pdf["cd"]))
    near: dict = {v: {} for v in cost}
    for a, b, w in zip(pdf["src"], pdf["dst"], pdf["w"]):
        if a != b:
            near[a][b] = near[b][a] = w
    pull = {v: sum(x.values()) for v, x in near.items()}
    heap = [(pull[v] / cost[v], -ranks[v], v) for v in near if v != query]
    heapq.heapify(heap)
    weight, total = sum(pull.values()) / 2, sum(cost.values())
    gone, best, cut = [], weight / total, 0
    while heap:
        ratio, _, v = heapq.heappop(heap)
        if v not in near or ratio != pull[v] / cost[v]:
            continue
        weight, total = weight - pull[v], total - cost[v]
        gone.append(v)
        for u in near.pop(v):
            if u in near:
                pull[u] = sum(x for t, x in near[u].items() if t in near)
                if u != query:
                    heapq.heappush(heap, (pull[u] / cost[u], -ranks[u], u))
        density = round(weight / total, 9) if total else 0.0
        if density >= round(best, 9):
            best, cut = density, len(gone)
    out = set(gone[:cut])
    links: dict = {}
    for a, b in zip(pdf["src"], pdf["dst"]):
        if a not in out and b not in out:
            links.setdefault(a, []).append(b)
            links.setdefault(b, []).append(a)
    # what no edge inside joins to the query goes
    left, front = {query: None}, [query]
    while front:
        front = [v for u in front for v in links.get(u, ()) if not (v in left or left.setdefault(v))]
    left = list(left)
    return pd.DataFrame({"query_id": [query] * len(left), "id": left, "rank": [ranks[v] for v in left], "density": [float(best)] * len(left)})


def community_peel(g: Graph, scores: DataFrame, floor: float = 1e-6, max_size: int = 500) -> DataFrame:
    """``query_id, id, rank, density``: the worst node is taken away again and again from a query's ``max_size`` nearest; the densest set on the way stands, as far as its edges join it to the query.

    A node's worth is its edge weight inside over its cost, the inverse of its mass. A task holds one query's
    candidates, at most ``max_size`` squared edges. A query whose candidates share no edge is its own community.
    """
    own = ranked(scores).where((F.col("rank") <= max_size) | (F.col("query_id") == F.col("id"))).withColumn("cost", 1 / F.greatest(F.col("r"), F.lit(floor)))
    a = own.select("query_id", F.col("id").alias("src"), F.col("rank").alias("rs"), F.col("cost").alias("cs"))
    b = own.select("query_id", F.col("id").alias("dst"), F.col("rank").alias("rd"), F.col("cost").alias("cd"))
    # the query meets itself with no weight, so that it is always there
    self_row = a.where("query_id = src").select("query_id", "src", F.col("src").alias("dst"), F.lit(0.0).alias("w"), "rs", "cs", F.col("rs").alias("rd"), F.col("cs").alias("cd"))
    inner = g.edges.where("src < dst").select("src", "dst", "w").join(a, "src").join(b, ["query_id", "dst"]).select("query_id", "src", "dst", "w", "rs", "cs", "rd", "cd")
    kind = g.nodes.schema["id"].dataType.simpleString()
    return inner.unionByName(self_row).groupBy("query_id").applyInPandas(_peel, f"query_id {kind}, id {kind}, rank long, density double")


def pick_labelled(labels: DataFrame, total: int, seed: int = 1) -> DataFrame:
    """One random item of each class, then more up to ``total``. ``labels(id, y)``."""
    drawn = labels.withColumn("u", u01(seed, F.col("id"))).withColumn("nth", F.row_number().over(Window.partitionBy("y").orderBy("u", "id")))
    first = F.when(F.col("nth") == 1, 0).otherwise(1)
    return drawn.withColumn("first", first).orderBy("first", "u", "id").limit(total).select("id", "y")


def nearest_label(scores: DataFrame, labelled: DataFrame) -> DataFrame:
    """``id, y``: for nodes without a label, that of the labelled query whose walk gives them most mass."""
    own = scores.join(labelled.select(F.col("id").alias("query_id"), "y"), "query_id").join(labelled.select("id"), "id", "left_anti")
    best = own.groupBy("id").agg(F.max(F.struct(F.round("r", 9).alias("r"), (-F.col("query_id")).alias("q"), F.col("y"))).alias("b"))
    return best.select("id", F.col("b")["y"].alias("y"))


#: Rows of distances that a block holds at once.
LINES = 512


#: Vectors of at most so many bytes in all are copied to the workers to find neighbours; others meet block against block by shuffle.
MOST_COPIED_BYTES = 64 << 20


def nearest(keys: np.ndarray, p: np.ndarray, names: np.ndarray, q: np.ndarray, k: int) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Lots of ``src, dst, d2``: the k nearest of the rows of q, which come by their names, for each row of p; of equal distances the smaller names."""
    most, qq, found = min(k, len(names)), (q * q).sum(1)[None, :], []
    # few rows of distances at once, so that a block may be large
    for at in range(0, len(p), LINES):
        own, mine = p[at : at + LINES], keys[at : at + LINES]
        d2 = np.round(np.maximum((own * own).sum(1)[:, None] + qq - 2 * own @ q.T, 0), 9)
        d2[mine[:, None] == names[None, :]] = np.inf
        # all that are as near as the k-th; of equal distances the smaller key is taken below
        edge = np.partition(d2, most - 1, axis=1)[:, most - 1]
        row, to = np.nonzero((d2 <= edge[:, None]) & np.isfinite(d2))
        order = np.lexsort((names[to], d2[row, to], row))
        row, to = row[order], to[order]
        nth = np.arange(len(row)) - np.searchsorted(row, row)
        row, to = row[nth < k], to[nth < k]
        found.append((mine[row], names[to], d2[row, to]))
    return found


def nearest_of_block(pdf: pd.DataFrame, k: int) -> pd.DataFrame:
    """The k nearest of the rows that do not ask for each that does; of equal distances the smaller keys."""
    x, y = pdf[pdf["asks"]], pdf[~pdf["asks"]].sort_values("id")
    out = {"src": [], "dst": [], "d2": []}
    if len(x) and len(y):
        found = nearest(x["id"].to_numpy(), np.stack(x["v"]).astype(np.float64), y["id"].to_numpy(), np.stack(y["v"]).astype(np.float64), k)
        out = {c: np.concatenate(part) for c, part in zip(("src", "dst", "d2"), zip(*found))}
    return pd.DataFrame(out).astype({"src": "int64", "dst": "int64", "d2": "float64"})


def _matrix(column: pa.Array, dim: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, dim)


def _copied_pairs(v: DataFrame, k: int, dim: int, block_rows: int) -> DataFrame:
    """Neighbours where every task holds all vectors: each is moved once more, to the task that asks for it, and a vector's k best leave no other pairs."""
    held = v.sparkSession.sparkContext.broadcast(_sorted(v.toArrow().combine_chunks(), dim))

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in (batch.slice(at, LINES) for at in range(0, batch.num_rows, LINES)):
                keys, p = part.column(0).to_numpy(), _matrix(part.column(1), dim).astype(np.float64)
                names, q = held.value
                blocks = range(0, len(names), block_rows)
                src, dst, d2 = map(np.concatenate, zip(*(x for at in blocks for x in nearest(keys, p, names[at : at + block_rows], q[at : at + block_rows].astype(np.float64), k)), strict=True))
                order = np.lexsort((dst, d2, src))
                src, dst, d2 = src[order], dst[order], d2[order]
                best = np.arange(len(src)) - np.searchsorted(src, src) < k
                yield pa.RecordBatch.from_arrays([pa.array(x[best]) for x in (src, dst, d2)], names=["src", "dst", "d2"])

    lots = max(v.sparkSession.sparkContext.defaultParallelism, len(held.value[0]) // block_rows)
    return v.repartition(lots, "id").mapInArrow(find, "src long, dst long, d2 double")


def _sorted(table: pa.Table, dim: int) -> tuple[np.ndarray, np.ndarray]:
    names, q = table["id"].to_numpy(), _matrix(pa.concat_arrays(table["v"].chunks), dim)
    order = np.argsort(names, kind="stable")
    return names[order], q[order]


def knn_pairs(vectors: DataFrame, k: int, *, id_col: str, vector_col: str, block_rows: int = 8192) -> DataFrame:
    """``src, dst, d2``: exact k nearest neighbours by squared distance, ties by key.

    Vectors that are proven small are copied to the workers. Others meet block against block: each pair of blocks is one
    task of bounded size, which multiplies two matrices, and a vector's k best of each block are merged. Components move
    as they are stored and are widened in the task.
    """
    v = vectors.where(F.col(vector_col).isNotNull()).select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).alias("v"))
    size = v.agg(F.count("*").alias("n"), F.count("id").alias("named"), F.count_distinct("id").alias("keys"), F.min(F.size("v")).alias("least"), F.max(F.size("v")).alias("most")).first()
    if size["n"] and size["n"] == size["named"] == size["keys"] and size["least"] == size["most"] > 0 and 8 * size["n"] * (1 + size["most"]) <= MOST_COPIED_BYTES:
        return _copied_pairs(v, k, size["most"], block_rows)
    blocks = max(1, -(-size["n"] // block_rows))
    every = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long")))
    own = F.pmod(F.xxhash64("id"), F.lit(blocks))
    left = v.select(F.lit(True).alias("asks"), "id", "v", own.alias("a"), every.alias("b"))
    right = v.select(F.lit(False).alias("asks"), "id", "v", every.alias("a"), own.alias("b"))

    pairs = left.unionByName(right).groupBy("a", "b").applyInPandas(lambda pdf: nearest_of_block(pdf, k), "src long, dst long, d2 double")
    return pairs.withColumn("n", F.row_number().over(Window.partitionBy("src").orderBy("d2", "dst"))).where(F.col("n") <= k).select("src", "dst", "d2")


def knn_graph(vectors: DataFrame, k: int = 20, *, id_col: str = "vec_id", vector_col: str = "embedding", bandwidth: float | None = None) -> Graph:
    """Neighbour graph with Gaussian weights; an edge stands if either end has the other among its k nearest. The bandwidth is the median neighbour distance."""
    near = kept(knn_pairs(vectors, k, id_col=id_col, vector_col=vector_col))
    h2 = F.lit(bandwidth**2) if bandwidth else near.agg(F.percentile(F.sqrt("d2"), 0.5).alias("h")).select(F.col("h") * F.col("h")).scalar()
    either = near.unionByName(near.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "d2"))
    return Graph.from_edges(either.withColumn("h2", h2).select("src", "dst", F.exp(-F.col("d2") / (2 * F.col("h2"))).alias("w")), w="w", parallel_edges="max")


def near_by_hash(vectors: DataFrame, k: int, *, id_col: str = "vec_id", vector_col: str = "embedding", tables: int = 8, bits: int | None = None, rows_per_bucket: int = 64, seed: int = 5, block_rows: int = 2048) -> DataFrame:
    """``src, dst, d2``: k nearest neighbours among those that share a sign pattern of random directions in one of the tables.

    Where exact neighbours cost all pairs, this costs buckets: directions per table grow with the logarithm of the rows, and a
    bucket larger than a block is compared block against block. Neighbours that share no bucket are missed.
    """
    v = vectors.where(F.col(vector_col).isNotNull()).select(F.col(id_col).cast("long").alias("id"), F.transform(vector_col, lambda x: x.cast("double")).alias("v"))
    v = kept(v)
    rows = max(1, v.count())
    bits = max(1, math.ceil(math.log2(max(2, rows / rows_per_bucket)))) if bits is None else bits
    dim = v.select(F.max(F.size("v"))).first()[0] or 1
    directions = np.random.default_rng(seed).standard_normal((tables, bits, dim))

    def place(batches):
        for batch in batches:
            x = [np.array(r) for r in batch.column(1).to_pylist()]
            whole = np.array([len(r) == dim and np.isfinite(r.astype(float)).all() for r in x], bool)
            if whole.any():
                x = np.stack([r for r, w in zip(x, whole) if w])
                code = ((np.einsum("tbd,nd->ntb", directions, x) > 0) @ (1 << np.arange(bits))).astype(np.int64) * tables + np.arange(tables)
                yield pa.RecordBatch.from_arrays([batch.column(0).filter(pa.array(whole)), pa.array(list(code)), pa.array(list(x))], names=["id", "codes", "v"])

    slots = v.mapInArrow(place, "id long, codes array<long>, v array<double>").select("id", "v", F.explode("codes").alias("code"))
    slots = kept(slots)
    sizes = slots.groupBy("code").agg(F.ceil(F.count("*") / block_rows).alias("blocks"))
    dealt = slots.join(sizes, "code").withColumn("own", F.pmod(F.xxhash64("id"), F.col("blocks")))
    every = F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1))
    left = dealt.select(F.lit(True).alias("asks"), "code", "id", "v", F.col("own").alias("a"), every.alias("b"))
    right = dealt.select(F.lit(False).alias("asks"), "code", "id", "v", every.alias("a"), F.col("own").alias("b"))
    pairs = left.unionByName(right).groupBy("code", "a", "b").applyInPandas(lambda pdf: nearest_of_block(pdf, k), "src long, dst long, d2 double").distinct()
    return pairs.withColumn("n", F.row_number().over(Window.partitionBy("src").orderBy("d2", "dst"))).where(F.col("n") <= k).select("src", "dst", "d2")
