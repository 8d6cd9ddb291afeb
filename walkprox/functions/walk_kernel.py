"""Whole restart walks in one task, over a copy of a small graph as sorted arrays.

Only graphs of a proven size are copied to the workers; larger ones are walked by
joins. Draws are digests of seed, query, walk and step, so a task that runs again
draws the same. Second-order hops of the mixing model need no table: a hop is proposed
from the current node or from the previous one, and a proposal that is no successor of
the current node is drawn anew.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from decimal import ROUND_HALF_UP, Decimal

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from walkprox.operators.graph import Graph, transition1

#: Most edges, or rows of a stored transition table, that the workers may hold: 24 bytes each.
MOST_ROWS = 2_000_000
#: Walkers that advance together.
LOT = 1 << 16


def fits(g: Graph, model=None, most: int | None = None) -> bool:
    """Whether the graph, with integer nodes, and its stored transitions are few enough to be copied to all workers."""
    if g.nodes.schema["id"].dataType.simpleString() != "bigint":
        return False
    rows, most = getattr(model, "rows", None), MOST_ROWS if most is None else most
    return g.edges.limit(most + 1).count() <= most and (rows is None or rows.limit(most + 1).count() <= most)


def digest(seed: int, *keys: np.ndarray | int) -> np.ndarray:
    """Uniform numbers in [0, 1) from integer keys."""
    with np.errstate(over="ignore"):
        x = np.uint64(seed)
        for k in keys:
            x = (x ^ np.asarray(k).astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(0x632BE59BD9B4E019)
            x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
            x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
            x = x ^ (x >> np.uint64(31))
    return (x >> np.uint64(11)) / float(1 << 53)


class Options:
    """For each of ``n`` keys its options with running probabilities, in one sorted array."""

    def __init__(self, key: np.ndarray, option: np.ndarray, p: np.ndarray, n: int):
        order = np.lexsort((option, key))
        self.option, key = option[order], key[order]
        self.first = np.searchsorted(key, np.arange(n + 1))
        sums = np.concatenate([[0.0], np.cumsum(p[order])])
        # running totals over all keys, each key's scaled to one: one search finds key and option
        self.tops = key + np.minimum((sums[1:] - sums[self.first[key]]) / (sums[self.first[key + 1]] - sums[self.first[key]]), 1.0)

    def any(self, key: np.ndarray) -> np.ndarray:
        return self.first[key + 1] > self.first[key]

    def draw(self, key: np.ndarray, u: np.ndarray) -> np.ndarray:
        at = np.searchsorted(self.tops, key + u, side="right")
        return self.option[np.clip(at, self.first[key], self.first[key + 1] - 1)]

    def place(self, key: np.ndarray, option: np.ndarray, n: int) -> np.ndarray:
        """Index of an option of a key, or -1."""
        if not hasattr(self, "joined"):
            self.joined = np.repeat(np.arange(len(self.first) - 1), np.diff(self.first)) * n + self.option
        want = key * n + option
        at = np.minimum(np.searchsorted(self.joined, want), len(self.joined) - 1)
        return np.where(self.joined[at] == want, at, -1)


class SmallGraph:
    """Nodes by number, first-order options, and what second-order hops need."""

    def __init__(self, edges: pa.Table, transitions: pa.Table | None, alpha: float | None):
        src, dst = edges["src"].to_numpy(), edges["dst"].to_numpy()
        self.names = np.unique(np.concatenate([src, dst]))
        self.n = len(self.names)
        number = lambda x: np.searchsorted(self.names, x)
        self.first = Options(number(src), number(dst), edges["p"].to_numpy(), self.n)
        self.alpha, self.second = alpha, None
        if transitions is not None:
            i, j, k = (number(transitions[c].to_numpy()) for c in "ijk")
            self.second = Options(self.first.place(i, j, self.n), k, transitions["p"].to_numpy(), len(src))

    def hop(self, prev: np.ndarray, cur: np.ndarray, t: int, *keys) -> tuple[np.ndarray, np.ndarray]:
        """The walkers that get on, and where to."""
        if t > 1 and self.second is not None:
            edge = self.first.place(prev, cur, self.n)
            on = np.flatnonzero(self.second.any(edge))
            return on, self.second.draw(edge[on], digest(*(k[on] if isinstance(k, np.ndarray) else k for k in keys), t, 0))
        on = np.flatnonzero(self.first.any(cur))
        if t == 1 or not self.alpha:
            return on, self.first.draw(cur[on], digest(*(k[on] if isinstance(k, np.ndarray) else k for k in keys), t, 0))
        out, todo, trial = np.zeros(len(on), np.int64), np.arange(len(on)), 0
        while len(todo):
            own = on[todo]
            key = [k[own] if isinstance(k, np.ndarray) else k for k in keys]
            far = digest(*key, t, 2 * trial + 1) < self.alpha
            to = self.first.draw(np.where(far, prev[own], cur[own]), digest(*key, t, 2 * trial))
            good = ~far
            good[far] = self.first.place(cur[own][far], to[far], self.n) >= 0
            out[todo[good]] = to[good]
            todo, trial = todo[~good], trial + 1
        return on, out


def sampled_hits(g: Graph, seeds: DataFrame, model=None, *, c: float, n_paths: int, max_len: int, seed: int = 1) -> DataFrame:
    """``query_id, id, hits``: where restart walks end; stuck and overlong ones end nowhere."""
    spark = seeds.sparkSession
    edges = transition1(g).select("src", "dst", "p").toArrow()
    rows = getattr(model, "rows", None)
    held = spark.sparkContext.broadcast((edges, None if rows is None else rows.select("i", "j", "k", "p").toArrow(), getattr(model, "alpha", None)))
    made: dict[str, SmallGraph] = {}

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if "g" not in made:
            made["g"] = SmallGraph(*held.value)
        small = made["g"]
        for batch in batches:
            query, lot = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            for q, a in zip(query.tolist(), lot.tolist(), strict=True):
                walk = np.arange(a, min(n_paths, a + LOT))
                length = np.floor(np.log(1.0 - digest(seed, q, walk, 1 << 40)) / math.log(c)).astype(np.int64)
                walk, length = walk[length <= max_len], length[length <= max_len]
                at = int(np.searchsorted(small.names, q))
                known = at < small.n and small.names[at] == q
                ended, hits = [np.full(int((length == 0).sum()), at)], None
                walk, length = walk[length > 0], length[length > 0]
                prev = cur = np.full(len(walk), at)
                t = 0
                while known and len(walk):
                    t += 1
                    on, to = small.hop(prev, cur, t, seed, q, walk)
                    prev, cur, walk, length = cur[on], to, walk[on], length[on]
                    over = length == t
                    ended.append(cur[over])
                    prev, cur, walk, length = prev[~over], cur[~over], walk[~over], length[~over]
                if known:
                    place, hits = np.unique(np.concatenate(ended), return_counts=True)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(place), q)), pa.array(small.names[place]), pa.array(hits)], names=["query_id", "id", "hits"])
                elif len(ended[0]):
                    yield pa.RecordBatch.from_arrays([pa.array([q]), pa.array([q]), pa.array([len(ended[0])])], names=["query_id", "id", "hits"])

    lots = seeds.select(F.col("id").cast("long").alias("query_id"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n_paths - 1).cast("long"), F.lit(LOT).cast("long"))).alias("lot"))
    dealt = lots.repartition("query_id", "lot")
    return dealt.mapInArrow(walk, "query_id long, id long, hits long").groupBy("query_id", "id").agg(F.sum("hits").alias("hits"))


#: Most edges of a graph whose walks are made whole, about 80 bytes each with a walk's vectors.
MOST_EDGES = 6_000_000
#: Most pairs of edges that are looked through for closed triads, 8 bytes for each that is one.
MOST_PAIRS = 128_000_000
#: Pairs looked through at once.
PAIRS_AT_ONCE = 1 << 21


def fits_exact(g: Graph) -> bool:
    """Whether whole vectors of edge mass, and the closed triads behind a hop, can be held by a worker."""
    if not fits(g, most=MOST_EDGES):
        return False
    into = g.edges.groupBy("dst").agg(F.count("*").alias("n"))
    pairs = g.edges.join(into.withColumnRenamed("dst", "src"), "src").join(into.select("dst", F.col("n").alias("m")), "dst")
    return (pairs.agg(F.sum(F.least("n", "m"))).first()[0] or 0) <= MOST_PAIRS


def _numbered(edges: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Names of the nodes, and edges in order: one number for both ends, and the hop's probability."""
    src, dst = edges["src"].to_numpy(), edges["dst"].to_numpy()
    names = np.unique(np.concatenate([src, dst]))
    key = np.searchsorted(names, src) * len(names) + np.searchsorted(names, dst)
    order = np.argsort(key)
    return names, key[order], edges["p"].to_numpy()[order]


class SmallMix:
    """Edges by number with their hop probabilities, and for hops of the mixing model the closed triads in order of the edge hopped to."""

    def __init__(self, names: np.ndarray, key: np.ndarray, p: np.ndarray, alpha: float):
        self.names, self.alpha, self.key, self.p = names, alpha, key, p
        n = self.n = len(self.names)
        self.src, self.dst = np.divmod(self.key, n) if n else (self.key, self.key)
        self.first = np.searchsorted(self.src, np.arange(n + 1))
        if alpha:
            self._close()

    def _close(self) -> None:
        """``lots``: for each edge (j, k) in turn, the edges (i, j) and (i, k) of every i that leads to both, with the edges that have any and where theirs begin."""
        e = len(self.key)
        by_head = np.argsort(self.dst, kind="stable").astype(np.int32)
        head = np.searchsorted(self.dst, np.arange(self.n + 1), sorter=by_head)
        size = np.diff(head)
        # of the two heads' lists of tails the shorter is looked through
        pick = np.where(size[self.src] <= size[self.dst], self.src, self.dst)
        upto = np.concatenate([[0], np.cumsum(size[pick])])
        self.lots, closed = [], np.zeros(e)
        at = 0
        while at < e:
            end = max(at + 1, int(np.searchsorted(upto, upto[at] + PAIRS_AT_ONCE, side="right")) - 1)
            own = np.repeat(np.arange(at, end), size[pick[at:end]])
            tail = self.src[by_head[head[pick[own]] + np.arange(len(own)) - (upto[own] - upto[at])]]
            a, b = (self._place(tail, x[own]) for x in (self.src, self.dst))
            real = (a >= 0) & (b >= 0)
            if real.any():
                before, across, count = a[real].astype(np.int32), b[real].astype(np.int32), np.bincount(own[real] - at)
                hit = np.flatnonzero(count)
                np.add.at(closed, before, self.p[across])
                self.lots.append((before, across, (at + hit).astype(np.int32), (np.cumsum(count) - count)[hit]))
            at = end
        onward = self.first[self.dst + 1] > self.first[self.dst]
        self.share = np.where(onward, 1 / np.where(onward, 1 - self.alpha + self.alpha * closed, 1.0), 0.0)

    def _place(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        want = a * self.n + b
        at = np.minimum(np.searchsorted(self.key, want), len(self.key) - 1)
        return np.where(self.key[at] == want, at, -1)

    def find(self, name: int | None) -> int:
        """Number of a node, or -1."""
        at = -1 if name is None else int(np.searchsorted(self.names, name))
        return at if 0 <= at < self.n and self.names[at] == name else -1

    def walk(self, at: int, c: float, steps: int) -> np.ndarray:
        """Node mass of restart walks from a node after so many steps."""
        jump = np.zeros(self.n)
        jump[at] = 1.0
        if not self.alpha:
            r = jump
            for _ in range(steps):
                r = c * np.bincount(self.dst, r[self.src] * self.p, self.n) + (1 - c) * jump
            return r
        start = np.where(self.src == at, self.p, 0.0)
        s = start
        for _ in range(steps):
            s = s * self.share
            after = (1 - self.alpha) * np.bincount(self.dst, s, self.n)[self.src] * self.p
            for before, across, hit, begins in self.lots:
                after[hit] += self.alpha * np.add.reduceat(s[before] * self.p[across], begins)
            s = c * after + (1 - c) * start
        return c * np.bincount(self.dst, s, self.n) + (1 - c) * jump


def exact_walks(g: Graph, seeds: DataFrame, alpha: float = 0.0, *, c: float, steps: int) -> DataFrame:
    """``query_id, id, r``: restart walks from each seed after so many steps, of order 1 or (with ``alpha``) of the mixing model, each made whole in one task.

    The rows are those of ``measures.restart_walk``; no state of edges by queries is written or shuffled. For graphs that ``fits_exact`` passes.
    """
    spark = seeds.sparkSession
    held = spark.sparkContext.broadcast(_numbered(transition1(g).select("src", "dst", "p").toArrow()))

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        small = None
        for batch in batches:
            for q in batch.column(0).to_pylist():
                small = small or SmallMix(*held.value, alpha)
                at = small.find(q)
                if at >= 0:
                    r = small.walk(at, c, steps)
                    some = np.flatnonzero(r)
                    ids, r = small.names[some], r[some]
                else:
                    ids, r = np.array([q]), np.array([1 - c])
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(ids), q)), pa.array(ids), pa.array(r)], names=["query_id", "id", "r"])

    # one copy of the graph for each task that runs at once
    dealt = seeds.select(F.col("id").cast("long").alias("query_id")).repartition(spark.sparkContext.defaultParallelism, "query_id")
    return dealt.mapInArrow(walk, "query_id long, id long, r double")


def rounded_units(r: np.ndarray) -> np.ndarray:
    """Numbers in [0, 1] in units of 1e-9, rounded as Spark's ``round`` does: halves of the decimal text go up."""
    scaled = r * 1e9
    units = np.floor(scaled + 0.5)
    # next to a half the product may be on its other side
    near = np.flatnonzero(np.abs(scaled - np.floor(scaled) - 0.5) < 1e-5)
    if len(near):
        values, same = np.unique(r[near], return_inverse=True)
        units[near] = np.array([float(Decimal(repr(x)).scaleb(9).to_integral_value(ROUND_HALF_UP)) for x in values.tolist()])[same]
    return units.astype(np.int64)


def exact_labels(g: Graph, picks: DataFrame, alphas: tuple[float, ...], *, c: float, steps: dict[float, int]) -> DataFrame:
    """``alpha, round, id, y``: for each round of ``picks(round, id, y)`` and each node that its walks reach, the label of the pick with most mass there.

    Walks are those of ``exact_walks``. A task makes whole rounds and keeps one best pick for each node, so walks are
    neither written nor shuffled. Masses are compared by nine digits; of equal ones the smaller pick is taken.
    """
    spark = picks.sparkSession
    held = spark.sparkContext.broadcast(_numbered(transition1(g).select("src", "dst", "p").toArrow()))
    kind = picks.schema["y"].dataType

    def label(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = [batch for batch in batches if batch.num_rows]
        if not rows:
            return
        turn, picked, y = (pa.concat_arrays([batch.column(i) for batch in rows]) for i in range(3))
        turn, picked = turn.to_numpy(), picked.to_pylist()
        for alpha in alphas:
            small = SmallMix(*held.value, alpha)
            for k in np.unique(turn):
                best, who = np.full(small.n, -1, np.int64), np.zeros(small.n, np.int64)
                for i in np.flatnonzero(turn == k).tolist():
                    if (at := small.find(picked[i])) >= 0:
                        r = small.walk(at, c, steps[alpha])
                        units = np.where(r > 0, rounded_units(r), -1)
                        more = units > best
                        best[more], who[more] = units[more], i
                some = np.flatnonzero(best >= 0)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(some), float(alpha))), pa.array(np.full(len(some), k, np.int32)), pa.array(small.names[some]), y.take(pa.array(who[some]))], names=["alpha", "round", "id", "y"])
            del small

    lanes = spark.sparkContext.defaultParallelism
    # equal masses leave the first row in place: the smaller pick, and of its labels the larger
    dealt = picks.select(F.col("round").cast("int").alias("round"), F.col("id").cast("long").alias("id"), "y", F.pmod(F.col("round").cast("int"), F.lit(lanes)).alias("lane")).repartitionByRange(lanes, "lane")
    dealt = dealt.sortWithinPartitions("round", "id", F.desc_nulls_last("y")).select("round", "id", "y")
    return dealt.mapInArrow(label, f"alpha double, round int, id long, y {kind.simpleString()}")
