"""A flow model in blocks of arrays, for the measures that hold one mass for each edge of a large graph.

A block has a share of the nodes, all edges into and out of them, and the continuations
that pass them. A hop therefore happens inside a block; what it puts on out-edges is sent
to the blocks of their heads, as one array for each pair of blocks. Blocks are dealt out
once and stay where they are read, so a step shuffles one number an edge and no model.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from walkprox.operators.graph import Graph
from walkprox.plans.iterate import free, kept

#: Edges of a block on average. A node's edges and continuations are never parted.
EDGES_OF_BLOCK = 200_000
#: Columns of a block. Out-edges go by block of the head, tail and head; in-edges by block of the tail, tail and head: so both ends of an exchange agree on the order.
KINDS = {
    "node": np.int64, "listed": np.bool_, "to": np.int32, "to_n": np.int64, "out_src": np.int32, "out_p": np.float64,
    "come_n": np.int64, "in_src": np.int64, "in_dst": np.int32, "bare": np.bool_, "via_in": np.int32, "via_out": np.int32, "via_p": np.float64,
}
OUT, HOP = ["node", "listed", "to", "to_n", "out_src", "out_p"], ["come_n", "in_dst", "bare", "via_in", "via_out", "via_p"]
EDGE_MASS, NODE_MASS = "query_id long, src long, dst long, s double", "query_id long, id long, r double"
#: Masses ``v`` from block a to block b; the walk over nodes adds its block's total ``t`` and, to itself, its nodes' masses ``own``.
SENT, SENT_NODES = "b int, a int, v binary", "b int, a int, v binary, t double, own binary"


def packed(x: np.ndarray) -> bytes:
    """An array's length in bytes and its bytes, compressed: blocks are read once a step."""
    raw = x.tobytes()
    return len(raw).to_bytes(8, "little") + (pa.compress(raw, codec="lz4", asbytes=True) if raw else b"")


def unpacked(x: pa.Buffer, kind: type) -> np.ndarray:
    n = int.from_bytes(x[:8].to_pybytes(), "little")
    return np.frombuffer(pa.decompress(x[8:], n, codec="lz4"), kind) if n else np.zeros(0, kind)


def _places(first: np.ndarray, second: np.ndarray, want_first: np.ndarray, want_second: np.ndarray) -> np.ndarray:
    """Index of each wanted pair among distinct pairs, or -1."""
    if not len(first):
        return np.full(len(want_first), -1)
    names = np.unique(second)
    code = first.astype(np.int64) * len(names) + np.searchsorted(names, second)
    order = np.argsort(code)
    code = code[order]
    name = np.minimum(np.searchsorted(names, want_second), len(names) - 1)
    want = want_first.astype(np.int64) * len(names) + name
    at = np.minimum(np.searchsorted(code, want), len(code) - 1)
    return np.where((names[name] == want_second) & (code[at] == want), order[at], -1)


def _sums(at: np.ndarray, x: np.ndarray, n: int) -> np.ndarray:
    """Sums by place; doubles also where there is nothing to sum."""
    return np.bincount(at, x, n).astype(np.float64, copy=False)


def build(rows: pa.Table) -> pa.Table:
    """The arrays of one block from its out-edges (kind 0), in-edges (1), continuations (2) and listed nodes (3)."""
    b, kind = rows["b"][0].as_py(), rows["kind"].to_numpy()
    of = lambda k, *names: [rows[c].to_numpy()[kind == k] for c in names]
    o, src, dst, w = of(0, "o", "u", "v", "x")
    order = np.lexsort((dst, src, o))
    o, src, dst, w = o[order], src[order], dst[order], w[order]
    a, tail, head = of(1, "o", "u", "v")
    order = np.lexsort((head, tail, a))
    a, tail, head = a[order], tail[order], head[order]
    (listed,) = of(3, "u")
    node = np.unique(np.concatenate([listed, src, head]))
    out_src, in_dst = np.searchsorted(node, src), np.searchsorted(node, head)
    out_p = w / _sums(out_src, w, len(node))[out_src]
    i, j, k, x = of(2, "u", "v", "z", "x")
    middle = np.minimum(np.searchsorted(node, j), max(0, len(node) - 1))
    via_in, via_out = _places(in_dst, tail, middle, i), _places(out_src, dst, middle, k)
    # triples off the graph are dropped; the rest are shares of what is seen after their first edge
    on = (via_in >= 0) & (via_out >= 0)
    on[on] &= node[middle[on]] == j[on]
    via_in, via_out, x = via_in[on], via_out[on], x[on]
    total = _sums(via_in, x, len(in_dst))[via_in]
    on = (total > 0) & (x > 0)
    via_in, via_out, via_p = via_in[on], via_out[on], x[on] / total[on]
    order = np.argsort(via_out, kind="stable")
    bare = np.bincount(out_src, minlength=len(node))[in_dst] > 0
    bare[via_in] = False
    to, to_n = np.unique(o, return_counts=True)
    _, come_n = np.unique(a, return_counts=True)
    made = {
        "node": node, "listed": np.isin(node, listed), "to": to, "to_n": to_n, "out_src": out_src, "out_p": out_p,
        "come_n": come_n, "in_src": tail, "in_dst": in_dst, "bare": bare, "via_in": via_in[order], "via_out": via_out[order], "via_p": via_p[order],
    }
    return pa.table({"b": pa.array([b], pa.int32())} | {c: pa.array([packed(made[c].astype(t))], pa.binary()) for c, t in KINDS.items()})


class Block:
    """The arrays of one block that a step reads."""

    def __init__(self, rows: pa.Table, at: int = 0):
        self.b = rows["b"][at].as_py()
        for c in rows.column_names[1:]:
            setattr(self, c, unpacked(rows[c][at].as_buffer(), KINDS[c]))

    def received(self, state: pa.Table, column: str = "v") -> np.ndarray:
        """What came from other blocks, in their order."""
        order = np.argsort(state["a"].to_numpy())
        return np.concatenate([np.zeros(0), *[np.frombuffer(state[column][int(k)].as_buffer()) for k in order if state[column][int(k)].is_valid]])

    def masses(self, state: pa.Table) -> np.ndarray:
        """One number for each in-edge."""
        s = self.received(state)
        if len(s) != len(self.in_dst):
            raise ValueError(f"block {self.b} has {len(self.in_dst)} edges into it and received {len(s)} masses")
        return s

    def hop(self, s: np.ndarray) -> np.ndarray:
        """Mass on in-edges moved to out-edges."""
        seen = _sums(self.via_out, self.via_p * s[self.via_in], len(self.out_p))
        first = _sums(self.in_dst[self.bare], s[self.bare], len(self.node))
        return seen + first[self.out_src] * self.out_p

    def heads(self, s: np.ndarray) -> np.ndarray:
        return _sums(self.in_dst, s, len(self.node))

    def send(self, out: np.ndarray, n: np.ndarray) -> pa.Table:
        """The masses as one array for each block that they go to, of ``n`` numbers each."""
        stop = np.cumsum(n)
        v = [out[i:j].tobytes() for i, j in zip(stop - n, stop)]
        return pa.table({"b": pa.array(self.to, pa.int32()), "a": pa.array(np.full(len(v), self.b), pa.int32()), "v": pa.array(v, pa.binary())})

    def reached(self) -> np.ndarray:
        """Nodes that a mass has a row for: the listed ones and heads."""
        return np.flatnonzero(self.listed | (np.bincount(self.in_dst, minlength=len(self.node)) > 0))


def _firsts(n: np.ndarray, tail: np.ndarray) -> np.ndarray:
    """Whether an edge is the first of its tail among those exchanged by the same two blocks."""
    first = np.ones(len(tail), bool)
    first[1:] = tail[1:] != tail[:-1]
    first[np.cumsum(n) - n] = True
    return first


def _jump(own: Block, on_edges: float | None, on_nodes: float | None) -> np.ndarray:
    """Mass that each out-edge has from the jump: even over edges, or over listed nodes."""
    return np.full(len(own.out_p), on_edges) if on_edges is not None else (own.listed * on_nodes)[own.out_src] * own.out_p


def _starts(f: Callable[[Block], pa.Table], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for k in range(batch.num_rows):
            yield from f(Block(pa.Table.from_batches([batch]), k)).to_batches()


def _start(own: Block, **jump) -> pa.Table:
    return own.send(_jump(own, **jump), own.to_n)


def _step(state: pa.Table, rows: pa.Table, *, c: float, **jump) -> pa.Table:
    own = Block(rows)
    return own.send(c * own.hop(own.masses(state)) + (1 - c) * _jump(own, **jump), own.to_n)


def _edge_rows(state: pa.Table, rows: pa.Table) -> pa.Table:
    own = Block(rows)
    return pa.table({"query_id": np.zeros(len(own.in_dst), np.int64), "src": own.in_src, "dst": own.node[own.in_dst], "s": own.masses(state)})


def _node_rows(state: pa.Table, rows: pa.Table, *, c: float, on_nodes: float | None) -> pa.Table:
    """Mass at heads, c of it with the jump's share where that is on nodes."""
    own = Block(rows)
    r, at = own.heads(own.masses(state)), np.flatnonzero(np.bincount(own.in_dst, minlength=len(own.node)))
    if on_nodes is not None:
        r, at = c * r + (1 - c) * on_nodes * own.listed, own.reached()
    return pa.table({"query_id": np.zeros(len(at), np.int64), "id": own.node[at], "r": r[at]})


def _send_nodes(own: Block, x: np.ndarray, number: int) -> pa.Table:
    """Masses of the tails of edges, each once for a block that its edges lead to; the total goes to every block."""
    first = _firsts(own.to_n, own.out_src)
    stop = np.cumsum(own.to_n)
    counts = np.diff(np.concatenate([[0], np.cumsum(first)])[np.concatenate([[0], stop])])
    v, total = dict(zip(own.to.tolist(), own.send(x[own.out_src[first]], counts)["v"])), float(x.sum())
    return pa.table({
        "b": pa.array(range(number), pa.int32()), "a": pa.array([own.b] * number, pa.int32()), "v": pa.array([v[b].as_py() if b in v else b"" for b in range(number)], pa.binary()),
        "t": pa.array([total] * number, pa.float64()), "own": pa.array([x.tobytes() if b == own.b else None for b in range(number)], pa.binary()),
    })


def _total(state: pa.Table) -> float:
    """Summed in the same order in every block."""
    return float(np.sum(state["t"].to_numpy()[np.argsort(state["a"].to_numpy())]))


def _start_nodes(own: Block, *, on_nodes: float, number: int) -> pa.Table:
    return _send_nodes(own, own.listed * on_nodes, number)


def _product_step(state: pa.Table, rows: pa.Table) -> pa.Table:
    """Products of the ends' masses put on edges with a continuation and moved one hop; what a node has left hops first-order."""
    if not rows.num_rows:  # no node falls into this block
        return state.select(["b", "a", "v"]).slice(0, 0)
    own, total = Block(rows), _total(state)
    ahead = own.received(state, "own") / total
    behind = own.received(state)[np.cumsum(_firsts(own.come_n, own.in_src)) - 1] / total
    goes_on = np.bincount(own.out_src, minlength=len(own.node)) > 0
    on = behind * ahead[own.in_dst] * goes_on[own.in_dst]
    return own.send(own.hop(on) + (ahead - own.heads(on))[own.out_src] * own.out_p, own.to_n)


def _gather_step(state: pa.Table, rows: pa.Table, *, c: float, on_nodes: float, number: int) -> pa.Table:
    own = Block(rows)
    return _send_nodes(own, c * own.heads(own.masses(state)) + (1 - c) * on_nodes * own.listed, number)


def _own_rows(state: pa.Table, rows: pa.Table) -> pa.Table:
    if not rows.num_rows:
        return pa.table({"query_id": np.zeros(0, np.int64), "id": np.zeros(0, np.int64), "r": np.zeros(0)})
    own = Block(rows)
    at = own.reached()
    return pa.table({"query_id": np.zeros(len(at), np.int64), "id": own.node[at], "r": own.received(state, "own")[at] / _total(state)})


class FlowBlocks:
    """Blocks of a graph and of continuations ``i, j, k`` weighted by a column; made once, read by every step until ``release``."""

    def __init__(self, g: Graph, rows: DataFrame, weight: str):
        self.m, self.n = g.edges.count(), g.nodes.count()
        self.number = max(1, math.ceil(self.m / EDGES_OF_BLOCK))
        at = lambda c: F.pmod(F.xxhash64(c), F.lit(self.number)).cast("int")

        def part(df: DataFrame, kind: int, b: str, o: Column, u: str, v: str | None, z: str | None, x: str | None) -> DataFrame:
            key = lambda c: F.lit(0).cast("long") if c is None else F.col(c)
            return df.select(at(b).alias("b"), F.lit(kind).alias("kind"), o.alias("o"), key(u).alias("u"), key(v).alias("v"), key(z).alias("z"), (F.lit(0.0) if x is None else F.col(x).cast("double")).alias("x"))

        none = F.lit(0)
        whole = rows.where(F.col("i").isNotNull() & F.col("j").isNotNull() & F.col("k").isNotNull() & F.col(weight).isNotNull())
        parts = part(g.edges, 0, "src", at("dst"), "src", "dst", None, "w").unionAll(part(g.edges, 1, "dst", at("src"), "src", "dst", None, None))
        parts = parts.unionAll(part(whole, 2, "j", none, "i", "j", "k", weight)).unionAll(part(g.nodes, 3, "id", none, "id", None, None, None))
        made = kept(parts.repartition(self.number, "b").groupBy("b").applyInArrow(build, "b int, " + ", ".join(f"`{c}` binary" for c in KINDS)))
        # a lost copy is made anew from the stored blocks
        self.table = made.repartition(self.number, "b").persist(StorageLevel.DISK_ONLY)
        self.table.count()
        free(self.table.sparkSession)

    def release(self) -> None:
        self.table.unpersist()

    def begin(self, f: Callable, columns: list[str], schema: str = SENT) -> DataFrame:
        return self.table.select("b", *columns).mapInArrow(partial(_starts, f), schema)

    def turn(self, state: DataFrame, f: Callable, columns: list[str], schema: str = SENT) -> DataFrame:
        return state.groupBy("b").cogroup(self.table.select("b", *columns).groupBy("b")).applyInArrow(f, schema)

    def edge_walk(self, c: float, **jump) -> tuple[DataFrame, Callable, Callable, Callable]:
        """Start and step of a walk over edges that jumps back with chance 1 - c, and its state as rows of edges and of nodes."""
        return (
            self.begin(partial(_start, **jump), OUT),
            lambda s: self.turn(s, partial(_step, c=c, **jump), OUT + HOP),
            lambda s: self.turn(s, _edge_rows, ["node", "in_src", "in_dst"], EDGE_MASS),
            lambda s: self.turn(s, partial(_node_rows, c=c, on_nodes=jump["on_nodes"]), ["node", "listed", "in_dst"], NODE_MASS),
        )

    def product_walk(self, c: float) -> tuple[DataFrame, Callable, Callable]:
        """Start and step of the walk that puts products of node masses on edges, and its state as rows of nodes."""
        how = {"on_nodes": 1.0 / max(1, self.n), "number": self.number}

        def step(s: DataFrame) -> DataFrame:
            moved = self.turn(s, _product_step, ["node", "to", "to_n", "out_src", "out_p", "in_src", *HOP])
            return self.turn(moved, partial(_gather_step, c=c, **how), [*OUT, "in_dst"], SENT_NODES)

        return self.begin(partial(_start_nodes, **how), OUT, SENT_NODES), step, lambda s: self.turn(s, _own_rows, ["node", "listed", "in_dst"], NODE_MASS)
