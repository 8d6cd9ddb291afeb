"""Walk ranks, PageRank, restart walks, SimRank and SimRank*, of order 1 and 2, exact or by series.

Order 2 keeps mass on edges: a hop depends on the edge that led to a node. Answers
are ``(query_id, id, r)``, and edge states can be had too. SimRank measures look
along reversed edges unless told otherwise.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from walkprox.operators.graph import Graph, transition1
from walkprox.operators.transition import FactoredFlow, gather_tails, heads, jump_edges, spread_to_edges
from walkprox.plans.iterate import Run, Stop, fixed_point, kept
from walkprox.plans.planner import check_all_pairs

NODE, EDGE = ["query_id", "id"], ["query_id", "src", "dst"]


def uniform(g: Graph) -> DataFrame:
    """One query whose mass is even over all nodes."""
    return g.nodes.select(F.lit(0).cast("long").alias("query_id"), "id", (F.lit(1.0) / F.lit(float(g.nodes.count()))).alias("r"))


def at_nodes(seeds: DataFrame) -> DataFrame:
    """One query per seed ``id``, all mass on it; the query is named by the node."""
    return seeds.select(F.col("id").alias("query_id"), "id", F.lit(1.0).alias("r"))


def scaled(df: DataFrame, value: str, by: float) -> DataFrame:
    return df.withColumn(value, F.col(value) * F.lit(by))


def added(parts: list[DataFrame], keys: list[str], value: str) -> DataFrame:
    """Sparse sum."""
    out = parts[0].select(*keys, value)
    for x in parts[1:]:
        out = out.unionByName(x.select(*keys, value))
    return out.groupBy(*keys).agg(F.sum(value).alias(value))


def node_step(p: DataFrame, r: DataFrame) -> DataFrame:
    """Mass one first-order hop on."""
    moved = r.join(p.select("src", "dst", "p"), F.col("id") == F.col("src"))
    return moved.groupBy("query_id", F.col("dst").alias("id")).agg(F.sum(F.col("r") * F.col("p")).alias("r"))


def node_pull(p: DataFrame, r: DataFrame) -> DataFrame:
    """Mean of successors' values."""
    moved = r.join(p.select("src", "dst", "p"), F.col("id") == F.col("dst"))
    return moved.groupBy("query_id", F.col("src").alias("id")).agg(F.sum(F.col("r") * F.col("p")).alias("r"))


def _refilled(moved: DataFrame, jump: DataFrame, keys: list[str], value: str, c: float, dangling: str) -> DataFrame:
    """c times the moved mass, and what the jump adds: 1 - c, or under ``restart`` all that is missing."""
    moved = scaled(moved, value, c)
    if dangling == "leak":
        return added([moved, scaled(jump, value, 1 - c)], keys, value)
    total = moved.groupBy("query_id").agg(F.sum(value).alias("_t"))
    back = jump.join(total, "query_id", "left").withColumn(value, F.col(value) * (1 - F.coalesce("_t", F.lit(0.0))))
    return added([moved, back], keys, value)


def walk_rank(g: Graph, model=None, *, stop: Stop = Stop(), average: bool = False) -> Run:
    """Mass of an endless walk without restarts. ``average`` halves each step with the state before, which settles periodic walks."""
    p = kept(transition1(g))
    damp = (lambda after, before, keys, v: added([scaled(after, v, 0.5), scaled(before, v, 0.5)], keys, v)) if average else (lambda after, before, keys, v: after)
    if model is None:
        return fixed_point(uniform(g), lambda r: damp(node_step(p, r), r, NODE, "r"), NODE, "r", stop)
    run = fixed_point(jump_edges(p, uniform(g)), lambda s: damp(model.step(s), s, EDGE, "s"), EDGE, "s", stop)
    run.edges, run.state = run.state, heads(run.state)
    return run


def rank(g: Graph, jump: DataFrame, model=None, *, c: float = 0.85, stop: Stop = Stop(), dangling: str = "leak", start: DataFrame | None = None) -> Run:
    """Mass of walks that jump back with chance 1 - c. ``jump`` is any mass ``(query_id, id, r)``; queries share each step.
    ``start`` is a state to begin with, say that of a graph before its last change: node mass, or edge mass with a model."""
    p = kept(transition1(g))
    if model is None:
        return fixed_point(jump if start is None else start, lambda r: _refilled(node_step(p, r), jump, NODE, "r", c, dangling), NODE, "r", stop)
    on_edges = kept(jump_edges(p, jump))
    run = fixed_point(on_edges if start is None else start, lambda s: _refilled(model.step(s), on_edges, EDGE, "s", c, dangling), EDGE, "s", stop)
    run.edges = run.state
    run.state = added([scaled(heads(run.edges), "r", c), scaled(jump, "r", 1 - c)], NODE, "r")
    return run


def _blocks(g: Graph, model):
    """The model in blocks, where it has them and is one of this very graph."""
    return model.blocks() if isinstance(model, FactoredFlow) and model.g is g else None


def _edge_walk(blocks, stop: Stop, c: float, on_edges: float | None, on_nodes: float | None) -> Run:
    start, step, edges, nodes = blocks.edge_walk(c, on_edges=on_edges, on_nodes=on_nodes)
    run = fixed_point(start, step, EDGE, "s", stop, rows=edges)
    last = run.state
    run.edges, run.state = edges(last), nodes(last)
    return run


def pagerank(g: Graph, model=None, **how) -> Run:
    blocks = _blocks(g, model) if not how.keys() - {"c", "stop"} else None
    if blocks:
        return _edge_walk(blocks, how.get("stop", Stop()), how.get("c", 0.85), None, 1.0 / max(1, blocks.n))
    return rank(g, kept(uniform(g)), model, **how)


def restart_walk(g: Graph, seeds: DataFrame, model=None, **how) -> Run:
    """One ranking per seed node."""
    return rank(g, at_nodes(seeds), model, **how)


def pagerank_by_linearity(g: Graph, model=None, **how) -> DataFrame:
    """PageRank as the mean of restart walks from every node."""
    all_ = restart_walk(g, g.nodes, model, **how).state
    n = g.nodes.count()
    return all_.groupBy("id").agg((F.sum("r") / n).alias("r")).select(F.lit(0).cast("long").alias("query_id"), "id", "r")


# -- series ---------------------------------------------------------------------------


def path_series(g: Graph, start: DataFrame, weight: Callable[[int, int], float], length: int, model=None, *, depth: int | None = None) -> DataFrame:
    """Sum over a, b up to ``length`` of weight(a, b) times a hops on from the start, then b hops back.

    Two passes: forward, keeping each step's node mass; backward, folding the weighted
    masses in one at a time. Cost per query is one sparse product per hop.
    """
    p = kept(transition1(g))
    masses, state = [start], None
    for a in range(1, length + 1):
        if model is None:
            masses.append(kept(node_step(p, masses[-1])))
        else:
            state = kept(jump_edges(p, start) if a == 1 else model.step(state))
            masses.append(heads(state))
    deepest = length if depth is None else depth

    # all forward masses as one table, read once for each number of hops back
    whole = kept(reduce(DataFrame.unionByName, [m.select(*NODE, "r", F.lit(a).alias("a")) for a, m in enumerate(masses)]))

    def h(b: int) -> DataFrame | None:
        own = {a: weight(a, b) for a in range(length + 1) if weight(a, b)}
        if not own:
            return None
        if len(own) == 1:
            (a, w), = own.items()
            return scaled(whole.where(F.col("a") == a).drop("a"), "r", w)
        by = F.element_at(F.create_map(*[F.lit(x) for item in own.items() for x in item]), F.col("a"))
        return whole.where(F.col("a").isin(list(own))).groupBy(*NODE).agg(F.sum(F.col("r") * by).alias("r"))

    back = None
    for b in range(deepest, 0, -1):
        own = h(b)
        if model is None:
            pulled = None if back is None else node_pull(p, back)
            parts = [x for x in (own, pulled) if x is not None]
            back = kept(added(parts, NODE, "r")) if parts else None
        else:
            spread = None if own is None else spread_to_edges(g, own)
            pulled = None if back is None else model.pull(back)
            parts = [x for x in (spread, pulled) if x is not None]
            back = kept(added(parts, EDGE, "s")) if parts else None
    ends = [h(0)] + ([] if back is None else [node_pull(p, back) if model is None else gather_tails(p, back)])
    return added([x for x in ends if x is not None], NODE, "r")


def meeting_mass(g: Graph, seeds: DataFrame, a: int, b: int, model=None) -> DataFrame:
    """``query_id, id, r``: mass of all paths of a hops on from the query and b hops back to a node."""
    return path_series(g, at_nodes(seeds), lambda x, y: 1.0 if (x, y) == (a, b) else 0.0, max(a, b), model, depth=b)


def restart_series(g: Graph, seeds: DataFrame, model=None, *, c: float = 0.85, length: int = 20) -> DataFrame:
    return path_series(g, at_nodes(seeds), lambda a, b: (1 - c) * c**a if b == 0 else 0.0, length, model, depth=0)


def simrank_from(g: Graph, seeds: DataFrame, model=None, *, c: float = 0.6, eta: int = 20, direction: str = "reversed") -> DataFrame:
    """SimRank of all nodes to each seed, cut after ``eta`` hops each way (error at most c^(eta+1)). ``model`` belongs to the graph walked on."""
    own = g.reverse() if direction == "reversed" else g
    return path_series(own, at_nodes(seeds), lambda a, b: (1 - c) * c**a if a == b else 0.0, eta, model)


def simrank_star_from(g: Graph, seeds: DataFrame, model=None, *, c: float = 0.6, length: int = 20, direction: str = "reversed") -> DataFrame:
    own = g.reverse() if direction == "reversed" else g
    return path_series(own, at_nodes(seeds), lambda a, b: (1 - c) * (c / 2) ** (a + b) * math.comb(a + b, a) if a + b <= length else 0.0, length, model)


def simrank_pairs(g: Graph, pairs: DataFrame, model=None, **how) -> DataFrame:
    """``i, j, r`` for given pairs, from one pass over the distinct first nodes."""
    found = simrank_from(g, pairs.select(F.col("i").alias("id")).distinct(), model, **how)
    return pairs.join(found.select(F.col("query_id").alias("i"), F.col("id").alias("j"), "r"), ["i", "j"], "left").select("i", "j", F.coalesce("r", F.lit(0.0)).alias("r"))


# -- all pairs, for small graphs -----------------------------------------------------------


def _identity(g: Graph, value: float) -> DataFrame:
    return g.nodes.select(F.col("id").alias("query_id"), "id", F.lit(value).alias("r"))


def _turned(df: DataFrame) -> DataFrame:
    """Transpose of a node matrix."""
    return df.select(F.col("id").alias("query_id"), F.col("query_id").alias("id"), "r")


def _turned_edges(df: DataFrame) -> DataFrame:
    """Transpose of an edge matrix, whose columns are named by structs."""
    return df.select(F.struct("src", "dst").alias("query_id"), F.col("query_id")["src"].alias("src"), F.col("query_id")["dst"].alias("dst"), "s")


def _same_head(g: Graph, value: float) -> DataFrame:
    """Pairs of edges with one head, as an edge matrix."""
    other = g.edges.select(F.struct("src", "dst").alias("query_id"), "dst")
    return g.edges.select("src", "dst").join(other, "dst").select("query_id", "src", "dst", F.lit(value).alias("s"))


def simrank(g: Graph, model=None, *, c: float = 0.6, form: str = "series", weighted: bool = True, stop: Stop = Stop(), direction: str = "reversed") -> Run:
    """All pairs. ``pinned``: a node is 1 to itself, and neighbour pairs are averaged; ``series``: the matrix form.
    Order 2 (with a model) has the series form."""
    own = g.reverse() if direction == "reversed" else g
    if not weighted:
        own = Graph(own.edges.withColumn("w", F.lit(1.0)), own.nodes)
    p = kept(transition1(own))
    half = lambda r: _turned(node_pull(p, r))
    if model is not None:
        check_all_pairs(own)
        base = kept(_same_head(own, 1 - c))
        run = fixed_point(base, lambda s: added([scaled(_turned_edges(model.pull(_turned_edges(model.pull(s)))), "s", c), base], EDGE, "s"), EDGE, "s", stop, "max")
        run.edges = run.state
        right = gather_tails(p, run.edges)  # query: edge, id: node
        left = gather_tails(p, right.select(F.col("id").alias("query_id"), F.col("query_id")["src"].alias("src"), F.col("query_id")["dst"].alias("dst"), F.col("r").alias("s")))
        run.state = added([scaled(left, "r", c), _identity(own, 1 - c)], NODE, "r")
        return run
    if form == "pinned":
        pin = lambda r: added([scaled(half(half(r)), "r", c).where("query_id != id"), _identity(own, 1.0)], NODE, "r")
        return fixed_point(_identity(own, 1.0), pin, NODE, "r", stop, "max")
    return fixed_point(_identity(own, 1 - c), lambda r: added([scaled(half(half(r)), "r", c), _identity(own, 1 - c)], NODE, "r"), NODE, "r", stop, "max")


def simrank_star(g: Graph, model=None, *, c: float = 0.6, stop: Stop = Stop(), direction: str = "reversed") -> Run:
    """All pairs of SimRank*. Order 2 runs in three stages: pairs of edges, edge to node, pairs of nodes."""
    own = g.reverse() if direction == "reversed" else g
    p = kept(transition1(own))
    if model is None:

        def step(r: DataFrame) -> DataFrame:
            one = scaled(node_pull(p, r), "r", c / 2)
            return added([one, _turned(one), _identity(own, 1 - c)], NODE, "r")

        return fixed_point(_identity(own, 1 - c), step, NODE, "r", stop, "max")
    check_all_pairs(own)
    base = kept(_same_head(own, 1 - c))

    def edges(s: DataFrame) -> DataFrame:
        one = scaled(model.pull(s), "s", c / 2)
        return added([one, _turned_edges(one), base], EDGE, "s")

    first = fixed_point(base, edges, EDGE, "s", stop, "max")
    right = gather_tails(p, first.state)  # query: edge, id: node
    fixed = kept(right.select(F.col("id").alias("query_id"), F.col("query_id")["src"].alias("src"), F.col("query_id")["dst"].alias("dst"), (F.col("r") * (c / 2)).alias("s")))
    heads_ = own.edges.select(F.col("dst").alias("query_id"), "src", "dst", F.lit(1 - c).alias("s"))
    second = fixed_point(kept(added([heads_, fixed], EDGE, "s")), lambda s: added([scaled(model.pull(s), "s", c / 2), heads_, fixed], EDGE, "s"), EDGE, "s", stop, "max")
    one = scaled(gather_tails(p, second.state), "r", c / 2)
    second.edges, second.state = first.state, added([one, _turned(one), _identity(own, 1 - c)], NODE, "r")
    return second


# -- rival rankings -----------------------------------------------------------------------


def memory_pagerank(g: Graph, model, *, c: float = 0.85, stop: Stop = Stop()) -> Run:
    """The edge chain with a jump to a random edge, so that a walk forgets its first-order start."""
    blocks = _blocks(g, model)
    if blocks:
        return _edge_walk(blocks, stop, c, 1.0 / max(1, blocks.m), None)
    m = g.edges.count()
    jump = kept(g.edges.select(F.lit(0).cast("long").alias("query_id"), "src", "dst", F.lit(1.0 / max(1, m)).alias("s")))
    run = fixed_point(jump, lambda s: added([scaled(model.step(s), "s", c), scaled(jump, "s", 1 - c)], EDGE, "s"), EDGE, "s", stop)
    run.edges, run.state = run.state, heads(run.state)
    return run


def multilinear_pagerank(g: Graph, model, *, c: float = 0.45, stop: Stop = Stop()) -> Run:
    """Edge mass replaced by the product of its ends' masses; pairs that are no edge with a continuation hop first-order. Rescaled each step."""
    blocks = _blocks(g, model)
    if blocks:
        start, step, nodes = blocks.product_walk(c)
        run = fixed_point(start, step, NODE, "r", stop, rows=nodes)
        run.state = nodes(run.state)
        return run
    p, base = kept(transition1(g)), kept(uniform(g))
    known = kept(model.known())

    def step(x: DataFrame) -> DataFrame:
        x = x.select("query_id", "id", "r")
        xi, xj = x.select(F.col("id").alias("src"), F.col("r").alias("ri")), x.select(F.col("id").alias("j"), F.col("r").alias("rj"))
        # read twice here, and what comes of it twice below: written, so that steps in a row do not multiply
        on = kept(known.join(xi, "src").join(xj.withColumnRenamed("j", "dst"), "dst").select(F.lit(0).cast("long").alias("query_id"), "src", "dst", (F.col("ri") * F.col("rj")).alias("s")))
        second = heads(model.step(on))
        used = on.groupBy(F.col("dst").alias("j")).agg(F.sum("s").alias("u"))
        rest = xj.join(used, "j", "left").select(F.lit(0).cast("long").alias("query_id"), F.col("j").alias("id"), (F.col("rj") - F.coalesce("u", F.lit(0.0))).alias("r"))
        moved = added([second, node_step(p, rest)], NODE, "r")
        new = kept(added([scaled(moved, "r", c), scaled(base, "r", 1 - c)], NODE, "r"))
        total = new.groupBy("query_id").agg(F.sum("r").alias("_t"))
        return new.join(total, "query_id").select("query_id", "id", (F.col("r") / F.col("_t")).alias("r"))

    return fixed_point(base, step, NODE, "r", stop)
