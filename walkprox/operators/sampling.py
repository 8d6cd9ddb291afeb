"""Estimates from random paths, with draws that any retry repeats.

Walkers of all queries advance together, one hop per step, and each step is written
once to the shared folder. A hop joins walkers to the options of where they are; a
node of many options is dealt in slices, and a walker first draws its slice from the
slices' totals, then meets that one alone. Where the graph is proven small, ``fast``
walks are made whole by a kernel in each task instead.
"""

from __future__ import annotations

import math
import uuid
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Observation, Window
from pyspark.sql import functions as F

from walkprox.functions.rng import draw_length, u01
from walkprox.functions.walk_kernel import fits, sampled_hits
from walkprox.operators.graph import Graph, transition1
from walkprox.operators.measures import node_step, uniform
from walkprox.operators.transition import FactoredMix, StoredTransition, jump_edges
from walkprox.plans.iterate import kept, shared_dir


@dataclass
class PickTable:
    """Options by key: ``keys, _part, options, tops``, and for keys of several slices ``keys, ends``, the slices' running totals."""

    keys: list[str]
    slices: DataFrame
    wide: DataFrame | None


def pick_table(rows: DataFrame, keys: list[str], value: str, p: str = "p", chunk: int = 256) -> PickTable:
    """Options of each key in order of their values, with running probabilities; those of a key with more than ``chunk`` are dealt to slices by hash."""
    rows = rows.select(*keys, F.col(value).alias("_option"), F.col(p).alias("_p"))
    wide = kept(rows.groupBy(*keys).agg(F.count("*").alias("_n")).where(F.col("_n") > chunk))
    several = bool(wide.limit(1).count())
    part = F.lit(0)
    if several:
        rows = rows.join(wide, keys, "left")
        part = F.when(F.col("_n").isNull(), 0).otherwise(F.pmod(F.xxhash64("_option"), F.ceil(F.col("_n") / chunk))).cast("int")
    w = Window.partitionBy(*keys, "_part").orderBy("_option")
    running = rows.withColumn("_part", part).withColumn("_top", F.sum("_p").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    listed = F.sort_array(F.collect_list(F.struct(F.round("_top", 12).alias("top"), F.col("_option").alias("option"))))
    slices = kept(running.groupBy(*keys, "_part").agg(listed.alias("_list")).select(*keys, "_part", F.transform("_list", lambda e: e["option"]).alias("options"), F.transform("_list", lambda e: e["top"]).alias("tops")))
    if not several:
        return PickTable(keys, slices, None)
    totals = slices.join(wide, keys, "left_semi").select(*keys, "_part", F.element_at("tops", -1).alias("_t"))
    before = Window.partitionBy(*keys).orderBy("_part").rowsBetween(Window.unboundedPreceding, 0)
    ends = totals.withColumn("_end", F.sum("_t").over(before)).groupBy(*keys).agg(F.sort_array(F.collect_list(F.struct("_part", "_end"))).alias("_ends"))
    return PickTable(keys, slices, kept(ends.select(*keys, F.transform("_ends", lambda e: e["_part"]).alias("parts"), F.transform("_ends", lambda e: e["_end"]).alias("ends"))))


def _place(tops: str, u: Column) -> Column:
    """Index of the first running total above u; the last one is open at the top."""
    return F.least(F.size(F.filter(tops, lambda t: t <= u)), F.size(tops) - 1)


def pick(walkers: DataFrame, table: PickTable, on: dict[str, str], u: Column, out: str) -> DataFrame:
    """Each walker with an option drawn by ``u``; walkers without options are lost."""
    keep = [c for c in walkers.columns if c != out]
    drawn = walkers.withColumn("_u", u).withColumn("_own", F.lit(0))
    same = lambda side: F.expr(" AND ".join(f"{mine} = {side}_{theirs}" for mine, theirs in on.items()))
    if table.wide is not None:
        wide = table.wide.select(*[F.col(k).alias(f"w_{k}") for k in table.keys], "parts", "ends")
        drawn = drawn.join(wide, same("w"), "left").withColumn("_at", _place("ends", F.col("_u")))
        below = F.when(F.col("_at") > 0, F.get("ends", F.col("_at") - 1)).otherwise(0.0)
        several = F.col("parts").isNotNull()
        drawn = drawn.select(*keep, F.when(several, F.get("parts", F.col("_at"))).otherwise(0).alias("_own"), F.when(several, F.col("_u") - below).otherwise(F.col("_u")).alias("_u"))
    side = table.slices.select(*[F.col(k).alias(f"s_{k}") for k in table.keys], "_part", "options", "tops")
    return drawn.join(side, same("s") & (F.col("_own") == F.col("_part"))).select(*keep, F.get("options", _place("tops", F.col("_u"))).alias(out))


class Trail:
    """The walkers after each step, one folder a step, so that no hop is made twice."""

    def __init__(self, like: DataFrame):
        self.spark, self.schema = like.sparkSession, like.schema
        self.place = f"{shared_dir(self.spark)}/trail-{uuid.uuid4().hex}"

    def put(self, walkers: DataFrame, step: int, goes_on: Column) -> int:
        """Write a step; how many of its walkers go on."""
        seen = Observation()
        walkers.observe(seen, F.count(F.when(goes_on, 1)).alias("n")).write.parquet(f"{self.place}/step={step}")
        return seen.get["n"]

    def at(self, step: int) -> DataFrame:
        return self.spark.read.schema(self.schema).parquet(f"{self.place}/step={step}")

    def all(self) -> DataFrame:
        """All steps' walkers, with ``step``."""
        fields = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in self.schema)
        return self.spark.read.schema(f"{fields}, step int").parquet(self.place)


class MixedHops:
    """Second-order hops of the mixing model without its table of transitions.

    A hop is first-order from the current node with chance (1 - alpha) / n of its edge, n being the edge's
    normaliser, and else goes to a node that the previous one leads to as well, so only closed triads are stored.
    Nothing is proposed in vain, so no loop until acceptance is needed.
    """

    def __init__(self, model: FactoredMix, first: PickTable):
        self.alpha, self.norm, self.first = model.alpha, model.norm, first
        self.shared = None
        if model.triads is not None:
            total = model.triads.groupBy("i", "j").agg(F.sum("p").alias("_t"))
            shares = model.triads.join(total, ["i", "j"]).select("i", "j", "k", (F.col("p") / F.col("_t")).alias("p"))
            self.shared = pick_table(shares, ["i", "j"], "k")

    def hop(self, walkers: DataFrame, way: Column, u: Column, out: str) -> DataFrame:
        if self.shared is None:
            return pick(walkers, self.first, {"cur": "src"}, u, out)
        n = self.norm.select(F.col("src").alias("prev"), F.col("dst").alias("cur"), F.col("n").alias("_n"))
        chosen = walkers.withColumn("_way", way).join(n, ["prev", "cur"]).withColumn("_own", F.col("_way") * F.col("_n") < 1 - self.alpha)
        own = pick(chosen.where("_own"), self.first, {"cur": "src"}, u, out)
        shared = pick(chosen.where("NOT _own"), self.shared, {"prev": "i", "cur": "j"}, u, out)
        return own.unionByName(shared).drop("_way", "_n", "_own")


def spawn(seeds: DataFrame, c: float, n_paths: int, seed: int, mode: str) -> DataFrame:
    """``query_id, walk, len, prev, cur``: walkers of all queries with lengths drawn at birth."""
    w = seeds.select(F.col("id").alias("query_id"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n_paths - 1).cast("long"))).alias("walk"))
    return w.select("query_id", "walk", draw_length(u01(seed, F.col("query_id"), F.col("walk"), F.lit("len"), mode=mode), c).alias("len"), F.col("query_id").alias("prev"), F.col("query_id").alias("cur"))


def _u(seed: int, mode: str, step: int, lane: str) -> Column:
    return u01(seed, F.col("query_id"), F.col("walk"), F.lit(step), F.lit(lane), mode=mode)


def _trail(g: Graph, seeds: DataFrame, model: StoredTransition | FactoredMix | None, c: float, n_paths: int, max_len: int, seed: int, mode: str) -> Trail:
    """Restart walks of all seeds, step by step: ``query_id, walk, len, prev, cur``."""
    first = pick_table(transition1(g), ["src"], "dst")
    mixed = MixedHops(model, first) if isinstance(model, FactoredMix) else None
    second = None if model is None or mixed else pick_table(model.rows, ["i", "j"], "k")
    walkers = spawn(seeds, c, n_paths, seed, mode).where(F.col("len") <= max_len)
    trail = Trail(walkers)
    going = trail.put(walkers, 0, F.col("len") > 0)
    for t in range(1, max_len + 1):
        if not going:
            break
        front = trail.at(t - 1).where(F.col("len") >= t)
        if t > 1 and mixed:
            stepped = mixed.hop(front, _u(seed, mode, t, "m"), _u(seed, mode, t, "f"), "next")
        elif t > 1 and second is not None:
            stepped = pick(front, second, {"prev": "i", "cur": "j"}, _u(seed, mode, t, "f"), "next")
        else:
            stepped = pick(front, first, {"cur": "src"}, _u(seed, mode, t, "f"), "next")
        going = trail.put(stepped.select("query_id", "walk", "len", F.col("cur").alias("prev"), F.col("next").alias("cur")), t, F.col("len") > t)
    return trail


def restart_walk_sampled(g: Graph, seeds: DataFrame, model: StoredTransition | FactoredMix | None = None, *, c: float = 0.85, n_paths: int = 1000, max_len: int = 60, seed: int = 1, mode: str = "portable", counts: bool = False) -> DataFrame:
    """``query_id, id, r``: share of walks that end at a node. Stuck walks and those longer than ``max_len`` end nowhere and still count in the total.

    ``counts`` gives ``hits`` instead of shares. ``fast`` draws on a graph of few edges (see ``walk_kernel.fits``) are walked whole in each task.
    """
    if mode == "fast" and fits(g, model):
        hits = sampled_hits(g, seeds, model, c=c, n_paths=n_paths, max_len=max_len, seed=seed)
    else:
        ends = _trail(g, seeds, model, c, n_paths, max_len, seed, mode).all().where("step = len")
        hits = ends.groupBy("query_id", F.col("cur").alias("id")).agg(F.count("*").alias("hits"))
    return hits if counts else hits.select("query_id", "id", (F.col("hits") / F.lit(float(n_paths))).alias("r"))


def walk_counters(g: Graph, seeds: DataFrame, model: StoredTransition | FactoredMix | None = None, *, c: float = 0.85, n_paths: int = 1000, max_len: int = 60, seed: int = 1, mode: str = "portable") -> DataFrame:
    """``query_id, paths, hops, ended, stuck, too_long``: what the sampler's walks cost, as walked."""
    trail = _trail(g, seeds, model, c, n_paths, max_len, seed, mode).all()
    born = spawn(seeds, c, n_paths, seed, mode).groupBy("query_id").agg(F.count("*").alias("paths"), F.count(F.when(F.col("len") > max_len, 1)).alias("too_long"))
    walked = trail.groupBy("query_id").agg(F.count(F.when(F.col("step") > 0, 1)).alias("hops"), F.count(F.when(F.col("step") == F.col("len"), 1)).alias("ended"))
    both = born.join(walked, "query_id", "left").na.fill(0, ["hops", "ended"])
    return both.select("query_id", "paths", "hops", "ended", (F.col("paths") - F.col("too_long") - F.col("ended")).alias("stuck"), "too_long")


def pagerank_sampled(g: Graph, model: StoredTransition | None = None, *, paths_per_node: int = 20, **how) -> DataFrame:
    """Restart walks from every node in one frontier, averaged."""
    n = g.nodes.count()
    ends = restart_walk_sampled(g, g.nodes, model, n_paths=paths_per_node, **how)
    return ends.groupBy("id").agg((F.sum("r") / n).alias("r")).select(F.lit(0).cast("long").alias("query_id"), "id", "r")


def merge_samples(a: DataFrame, n_a: int, b: DataFrame, n_b: int) -> DataFrame:
    """Two estimates from different walks as one."""
    parts = a.withColumn("r", F.col("r") * n_a).unionByName(b.withColumn("r", F.col("r") * n_b))
    return parts.groupBy("query_id", "id").agg((F.sum("r") / (n_a + n_b)).alias("r"))


def sample_stats(seeds: DataFrame, c: float, n_paths: int, max_len: int, seed: int = 1, mode: str = "portable") -> DataFrame:
    """Per query: paths, mean length, and paths longer than the limit."""
    w = spawn(seeds, c, n_paths, seed, mode)
    return w.groupBy("query_id").agg(F.count("*").alias("paths"), F.sum("len").alias("hops_planned"), F.sum(F.when(F.col("len") > max_len, 1).otherwise(0)).cast("long").alias("too_long"))


# -- meeting paths --------------------------------------------------------------------------


def visit_prior(g: Graph, eta: int) -> DataFrame:
    """``id, t, x``: mass at a node after t first-order hops from an even start."""
    p = kept(transition1(g))
    x = kept(uniform(g))
    out = x.select("id", F.lit(0).cast("long").alias("t"), F.col("r").alias("x"))
    for t in range(1, eta + 1):
        x = kept(node_step(p, x))
        out = out.unionByName(x.select("id", F.lit(t).cast("long").alias("t"), F.col("r").alias("x")))
    return out


def edge_prior(g: Graph, model: StoredTransition, eta: int) -> DataFrame:
    """``src, dst, t, y``: mass on an edge as the t-th hop from an even start."""
    p = kept(transition1(g))
    y = kept(jump_edges(p, uniform(g)))
    out = y.select("src", "dst", F.lit(1).cast("long").alias("t"), F.col("s").alias("y"))
    for t in range(2, eta + 1):
        y = kept(model.step(y))
        out = out.unionByName(y.select("src", "dst", F.lit(t).cast("long").alias("t"), F.col("s").alias("y")))
    return out


def meeting_sampled(g: Graph, seeds: DataFrame, model: StoredTransition | None = None, *, kind: str = "simrank", c: float = 0.6, n_paths: int = 1000, eta: int = 20, seed: int = 1, mode: str = "portable", direction: str = "reversed") -> DataFrame:
    """One-sided estimates of SimRank (``a`` hops on, ``a`` back) or SimRank* (a random split of the length).

    Hops back are weighted by the mass of an even start, so that every path meets its
    query by design; a path scores how likely its turning point is. Lengths over ``eta`` are skipped and count.
    """
    own = g.reverse() if direction == "reversed" else g
    n = float(own.nodes.count())
    w = spawn(seeds, c, n_paths, seed, mode)
    if kind == "simrank":
        w = w.where(F.col("len") <= eta).withColumn("a", F.col("len")).withColumn("b", F.col("len"))
    else:
        coin = lambda k: F.when(u01(seed, F.col("query_id"), F.col("walk"), k, F.lit("coin"), mode=mode) < 0.5, 1).otherwise(0)
        heads_ = F.when(F.col("len") > 0, F.aggregate(F.transform(F.sequence(F.lit(1).cast("long"), F.col("len")), coin), F.lit(0), lambda x, y: x + y)).otherwise(0)
        w = w.where(F.col("len") <= eta).withColumn("a", heads_.cast("long")).withColumn("b", F.col("len") - F.col("a"))
    w = w.select("query_id", "walk", "a", "b", "prev", "cur")
    first = pick_table(transition1(own), ["src"], "dst")
    second = None if model is None else pick_table(model.rows, ["i", "j"], "k")
    trail = Trail(w)
    going = trail.put(w, 0, F.col("a") > 0)
    for t in range(1, eta + 1):
        if not going:
            break
        front = trail.at(t - 1).where(F.col("a") >= t)
        moved = pick(front, first, {"cur": "src"}, _u(seed, mode, t, "f"), "next") if t == 1 or second is None else pick(front, second, {"prev": "i", "cur": "j"}, _u(seed, mode, t, "f"), "next")
        going = trail.put(moved.select("query_id", "walk", "a", "b", F.col("cur").alias("prev"), F.col("next").alias("cur")), t, F.col("a") > t)
    turned = trail.all().where("step = a").drop("step")
    p = kept(transition1(own))
    if model is None:
        prior = kept(visit_prior(own, eta))
        weighed = p.join(prior.select(F.col("id").alias("src"), "t", "x"), "src").select(F.col("dst").alias("k"), (F.col("t") + 1).alias("t"), F.col("src").alias("j"), (F.col("p") * F.col("x")).alias("q"))
        total = weighed.groupBy("k", "t").agg(F.sum("q").alias("z"))
        table = pick_table(weighed.join(total, ["k", "t"]).withColumn("p", F.col("q") / F.col("z")), ["k", "t"], "j")
        # a path that turns back by no hop is at its end
        scored = turned.join(prior.select(F.col("id").alias("cur"), F.col("t").alias("b"), "x"), ["cur", "b"]).select("query_id", "walk", "cur", F.col("b").alias("t"), F.when(F.col("b") == 0, 1.0).otherwise(F.col("x") * n).alias("delta"))
        back = Trail(scored)
        going = back.put(scored, 0, F.col("t") > 0)
        for step in range(eta):
            if not going:
                break
            moved = pick(back.at(step).where("t > 0"), table, {"cur": "k", "t": "t"}, _u(seed, mode, step, "b"), "next")
            going = back.put(moved.select("query_id", "walk", F.col("next").alias("cur"), (F.col("t") - 1).alias("t"), "delta"), step + 1, F.col("t") > 0)
        over = back.all().where("t = 0").select("query_id", F.col("cur").alias("id"), "delta")
    else:
        over = turned.where("b = 0").select("query_id", F.col("cur").alias("id"), F.lit(1.0).alias("delta"))
        y = kept(edge_prior(own, model, eta))
        x = y.groupBy(F.col("dst").alias("id"), "t").agg(F.sum("y").alias("x"))
        inward = y.join(x.withColumnRenamed("id", "dst"), ["dst", "t"]).select("dst", "t", "src", (F.col("y") / F.col("x")).alias("p"))
        enter = pick_table(inward, ["dst", "t"], "src")
        before = model.rows.join(y.select(F.col("src").alias("i"), F.col("dst").alias("j"), "t", "y"), ["i", "j"]).select("j", "k", (F.col("t") + 1).alias("t"), "i", (F.col("p") * F.col("y")).alias("q"))
        total = before.groupBy("j", "k", "t").agg(F.sum("q").alias("z"))
        table = pick_table(before.join(total, ["j", "k", "t"]).withColumn("p", F.col("q") / F.col("z")), ["j", "k", "t"], "i")
        scored = turned.where("b > 0").join(x.select(F.col("id").alias("cur"), F.col("t").alias("b"), "x"), ["cur", "b"]).select("query_id", "walk", "cur", F.col("b").alias("t"), (F.col("x") * n).alias("delta"))
        front = pick(scored, enter, {"cur": "dst", "t": "t"}, _u(seed, mode, 0, "e"), "tail")
        back = Trail(front)
        going = back.put(front, 0, F.col("t") > 1)
        for step in range(1, eta + 1):
            if not going:
                break
            moved = pick(back.at(step - 1).where("t > 1"), table, {"tail": "j", "cur": "k", "t": "t"}, _u(seed, mode, step, "b"), "next")
            going = back.put(moved.select("query_id", "walk", F.col("tail").alias("cur"), (F.col("t") - 1).alias("t"), "delta", F.col("next").alias("tail")), step, F.col("t") > 1)
        over = over.unionByName(back.all().where("t = 1").select("query_id", F.col("tail").alias("id"), "delta"))
    return over.groupBy("query_id", "id").agg((F.sum("delta") / F.lit(float(n_paths))).alias("r"))


def simrank_two_sided(g: Graph, seeds: DataFrame, *, c: float = 0.6, n_paths: int = 100, eta: int = 10, seed: int = 1, mode: str = "portable", direction: str = "reversed") -> DataFrame:
    """The rival sampler: for each node its own pairs of paths, one from the query and one from the node, scored c^t at the first step where they meet.

    Estimates the pinned form. Every node of every query has ``n_paths`` pairs of walkers, so it costs nodes times paths times hops.
    """
    own = g.reverse() if direction == "reversed" else g
    table = pick_table(transition1(own), ["src"], "dst")
    walks = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n_paths - 1).cast("long"))).alias("walk")
    # the stated queries, few by design, meet all nodes
    pairs = own.nodes.select("id").join(F.broadcast(seeds.select(F.col("id").alias("query_id"))), F.col("id") != F.col("query_id"))
    both = pairs.select("query_id", "id", walks).select("*", F.col("query_id").alias("a"), F.col("id").alias("b"))
    trail = Trail(both)
    going = trail.put(both, 0, F.lit(True))
    draw = lambda t, lane: u01(seed, F.col("query_id"), F.col("id"), F.col("walk"), F.lit(t), F.lit(lane), mode=mode)
    for t in range(1, eta + 1):
        if not going:
            break
        front = trail.at(t - 1).where("a != b")
        moved = pick(pick(front, table, {"a": "src"}, draw(t, "q"), "a2"), table, {"b": "src"}, draw(t, "i"), "b2")
        going = trail.put(moved.select("query_id", "id", "walk", F.col("a2").alias("a"), F.col("b2").alias("b")), t, F.col("a") != F.col("b"))
    met = trail.all().where("a = b").groupBy("query_id", "id").agg((F.sum(F.pow(F.lit(c), F.col("step"))) / float(n_paths)).alias("r"))
    return met.unionByName(seeds.select(F.col("id").alias("query_id"), "id", F.lit(1.0).alias("r")))


# -- sample sizes ---------------------------------------------------------------------------


def paths_needed(eps: float | Column, delta: float, kind: str = "restart", n: int = 1, r: float | Column = 1.0) -> int | Column:
    """Paths that keep the chance of an error of ``eps`` or more within ``delta``."""
    whole = F.ceil if isinstance(eps, Column) or isinstance(r, Column) else math.ceil
    if kind == "restart":
        return whole(math.log(2 / delta) / (2 * eps * eps))
    upper = (2 * n * r + 2 * n * eps / 3) * math.log(1 / delta) / (eps * eps)
    return whole(upper if kind == "simrank_upper" else 2 * n * r * math.log(1 / delta) / (eps * eps))


def error_bound(eps: Column, paths: int | Column, kind: str = "restart", n: int = 1, r: Column | float = 1.0) -> Column:
    """Bound on the chance of an error of ``eps`` or more."""
    r = F.lit(r) if isinstance(r, float) else r
    if kind == "restart":
        return F.least(F.lit(1.0), 2 * F.exp(-2.0 * paths * eps * eps))
    if kind == "simrank_lower":
        return F.exp(-paths * eps * eps / (2 * n * r))
    return F.exp(-paths * eps * eps / (2 * n * r + 2 * n * eps / 3))
