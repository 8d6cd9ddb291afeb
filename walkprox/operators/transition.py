"""Second-order transition models and their products with edge vectors.

An edge vector is ``(query_id, src, dst, s)``, a node vector ``(query_id, id, r)``. A
model gives ``step(state)``, the transposed product that moves edge mass one hop on,
and ``pull(z)``, the plain product. Mixing can stay factored: then no table of
transitions exists and a product costs the number of edges and closed triads.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from walkprox.operators.flow_blocks import FlowBlocks
from walkprox.operators.graph import Graph, closed_triads, edge_ids, line_graph, transition1
from walkprox.plans.iterate import kept


def followed(visits: DataFrame, seq: list[str], order: list[str], node: str) -> DataFrame:
    """``i, j, k``: each visit with the two after it in its sequence, null where there are none. Stored, it spares ``bigrams`` and ``trigrams`` the sort."""
    w = Window.partitionBy(*seq).orderBy(*order)
    return visits.select(F.col(node).alias("i"), F.lead(node, 1).over(w).alias("j"), F.lead(node, 2).over(w).alias("k"))


def trigrams(visits: DataFrame, seq: list[str], order: list[str], node: str, known: DataFrame | None = None) -> DataFrame:
    """``i, j, k, cnt`` over three visits in a row of one sequence. ``known``: the visits as ``followed``, where they have been stored."""
    three = followed(visits, seq, order, node) if known is None else known
    return three.where(F.col("k").isNotNull()).groupBy("i", "j", "k").agg(F.count("*").alias("cnt"))


def trigrams_from_arrays(paths: DataFrame, path: str = "path") -> DataFrame:
    """The same from one array of visits per row, without a sort."""
    p, n = F.col(path), F.size(path)
    at = F.when(n >= 3, F.sequence(F.lit(1), n - 2))
    rows = paths.select(F.explode(F.transform(at, lambda a: F.struct(F.element_at(p, a).alias("i"), F.element_at(p, a + 1).alias("j"), F.element_at(p, a + 2).alias("k")))).alias("t"))
    return rows.groupBy("t.i", "t.j", "t.k").agg(F.count("*").alias("cnt"))


def bigrams(visits: DataFrame, seq: list[str], order: list[str], node: str, known: DataFrame | None = None) -> DataFrame:
    """``src, dst, w``: visits in succession, as weighted edges. ``known`` as for trigrams."""
    two = (followed(visits, seq, order, node) if known is None else known).select(F.col("i").alias("src"), F.col("j").alias("dst"))
    return two.where(F.col("dst").isNotNull()).groupBy("src", "dst").agg(F.count("*").cast("double").alias("w"))


@dataclass
class StoredTransition:
    """Rows ``i, j, k, p``."""

    rows: DataFrame

    def step(self, state: DataFrame) -> DataFrame:
        """Mass of (i, j) goes to (j, k)."""
        moved = state.join(self.rows, (F.col("src") == F.col("i")) & (F.col("dst") == F.col("j")))
        return moved.groupBy("query_id", F.col("j").alias("src"), F.col("k").alias("dst")).agg(F.sum(F.col("s") * F.col("p")).alias("s"))

    def pull(self, z: DataFrame) -> DataFrame:
        """Value of (i, j) is the mean of those of its successors (j, k)."""
        moved = z.join(self.rows, (F.col("src") == F.col("j")) & (F.col("dst") == F.col("k")))
        return moved.groupBy("query_id", F.col("i").alias("src"), F.col("j").alias("dst")).agg(F.sum(F.col("s") * F.col("p")).alias("s"))

    def known(self) -> DataFrame:
        """``src, dst``: edges that have a continuation."""
        return self.rows.select(F.col("i").alias("src"), F.col("j").alias("dst")).distinct()

    def stored(self) -> StoredTransition:
        return StoredTransition(kept(self.rows))


class FactoredFlow:
    """Seen continuations ``i, j, k, p``; the ``bare`` edges, which have none, hop first-order by ``p`` and take no row a hop.

    Made when first read: as these tables, or as blocks of arrays for the measures of one query.
    """

    def __init__(self, counts: DataFrame, g: Graph, smoothing: float = 0.0):
        self.counts, self.g, self.smoothing, self._blocks = counts, g, smoothing, None

    @cached_property
    def seen(self) -> StoredTransition:
        return flow_transition(self.counts, self.g, unseen="zero", smoothing=self.smoothing).stored()

    @cached_property
    def bare(self) -> DataFrame:
        onward = self.g.edges.select(F.col("src").alias("dst")).distinct()
        return kept(self.g.edges.select("src", "dst").join(self.seen.known(), ["src", "dst"], "left_anti").join(onward, "dst", "left_semi").select("src", "dst"))

    @cached_property
    def p(self) -> DataFrame:
        return kept(transition1(self.g).select("src", "dst", "p"))

    def blocks(self) -> FlowBlocks | None:
        """The model in blocks, which stay on the executors' disks until ``release``; None where nodes are not named by long integers."""
        if self._blocks is None and all(t == "bigint" for _, t in self.g.edges.select("src", "dst").dtypes + self.g.nodes.select("id").dtypes + self.counts.select("i", "j", "k").dtypes):
            self._blocks = FlowBlocks(self.g, *((self.seen.rows, "p") if self.smoothing > 0 else (self.counts, "cnt")))
        return self._blocks

    def release(self) -> None:
        if self._blocks is not None:
            self._blocks.release()
            self._blocks = None

    def step(self, state: DataFrame) -> DataFrame:
        at = state.join(self.bare, ["src", "dst"]).groupBy("query_id", F.col("dst").alias("j")).agg(F.sum("s").alias("s"))
        first = at.join(self.p, F.col("j") == F.col("src")).select("query_id", "src", "dst", (F.col("s") * F.col("p")).alias("s"))
        return self.seen.step(state).unionByName(first).groupBy("query_id", "src", "dst").agg(F.sum("s").alias("s"))

    def pull(self, z: DataFrame) -> DataFrame:
        at = z.join(self.p, ["src", "dst"]).groupBy("query_id", F.col("src").alias("dst")).agg(F.sum(F.col("s") * F.col("p")).alias("s"))
        # an edge is bare or has seen continuations, so no edge comes twice
        return self.seen.pull(z).unionByName(at.join(self.bare, "dst").select("query_id", "src", "dst", "s"))

    def known(self) -> DataFrame:
        """``src, dst``: edges that have a continuation."""
        return self.seen.known().unionByName(self.bare)


def _normalised(rows: DataFrame, weight: str) -> DataFrame:
    total = rows.groupBy("i", "j").agg(F.sum(weight).alias("_total")).where(F.col("_total") > 0)
    return rows.join(total, ["i", "j"]).select("i", "j", "k", (F.col(weight) / F.col("_total")).alias("p")).where(F.col("p") > 0)


def flow_transition(counts: DataFrame, g: Graph, *, unseen: str = "first_order", smoothing: float = 0.0) -> StoredTransition:
    """Share of each continuation among those seen after (i, j). Triples off the graph are dropped.

    ``unseen``: what an edge without any continuation does: ``first_order`` or ``zero``.
    """
    on = counts.join(g.edges.select(F.col("src").alias("i"), F.col("dst").alias("j")), ["i", "j"], "left_semi")
    on = on.join(g.edges.select(F.col("src").alias("j"), F.col("dst").alias("k")), ["j", "k"], "left_semi").select("i", "j", "k", F.col("cnt").cast("double").alias("x"))
    if smoothing > 0:
        # one quotient of whole numbers where weights and counts are whole, so that no order of summing shows in a share
        on = on.groupBy("i", "j", "k").agg(F.sum("x").alias("x"))
        seen = on.groupBy("i", "j").agg(F.sum("x").alias("n"))
        out = g.edges.groupBy(F.col("src").alias("j")).agg(F.sum("w").alias("out"))
        hops = g.edges.select(F.col("src").alias("j"), F.col("dst").alias("k"), "w").join(out, "j")
        share = (F.coalesce("x", F.lit(0.0)) * F.col("out") + smoothing * F.col("w")) / (F.col("out") * (F.col("n") + smoothing))
        rows = seen.join(hops, "j").join(on, ["i", "j", "k"], "left").select("i", "j", "k", share.alias("p")).where(F.col("p") > 0)
    else:
        rows = _normalised(on, "x")
    if unseen == "first_order":
        bare = g.edges.select(F.col("src").alias("i"), F.col("dst").alias("j")).join(rows.select("i", "j").distinct(), ["i", "j"], "left_anti")
        rows = rows.unionByName(bare.join(transition1(g).select(F.col("src").alias("j"), F.col("dst").alias("k"), "p"), "j").select("i", "j", "k", "p"))
    return StoredTransition(rows)


def factored_flow(counts: DataFrame, g: Graph, *, smoothing: float = 0.0) -> FactoredFlow:
    """The flow model whose edges without a continuation hop first-order, without the table of those hops: one edge would take as many rows as its head has successors."""
    return FactoredFlow(counts, g, smoothing)


def mix_transition(g: Graph, alpha: float = 0.2) -> StoredTransition:
    """(1 - alpha) of the hop from j plus alpha of the hop from i, over j's successors, normalised."""
    p = transition1(g)
    triples = line_graph(g).join(p.select(F.col("src").alias("j"), F.col("dst").alias("k"), F.col("p").alias("pj")), ["j", "k"])
    triples = triples.join(p.select(F.col("src").alias("i"), F.col("dst").alias("k"), F.col("p").alias("pi")), ["i", "k"], "left")
    return StoredTransition(_normalised(triples.select("i", "j", "k", ((1 - alpha) * F.col("pj") + alpha * F.coalesce("pi", F.lit(0.0))).alias("x")), "x"))


def mix_matrix(g: Graph, alpha: float = 0.2) -> DataFrame:
    """``u, v, p``: the mixing model as a sparse matrix over edge numbers, from products of the incidence and hop matrices.

    The first part is head incidence times H; the second keeps, of tail incidence times P times head incidence,
    the entries where the edges follow each other. Rows then sum to 1.
    """
    numbered = kept(edge_ids(g).join(transition1(g).select("src", "dst", "p"), ["src", "dst"]))
    u = numbered.select(F.col("eid").alias("u"), F.col("src").alias("i"), F.col("dst").alias("j"))
    v = numbered.select(F.col("eid").alias("v"), F.col("src").alias("j"), F.col("dst").alias("k"), F.col("p").alias("h"))
    direct = numbered.select(F.col("src").alias("i"), F.col("dst").alias("k"), F.col("p").alias("across"))
    both = u.join(v, "j").join(direct, ["i", "k"], "left").select("u", "v", ((1 - alpha) * F.col("h") + alpha * F.coalesce("across", F.lit(0.0))).alias("x"))
    return both.withColumn("p", F.col("x") / F.sum("x").over(Window.partitionBy("u"))).select("u", "v", "p")


def table_transition(rows: DataFrame) -> StoredTransition:
    """A given table ``i, j, k, p``, normalised by edge."""
    return StoredTransition(_normalised(rows, "p"))


def blend_transition(a: StoredTransition, b: StoredTransition, lam: float) -> StoredTransition:
    """lam of one model and the rest of another."""
    both = a.rows.withColumn("p", F.col("p") * lam).unionByName(b.rows.withColumn("p", F.col("p") * (1 - lam)))
    return StoredTransition(both.groupBy("i", "j", "k").agg(F.sum("p").alias("p")))


def reverse_counts(counts: DataFrame) -> DataFrame:
    """Trigram counts of the reversed graph."""
    return counts.select(F.col("k").alias("i"), "j", F.col("i").alias("k"), "cnt")


class FactoredMix:
    """The mixing model without its table: products over edges and closed triads."""

    def __init__(self, g: Graph, alpha: float = 0.2, like: FactoredMix | None = None):
        """``like``: a model of the same graph at another strength, whose edges and triads are taken over."""
        self.alpha, self.p = alpha, like.p if like else kept(transition1(g).select("src", "dst", "p"))
        self.triads = None if alpha == 0 else like.triads if like and like.triads is not None else kept(closed_triads(g))
        ok = self.p.join(g.edges.select(F.col("src").alias("dst")).distinct(), "dst", "left_semi").select("src", "dst")
        if self.triads is None:
            self.norm = ok.withColumn("n", F.lit(1.0))
        else:
            closed = self.triads.groupBy(F.col("i").alias("src"), F.col("j").alias("dst")).agg(F.sum("p").alias("t"))
            self.norm = kept(ok.join(closed, ["src", "dst"], "left").select("src", "dst", (F.lit(1 - alpha) + alpha * F.coalesce("t", F.lit(0.0))).alias("n")))

    def known(self) -> DataFrame:
        """``src, dst``: edges that have a continuation."""
        return self.norm.select("src", "dst")

    def step(self, state: DataFrame) -> DataFrame:
        scaled = state.join(self.norm, ["src", "dst"]).select("query_id", "src", "dst", (F.col("s") / F.col("n")).alias("s"))
        at = scaled.groupBy("query_id", F.col("dst").alias("j")).agg(F.sum("s").alias("s"))
        first = at.join(self.p, F.col("j") == F.col("src")).select("query_id", F.col("j").alias("src"), "dst", (F.col("s") * F.col("p") * (1 - self.alpha)).alias("s"))
        if self.triads is None:
            return first
        second = scaled.join(self.triads, (F.col("src") == F.col("i")) & (F.col("dst") == F.col("j"))).select("query_id", F.col("j").alias("src"), F.col("k").alias("dst"), (F.col("s") * F.col("p") * self.alpha).alias("s"))
        return first.unionByName(second).groupBy("query_id", "src", "dst").agg(F.sum("s").alias("s"))

    def pull(self, z: DataFrame) -> DataFrame:
        at = z.join(self.p, ["src", "dst"]).groupBy("query_id", F.col("src").alias("j")).agg(F.sum(F.col("s") * F.col("p") * (1 - self.alpha)).alias("x"))
        parts = at.join(self.norm, F.col("j") == F.col("dst")).select("query_id", "src", "dst", (F.col("x") / F.col("n")).alias("s"))
        if self.triads is not None:
            t = z.join(self.triads, (F.col("src") == F.col("j")) & (F.col("dst") == F.col("k"))).select("query_id", F.col("i").alias("src"), F.col("j").alias("dst"), (F.col("s") * F.col("p") * self.alpha).alias("x"))
            parts = parts.unionByName(t.join(self.norm, ["src", "dst"]).select("query_id", "src", "dst", (F.col("x") / F.col("n")).alias("s")))
        return parts.groupBy("query_id", "src", "dst").agg(F.sum("s").alias("s"))


def first_order_transition(g: Graph) -> FactoredMix:
    """The chain over nodes, seen as one over edges."""
    return FactoredMix(g, 0.0)


def jump_edges(p: DataFrame, nodes: DataFrame) -> DataFrame:
    """Node mass ``(query_id, id, r)`` put on out-edges by first-order probabilities."""
    return nodes.join(p.select("src", "dst", "p"), F.col("id") == F.col("src")).select("query_id", "src", "dst", (F.col("r") * F.col("p")).alias("s"))


def heads(state: DataFrame) -> DataFrame:
    """Edge mass summed at heads."""
    return state.groupBy("query_id", F.col("dst").alias("id")).agg(F.sum("s").alias("r"))


def spread_to_edges(g: Graph, x: DataFrame) -> DataFrame:
    """Each edge gets its head's value."""
    return x.join(g.edges.select("src", "dst"), F.col("id") == F.col("dst")).select("query_id", "src", "dst", F.col("r").alias("s"))


def gather_tails(p: DataFrame, z: DataFrame) -> DataFrame:
    """Node value as the mean of its out-edges' values by first-order probabilities."""
    return z.join(p.select("src", "dst", "p"), ["src", "dst"]).groupBy("query_id", F.col("src").alias("id")).agg(F.sum(F.col("s") * F.col("p")).alias("r"))


def path_probability(paths: DataFrame, g: Graph, model: StoredTransition | None = None, *, key: str = "path_id", path: str = "path") -> DataFrame:
    """``path_id, prob``: product of hop probabilities along each path; the first hop is first-order. A missing hop gives 0."""
    hops = paths.select(key, F.posexplode(path).alias("at", "j"), F.col(path))
    hops = hops.where(F.col("at") < F.size(path) - 1).select(key, "at", "j", F.element_at(path, F.col("at") + 2).alias("k"), F.when(F.col("at") > 0, F.get(path, F.col("at") - 1)).alias("i"))
    p = transition1(g).select(F.col("src").alias("j"), F.col("dst").alias("k"), F.col("p").alias("p1"))
    found = hops.join(p, ["j", "k"], "left")
    if model is None:
        value = F.col("p1")
    else:
        found = found.join(model.rows.withColumnRenamed("p", "p2"), ["i", "j", "k"], "left")
        value = F.when(F.col("at") == 0, F.col("p1")).otherwise(F.col("p2"))
    product = F.when(F.min(F.coalesce(value, F.lit(0.0))) > 0, F.exp(F.sum(F.log(value)))).otherwise(0.0)
    return found.groupBy(key).agg(product.alias("prob"))


def validate_transition(model: StoredTransition) -> DataFrame:
    """One row: number of edges with a continuation, and how far row sums are from 1."""
    sums = model.rows.groupBy("i", "j").agg(F.sum("p").alias("t"))
    return sums.agg(F.count("*").alias("rows"), F.max(F.abs(F.col("t") - 1)).alias("worst"))


def hop_odds(g: Graph, model: StoredTransition) -> DataFrame:
    """``i, j, k, p1, p2, ratio``: how the previous node changes the odds of a hop."""
    p = transition1(g).select(F.col("src").alias("j"), F.col("dst").alias("k"), F.col("p").alias("p1"))
    return model.rows.join(p, ["j", "k"]).select("i", "j", "k", "p1", F.col("p").alias("p2"), (F.col("p") / F.col("p1")).alias("ratio"))
