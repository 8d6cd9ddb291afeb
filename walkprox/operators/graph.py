"""Graphs as tables of weighted edges, and what is derived from topology alone."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from walkprox.plans.iterate import kept


@dataclass(frozen=True)
class Graph:
    """``edges(src, dst, w)`` with one row per pair, and ``nodes(id)``. Keys may be of any one type that can be compared."""

    edges: DataFrame
    nodes: DataFrame
    #: Whether the nodes are no others than the ends of the edges.
    only_ends: bool = False

    @staticmethod
    def from_edges(rows: DataFrame, src: str = "src", dst: str = "dst", w: str | None = None, *, directed: bool = True, parallel_edges: str = "sum", self_loops: str = "keep", nodes: DataFrame | None = None) -> Graph:
        """Merge parallel edges; rows with a null end or a weight that is null, NaN or not positive are left out."""
        weight = F.col(w).cast("double") if w else F.lit(1.0)
        slim = rows.select(F.col(src).alias("src"), F.col(dst).alias("dst"), weight.alias("w"))
        slim = slim.where(F.col("src").isNotNull() & F.col("dst").isNotNull() & (F.col("w") > 0) & ~F.isnan("w"))
        if self_loops == "drop":
            slim = slim.where("src != dst")
        if not directed:
            slim = slim.unionByName(slim.where("src != dst").select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))
        merge = {"sum": F.sum, "max": F.max, "first": F.min}[parallel_edges]
        edges = slim.groupBy("src", "dst").agg(merge("w").alias("w"))
        return Graph(edges, nodes, False) if nodes is not None else Graph(edges, ends(edges), True)

    def stored(self) -> Graph:
        edges = kept(self.edges)
        # from the stored edges, so that these are not made a second time
        return Graph(edges, kept(ends(edges) if self.only_ends else self.nodes), self.only_ends)

    def reverse(self) -> Graph:
        return Graph(self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"), self.nodes)

    def symmetric(self) -> Graph:
        return Graph.from_edges(self.edges.unionByName(self.reverse().edges), w="w", nodes=self.nodes)

    def induced(self, ids: DataFrame) -> Graph:
        """Only nodes with ``id`` in ids, and edges between them."""
        own = ids.select("id").distinct()
        edges = self.edges.join(own.withColumnRenamed("id", "src"), "src", "left_semi").join(own.withColumnRenamed("id", "dst"), "dst", "left_semi")
        return Graph(edges.select("src", "dst", "w"), self.nodes.join(own, "id", "left_semi"))


def ends(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()


def degrees(g: Graph) -> DataFrame:
    """``id, out_n, in_n, w_out, w_in``; zero where a node has no such edge."""
    out = g.edges.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("out_n"), F.sum("w").alias("w_out"))
    into = g.edges.groupBy(F.col("dst").alias("id")).agg(F.count("*").alias("in_n"), F.sum("w").alias("w_in"))
    return g.nodes.join(out, "id", "left").join(into, "id", "left").select("id", *[F.coalesce(c, F.lit(0)).alias(c) for c in ("out_n", "in_n")], *[F.coalesce(c, F.lit(0.0)).alias(c) for c in ("w_out", "w_in")])


def graph_stats(g: Graph) -> DataFrame:
    """One row: nodes, edges, number of transitions sigma, mean out-degree, mean degree, dangling nodes."""
    d = degrees(g)
    return d.agg(
        F.count("*").alias("n"), F.sum("out_n").alias("m"), F.sum(F.col("in_n") * F.col("out_n")).alias("sigma"),
        F.avg("out_n").alias("mean_out"), F.avg(F.col("out_n") + F.col("in_n")).alias("mean_degree"), F.sum(F.when(F.col("out_n") == 0, 1).otherwise(0)).alias("dangling"),
    )


def numbered(rows: DataFrame, order: list, out: str) -> DataFrame:
    """The rows with a number from 1 in an order, counted in two levels so that no task sorts all of them."""
    spread = kept(rows.repartitionByRange(*order).withColumn("_part", F.spark_partition_id()))
    local = spread.withColumn("_r", F.row_number().over(Window.partitionBy("_part").orderBy(*order)))
    sizes = spread.groupBy("_part").count()
    before = sizes.select("_part", F.coalesce(F.sum("count").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_base"))
    return local.join(F.broadcast(before), "_part").select(*rows.columns, (F.col("_base") + F.col("_r")).cast("long").alias(out))


def edge_ids(g: Graph) -> DataFrame:
    """Edges with a number ``eid`` from 1, in order of ends."""
    return numbered(g.edges.select("src", "dst", "w"), ["src", "dst"], "eid")


def parts_of_rank(rank: Column, n: int, parts: int) -> Column:
    """Which of ``parts`` even parts a rank from 1 to n falls into, larger parts first."""
    size, more = n // parts, n % parts
    if not size:
        return rank.cast("long")
    wide = more * (size + 1)
    return F.when(rank <= wide, F.floor((rank - 1) / (size + 1)) + 1).otherwise(more + F.floor((rank - 1 - wide) / size) + 1).cast("long")


def incidence_out(g: Graph) -> DataFrame:
    """Node-to-out-edge incidence as coordinates."""
    return edge_ids(g).select(F.col("src").alias("node"), "eid", F.lit(1.0).alias("v"))


def incidence_in(g: Graph) -> DataFrame:
    """Edge-to-head incidence as coordinates."""
    return edge_ids(g).select("eid", F.col("dst").alias("node"), F.lit(1.0).alias("v"))


def adjacency_from_incidence(g: Graph) -> DataFrame:
    """A rebuilt as out-incidence times weights times in-incidence."""
    ids = edge_ids(g)
    out, head = ids.select("eid", F.col("src").alias("i"), "w"), ids.select("eid", F.col("dst").alias("j"))
    return out.join(head, "eid").groupBy("i", "j").agg(F.sum("w").alias("a"))


def degree_from_incidence(g: Graph) -> DataFrame:
    """The diagonal of weighted out-degrees, from the out-incidence twice."""
    ids = edge_ids(g)
    return ids.select("eid", F.col("src").alias("i"), "w").join(ids.select("eid", F.col("src").alias("j")), "eid").groupBy("i", "j").agg(F.sum("w").alias("d"))


def transition1(g: Graph) -> DataFrame:
    """``src, dst, w, p``: first-order hop probabilities. Also the node-to-edge matrix, an edge being its pair of ends."""
    total = g.edges.groupBy("src").agg(F.sum("w").alias("_total"))
    return g.edges.join(total, "src").select("src", "dst", "w", (F.col("w") / F.col("_total")).alias("p"))


def line_graph(g: Graph) -> DataFrame:
    """Pairs of edges that follow each other: ``i, j, k`` for (i, j) then (j, k)."""
    return g.edges.select(F.col("src").alias("i"), F.col("dst").alias("j")).join(g.edges.select(F.col("src").alias("j"), F.col("dst").alias("k")), "j").select("i", "j", "k")


def closed_triads(g: Graph) -> DataFrame:
    """``i, j, k, p``: i to j, j to k and i to k all edges, p the probability of i to k.

    Triangles are found from their end of fewest neighbours, so that a node of very many neighbours starts no pairs:
    at most about the edges to the power 1.5, however skewed the degrees, in place of all pairs of edges that follow each other.
    """
    p = transition1(g).select("src", "dst", "p")
    loops = p.where("src = dst").select(F.col("src").alias("id"), F.col("p").alias("loop"))
    there = F.col("src") < F.col("dst")
    both = p.where("src != dst").groupBy(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).agg(F.max(F.when(there, F.col("p"))).alias("ab"), F.max(F.when(~there, F.col("p"))).alias("ba"))
    both = kept(both)
    deg = both.select(F.explode(F.array("a", "b")).alias("id")).groupBy("id").agg(F.count("*").alias("d"))
    full = both.join(deg.select(F.col("id").alias("a"), F.col("d").alias("da")), "a").join(deg.select(F.col("id").alias("b"), F.col("d").alias("db")), "b")
    first = F.struct("da", "a") < F.struct("db", "b")
    low = kept(full.select(
        F.when(first, F.col("a")).otherwise(F.col("b")).alias("u"), F.when(first, F.col("b")).otherwise(F.col("a")).alias("v"), F.when(first, F.col("db")).otherwise(F.col("da")).alias("dv"),
        F.when(first, F.col("ab")).otherwise(F.col("ba")).alias("uv"), F.when(first, F.col("ba")).otherwise(F.col("ab")).alias("vu"),
    ))
    other = low.select("u", F.col("v").alias("w"), F.col("dv").alias("dw"), F.col("uv").alias("uw"), F.col("vu").alias("wu"))
    third = low.select(F.col("u").alias("v"), F.col("v").alias("w"), F.col("uv").alias("vw"), F.col("vu").alias("wv"))
    triangles = low.join(other, "u").where(F.struct("dv", "v") < F.struct("dw", "w")).join(third, ["v", "w"])
    turns = [(i, j, k) for i in "uvw" for j in "uvw" for k in "uvw" if len({i, j, k}) == 3]
    ways = F.array(*[F.when(F.col(i + j).isNotNull() & F.col(j + k).isNotNull() & F.col(i + k).isNotNull(), F.struct(F.col(i).alias("i"), F.col(j).alias("j"), F.col(k).alias("k"), F.col(i + k).alias("p"))) for i, j, k in turns])
    open_ = triangles.select(F.explode(F.filter(ways, lambda t: t.isNotNull())).alias("t")).select("t.i", "t.j", "t.k", "t.p")
    # a loop closes an edge with itself, and an edge with the one back
    at_src = p.where("src != dst").join(loops.withColumnRenamed("id", "src"), "src").select(F.col("src").alias("i"), F.col("src").alias("j"), F.col("dst").alias("k"), "p")
    at_dst = p.where("src != dst").join(loops.withColumnRenamed("id", "dst"), "dst").select(F.col("src").alias("i"), F.col("dst").alias("j"), F.col("dst").alias("k"), "p")
    there_and_back = both.where("ab IS NOT NULL AND ba IS NOT NULL").select(F.explode(F.array(F.struct(F.col("a").alias("i"), F.col("b").alias("j")), F.struct(F.col("b").alias("i"), F.col("a").alias("j")))).alias("t")).select("t.i", "t.j")
    back = there_and_back.join(loops.withColumnRenamed("id", "i"), "i").select("i", "j", F.col("i").alias("k"), F.col("loop").alias("p"))
    alone = loops.select(F.col("id").alias("i"), F.col("id").alias("j"), F.col("id").alias("k"), F.col("loop").alias("p"))
    return open_.unionByName(at_src).unionByName(at_dst).unionByName(back).unionByName(alone)


def components(g: Graph, most_rounds: int = 100) -> DataFrame:
    """``id, component`` (its smallest id), by hanging the larger and then the smaller neighbours of each node on the smallest node seen.

    The number of rounds grows with the logarithm of a component's size. A node of very many neighbours is one side's key of a
    join only, which Spark may split; minima are aggregated before they move.
    """
    now = kept(g.edges.where("src != dst").select(F.greatest("src", "dst").alias("u"), F.least("src", "dst").alias("v")).distinct())
    seen = None
    for _ in range(most_rounds):
        mark = tuple(now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if mark == seen:
            break
        seen = mark
        both = now.union(now.select("v", "u")).toDF("u", "v")
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.u", "e.v")
        now = kept(small.where("u != v").distinct())
    else:
        raise RuntimeError("components did not settle")
    return g.nodes.join(now.select(F.col("u").alias("id"), F.col("v").alias("component")), "id", "left").select("id", F.coalesce("component", "id").alias("component"))


def giant_component(g: Graph) -> Graph:
    c = components(g)
    largest = c.groupBy("component").count().orderBy(F.desc("count"), "component").limit(1)
    return g.induced(c.join(largest, "component", "left_semi").select("id"))


def k_core(g: Graph, k: int, most_rounds: int = 100) -> Graph:
    """Peel nodes with fewer than k distinct neighbours until none is left."""
    edges = g.symmetric().edges.where("src != dst")
    n = -1
    for _ in range(most_rounds):
        own = edges.groupBy(F.col("src").alias("id")).count().where(F.col("count") >= k).select("id")
        edges = kept(edges.join(own.withColumnRenamed("id", "src"), "src", "left_semi").join(own.withColumnRenamed("id", "dst"), "dst", "left_semi"))
        if (m := edges.count()) == n:
            break
        n = m
    return g.induced(ends(edges))


def validate_graph(rows: DataFrame, src: str, dst: str, w: str) -> DataFrame:
    """Counts of rows that a graph leaves out, by reason."""
    weight = F.col(w).cast("double")
    one = lambda c: F.coalesce(F.sum(F.when(c, 1).otherwise(0)), F.lit(0)).cast("long")
    return rows.agg(
        F.count("*").alias("rows"), one(F.col(src).isNull() | F.col(dst).isNull()).alias("null_ends"), one(weight.isNull() | F.isnan(weight)).alias("no_weight"),
        one(weight <= 0).alias("not_positive"), one(F.col(src) == F.col(dst)).alias("self_loops"),
    )


def bfs_distance(g: Graph, seeds: DataFrame, most_hops: int = 10) -> DataFrame:
    """``id, hops``: fewest edges from any seed."""
    found = seeds.select("id").distinct().withColumn("hops", F.lit(0).cast("long"))
    frontier = found
    for h in range(1, most_hops + 1):
        new = frontier.join(g.edges, F.col("id") == F.col("src")).select(F.col("dst").alias("id")).distinct().join(found, "id", "left_anti").withColumn("hops", F.lit(h).cast("long"))
        frontier = kept(new)
        if not frontier.limit(1).count():
            break
        found = kept(found.unionByName(frontier))
    return found


def round_values(df: DataFrame, digits: int = 6) -> DataFrame:
    """Doubles rounded for comparison across engines."""
    return df.select(*[F.round(c, digits).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes])


def mass(column: str) -> Column:
    return F.coalesce(F.col(column), F.lit(0.0))
