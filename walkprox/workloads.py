"""The experiments: rival rankings, top-k queries, link prediction, communities, labels, and cost against error.

Each function takes graphs, models and parameters, so that it runs on any tables;
``walkprox.queries`` registers them on the supplied ones. All methods of an
experiment share their queries, and each result is one small table.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from functools import reduce
from statistics import median

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from walkprox.functions.walk_kernel import exact_labels, exact_walks, fits_exact
from walkprox.operators import applications as A
from walkprox.operators import generators as G
from walkprox.operators import measures as M
from walkprox.operators import metrics as K
from walkprox.operators import sampling as S
from walkprox.operators.graph import Graph
from walkprox.operators.transition import FactoredFlow, FactoredMix, factored_flow, followed, mix_transition, reverse_counts, trigrams
from walkprox.plans.iterate import Stop, free, kept
from walkprox.sources.tables import succession


def tagged(parts: dict, name: str = "method") -> DataFrame:
    """Results of several methods as one table."""
    return reduce(DataFrame.unionByName, [df.select(F.lit(key).alias(name), "*") for key, df in parts.items()])


def flow_model(visits: DataFrame) -> tuple[Graph, FactoredFlow, DataFrame]:
    """Graph of successive visits, its flow model, and the counts behind it."""
    known = kept(followed(visits, ["seq_id"], ["ord"], "node").where("j IS NOT NULL"))
    g = succession(visits, known).stored()
    counts = kept(trigrams(visits, ["seq_id"], ["ord"], "node", known))
    free(visits.sparkSession)
    return g, factored_flow(counts, g), counts


def flow_models(visits: DataFrame) -> tuple[Graph, FactoredFlow, FactoredFlow]:
    """Graph of successive visits, its flow model, and that of the reversed graph."""
    g, flow, counts = flow_model(visits)
    return g, flow, factored_flow(reverse_counts(counts), g.reverse())


# -- ranking ----------------------------------------------------------------------------------


def ranking_rivals(g: Graph, flow: FactoredFlow, gains: DataFrame, *, k: int = 100, c: float = 0.85, multilinear_c: float = 0.45, stop: Stop = Stop(tol=1e-6)) -> DataFrame:
    """``method, ndcg_listed, ndcg_graded`` of four PageRanks, those of order 2 on one flow model; ``gains(id, listed, grade)``."""
    runs = {
        "order 1": M.pagerank(g, c=c, stop=stop).state,
        "order 2": M.pagerank(g, flow, c=c, stop=stop).state,
        "memory": M.memory_pagerank(g, flow, c=c, stop=stop).state,
        "multilinear": M.multilinear_pagerank(g, flow, c=multilinear_c, stop=stop).state,
    }

    def both(scores: DataFrame) -> DataFrame:
        scores = kept(scores.select("query_id", "id", "r"))
        free(scores.sparkSession)
        listed = K.ndcg(scores, gains.select("id", F.col("listed").alias("g")), k).withColumnRenamed("ndcg", "ndcg_listed")
        return listed.join(K.ndcg(scores, gains.select("id", F.col("grade").alias("g")), k).withColumnRenamed("ndcg", "ndcg_graded"), "query_id").drop("query_id")

    judged = tagged({name: both(scores) for name, scores in runs.items()})
    flow.release()  # all scores are stored
    return judged


def proximity_scores(g: Graph, seeds: DataFrame, model, reverse_model, *, c_walk: float = 0.85, c_pair: float = 0.6, steps: int = 6) -> dict[str, DataFrame]:
    """Restart walk, SimRank and SimRank* of both orders for the same queries."""
    stop = Stop(exact_steps=steps)
    out = {}
    for order, m, back in ((1, None, None), (2, model, reverse_model)):
        out[f"walk {order}"] = M.restart_walk(g, seeds, m, c=c_walk, stop=stop).state
        out[f"simrank {order}"] = M.simrank_from(g, seeds, back, c=c_pair, eta=steps)
        out[f"simrank* {order}"] = M.simrank_star_from(g, seeds, back, c=c_pair, length=steps)
    return out


def topk_quality(scores: dict[str, DataFrame], gains: DataFrame, k: int = 20) -> DataFrame:
    """``method, ndcg, queries``: mean over queries; ``gains(query_id, id, g)``."""
    mean = lambda s: K.ndcg(s.where("id != query_id"), gains, k).agg(F.avg("ndcg").alias("ndcg"), F.count("ndcg").alias("queries"))
    return tagged({name: mean(s) for name, s in scores.items()})


def link_quality(g: Graph, seeds: DataFrame, scores: dict[str, DataFrame], later: DataFrame, k: int = 10) -> DataFrame:
    """``method, auc, precision, queries``: later links ``(query_id, id)`` against all non-neighbours of the queries, reached or not. Where no query can be judged there is no row."""
    # a stated query set, small by design, meets all nodes
    every = g.nodes.join(F.broadcast(seeds.select(F.col("id").alias("query_id"))), F.lit(True))
    truth = later.select("query_id", "id", F.lit(True).alias("positive")).distinct()
    marked = kept(A.non_neighbours(g, every).join(truth, ["query_id", "id"], "left").select("query_id", "id", F.coalesce("positive", F.lit(False)).alias("positive")))

    def judge(s: DataFrame) -> DataFrame:
        c = kept(marked.join(s.select("query_id", "id", "r"), ["query_id", "id"], "left").na.fill(0.0, ["r"]))
        area = K.auc(c).agg(F.avg("auc").alias("auc"), F.count("*").alias("queries")).where("queries > 0")
        hits = K.precision_at_k(A.top_k(c, k), c.where("positive"), k).agg(F.avg("precision").alias("precision"))
        return area.crossJoin(F.broadcast(hits))  # one row by one row

    return tagged({name: judge(s) for name, s in scores.items()})


# -- communities and labels ---------------------------------------------------------------------


def mixed_walks(g: Graph, seeds: DataFrame, *, c: float, steps: int) -> tuple[Callable[[float], DataFrame], int]:
    """Restart walks of all seeds for any strength of mixing: whole in the workers where the graph is proven small, else by joins over edges and queries.

    Also how many jobs on them may run side by side: those of small graphs mostly wait for each other.
    """
    small, model = fits_exact(g), None

    def walks(alpha: float) -> DataFrame:
        nonlocal model
        # an order-2 state starts one hop on, so order 1 takes one step more to reach as far
        hops = steps if alpha else steps + 1
        if small:
            return exact_walks(g, seeds, alpha, c=c, steps=hops)
        model = FactoredMix(g, alpha, model) if alpha else model
        return M.restart_walk(g, seeds, model if alpha else None, c=c, stop=Stop(exact_steps=hops)).state

    return walks, 4 if small else 1


FINDERS: dict[str, Callable[..., DataFrame]] = {"biased prefix": A.community_query_biased, "biased peel": A.community_peel, "sweep": A.community_sweep}


def community_quality(g: Graph, member: DataFrame, seeds: DataFrame, alphas: tuple[float, ...] = (0.0, 0.2), *, c: float = 0.85, steps: int = 8, max_size: int = 100, finders: dict = FINDERS) -> DataFrame:
    """``finder, alpha, f, consistency``: means over queries and over their communities. Alpha 0 is order 1."""
    walks, lanes = mixed_walks(g, seeds, c=c, steps=steps)

    def judge(task: tuple) -> DataFrame:
        (alpha, scores), (name, find) = task
        f = kept(K.f_score(find(g, scores, max_size=max_size), member))
        even = K.consistency(f).agg(F.avg("consistency").alias("consistency"))
        return f.agg(F.avg("f").alias("f")).crossJoin(F.broadcast(even)).select(F.lit(name).alias("finder"), F.lit(float(alpha)).alias("alpha"), "f", "consistency")

    with ThreadPoolExecutor(lanes) as pool:
        scores = list(pool.map(lambda alpha: (alpha, kept(walks(alpha))), alphas))
        return reduce(DataFrame.unionByName, pool.map(judge, [(s, finder) for s in scores for finder in finders.items()]))


def mixing_sweep(spark: SparkSession, mus: tuple[float, ...], *, n: int, m: int, queries: int, size: int | None = None, alpha: float = 0.2, steps: int = 8, seed: int = 1, finders: dict = FINDERS) -> DataFrame:
    """``mu, finder, alpha, f, consistency`` on planted graphs of growing disorder: of even communities of a size, or of sizes and degrees by power laws."""
    out = []
    for mu in mus:
        g, member = G.planted(spark, n, m, mu, size=size, seed=seed, mode="fast") if size else G.planted_uneven(spark, n, m, mu, least=16, most=128, seed=seed)
        g, member = g.stored(), kept(member)
        seeds = kept(A.sample_queries(g, queries))
        out.append(community_quality(g, member, seeds, (0.0, alpha), steps=steps, max_size=3 * size if size else 128, finders=finders).select(F.lit(mu).alias("mu"), "*"))
    return reduce(DataFrame.unionByName, out)


#: Labels of at most so many nodes are copied to the tasks that judge them.
MOST_COPIED_NODES = 500_000


def label_rounds(g: Graph, labels: DataFrame, *, labelled: int = 20, rounds: int = 20, alphas: tuple[float, ...] = (0.0, 0.2), c: float = 0.85, steps: int = 8) -> DataFrame:
    """``alpha, accuracy, rounds``: nodes take the label of the labelled node nearest to them, a few labels per round.

    On a graph proven small the tasks walk round by round and give each node's label only. Else walks start once
    from every node that any round labels, and a round then looks at its own.
    """
    picks = kept(reduce(DataFrame.unionByName, [A.pick_labelled(labels, labelled, seed=k).select(F.lit(k).alias("round"), "id", "y") for k in range(1, rounds + 1)]))
    truth = kept(labels.select("id", F.col("y").alias("truth")))
    commonest = truth.groupBy("truth").count().orderBy(F.desc("count"), "truth").limit(1).select("truth").scalar()
    # an order-2 state starts one hop on, so order 1 takes one step more to reach as far
    if fits_exact(g):
        best = exact_labels(g, picks, alphas, c=c, steps={alpha: steps if alpha else steps + 1 for alpha in alphas})
    else:
        walks, _ = mixed_walks(g, picks.select("id").distinct(), c=c, steps=steps)
        near = {alpha: kept(walks(alpha)).join(F.broadcast(picks.select("round", F.col("id").alias("query_id"), "y")), "query_id") for alpha in alphas}
        tops = {alpha: s.groupBy("round", "id").agg(F.max(F.struct(F.round("r", 9).alias("r"), (-F.col("query_id")).alias("q"), "y")).alias("b")) for alpha, s in near.items()}
        best = reduce(DataFrame.unionByName, [b.select(F.lit(float(alpha)).alias("alpha"), "round", "id", F.col("b")["y"].alias("y")) for alpha, b in tops.items()])
    # first all nodes as if no walk reached them, then the difference that the walks make: so nodes by rounds are counted where they are, not shuffled
    hit = lambda y: (y == F.col("truth")).cast("double")
    asked = lambda rows: rows.join(F.broadcast(picks.select("round", "id")), ["round", "id"], "left_anti")
    every = asked(truth.join(F.broadcast(picks.select("round").distinct()), F.lit(True))).groupBy("round").agg(F.sum(hit(commonest)).alias("s"), F.count(hit(commonest)).alias("n"))
    found = F.coalesce(F.col("y"), commonest)
    # the planner takes what the tasks make for as small as the picks, so the side to copy is named here
    reached = asked(best.join(truth.hint("broadcast" if truth.count() <= MOST_COPIED_NODES else "merge"), "id")).groupBy("alpha", "round").agg((F.coalesce(F.sum(hit(found)), F.lit(0.0)) - F.coalesce(F.sum(hit(commonest)), F.lit(0.0))).alias("ds"), (F.count(hit(found)) - F.count(hit(commonest))).alias("dn"))
    turns = every.join(truth.sparkSession.createDataFrame([(float(alpha),) for alpha in alphas], "alpha double").hint("broadcast"), F.lit(True))
    share = (F.coalesce("s", F.lit(0.0)) + F.coalesce("ds", F.lit(0.0))) / F.nullif(F.col("n") + F.coalesce("dn", F.lit(0)), F.lit(0))
    each = turns.join(reached, ["alpha", "round"], "left").select("alpha", "round", share.alias("a"))
    return each.groupBy("alpha").agg(F.avg("a").alias("accuracy"), F.count("*").alias("rounds"))


def label_measures(g: Graph, labels: DataFrame, *, labelled: int = 20, rounds: int = 3, alpha: float = 0.2, steps: int = 4) -> DataFrame:
    """``method, accuracy, rounds``: the label of the nearest labelled node by walk, SimRank and SimRank*, of both orders."""
    picks = kept(reduce(DataFrame.unionByName, [A.pick_labelled(labels, labelled, seed=k).select(F.lit(k).alias("round"), "id", "y") for k in range(1, rounds + 1)]))
    seeds, model = kept(picks.select("id").distinct()), FactoredMix(g, alpha)
    commonest = labels.groupBy("y").count().orderBy(F.desc("count"), "y").limit(1).select("y").scalar()
    asked = kept(labels.select("id", F.col("y").alias("truth")).join(F.broadcast(picks.select("round").distinct()), F.lit(True)).join(picks.select("round", "id"), ["round", "id"], "left_anti"))

    def judge(scores: DataFrame) -> DataFrame:
        near = scores.join(F.broadcast(picks.select("round", F.col("id").alias("query_id"), "y")), "query_id")
        best = near.groupBy("round", "id").agg(F.max(F.struct(F.round("r", 9).alias("r"), (-F.col("query_id")).alias("q"), "y")).alias("b"))
        judged = asked.join(best, ["round", "id"], "left").select("round", (F.coalesce(F.col("b")["y"], commonest) == F.col("truth")).cast("double").alias("hit"))
        return judged.groupBy("round").agg(F.avg("hit").alias("a")).agg(F.avg("a").alias("accuracy"), F.count("*").alias("rounds"))

    # undirected, so that the model of the reversed graph is the same
    return tagged({name: judge(kept(s.select("query_id", "id", "r"))) for name, s in proximity_scores(g, seeds, model, model, steps=steps).items()})


# -- cost against error -----------------------------------------------------------------------------


def timed(make: Callable[[], DataFrame], repeats: int = 3) -> tuple[DataFrame, float]:
    """The rows, stored, and the median of the seconds it took to make and store them, after one run to warm up; with no repeats, those of the one run."""
    took = []
    for _ in range(repeats + 1):
        began = time.perf_counter()
        rows = kept(make().select("query_id", "id", "r"))
        took.append(time.perf_counter() - began)
    return rows, median(took[1:] or took)


def _cost_rows(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, "graph string, method string, nodes long, edges long, paths long, seconds double, rel_l1 double")


def _gap(exact: DataFrame, approx: DataFrame) -> float:
    return float(K.rel_l1(exact, approx).agg(F.avg("rel_l1")).first()[0])


def walk_cost(graphs: dict[str, Graph], *, queries: int = 4, alpha: float = 0.2, c: float = 0.6, tol: float = 1e-6, paths_per_node: int = 4, stored: bool = True, joins: bool = False, repeats: int = 1) -> DataFrame:
    """``graph, method, nodes, edges, paths, seconds, rel_l1``: order-2 restart walks of all queries together, by iteration and by sampling.

    ``stored`` adds both on the stored transition table, ``joins`` the sampler that a graph too large for the kernel takes.
    """
    rows = []
    for name, g in graphs.items():
        spark, n, m = g.edges.sparkSession, g.nodes.count(), g.edges.count()
        seeds = kept(A.sample_queries(g, queries))
        mix, paths = FactoredMix(g, alpha), paths_per_node * n
        exact, took = timed(lambda: M.restart_walk(g, seeds, mix, c=c, stop=Stop(tol=tol)).state, repeats)
        rows.append((name, "iteration, factored", n, m, 0, took, 0.0))
        ways = {"sampling, factored": (mix, "fast")} | ({"sampling, factored, by joins": (mix, "portable")} if joins else {})
        if stored:
            model = mix_transition(g, alpha).stored()
            other, took = timed(lambda: M.restart_walk(g, seeds, model, c=c, stop=Stop(tol=tol)).state, repeats)
            rows.append((name, "iteration, stored", n, m, 0, took, _gap(exact, other)))
            ways["sampling, stored"] = (model, "fast")
        for way, (model, mode) in ways.items():
            sampled, took = timed(lambda: S.restart_walk_sampled(g, seeds, model, c=c, n_paths=paths, mode=mode), repeats)
            rows.append((name, way, n, m, paths, took, _gap(exact, sampled)))
    return _cost_rows(spark, rows)


def pair_cost(graphs: dict[str, Graph], *, queries: int = 2, alpha: float = 0.2, c: float = 0.6, eta: int = 8, paths_per_node: int = 4, all_nodes: bool = False, repeats: int = 1) -> DataFrame:
    """The same for order-2 SimRank: the series against the one-sided sampler, for some queries or for every node."""
    rows = []
    for name, g in graphs.items():
        spark, n, m = g.edges.sparkSession, g.nodes.count(), g.edges.count()
        seeds = g.nodes if all_nodes else kept(A.sample_queries(g, queries))
        model = mix_transition(g.reverse(), alpha).stored()
        exact, took = timed(lambda: M.simrank_from(g, seeds, model, c=c, eta=eta), repeats)
        rows.append((name, "series", n, m, 0, took, 0.0))
        sampled, took = timed(lambda: S.meeting_sampled(g, seeds, model, c=c, eta=eta, n_paths=paths_per_node * n, mode="fast"), repeats)
        rows.append((name, "one-sided", n, m, paths_per_node * n, took, _gap(exact, sampled)))
    return _cost_rows(spark, rows)


def sampler_race(name: str, g: Graph, *, seeds: DataFrame, one: tuple[int, ...], two: tuple[int, ...], c: float = 0.6, eta: int = 6, repeats: int = 1) -> DataFrame:
    """One-sided and two-sided SimRank samplers, each at its own path counts and against the form that it estimates: the errors of the two lists overlap, so times can be read at equal error."""
    n, m = g.nodes.count(), g.edges.count()
    series = kept(M.simrank_from(g, seeds, c=c, eta=eta))
    pinned = kept(M.simrank(g, c=c, form="pinned", stop=Stop(exact_steps=eta, cut_every=1)).state.join(seeds.select(F.col("id").alias("query_id")), "query_id", "left_semi"))
    rows = []
    for k in one:
        found, took = timed(lambda: S.meeting_sampled(g, seeds, c=c, eta=eta, n_paths=k, mode="fast"), repeats)
        rows.append((name, "one-sided", n, m, k, took, _gap(series, found)))
    for k in two:
        found, took = timed(lambda: S.simrank_two_sided(g, seeds, c=c, eta=eta, n_paths=k, mode="fast"), repeats)
        rows.append((name, "two-sided", n, m, k, took, _gap(pinned, found)))
    return _cost_rows(g.edges.sparkSession, rows)


def hub_pairs(visits: DataFrame, seeds: DataFrame) -> DataFrame:
    """``query_id, id, g``: fifths of nodes by the number of sequences they share with a query."""
    seen = visits.select("seq_id", F.col("node").alias("id")).distinct()
    mine = seen.join(F.broadcast(seeds.select(F.col("id").alias("query_id"))), F.col("id") == F.col("query_id")).select("seq_id", "query_id")
    shared = mine.join(seen, "seq_id").where("id != query_id").groupBy("query_id", "id").agg(F.count("*").alias("n"))
    return shared.select("query_id", "id", F.ntile(5).over(Window.partitionBy("query_id").orderBy("n", F.desc("id"))).cast("long").alias("g"))
