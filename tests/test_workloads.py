"""Experiments on planted data, and the readers, windows and functions around them."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from walkprox import workloads as W
from walkprox.functions.walk_tables import walk_path_function
from walkprox.operators import applications as A
from walkprox.operators.generators import planted
from walkprox.operators.graph import Graph, edge_ids
from walkprox.operators.measures import pagerank, restart_walk
from walkprox.operators.transition import mix_matrix, mix_transition
from walkprox.plans.iterate import Stop
from walkprox.sources.generated import register
from walkprox.streaming.windows import RankKeeper, session_counts, window_counts


@pytest.fixture(scope="module")
def clique_and_tail(spark):
    edges = [(a, b) for a in range(4) for b in range(4) if a < b] + [(3, 4), (4, 5), (5, 6), (6, 7), (4, 6)]
    return Graph.from_edges(spark.createDataFrame(edges, "src long, dst long"), directed=False).stored()


def brute_peel(edges, mass, query):
    """Best set on the way when the worst node goes each time."""
    left, best = set(mass), None
    inside = lambda s: sum(w for (a, b), w in edges.items() if a < b and a in s and b in s)
    order = {v: k for k, v in enumerate(sorted(mass, key=lambda v: (-mass[v], v)), 1)}
    while True:
        density = round(inside(left) / sum(1 / mass[v] for v in left), 9)
        if best is None or density >= best[0]:
            best = (density, set(left))
        rest = [v for v in left if v != query]
        if not rest:
            return best
        pull = lambda v: sum(w for (a, b), w in edges.items() if a == v and b in left) * mass[v]
        left.remove(min(rest, key=lambda v: (pull(v), -order[v])))


def test_peel_equals_brute_force(spark, clique_and_tail):
    rng = np.random.default_rng(3)
    edges = {(r.src, r.dst): r.w for r in clique_and_tail.edges.collect()}
    mass = {q: dict(enumerate(rng.random(8).tolist())) for q in (0, 6)}
    scores = spark.createDataFrame([(q, v, r) for q, m in mass.items() for v, r in m.items()], "query_id long, id long, r double")
    got = A.community_peel(clique_and_tail, scores).collect()
    for q, m in mass.items():
        density, members = brute_peel(edges, m, q)
        assert {r.id for r in got if r.query_id == q} == members
        assert all(abs(r.density - density) < 1e-6 for r in got if r.query_id == q)


def test_peel_of_a_query_without_neighbours(spark, clique_and_tail):
    lone = spark.createDataFrame([(9, 9, 1.0)], "query_id long, id long, r double")
    assert [(r.query_id, r.id) for r in A.community_peel(clique_and_tail, lone).collect()] == [(9, 9)]


def test_matrix_form_equals_the_formula(clique_and_tail):
    ids = edge_ids(clique_and_tail).select("src", "dst", "eid")
    rows = mix_transition(clique_and_tail, 0.3).rows
    named = rows.join(ids.selectExpr("src AS i", "dst AS j", "eid AS u"), ["i", "j"]).join(ids.selectExpr("src AS j", "dst AS k", "eid AS v"), ["j", "k"])
    want = {(r.u, r.v): r.p for r in named.collect()}
    got = {(r.u, r.v): r.p for r in mix_matrix(clique_and_tail, 0.3).collect()}
    assert want.keys() == got.keys() and max(abs(want[k] - got[k]) for k in want) < 1e-12


def test_order_2_ranks_a_planted_second_order_flow_better(spark):
    """Visits follow a->hub->a' and b->hub->b': only the node before the hub tells where a walk goes on."""
    paths = [("a0", "hub", "a1")] * 30 + [("b0", "hub", "b1")] * 30 + [("a1", "a0", "hub")] * 9 + [("b1", "b0", "hub")] * 9
    rows = [(k, t, node) for k, p in enumerate(paths) for t, node in enumerate(p)]
    visits = spark.createDataFrame(rows, "seq_id long, ord long, node string")
    g, flow, _ = W.flow_models(visits)
    seeds = spark.createDataFrame([("a0",), ("b0",)], "id string")
    stop = Stop(exact_steps=6, cut_every=3)
    scores = {"1": restart_walk(g, seeds, stop=stop).state, "2": restart_walk(g, seeds, flow, stop=stop).state}
    later = spark.createDataFrame([("a0", "a1"), ("b0", "b1")], "query_id string, id string")
    got = {r.method: r for r in W.link_quality(g, seeds, scores, later, 1).collect()}
    assert got["2"].auc == 1.0 and got["2"].precision == 1.0 and got["1"].auc < 1.0


def test_alpha_zero_is_order_1_in_communities(spark):
    g, member = planted(spark, 64, 400, 0.2, size=16)
    g, seeds = g.stored(), spark.createDataFrame([(3,), (5,), (40,)], "id long")
    got = W.community_quality(g, member, seeds, (0.0,), steps=3, max_size=48, finders={"sweep": A.community_sweep}).first()
    assert got.f > 0.7 and 0 <= got.consistency <= 1
    labels = member.withColumnRenamed("comm", "y")
    got = W.label_rounds(g, labels, labelled=12, rounds=2, alphas=(0.0,), steps=3).first()
    assert got.rounds == 2 and got.accuracy > 0.7


def test_readers(spark, tmp_path):
    register(spark)
    read = lambda n: spark.read.format("quadrant_edges").options(scale=6, edges=5000, slices=n).load()
    rows = read(3)
    assert rows.count() == 5000 and rows.agg(F.min("src"), F.max("src")).first() == (0, 63)
    assert sorted(map(tuple, rows.collect())) == sorted(map(tuple, read(3).collect()))


def test_windows_on_a_stream_equal_a_batch(spark, tmp_path):
    rows = spark.range(200).select((F.col("id") % 3).alias("u"), F.timestamp_seconds(F.col("id") * 1700).alias("ts"))
    rows.write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(rows.schema).parquet(str(tmp_path / "in"))
    for k, f in enumerate((lambda d: window_counts(d, ["u"], "2 hours", "1 hour"), lambda d: session_counts(d, ["u"], "1 hour"))):
        q = f(stream).writeStream.format("memory").queryName(f"w{k}").outputMode("complete").trigger(availableNow=True).start()
        q.awaitTermination()
        assert sorted(map(tuple, spark.table(f"w{k}").collect())) == sorted(map(tuple, f(rows).collect()))


def test_a_kept_ranking_equals_one_from_all_edges(spark, clique_and_tail):
    keeper = RankKeeper(spark, stop=Stop(tol=1e-8))
    keeper.put(clique_and_tail.edges.where("src < 4"), 0)
    keeper.put(clique_and_tail.edges.where("src >= 4"), 1)
    keeper.put(clique_and_tail.edges.where("src >= 4"), 1)  # a repeated batch changes nothing
    want = {r.id: r.r for r in pagerank(clique_and_tail, stop=Stop(tol=1e-8)).state.collect()}
    got = {r.id: r.r for r in keeper.last.collect()}
    assert want.keys() == got.keys() and max(abs(want[k] - got[k]) for k in want) < 1e-6
    assert keeper.steps[2] < keeper.steps[1]


def test_table_function_refuses_large_graphs(spark, monkeypatch):
    from walkprox.functions import walk_tables

    monkeypatch.setattr(walk_tables, "SMALL", 3)
    with pytest.raises(ValueError):
        walk_path_function(Graph.from_edges(spark.range(5).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"))))
