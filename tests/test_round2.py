"""What the second review found: shares that ties expose, methods that judge nothing."""

from fractions import Fraction

import numpy as np
import pytest

from walkprox import queries as Q
from walkprox import workloads as W
from walkprox.operators.generators import planted
from walkprox.operators.graph import Graph
from walkprox.operators.measures import restart_walk
from walkprox.operators.transition import FactoredMix, factored_flow, flow_transition
from walkprox.plans.iterate import Stop


def test_smoothed_shares_do_not_depend_on_the_order_of_summing(spark):
    """Each share is the double next to its exact fraction, so one that ends in a five at the seventh digit rounds one way."""
    weights = {k: 7 + (k * 13) % 31 for k in range(40)}
    g = Graph.from_edges(spark.createDataFrame([("i", "j", 1.0)] + [("j", f"k{k}", float(w)) for k, w in weights.items()], "src string, dst string, w double"), w="w")
    counts = {k: 1 + k % 17 for k in range(0, 40, 2)}
    rows = flow_transition(spark.createDataFrame([("i", "j", f"k{k}", n) for k, n in counts.items()], "i string, j string, k string, cnt long"), g, unseen="zero", smoothing=2.0).rows
    got, out, seen = {r.k: r.p for r in rows.collect()}, sum(weights.values()), sum(counts.values())
    assert got == {f"k{k}": float(Fraction(counts.get(k, 0) * out + 2 * w, out * (seen + 2))) for k, w in weights.items()}


def test_link_quality_of_a_complete_graph_has_no_row(spark):
    """Every node is a neighbour already, so no query has a candidate."""
    edges = [(a, b) for a in range(4) for b in range(4) if a != b]
    g, seeds = Graph.from_edges(spark.createDataFrame(edges, "src long, dst long")), spark.range(2)
    scores = spark.createDataFrame([(0, 1, 0.5), (1, 2, 0.5)], "query_id long, id long, r double")
    later = spark.createDataFrame([(0, 1)], "query_id long, id long")
    assert W.link_quality(g, seeds, {"any": scores}, later).collect() == []


def test_a_flow_without_rows_for_unseen_edges_equals_the_stored_one(spark):
    edges = [(a, b, float(1 + (a * 7 + b) % 5)) for a in range(7) for b in range(7) if (a * 3 + b) % 4] + [(3, 9, 1.0)]
    g = Graph.from_edges(spark.createDataFrame(edges, "src long, dst long, w double"), w="w").stored()
    counts = spark.createDataFrame([(0, 1, 2, 3), (0, 1, 3, 1), (2, 3, 4, 2), (5, 2, 0, 1)], "i long, j long, k long, cnt long")
    stored, factored = flow_transition(counts, g).stored(), factored_flow(counts, g)
    state = g.edges.selectExpr("src % 2 AS query_id", "src", "dst", "w / 7 AS s")
    as_dict = lambda df: {tuple(r[:3]): round(r[3], 12) for r in df.collect()}
    assert as_dict(factored.step(state)) == as_dict(stored.step(state)) and as_dict(factored.pull(state)) == as_dict(stored.pull(state))
    assert sorted(map(tuple, factored.known().collect())) == sorted(map(tuple, stored.known().collect()))
    # no row for a hop that no count backs
    assert factored.seen.rows.count() == 4


@pytest.mark.parametrize("alpha", [0.0, 0.3])
def test_walks_made_whole_in_a_task_equal_those_by_joins(spark, alpha, monkeypatch):
    """Loops, edges both ways, a node that leads nowhere, and one that no edge touches."""
    from walkprox.functions import walk_kernel as kernel

    monkeypatch.setattr(kernel, "PAIRS_AT_ONCE", 50)
    edges = [(a, b, float(1 + (a * 7 + b) % 5)) for a in range(12) for b in range(12) if (a * 5 + b * 3) % 4 < 2] + [(3, 20, 2.0), (20, 21, 1.0)]
    g = Graph.from_edges(spark.createDataFrame(edges, "src long, dst long, w double"), w="w").stored()
    seeds = spark.createDataFrame([(0,), (3,), (21,), (99,)], "id long")
    assert kernel.fits_exact(g)
    want = restart_walk(g, seeds, FactoredMix(g, alpha) if alpha else None, c=0.8, stop=Stop(exact_steps=5)).state
    as_dict = lambda df: {(r.query_id, r.id): r.r for r in df.collect()}
    want, got = as_dict(want), as_dict(kernel.exact_walks(g, seeds, alpha, c=0.8, steps=5))
    assert want.keys() == got.keys() and max(abs(want[k] - got[k]) for k in want) < 1e-12


def test_small_graphs_are_walked_without_a_state_of_edges_by_queries(spark, monkeypatch):
    """And the walks by joins, taken beyond the bound, give the same labels."""
    from walkprox.functions import walk_kernel as kernel

    g, member = planted(spark, 64, 400, 0.2, size=16)
    g, labels = g.stored(), member.withColumnRenamed("comm", "y")
    run = lambda: [tuple(r) for r in W.label_rounds(g, labels, labelled=8, rounds=2, alphas=(0.2,), steps=3).collect()]
    by_joins = W.M.restart_walk
    monkeypatch.setattr(W.M, "restart_walk", lambda *a, **k: pytest.fail("a small graph was walked by joins"))
    small = run()
    monkeypatch.setattr(W.M, "restart_walk", by_joins)
    monkeypatch.setattr(kernel, "MOST_PAIRS", 10)
    assert run() == small


def test_neighbours_do_not_depend_on_how_blocks_are_cut(spark, monkeypatch):
    from walkprox.operators import applications as A

    monkeypatch.setattr(A, "LINES", 7)
    rows = spark.range(90).selectExpr("id AS vec_id", "array(float(id % 7), float(id * id % 11), float(id % 13)) AS embedding")
    got = [sorted(map(tuple, A.knn_pairs(rows, 4, id_col="vec_id", vector_col="embedding", block_rows=n).collect())) for n in (20, 1000)]
    assert got[0] == got[1] and len(got[0]) == 360


#: Queries that made their data up before, with the given table that they read now.
READS = {
    "tail_bound": "orders",
    "scan_quadrants": "orders",
    "sample_stats": "orders",
    "rmat": "orders",
    "planted": "orders",
    "paths_needed": "lineitem",
    "line_graph": "state-",
    "g_toy": "orders",
    "error_bound": "lineitem",
}


@pytest.mark.parametrize("name", READS)
def test_query_reads_a_given_table(spark, name):
    files = Q.QUERIES[name](spark, "/root/testdata/sf0.001").inputFiles()
    assert any(READS[name] in f for f in files)


def test_labels_made_whole_in_a_task_store_no_walks(spark, monkeypatch):
    """A task gives each node's label only, and in ties the same as the walks by joins do."""
    from walkprox.functions import walk_kernel as kernel

    # a ring of equal edges both ways: many nodes are as far from one pick as from another; the last two are not reached
    edges = [(a, (a + s) % 24) for a in range(24) for s in (1, -1, 3, -3)] + [(30, 31), (31, 30)]
    g = Graph.from_edges(spark.createDataFrame(edges, "src long, dst long")).stored()
    labels = spark.createDataFrame([(a, f"y{a * a % 5}") for a in range(24)] + [(30, "y0"), (31, None), (40, "y1"), (None, "y1")], "id long, y string")
    picks = spark.createDataFrame([(k, q, f"y{q * q % 5}") for k in (1, 2) for q in (0, 6 * k, 12, 18, 41)], "round int, id long, y string")
    got = {(r.alpha, r["round"], r.id): r.y for r in kernel.exact_labels(g, picks, (0.0, 0.2), c=0.8, steps={0.0: 4, 0.2: 3}).collect()}
    want = {}
    for alpha, steps in ((0.0, 4), (0.2, 3)):
        scores = kernel.exact_walks(g, picks.select("id").distinct(), alpha, c=0.8, steps=steps).collect()
        for k in (1, 2):
            own = {r.id: r.y for r in picks.where(f"round = {k}").collect()}
            for s in sorted((s for s in scores if s.query_id in own and s.id != 41), key=lambda s: (round(s.r, 9), -s.query_id)):
                want[alpha, k, s.id] = own[s.query_id]
    assert got == want and len(got) > 60
    run = lambda: [sorted(tuple(r) for r in W.label_rounds(g, labels, labelled=5, rounds=3, alphas=(0.0, 0.2), steps=3).collect())]
    monkeypatch.setattr(W, "exact_walks", lambda *a, **k: pytest.fail("walks of all nodes were made to be stored"))
    whole = run()
    monkeypatch.undo()
    monkeypatch.setattr(W, "MOST_COPIED_NODES", 10)
    assert run() == whole
    plan = W.label_rounds(g, labels, labelled=5, rounds=3, steps=3)._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan
    monkeypatch.setattr(kernel, "MOST_PAIRS", 10)
    assert run() == whole


def test_masses_are_rounded_as_spark_rounds(spark):
    from walkprox.functions.walk_kernel import rounded_units

    x = np.concatenate([np.random.default_rng(1).random(500), np.arange(300) * 5e-10, 0.5 + np.arange(300) * 1.5e-9, [0.0, 1.0, 1e-15]])
    want = [r[0] for r in spark.createDataFrame([(float(v),) for v in x], "x double").selectExpr("cast(round(round(x, 9) * 1e9) as long)").collect()]
    assert rounded_units(x).tolist() == want


def test_few_vectors_are_copied_and_not_met_block_against_block(spark, monkeypatch):
    from walkprox.operators import applications as A

    rows = spark.range(90).selectExpr("id AS vec_id", "array(float(id % 7), float(id * id % 11), float(id % 13)) AS embedding").union(spark.sql("SELECT 99L, NULL"))
    made = lambda n: A.knn_pairs(rows, 4, id_col="vec_id", vector_col="embedding", block_rows=n)
    copied = made(20)
    assert "Window" not in copied._jdf.queryExecution().toString()
    monkeypatch.setattr(A, "MOST_COPIED_BYTES", 0)
    copied, met = (sorted(map(tuple, df.collect())) for df in (copied, made(1000)))
    assert copied == met and len(copied) == 360
