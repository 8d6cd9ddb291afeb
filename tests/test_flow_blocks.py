"""Measures of a flow model in blocks of arrays against those by joins over its stored table."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from walkprox import workloads as W
from walkprox.operators import flow_blocks
from walkprox.operators.graph import Graph
from walkprox.operators.measures import memory_pagerank, multilinear_pagerank, pagerank
from walkprox.operators.transition import factored_flow, flow_transition
from walkprox.plans.iterate import Stop


@pytest.fixture(scope="module")
def tangled(spark):
    """Random edges, a hub, loops, negative ids, a node without successors and one without edges; counts off the graph and nulls among those on it."""
    rng = np.random.default_rng(3)
    rows = {(int(a), int(b)) for a, b in rng.integers(0, 40, (300, 2))} | {(0, k) for k in range(40)} | {(3, 99), (-5, 2)}
    weighted = spark.createDataFrame([(a, b, float(1 + (a * 7 + b) % 5)) for a, b in rows], "src long, dst long, w double")
    g = Graph.from_edges(weighted, w="w", nodes=spark.createDataFrame([(n,) for n in {n for e in rows for n in e} | {1234}], "id long")).stored()
    seen = {tuple(map(int, t)) for t in rng.integers(0, 40, (4000, 3))} | {(0, 3, 99), (-5, 2, 7), (500, 501, 502)}
    counts = spark.createDataFrame([(*t, 1 + sum(t) % 4) for t in seen] + [(None, 2, 7, 3), (0, None, 7, 3)], "i long, j long, k long, cnt long")
    return g, counts


def rows(df, *keys):
    return {tuple(r[k] for k in keys): r[-1] for r in df.collect()}


def close(a, b):
    return a.keys() == b.keys() and max(abs(a[k] - b[k]) for k in a) < 1e-12


@pytest.mark.parametrize("size", [3, 1000])
@pytest.mark.parametrize("measure", [pagerank, memory_pagerank, multilinear_pagerank])
def test_blocks_equal_joins(tangled, monkeypatch, measure, size):
    """More blocks than nodes, and one block for all."""
    monkeypatch.setattr(flow_blocks, "EDGES_OF_BLOCK", size)
    g, counts = tangled
    flow, stored = factored_flow(counts, g), flow_transition(counts, g).stored()
    assert (flow.blocks().number > 1) == (size == 3)
    a, b = (measure(g, m, c=0.6, stop=Stop(exact_steps=3, cut_every=1)) for m in (stored, flow))
    assert close(rows(a.state, "id"), rows(b.state, "id"))
    if measure is not multilinear_pagerank:
        a, b = rows(a.edges, "src", "dst"), rows(b.edges, "src", "dst")
        assert a.keys() <= b.keys() and all(abs(a.get(k, 0.0) - b[k]) < 1e-12 for k in b)
    flow.release()


def test_blocks_stop_at_the_same_step_and_hold_smoothed_shares(tangled):
    g, counts = tangled
    flow, stored = factored_flow(counts, g, smoothing=2.0), flow_transition(counts, g, smoothing=2.0).stored()
    a, b = (pagerank(g, m, c=0.5, stop=Stop(tol=1e-2)) for m in (stored, flow))
    assert a.converged and b.converged and a.steps == b.steps and np.allclose(a.residuals, b.residuals, atol=1e-12)
    assert close(rows(a.state, "id"), rows(b.state, "id"))
    flow.release()


def test_a_step_shuffles_masses_and_no_model(tangled, monkeypatch):
    """By joins each step sorted all edges and continuations anew, and the edge masses several times."""
    monkeypatch.setattr(flow_blocks, "EDGES_OF_BLOCK", 50)
    g, counts = tangled
    flow = factored_flow(counts, g)
    state = pagerank(g, flow, stop=Stop(exact_steps=4)).state
    plan = state._jdf.queryExecution().executedPlan().toString()
    # four steps and the sum at heads; the exchanges that deal out the blocks, once, are those by number
    assert "Join" not in plan and plan.count("FlatMapCoGroupsInArrow") == 5 and plan.count("ENSURE_REQUIREMENTS") == 5
    flow.release()


def test_string_nodes_go_by_joins(spark):
    visits = spark.createDataFrame([(k % 5, k, f"n{k * k % 7}") for k in range(60)], "seq_id long, ord long, node string")
    g, flow, _ = W.flow_model(visits)
    assert flow.blocks() is None
    assert abs(memory_pagerank(g, flow, stop=Stop(exact_steps=2)).state.agg(F.sum("r")).first()[0]) <= 1


def test_the_graph_of_a_flow_model_is_made_once(spark):
    """The nodes came from the unstored edges, so all visits were joined and sorted again for them, and once more for the trigrams."""
    made = spark.sparkContext.accumulator(0)

    def seen(batches):
        for b in batches:
            made.add(len(b))
            yield b

    visits = spark.createDataFrame([(k % 5, k, k * k % 7) for k in range(60)], "seq_id long, ord long, node long").mapInPandas(seen, "seq_id long, ord long, node long")
    g, _, counts = W.flow_model(visits)
    assert made.value == 60 and g.nodes.count() == 4 and counts.agg(F.sum("cnt")).first()[0] == 50
