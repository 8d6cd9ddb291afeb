"""Forms made for skewed and large graphs against plain ones: triads, components, draws at hubs, whole walks, numbering, hashed neighbours."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from walkprox.functions import walk_kernel
from walkprox.operators import applications as A
from walkprox.operators.generators import planted_uneven
from walkprox.operators.graph import Graph, closed_triads, components, numbered, parts_of_rank, transition1
from walkprox.operators.measures import restart_walk, simrank
from walkprox.operators.sampling import pick, pick_table, restart_walk_sampled, walk_counters
from walkprox.operators.transition import FactoredMix, mix_transition
from walkprox.plans.iterate import Stop, kept
from walkprox.sources.tables import graded


@pytest.fixture(scope="module")
def tangled(spark):
    """Random edges both ways, loops, a hub, and a node without successors."""
    rng = np.random.default_rng(4)
    rows = {(int(a), int(b)) for a, b in rng.integers(0, 30, (160, 2))} | {(0, k) for k in range(1, 30)} | {(k, 0) for k in range(1, 30, 2)} | {(5, 99)}
    return Graph.from_edges(spark.createDataFrame([(a, b, float(1 + (a * b) % 5)) for a, b in rows], "src long, dst long, w double"), w="w").stored()


def test_triads_of_any_shape(tangled):
    p = {(r.src, r.dst): r.p for r in transition1(tangled).collect()}
    want = {(i, j, k): p[i, k] for i, j in p for j2, k in p if j == j2 and (i, k) in p}
    got = [(r.i, r.j, r.k, r.p) for r in closed_triads(tangled).collect()]
    assert len(got) == len(want) and all(abs(want[i, j, k] - x) < 1e-12 for i, j, k, x in got)


def test_components_of_a_hub_a_path_and_loops(spark):
    edges = [(0, k) for k in range(1, 200)] + [(k, k + 1) for k in range(300, 360)] + [(400, 400), (500, 501)]
    g = Graph.from_edges(spark.createDataFrame(edges, "src long, dst long"))
    got = {r.id: r.component for r in components(g).collect()}
    assert got == {n: 0 if n < 200 else 300 if n < 400 else n if n == 400 else 500 for n in got} and len(got) == 200 + 61 + 1 + 2


def test_draws_at_hubs_follow_their_probabilities(spark):
    """Twenty slices of one key, drawn slice first: shares are those of the options."""
    options = spark.range(1000).select(F.lit(7).cast("long").alias("k"), "id", ((F.col("id") % 10 + 1) / 5500.0).alias("p"))
    table = pick_table(options.unionByName(spark.createDataFrame([(8, 5, 1.0)], "k long, id long, p double")), ["k"], "id", chunk=50)
    assert table.wide is not None and table.wide.count() == 1
    walkers = spark.range(60_000).select("id", (7 + F.col("id") % 2).alias("at"), ((F.col("id") + 0.5) / 60_000).alias("u"))
    got = pick(walkers, table, {"at": "k"}, F.col("u"), "to")
    assert got.where("at = 8 AND to != 5").count() == 0 and got.count() == 60_000
    shares = {r.x: r.n / 30_000 for r in got.where("at = 7").groupBy((F.col("to") % 10).alias("x")).agg(F.count("*").alias("n")).collect()}
    assert all(abs(shares[x] - (x + 1) / 55) < 0.005 for x in range(10))


@pytest.mark.parametrize("kind", ["first", "mixed", "stored"])
def test_whole_walks_estimate_the_measure(spark, tangled, kind):
    model = {"first": None, "mixed": FactoredMix(tangled, 0.4), "stored": mix_transition(tangled, 0.4).stored()}[kind]
    seeds = spark.createDataFrame([(3,), (0,), (99,)], "id long")
    assert walk_kernel.fits(tangled, model)
    want = {(r.query_id, r.id): r.r for r in restart_walk(tangled, seeds, model, c=0.6, stop=Stop(tol=1e-6)).state.collect()}
    got = {(r.query_id, r.id): r.r for r in restart_walk_sampled(tangled, seeds, model, c=0.6, n_paths=150_000, mode="fast").collect()}
    assert max(abs(want.get(k, 0) - got.get(k, 0)) for k in want.keys() | got.keys()) < 0.006
    again = {(r.query_id, r.id): r.r for r in restart_walk_sampled(tangled, seeds, model, c=0.6, n_paths=150_000, mode="fast").collect()}
    assert got == again


def test_large_graphs_are_walked_by_joins(spark, tangled, monkeypatch):
    monkeypatch.setattr(walk_kernel, "MOST_ROWS", 10)
    seeds = spark.createDataFrame([(3,)], "id long")
    assert not walk_kernel.fits(tangled)
    want = {r.id: r.r for r in restart_walk(tangled, seeds, None, c=0.5, stop=Stop(tol=1e-6)).state.collect()}
    got = {r.id: r.r for r in restart_walk_sampled(tangled, seeds, None, c=0.5, n_paths=20_000, mode="fast").collect()}
    assert max(abs(want.get(k, 0) - got.get(k, 0)) for k in want.keys() | got.keys()) < 0.02
    row = walk_counters(tangled, seeds, None, c=0.5, n_paths=2000, max_len=5).first()
    assert row.paths == 2000 and row.ended + row.stuck + row.too_long == 2000 and 1000 < row.hops < 3000


def test_all_pairs_of_order_2_are_refused_beyond_a_budget(tangled, monkeypatch):
    from walkprox.plans import planner

    monkeypatch.setattr(planner.check_all_pairs, "__defaults__", (planner.Budget(pair_rows=10),))
    with pytest.raises(ValueError):
        simrank(tangled, mix_transition(tangled.reverse(), 0.2))


@pytest.mark.parametrize("n", [3, 5, 13, 1000])
def test_numbers_and_parts(spark, n):
    rows = spark.range(n).select("id", (F.col("id") * 7 % 11).cast("double").alias("v")).repartition(4)
    order = sorted(range(n), key=lambda i: (i * 7 % 11, -i))
    got = {r.id: (r.rank, r.grade) for r in graded(rows, "v").collect()}
    size, more = divmod(n, 5)
    parts = [k + 1 for k in range(5) for _ in range(size + (k < more))]
    assert got == {i: (at + 1, parts[at]) for at, i in enumerate(order)}
    assert sorted(r.x for r in numbered(rows, ["id"], "x").collect()) == list(range(1, n + 1))
    assert spark.range(1).select(parts_of_rank(F.lit(n), n, 5)).first()[0] == parts[-1]


def test_a_community_is_joined_to_its_query(spark):
    edges = [(0, 1), (1, 2), (0, 2), (5, 6), (6, 7), (5, 7), (2, 9)]
    g = Graph.from_edges(spark.createDataFrame(edges, "src long, dst long"), directed=False)
    # the far triangle ranks high, but no edge joins it to the query
    scores = spark.createDataFrame([(0, i, r) for i, r in ((0, 0.5), (5, 0.4), (6, 0.39), (7, 0.38), (1, 0.37), (2, 0.36), (9, 0.01))], "query_id long, id long, r double")
    loose = {r.id for r in A.community_query_biased(g, scores, connected=False).collect()}
    assert loose == {0, 1, 2, 5, 6, 7}
    assert {r.id for r in A.community_query_biased(g, scores).collect()} == {0, 1, 2}
    assert {r.id for r in A.community_peel(g, scores).collect()} == {0, 1, 2}


def test_hashed_neighbours_find_planted_ones(spark):
    rng = np.random.default_rng(3)
    base = rng.standard_normal((400, 32))
    x = np.concatenate([base, base + 0.05 * rng.standard_normal((400, 32))])
    rows = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)] + [(900, None)], "vec_id long, embedding array<double>")
    got = {(r.src, r.dst) for r in A.near_by_hash(rows, 1, rows_per_bucket=32, block_rows=100).collect()}
    assert sum((i, i + 400) in got and (i + 400, i) in got for i in range(400)) >= 380
    exact = {(r.src, r.dst): r.d2 for r in A.knn_pairs(rows, 3, id_col="vec_id", vector_col="embedding", block_rows=100).collect()}
    d2 = ((x[:, None] - x[None]) ** 2).sum(2)
    np.fill_diagonal(d2, np.inf)
    want = {(i, int(j)) for i in range(800) for j in np.argsort(d2[i], kind="stable")[:3]}
    assert exact.keys() == want


def test_uneven_planted_graphs(spark):
    g, member = planted_uneven(spark, 2000, 20_000, 0.2, least=20, most=200)
    sizes = [r["count"] for r in member.groupBy("comm").count().collect()]
    assert max(sizes) > 4 * min(sizes)
    degree = np.array([r["count"] for r in g.edges.groupBy("src").count().collect()])
    assert degree.max() > 6 * np.median(degree)
    own = g.edges.join(kept(member).selectExpr("id AS src", "comm AS a"), "src").join(member.selectExpr("id AS dst", "comm AS b"), "dst")
    inside = own.where("a = b").count() / own.count()
    assert 0.6 < inside < 0.9
