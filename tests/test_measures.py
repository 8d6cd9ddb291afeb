"""Golden values on a five-node graph, and equalities between methods."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from tests.dense import Dense
from walkprox.operators.graph import Graph, line_graph, transition1
from walkprox.operators.measures import memory_pagerank, multilinear_pagerank, pagerank, pagerank_by_linearity, restart_series, restart_walk, simrank, simrank_from, simrank_star, simrank_star_from, walk_rank
from walkprox.operators.sampling import meeting_sampled, paths_needed, restart_walk_sampled, simrank_two_sided
from walkprox.operators.transition import FactoredMix, first_order_transition, flow_transition, mix_transition, trigrams, trigrams_from_arrays, validate_transition
from walkprox.plans.iterate import Stop

#: Src, dst, w.
FIVE = [(0, 1, 2), (1, 0, 1), (0, 2, 1), (2, 0, 3), (1, 2, 1), (2, 1, 2), (2, 3, 1), (3, 2, 1), (3, 4, 2), (4, 3, 2), (4, 0, 1), (0, 4, 1)]
TOY = [(1, 4), (2, 1), (3, 1), (3, 5), (4, 2), (5, 3)]
#: Alpha, PageRank, restart walk from 0, SimRank row 0, SimRank* row 0, at c = 0.8 on the graph as given.
GOLDEN = {
    0.2: ([0.2534896490, 0.1991412223, 0.2164195732, 0.1587233508, 0.1722262047], [0.3909178974, 0.2082668710, 0.1905590947, 0.0880887344, 0.1221674024], [0.4132896531, 0.1579004853, 0.1561508490, 0.1929630685, 0.1079828723], [0.3588283644, 0.2215184147, 0.2024015911, 0.1276778162, 0.1534731891]),
    0.5: ([0.2582259302, 0.2056182241, 0.2252676696, 0.1495966928, 0.1612914832], [0.3928503011, 0.2163295870, 0.2023785740, 0.0778789368, 0.1105626011], [0.4125299912, 0.1666545221, 0.1655336405, 0.1874905518, 0.1182707289], [0.3602257690, 0.2272610086, 0.2073872484, 0.1277240714, 0.1528839819]),
}


@pytest.fixture(scope="module")
def five(spark):
    return Graph.from_edges(spark.createDataFrame([(a, b, float(w)) for a, b, w in FIVE], "src long, dst long, w double"), w="w").stored()


def row(df, query=None):
    rows = df.where(F.col("query_id") == query) if query is not None else df
    return np.array([r.r for r in rows.groupBy("id").agg(F.sum("r").alias("r")).orderBy("id").collect()])


@pytest.fixture(scope="module")
def seed0(spark):
    return spark.createDataFrame([(0,)], "id long")


@pytest.mark.parametrize("alpha", GOLDEN)
def test_dense_reference_has_the_golden_values(alpha):
    d, q = Dense(FIVE, 5, alpha), np.eye(5)[0]
    got = d.rank(np.full(5, 0.2), 0.8, 120), d.rank(q, 0.8, 120), d.simrank(0, 0.8, 100), d.star(0, 0.8, 100)
    for have, want in zip(got, GOLDEN[alpha]):
        assert np.allclose(have, want, atol=2e-9)


def test_measures_equal_the_dense_reference(five, seed0):
    d, q = Dense(FIVE, 5, 0.2), np.eye(5)[0]
    model, factored = mix_transition(five, 0.2).stored(), FactoredMix(five, 0.2)
    stop = Stop(exact_steps=3)
    assert np.allclose(row(pagerank(five, factored, c=0.8, stop=stop).state), d.rank(np.full(5, 0.2), 0.8, 3))
    assert np.allclose(row(restart_walk(five, seed0, model, c=0.8, stop=stop).state), d.rank(q, 0.8, 3))
    assert np.allclose(row(simrank_from(five, seed0, model, c=0.8, eta=4, direction="given")), d.simrank(0, 0.8, 4))
    assert np.allclose(row(simrank_star_from(five, seed0, factored, c=0.8, length=4, direction="given")), d.star(0, 0.8, 4))
    walk = restart_series(five, seed0, model, c=0.8, length=4)
    assert np.allclose(row(walk), sum(0.2 * 0.8**a * d.hops(a)[0] for a in range(5)))


def test_all_pairs_agree_with_single_source(five):
    d, model = Dense(FIVE, 5, 0.5), mix_transition(five, 0.5).stored()
    steps = Stop(exact_steps=4, cut_every=2)
    assert np.allclose(row(simrank(five, model, c=0.5, direction="given", stop=steps).state, 0), d.simrank(0, 0.5, 30), atol=2 * 0.5**4)
    assert np.allclose(row(simrank_star(five, model, c=0.5, direction="given", stop=steps).state, 0), d.star(0, 0.5, 30), atol=2 * 0.5**4)


def test_pinned_simrank(five):
    got = row(simrank(five, c=0.8, form="pinned", direction="given", stop=Stop(exact_steps=12, cut_every=2)).state, 0)
    assert np.allclose(got, [1, 0.3627396493, 0.3569582951, 0.4449717345, 0.2431079752], atol=0.8**13)


def test_factored_equals_stored(five):
    s = pagerank(five, c=0.8, model=mix_transition(five, 0.3), stop=Stop(exact_steps=3))
    f = pagerank(five, c=0.8, model=FactoredMix(five, 0.3), stop=Stop(exact_steps=3))
    assert np.allclose(row(s.state), row(f.state), atol=1e-12)
    z = transition1(five).select(F.lit(0).cast("long").alias("query_id"), "src", "dst", "w").withColumnRenamed("w", "s")
    a = mix_transition(five, 0.3).pull(z).orderBy("src", "dst").collect()
    b = FactoredMix(five, 0.3).pull(z).orderBy("src", "dst").collect()
    assert np.allclose([x.s for x in a], [x.s for x in b])


def test_degeneration_and_linearity(five):
    stop = Stop(exact_steps=4)
    one = row(pagerank(five, c=0.8, stop=stop).state)
    two = row(pagerank(five, first_order_transition(five), c=0.8, stop=Stop(exact_steps=3)).state)
    assert np.allclose(one, two, atol=1e-12)
    model = mix_transition(five, 0.2)
    assert np.allclose(row(pagerank(five, model, c=0.8, stop=stop).state), row(pagerank_by_linearity(five, model, c=0.8, stop=stop)), atol=1e-12)


def test_walk_rank_and_rivals(five):
    model = mix_transition(five, 0.2).stored()
    assert np.allclose(row(walk_rank(five, stop=Stop(exact_steps=10)).state), [0.26666667, 0.20606061, 0.21818182, 0.14545455, 0.16363636], atol=5e-3)
    assert np.allclose(row(memory_pagerank(five, model, c=0.45, stop=Stop(exact_steps=8)).state), [0.25756153, 0.18528459, 0.23357718, 0.15760804, 0.16596867], atol=2e-3)
    few = Stop(exact_steps=2)
    assert np.allclose(row(multilinear_pagerank(five, model, c=0.45, stop=few).state), row(multilinear_pagerank(five, FactoredMix(five, 0.2), c=0.45, stop=few).state), atol=1e-12)
    assert np.allclose(row(multilinear_pagerank(five, model, c=0.45, stop=Stop(exact_steps=8, cut_every=2)).state), [0.22871915, 0.19318036, 0.20726541, 0.18158979, 0.18924530], atol=2e-3)


def test_toy_graph(spark):
    g = Graph.from_edges(spark.createDataFrame(TOY, "src long, dst long"))
    assert line_graph(g).count() == 7
    forks = mix_transition(g).rows.where("p < 1").orderBy("k").collect()
    assert [(r.i, r.j, r.k, r.p) for r in forks] == [(5, 3, 1, 0.5), (5, 3, 5, 0.5)]
    got = row(pagerank(g, FactoredMix(g, 0.2), c=0.8, stop=Stop(exact_steps=16, cut_every=4)).state)
    assert np.allclose(got, [0.2867888139, 0.2555448409, 0.1058823529, 0.2694310511, 0.0823529412], atol=2 * 0.8**17)


def test_trigrams_and_flow(spark):
    visits = spark.createDataFrame([("a", t, x) for t, x in enumerate("ijkl")] + [("b", 0, "i"), ("b", 1, "j"), ("b", 2, "i")], "s string, t int, node string")
    got = {(r.i, r.j, r.k): r.cnt for r in trigrams(visits, ["s"], ["t"], "node").collect()}
    assert got == {("i", "j", "k"): 1, ("j", "k", "l"): 1, ("i", "j", "i"): 1}
    arrays = spark.createDataFrame([(list("ijkl"),), (list("iji"),), (["x"],)], "path array<string>")
    assert {(r.i, r.j, r.k): r.cnt for r in trigrams_from_arrays(arrays).collect()} == got
    g = Graph.from_edges(spark.createDataFrame([("i", "j"), ("j", "k"), ("k", "l"), ("j", "i")], "src string, dst string"))
    model = flow_transition(trigrams(visits, ["s"], ["t"], "node"), g)
    assert {(r.i, r.j, r.k): r.p for r in model.rows.where("i = 'i'").collect()} == {("i", "j", "k"): 0.5, ("i", "j", "i"): 0.5}
    assert validate_transition(model).first().worst < 1e-12


def test_samplers_stay_within_their_bounds(five, seed0):
    model = mix_transition(five, 0.5).stored()
    n = 4000
    eps = 0.05
    assert paths_needed(eps, 1e-4) < n
    d, given = Dense(FIVE, 5, 0.5), {"n_paths": n, "mode": "fast"}
    got = row(restart_walk_sampled(five, seed0, model, c=0.5, max_len=10, **given))
    assert np.abs(sum(0.5 * 0.5**a * d.hops(a)[0] for a in range(11)) - got).max() < eps
    got = row(restart_walk_sampled(five, seed0, FactoredMix(five, 0.5), c=0.5, max_len=10, **given))
    assert np.abs(sum(0.5 * 0.5**a * d.hops(a)[0] for a in range(11)) - got).max() < eps
    got = row(meeting_sampled(five, seed0, model, c=0.5, eta=4, direction="given", **given))
    assert np.abs(d.simrank(0, 0.5, 4) - got).max() < eps
    got = row(meeting_sampled(five, seed0, kind="star", c=0.5, eta=4, direction="given", **given))
    assert np.abs(Dense(FIVE, 5, 0.0).star(0, 0.5, 4) - got).max() < eps


def test_two_sided_sampler_estimates_the_pinned_form(five, seed0):
    got = row(simrank_two_sided(five, seed0, c=0.8, n_paths=3000, eta=8, direction="given", mode="fast"))
    assert np.abs(got - np.array([1, 0.3627396493, 0.3569582951, 0.4449717345, 0.2431079752])).max() < 0.08
