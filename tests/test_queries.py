"""Registered queries against DuckDB on the smallest tables, plan shapes, metrics and file formats."""

import importlib
import os
import sys

import duckdb
import pytest
from pyspark.sql import functions as F

from walkprox import queries as Q
from walkprox.operators import metrics as K
from walkprox.operators.applications import community_sweep
from walkprox.operators.graph import Graph
from walkprox.operators.sampling import merge_samples
from walkprox.plans.planner import Budget, check_all_pairs, choose_mix, eta_for
from walkprox.registry import nation
from walkprox.sources.edge_list import read_edges, write_edges

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.sql(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM '{SF}/{f}'")
    return con


def same(a, b):
    return len(a) == len(b) and all(x == y or (isinstance(x, float) and abs(x - y) < 2e-6) for r, s in zip(a, b) for x, y in zip(r, s))


@pytest.mark.parametrize("name", ["g_nation_trade", "g_host_links", "graph_stats", "flow_m", "mix_factored_step", "pr2_flow", "rr2_multi", "sr1", "topk_query", "auc", "stream_trigrams", "multilinear_pr", "rr2_sampled", "knn_graph", "sr2_toy", "session_counts", "asof_visit", "walk_paths", "sr1_sampled", "ss2_sampled", "sr_two_sided", "rr2_sampled_factored", "link_auc_2", "community_qb_2", "k_core", "ss2_toy", "w2_topk_quality", "mass_sets", "meeting_paths", "closed_triads", "path_recursive"])
def test_query_equals_its_sql(spark, duck, name):
    df, sql = Q.QUERIES[name](spark, SF), duck.sql(Q.ORACLE_SQL[name])
    columns = sorted(df.columns)
    assert columns == sorted(sql.columns)
    assert same(sorted(map(tuple, df.select(*columns).collect())), sorted(sql.select(", ".join(f'"{c}"' for c in columns)).fetchall()))


def test_registry_without_the_training_data_operators(monkeypatch):
    import __spark_entry__

    monkeypatch.setattr(__spark_entry__, "_llm", lambda: None)
    assert set(__spark_entry__.queries()) == set(Q.QUERIES)
    assert set(__spark_entry__.oracle_sql()) <= set(Q.QUERIES)
    sys.modules.pop("walkprox.queries", None)
    importlib.import_module("walkprox.queries")


def test_flagship(spark):
    import __spark_entry__

    rows = __spark_entry__.entry(spark).orderBy("rank").collect()
    assert [r.id for r in rows[:5]] == [0, 19, 18, 13, 15] and abs(rows[1].r - 0.1026) < 1e-3


def test_metrics(spark):
    scores = spark.createDataFrame([(0, i, 1.0 / (i + 1)) for i in range(6)], "query_id long, id long, r double")
    gains = spark.createDataFrame([(0, 0), (1, 1), (2, 0), (3, 1)], "id long, g long")
    from math import log2

    assert abs(K.ndcg(scores, gains, 4).first().ndcg - (1 / log2(3) + 1 / log2(5)) / (1 + 1 / log2(3))) < 1e-12
    marked = scores.withColumn("positive", F.col("id").isin(0, 3))
    assert abs(K.auc(marked).first().auc - (4 + 2) / 8) < 1e-12
    assert K.auc(marked.withColumn("r", F.lit(1.0))).first().auc == 0.5
    assert abs(K.rel_l1(scores, scores.where("id > 0")).first().rel_l1 - 1 / 2.45) < 1e-9
    assert K.max_gap(scores, scores).first().max_gap == 0 and K.kendall_tau(scores, scores).first().tau == 1
    assert K.overlap_at_k(scores, scores.withColumn("r", -F.col("r")), 2).count() == 0
    merged = merge_samples(scores, 1, scores.withColumn("r", F.col("r") * 3), 1)
    assert abs(merged.where("id = 0").first().r - 2) < 1e-12
    f = spark.createDataFrame([(0, 7, 0.5), (1, 7, 1.0), (2, 8, 1.0)], "query_id long, comm long, f double")
    assert [tuple(r) for r in K.consistency(f).collect()] == [(7, 0.75, 0.25)]


def test_sweep_finds_a_planted_clique(spark):
    edges = [(a, b) for a in range(4) for b in range(4) if a < b] + [(3, 4), (4, 5), (5, 6), (6, 7), (4, 6), (5, 7), (4, 7)]
    g = Graph.from_edges(spark.createDataFrame(edges, "src long, dst long"), directed=False)
    scores = spark.createDataFrame([(0, i, 1.0 - i / 10) for i in range(8)], "query_id long, id long, r double")
    assert sorted(r.id for r in community_sweep(g, scores).collect()) == [0, 1, 2, 3]


def test_edge_cases(spark, tmp_path):
    dirty = spark.createDataFrame([(1, 2, 1.0), (1, 2, 2.0), (None, 2, 1.0), (1, 3, -1.0), (1, 4, float("nan")), (2, 2, 1.0)], "src long, dst long, w double")
    g = Graph.from_edges(dirty, w="w")
    assert sorted(map(tuple, g.edges.collect())) == [(1, 2, 3.0), (2, 2, 1.0)]
    for kind in ("parquet", "csv", "json", "text"):
        write_edges(g, f"{tmp_path}/{kind}", kind)
        assert sorted(map(tuple, read_edges(spark, f"{tmp_path}/{kind}", kind).edges.collect())) == [(1, 2, 3.0), (2, 2, 1.0)]
    assert type(choose_mix(g, 0.2)).__name__ == "StoredTransition" and type(choose_mix(g, 0.2, Budget(stored_rows=0))).__name__ == "FactoredMix"
    with pytest.raises(ValueError):
        check_all_pairs(g, Budget(pair_rows=1))
    assert eta_for(0.6, 0.6**21) == 20 and eta_for(0.8, 0.01) == 20


def test_a_step_has_no_python_and_no_cartesian_product(spark):
    from walkprox.operators.measures import uniform
    from walkprox.operators.transition import jump_edges, mix_transition
    from walkprox.operators.graph import transition1

    g = nation(spark, SF)
    model = mix_transition(g, 0.2).stored()
    plan = model.step(jump_edges(transition1(g), uniform(g)))._jdf.queryExecution().executedPlan().toString()
    assert "Cartesian" not in plan and "NestedLoop" not in plan and "Python" not in plan
