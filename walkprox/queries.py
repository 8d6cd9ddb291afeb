"""Registry of queries and their DuckDB counterparts."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from walkprox import oracle as O
from walkprox import workloads as W
from walkprox.functions.rng import draw_length, u01
from walkprox.operators import applications as A
from walkprox.operators import generators as G
from walkprox.operators import graph as R
from walkprox.operators import measures as M
from walkprox.operators import metrics as K
from walkprox.operators import sampling as S
from walkprox.operators import transition as T
from walkprox.operators.graph import round_values
from walkprox.plans.iterate import Stop, kept, shared_dir
from walkprox.registry import ALPHA, CS, ORACLE_SQL, QUERIES, STEPS, STOP, C, event_flow, events, mixed, nation, query, seeds, simple
from walkprox.sources import tables as B
from walkprox.streaming import windows as V

__all__ = ["ORACLE_SQL", "QUERIES", "flagship"]

def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ten nations nearest to nation 0 by an order-2 restart walk over trade."""
    g = nation(spark, sf_dir)
    run = M.restart_walk(g, seeds(spark, 0), T.mix_transition(g, ALPHA).stored(), c=C, stop=Stop(exact_steps=20))
    return round_values(A.top_k(run.state, 10))


# -- graphs ---------------------------------------------------------------------------

EDGES = "SELECT src, dst, round(w, 6) AS w FROM e"
simple("g_nation_trade", lambda s, d: B.nation_trade(s, d).edges, f"WITH {O.NATION} {EDGES}")
simple("g_event_state", lambda s, d: B.succession(B.event_visits(s, d)).edges, f"WITH {O.EVENT} {EDGES}")
simple("g_event_key", lambda s, d: B.succession(B.event_key_visits(s, d)).edges, "SELECT src, dst, count(*)::DOUBLE AS w FROM (SELECT k AS src, lead(k) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst FROM (SELECT *, json_extract_string(props, '$.k')::BIGINT AS k FROM events)) WHERE dst IS NOT NULL AND src IS NOT NULL GROUP BY 1, 2")
simple("g_supplier_succession", lambda s, d: B.succession(B.supplier_visits(s, d)).edges, f"WITH {O.TRADES} SELECT src, dst, count(*)::DOUBLE AS w FROM (SELECT l_suppkey AS src, lead(l_suppkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, l_orderkey, l_linenumber, l_partkey, l_suppkey) AS dst FROM trades) WHERE dst IS NOT NULL GROUP BY 1, 2")
simple("g_buyer_seller", lambda s, d: B.buyer_seller(s, d).edges, f"WITH {O.TRADES}, b AS (SELECT 'c' || o_custkey AS src, 's' || l_suppkey AS dst, count(*)::DOUBLE AS w FROM trades GROUP BY 1, 2) SELECT * FROM b UNION ALL SELECT dst, src, w FROM b")
CO = O.TRADES + ", parts AS MATERIALIZED (SELECT DISTINCT l_orderkey, l_partkey FROM trades), e AS MATERIALIZED (SELECT a.l_partkey AS src, b.l_partkey AS dst, count(*)::DOUBLE AS w FROM parts a JOIN parts b USING (l_orderkey) WHERE a.l_partkey <> b.l_partkey GROUP BY 1, 2 HAVING count(*) >= 2), nodes AS (SELECT DISTINCT src AS id FROM e)"
simple("g_co_purchase", lambda s, d: B.co_purchase(s, d).edges, f"WITH {CO} {EDGES}")
HOSTS = "links AS MATERIALIZED (SELECT DISTINCT host, lower(h) AS href FROM (SELECT lower(regexp_extract(url, '//([^/?#]+)', 1)) AS host, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS h FROM pages))"
simple("g_host_links", lambda s, d: B.host_links(s, d).edges, f"WITH {HOSTS} SELECT a.host AS src, b.host AS dst, count(*)::DOUBLE AS w FROM links a JOIN links b USING (href) WHERE a.host <> b.host GROUP BY 1, 2")
simple("g_roles", lambda s, d: B.role_succession(s, d).edges, "SELECT src, dst, count(*)::DOUBLE AS w FROM (SELECT role AS src, lead(role) OVER (PARTITION BY conv_id ORDER BY turn) AS dst FROM conversations) WHERE dst IS NOT NULL AND src IS NOT NULL GROUP BY 1, 2")
simple("g_toy", lambda s, d: B.succession(B.priority_visits(s, d)).edges, "SELECT src, dst, count(*)::DOUBLE AS w FROM (SELECT o_orderpriority AS src, lead(o_orderpriority) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS dst FROM orders) WHERE src IS NOT NULL AND dst IS NOT NULL GROUP BY 1, 2")
simple("degrees", lambda s, d: R.degrees(nation(s, d)), f"WITH {O.NATION} SELECT id, coalesce(a.n, 0) AS out_n, coalesce(b.n, 0) AS in_n, round(coalesce(a.w, 0), 6) AS w_out, round(coalesce(b.w, 0), 6) AS w_in FROM nodes LEFT JOIN (SELECT src, count(*) AS n, sum(w) AS w FROM e GROUP BY 1) a ON id = a.src LEFT JOIN (SELECT dst, count(*) AS n, sum(w) AS w FROM e GROUP BY 1) b ON id = b.dst")
simple("graph_stats", lambda s, d: R.graph_stats(events(s, d)), f"WITH {O.EVENT}, d AS (SELECT id, (SELECT count(*) FROM e WHERE src = id) AS o, (SELECT count(*) FROM e WHERE dst = id) AS i FROM nodes) SELECT count(*) AS n, sum(o)::BIGINT AS m, sum(i * o)::BIGINT AS sigma, round(avg(o), 6) AS mean_out, round(avg(o + i), 6) AS mean_degree, sum(CASE WHEN o = 0 THEN 1 ELSE 0 END)::BIGINT AS dangling FROM d")
IDS = ", ids AS MATERIALIZED (SELECT *, row_number() OVER (ORDER BY src, dst) AS eid FROM e)"
simple("incidence_out", lambda s, d: R.incidence_out(nation(s, d)), f"WITH {O.NATION}{IDS} SELECT src AS node, eid, 1.0::DOUBLE AS v FROM ids")
simple("incidence_in", lambda s, d: R.incidence_in(nation(s, d)), f"WITH {O.NATION}{IDS} SELECT eid, dst AS node, 1.0::DOUBLE AS v FROM ids")
simple("adj_rebuild", lambda s, d: R.adjacency_from_incidence(nation(s, d)), f"WITH {O.NATION} SELECT src AS i, dst AS j, round(w, 6) AS a FROM e")
simple("deg_rebuild", lambda s, d: R.degree_from_incidence(nation(s, d)), f"WITH {O.NATION} SELECT src AS i, src AS j, round(sum(w), 6) AS d FROM e GROUP BY src")
simple("reverse", lambda s, d: B.nation_trade(s, d).reverse().edges, f"WITH {O.NATION} SELECT dst AS src, src AS dst, round(w, 6) AS w FROM e")
simple("symmetric", lambda s, d: nation(s, d).symmetric().edges, f"WITH {O.NATION} SELECT src, dst, round(sum(w), 6) AS w FROM (SELECT src, dst, w FROM e UNION ALL SELECT dst, src, w FROM e) GROUP BY 1, 2")
simple("line_graph", lambda s, d: R.line_graph(nation(s, d)), f"WITH {O.NATION} SELECT a.src AS i, a.dst AS j, b.dst AS k FROM e a JOIN e b ON a.dst = b.src")
simple("components", lambda s, d: R.components(B.co_purchase(s, d).stored()))
simple("k_core", lambda s, d: R.k_core(B.co_purchase(s, d).stored(), 3).edges)
simple("validate", lambda s, d: R.validate_graph(B.table(s, d, "orders").select(F.col("o_custkey").alias("a"), F.col("o_orderkey").alias("b"), (F.col("o_totalprice") - 50000).alias("w")), "a", "b", "w"), "SELECT count(*) AS rows, 0::BIGINT AS null_ends, 0::BIGINT AS no_weight, count(*) FILTER (o_totalprice - 50000 <= 0) AS not_positive, count(*) FILTER (o_custkey = o_orderkey) AS self_loops FROM orders")

# -- transitions ------------------------------------------------------------------------

simple("transition1", lambda s, d: R.transition1(nation(s, d)), f"WITH {O.NATION}, {O.P} SELECT src, dst, round(w, 6) AS w, round(p, 6) AS p FROM p")
simple("trigrams_event", lambda s, d: T.trigrams(B.event_visits(s, d), ["seq_id"], ["ord"], "node"), f"WITH {O.STATE_VISITS}, {O.EVENT_TRIGRAMS} SELECT * FROM tri")
_S = "(PARTITION BY o_custkey ORDER BY o_orderdate, l_orderkey, l_linenumber, l_partkey, l_suppkey)"
simple("trigrams_supplier", lambda s, d: T.trigrams(B.supplier_visits(s, d), ["seq_id"], ["ord"], "node"), f"WITH {O.TRADES} SELECT i, j, k, count(*) AS cnt FROM (SELECT l_suppkey AS i, lead(l_suppkey, 1) OVER {_S} AS j, lead(l_suppkey, 2) OVER {_S} AS k FROM trades) WHERE k IS NOT NULL GROUP BY ALL")
MODEL = "SELECT i, j, k, round(p, 6) AS p FROM m"
simple("flow_m", lambda s, d: event_flow(s, d, events(s, d)).rows, f"WITH {O.EVENT}, {O.FLOW} {MODEL}")
for _a, _n in ((0.0, "a0"), (0.2, "a02"), (0.5, "a05")):
    simple(f"mix_m_{_n}", lambda s, d, a=_a: T.mix_transition(nation(s, d), a).rows, f"WITH {O.NATION}, {O.P}, {O.mix(_a)} {MODEL} WHERE p > 0")


@query("mix_factored_step", f"WITH {O.NATION}, {O.P}, {O.mix(ALPHA)}, {O.edge_steps(1, 1.0, O.UNIFORM, 0.0)} SELECT q AS query_id, src, dst, round(s, 6) AS s FROM s1")
def mix_factored_step(spark, d):
    g = nation(spark, d)
    return T.FactoredMix(g, ALPHA).step(T.jump_edges(R.transition1(g), M.uniform(g)))


@query("blend_m", f"WITH {O.EVENT}, {O.P}, {O.mix(0.5)}, {O.EVENT_TRIGRAMS}, f AS (SELECT i, j, k, cnt / sum(cnt) OVER (PARTITION BY i, j) AS p FROM tri) SELECT i, j, k, round(sum(p), 6) AS p FROM (SELECT i, j, k, 0.25 * p AS p FROM f UNION ALL SELECT i, j, k, 0.75 * p FROM m) GROUP BY ALL")
def blend_m(spark, d):
    g = events(spark, d)
    return T.blend_transition(event_flow(spark, d, g), T.mix_transition(g, 0.5), 0.25).rows


@query("hop_odds", f"WITH {O.EVENT}, {O.P}, {O.FLOW} SELECT i, j, k, round(p.p, 6) AS p1, round(m.p, 6) AS p2, round(m.p / p.p, 6) AS ratio FROM m JOIN p ON src = j AND dst = k")
def hop_odds(spark, d):
    g = events(spark, d)
    return T.hop_odds(g, event_flow(spark, d, g))


@query("path_prob2", f"WITH {O.NATION}, {O.P}, {O.mix(ALPHA)} SELECT a.src * 100000 + a.dst * 1000 + b.k AS path_id, round(a.p * b.p, 6) AS prob FROM p a JOIN m b ON a.src = b.i AND a.dst = b.j")
def path_prob2(spark, d):
    g = nation(spark, d)
    paths = R.line_graph(g).select((F.col("i") * 100000 + F.col("j") * 1000 + F.col("k")).alias("path_id"), F.array("i", "j", "k").alias("path"))
    return T.path_probability(paths, g, T.mix_transition(g, ALPHA))


# -- exact measures -----------------------------------------------------------------------

simple("rw1", lambda s, d: M.walk_rank(nation(s, d), stop=STOP).state, f"WITH {O.NATION}, {O.P}, {O.node_steps(STEPS, 1.0, O.UNIFORM, 0.0)} " + O.rounded(f"SELECT * FROM r{STEPS}"))
simple("pr1", lambda s, d: M.pagerank(nation(s, d), c=C, stop=STOP).state, f"WITH {O.NATION}, {O.P}, {O.node_steps(STEPS, C, O.UNIFORM)} " + O.rounded(f"SELECT * FROM r{STEPS}"))
simple("rr1", lambda s, d: M.restart_walk(nation(s, d), seeds(s, 0, 3), c=C, stop=STOP).state, f"WITH {O.NATION}, {O.P}, {O.node_steps(STEPS, C, O.seeded('0::BIGINT', '3::BIGINT'))} " + O.rounded(f"SELECT * FROM r{STEPS}"))


MIXED = f"WITH {O.NATION}, {O.P}, {O.mix(ALPHA)}, "
FLOWED = f"WITH {O.EVENT}, {O.P}, {O.FLOW}, "
simple("rw2", mixed(lambda s, g, m: M.walk_rank(g, m, stop=STOP).state), MIXED + f"{O.edge_steps(STEPS, 1.0, O.UNIFORM, 0.0)} " + O.rounded(f"SELECT q, dst AS id, sum(s) AS r FROM s{STEPS} GROUP BY ALL"))
simple("pr2_mix", mixed(lambda s, g, m: M.pagerank(g, m, c=C, stop=STOP).state), MIXED + f"{O.edge_steps(STEPS, C, O.UNIFORM)} " + O.rounded(O.recovered(STEPS, C)))
simple("rr2_multi", mixed(lambda s, g, m: M.restart_walk(g, seeds(s, 0, 3, 7), m, c=C, stop=STOP).state), MIXED + f"{O.edge_steps(STEPS, C, O.seeded('0::BIGINT', '3::BIGINT', '7::BIGINT'))} " + O.rounded(O.recovered(STEPS, C)))
simple("rr2_edges", mixed(lambda s, g, m: M.restart_walk(g, seeds(s, 0), m, c=C, stop=STOP).edges), MIXED + f"{O.edge_steps(STEPS, C, O.seeded('0::BIGINT'))} SELECT q AS query_id, src, dst, round(s, 6) AS s FROM s{STEPS}")
simple("memory_pr", mixed(lambda s, g, m: M.memory_pagerank(g, m, c=C, stop=STOP).state), MIXED + O.edge_steps(STEPS, C, O.UNIFORM, on_edges="SELECT 0::BIGINT AS q, src, dst, 1.0 / (SELECT count(*) FROM e) AS s FROM e") + " " + O.rounded(f"SELECT q, dst AS id, sum(s) AS r FROM s{STEPS} GROUP BY ALL"))
simple("multilinear_pr", mixed(lambda s, g, m: M.multilinear_pagerank(g, m, c=0.45, stop=Stop(exact_steps=4, cut_every=2)).state))
simple("pr2_factored", lambda s, d: M.pagerank(g := nation(s, d), T.FactoredMix(g, ALPHA), c=C, stop=STOP).state, ORACLE_SQL["pr2_mix"])
simple("pr2_alpha0", lambda s, d: M.pagerank(g := nation(s, d), T.first_order_transition(g), c=C, stop=STOP).state, f"WITH {O.NATION}, {O.P}, {O.node_steps(STEPS + 1, C, O.UNIFORM)} " + O.rounded(f"SELECT * FROM r{STEPS + 1}"))
simple("pr2_flow", lambda s, d: M.pagerank(g := events(s, d), event_flow(s, d, g), c=C, stop=STOP).state, FLOWED + f"{O.edge_steps(STEPS, C, O.UNIFORM)} " + O.rounded(O.recovered(STEPS, C)))
simple("rr2_flow", lambda s, d: M.restart_walk(g := events(s, d), seeds(s, "click/0"), event_flow(s, d, g), c=C, stop=STOP).state, FLOWED + O.edge_steps(STEPS, C, O.seeded("'click/0'")) + " " + O.rounded(O.recovered(STEPS, C)))
simple("pr_linear", mixed(lambda s, g, m: M.pagerank_by_linearity(g, m, c=C, stop=STOP)), ORACLE_SQL["pr2_mix"])
simple("residual_trace", mixed(lambda s, g, m: M.pagerank(g, m, c=0.5, stop=Stop(tol=1e-3)).trace()))
_REV = f"WITH {O.NATION}, f AS (SELECT dst AS src, src AS dst, w FROM e), p AS MATERIALIZED (SELECT src, dst, w / sum(w) OVER (PARTITION BY src) AS p FROM f), "
_DIAG = f"r0 AS (SELECT id AS q, id, {1 - CS}::DOUBLE AS r FROM nodes), "
simple("sr1", lambda s, d: M.simrank(nation(s, d), c=CS, stop=Stop(exact_steps=3, cut_every=1)).state, _REV + _DIAG + ", ".join(O.all_pairs_step(k, CS, False) for k in (1, 2, 3)) + " " + O.rounded("SELECT * FROM r3"))
simple("sr_pinned", lambda s, d: M.simrank(nation(s, d), c=CS, form="pinned", stop=Stop(exact_steps=3, cut_every=1)).state, _REV + "r0 AS (SELECT id AS q, id, 1.0::DOUBLE AS r FROM nodes), " + ", ".join(O.all_pairs_step(k, CS, True) for k in (1, 2, 3)) + " " + O.rounded("SELECT * FROM r3"))
simple("ss1", lambda s, d: M.simrank_star(nation(s, d), c=CS, stop=Stop(exact_steps=4, cut_every=1)).state, _REV + _DIAG + ", ".join(O.star_step(k, CS) for k in (1, 2, 3, 4)) + " " + O.rounded("SELECT * FROM r4"))
# a series cut after three hops each way equals three steps of the matrix form
simple("sr1_from", lambda s, d: M.simrank_from(nation(s, d), seeds(s, 3), c=CS, eta=3), ORACLE_SQL["sr1"] + " WHERE q = 3")
simple("sr2_toy", lambda s, d: M.simrank(g := B.toy(s).stored(), T.mix_transition(g.reverse(), ALPHA).stored(), c=CS, stop=Stop(exact_steps=6, cut_every=2)).state)
simple("ss2_toy", lambda s, d: M.simrank_star(g := B.toy(s).stored(), T.mix_transition(g.reverse(), ALPHA).stored(), c=CS, stop=Stop(exact_steps=6, cut_every=2)).state)
simple("sr2_from", lambda s, d: M.simrank_from(g := nation(s, d), seeds(s, 0), T.mix_transition(g.reverse(), ALPHA).stored(), c=CS, eta=4))
simple("ss2_from", lambda s, d: M.simrank_star_from(g := nation(s, d), seeds(s, 0), T.mix_transition(g.reverse(), ALPHA).stored(), c=CS, length=4))

# -- sampling --------------------------------------------------------------------------------

U = "(('0x' || substr(md5(concat_ws(':', {})), 1, 8))::BIGINT / 4294967296.0)"
simple("rng_u01", lambda s, d: B.table(s, d, "nation").select(F.col("n_nationkey").cast("long").alias("id"), u01(7, F.col("n_nationkey"), F.lit(2)).alias("u")), f"SELECT n_nationkey::BIGINT AS id, round({U.format("'7', n_nationkey::VARCHAR, '2'")}, 6) AS u FROM nation")
simple("geo_length", lambda s, d: B.table(s, d, "orders").groupBy(draw_length(u01(7, F.col("o_orderkey")), C).alias("len")).count(), f"SELECT floor(ln(1.0 - u) / ln({C}))::BIGINT AS len, count(*) AS count FROM (SELECT {U.format("'7', o_orderkey::VARCHAR")} AS u FROM orders) GROUP BY 1")
simple("rr1_sampled", lambda s, d: S.restart_walk_sampled(nation(s, d), seeds(s, 0), c=0.6, n_paths=400, max_len=8))
simple("rr2_sampled", mixed(lambda s, g, m: S.restart_walk_sampled(g, seeds(s, 0), m, c=0.6, n_paths=400, max_len=8)))
simple("rr2_sampled_factored", lambda s, d: S.restart_walk_sampled(g := nation(s, d), seeds(s, 0), T.FactoredMix(g, ALPHA), c=0.6, n_paths=400, max_len=8))
simple("pr2_sampled", mixed(lambda s, g, m: S.pagerank_sampled(g, m, c=0.6, paths_per_node=20, max_len=8)))
simple("prior_x", lambda s, d: S.visit_prior(nation(s, d), 3), f"WITH {O.NATION}, {O.P}, {O.node_steps(3, 1.0, O.UNIFORM, 0.0)} " + " UNION ALL ".join(f"SELECT id, {k}::BIGINT AS t, round(r, 6) AS x FROM r{k}" for k in range(4)))
simple("prior_y", mixed(lambda s, g, m: S.edge_prior(g, m, 3)), MIXED + f"{O.edge_steps(2, 1.0, O.UNIFORM, 0.0)} " + " UNION ALL ".join(f"SELECT src, dst, {k + 1}::BIGINT AS t, round(s, 6) AS y FROM s{k}" for k in range(3)))
simple("sr1_sampled", lambda s, d: S.meeting_sampled(nation(s, d), seeds(s, 0), c=0.5, n_paths=400, eta=5))
simple("sr2_sampled", lambda s, d: S.meeting_sampled(g := nation(s, d), seeds(s, 0), T.mix_transition(g.reverse(), ALPHA).stored(), c=0.5, n_paths=400, eta=5))
simple("ss1_sampled", lambda s, d: S.meeting_sampled(nation(s, d), seeds(s, 0), kind="star", c=0.5, n_paths=400, eta=5))
simple("sr_two_sided", lambda s, d: S.simrank_two_sided(nation(s, d), seeds(s, 0), c=0.5, n_paths=50, eta=4))
simple("error_bound", lambda s, d: B.table(s, d, "lineitem").groupBy(F.col("l_suppkey").alias("id")).agg(F.count("*").alias("n")).select("id", S.error_bound(F.lit(0.05), F.col("n")).alias("bound")), "SELECT l_suppkey AS id, round(least(1.0, 2 * exp(-2.0 * count(*) * 0.05 * 0.05)), 6) AS bound FROM lineitem GROUP BY 1")
simple("sample_stats", lambda s, d: S.sample_stats(B.table(s, d, "orders").select(F.col("o_custkey").alias("id")).distinct(), 0.6, 20, 5), f"WITH w AS (SELECT q::BIGINT AS q, floor(ln(1.0 - {U.format("'1', q::VARCHAR, walk::VARCHAR, 'len'")}) / ln(0.6))::BIGINT AS len FROM (SELECT DISTINCT o_custkey AS q FROM orders) a, range(0, 20) b(walk)) SELECT q AS query_id, count(*) AS paths, sum(len)::BIGINT AS hops_planned, count(*) FILTER (len > 5) AS too_long FROM w GROUP BY q")

# -- applications ------------------------------------------------------------------------------

simple("bfs", lambda s, d: R.bfs_distance(events(s, d), seeds(s, "click/0"), 4), f"WITH RECURSIVE {O.EVENT}, b(id, hops) AS (SELECT 'click/0', 0::BIGINT UNION SELECT dst, hops + 1 FROM b JOIN e ON id = src WHERE hops < 4) SELECT id, min(hops) AS hops FROM b GROUP BY id")
RR0 = MIXED + O.edge_steps(STEPS, C, O.seeded("0::BIGINT", "3::BIGINT")) + f", rr AS MATERIALIZED ({O.recovered(STEPS, C)})"
rr0 = lambda s, g, m: M.restart_walk(g, seeds(s, 0, 3), m, c=C, stop=STOP).state
_RANK = "row_number() OVER (PARTITION BY q ORDER BY round(r, 9) DESC, id)"
simple("topk_query", mixed(lambda s, g, m: A.top_k_query(rr0(s, g, m), 5)), RR0 + f" SELECT q AS query_id, id, round(r, 6) AS r, n AS rank FROM (SELECT *, {_RANK} AS n FROM rr WHERE q <> id) WHERE n <= 5")
_KEYS = "e AS MATERIALIZED (SELECT src, dst, count(*)::DOUBLE AS w FROM (SELECT k AS src, lead(k) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst FROM (SELECT *, json_extract_string(props, '$.k')::BIGINT AS k FROM events)) WHERE dst IS NOT NULL GROUP BY 1, 2)"
simple("link_pred", lambda s, d: A.predict_links(g := B.succession(B.event_key_visits(s, d)).stored(), M.restart_walk(g, seeds(s, 0, 3), c=C, stop=STOP).state, 5), f"WITH {_KEYS}, {O.P}, {O.node_steps(STEPS, C, O.seeded('0::BIGINT', '3::BIGINT'))}, rr AS (SELECT * FROM r{STEPS}) SELECT q AS query_id, id, round(r, 6) AS r, n AS rank FROM (SELECT *, {_RANK} AS n FROM rr WHERE q <> id AND NOT EXISTS (SELECT 1 FROM e WHERE src = q AND dst = id)) WHERE n <= 5")


def later_links(spark, d, order: int):
    """Co-purchase links after 1999 predicted from those before: scores of non-neighbours of up to a thousand queries, marked by truth."""
    g = B.co_purchase(spark, d, 2, before="1999-01-01").stored()
    new = B.co_purchase(spark, d, 1, since="1999-01-01").edges.select(F.col("src").alias("query_id"), F.col("dst").alias("id"))
    q = kept(A.sample_queries(g, 1000))
    scores = M.restart_walk(g, q, None if order == 1 else T.FactoredMix(g, ALPHA), c=C, stop=STOP).state
    # candidates are all non-neighbours of the stated queries, reached or not
    every = g.nodes.join(F.broadcast(q.select(F.col("id").alias("query_id"))), F.col("id") != F.col("query_id"))
    scored = A.non_neighbours(g, every).join(scores, ["query_id", "id"], "left").join(new.withColumn("hit", F.lit(True)).distinct(), ["query_id", "id"], "left")
    return scored.select("query_id", "id", F.coalesce("r", F.lit(0.0)).alias("r"), F.coalesce("hit", F.lit(False)).alias("positive"))


for _o in (1, 2):
    simple(f"link_auc_{_o}", lambda s, d, o=_o: K.auc(later_links(s, d, o)).agg(F.avg("auc").alias("auc"), F.count("*").alias("queries")))


@query("link_precision")
def link_precision(spark, d):
    c = later_links(spark, d, 2)
    return K.precision_at_k(A.top_k(c, 10), c.where("positive"), 10)


GRADES = "gains AS (SELECT l_suppkey % 25 AS id, ntile(5) OVER (ORDER BY sum(l_quantity), l_suppkey % 25 DESC) AS g FROM lineitem GROUP BY 1)"


def nation_grades(spark, d):
    total = B.table(spark, d, "lineitem").groupBy((F.col("l_suppkey") % 25).alias("id")).agg(F.sum("l_quantity").alias("v"))
    return B.graded(total, "v").select("id", F.col("grade").alias("g"))


_TERM = "(pow(2.0, g) - 1) / (ln(1.0 + {}) / ln(2.0))"


@query("ndcg_graded", RR0 + f", {GRADES}, best AS (SELECT sum({_TERM.format('n')}) AS ideal FROM (SELECT g, row_number() OVER (ORDER BY g DESC) AS n FROM gains) WHERE n <= 10), got AS (SELECT q, sum({_TERM.format('n')}) AS dcg FROM (SELECT *, {_RANK} AS n FROM rr) JOIN gains USING (id) WHERE n <= 10 GROUP BY q) SELECT q AS query_id, round(dcg / ideal, 6) AS ndcg FROM got, best")
def ndcg_graded(spark, d):
    g = nation(spark, d)
    return K.ndcg(rr0(spark, g, T.mix_transition(g, ALPHA).stored()), nation_grades(spark, d), 10)


@query("auc", RR0 + ", c AS (SELECT q, id, round(r, 9) AS r, id % 3 = 0 AS pos FROM rr WHERE q <> id), k AS (SELECT a.q, avg(CASE WHEN a.r > b.r THEN 1.0 WHEN a.r = b.r THEN 0.5 ELSE 0.0 END) AS auc FROM c a JOIN c b ON a.q = b.q AND a.pos AND NOT b.pos GROUP BY a.q) SELECT q AS query_id, round(auc, 6) AS auc FROM k")
def auc(spark, d):
    g = nation(spark, d)
    r = rr0(spark, g, T.mix_transition(g, ALPHA).stored()).where("query_id != id")
    return K.auc(r.withColumn("positive", F.col("id") % 3 == 0))


@query("rel_l1")
def rel_l1(spark, d):
    g = nation(spark, d)
    return K.rel_l1(rr0(spark, g, T.mix_transition(g, ALPHA).stored()), M.restart_walk(g, seeds(spark, 0, 3), c=C, stop=STOP).state)


@query("overlap_k")
def overlap_k(spark, d):
    g = nation(spark, d)
    return K.overlap_at_k(rr0(spark, g, T.mix_transition(g, ALPHA).stored()), M.restart_walk(g, seeds(spark, 0, 3), c=C, stop=STOP).state, 10)


@query("rank_corr")
def rank_corr(spark, d):
    g = nation(spark, d)
    return K.rank_correlation(rr0(spark, g, T.mix_transition(g, ALPHA).stored()), M.restart_walk(g, seeds(spark, 0, 3), c=C, stop=STOP).state)


def planted_scores(spark, order: int, alpha: float = ALPHA):
    g, member = G.planted(spark, 128, 900, 0.3, size=16, mode="portable")
    g = g.stored()
    q = seeds(spark, 3, 40, 90)
    return g, member, M.restart_walk(g, q, None if order == 1 else T.FactoredMix(g, alpha), c=C, stop=STOP).state


for _o in (1, 2):

    @query(f"community_sweep_{_o}")
    def sweep(spark, d, order=_o):
        g, member, scores = planted_scores(spark, order)
        return K.f_score(A.community_sweep(g, scores, 40), member)

    @query(f"community_qb_{_o}")
    def biased(spark, d, order=_o):
        g, member, scores = planted_scores(spark, order)
        return K.f_score(A.community_query_biased(g, scores, max_size=40), member)


@query("alpha_sweep")
def alpha_sweep(spark, d):
    parts = None
    for a in (0.0, 0.2, 0.5):
        g, member, scores = planted_scores(spark, 2, a)
        f = K.f_score(A.community_sweep(g, scores, 40), member).agg(F.avg("f").alias("f")).select(F.lit(a).alias("alpha"), "f")
        parts = f if parts is None else parts.unionByName(f)
    return parts


def order_keys(spark, d) -> DataFrame:
    """Keys of orders as counters to draw by."""
    return B.table(spark, d, "orders").select(F.col("o_orderkey").alias("e"))


simple("rmat", lambda s, d: G.rmat(s, 6, 0, draws=order_keys(s, d)).edges)
simple("planted", lambda s, d: G.planted(s, 256, 0, 0.2, draws=order_keys(s, d))[0].edges)
simple("pick_labelled", lambda s, d: A.pick_labelled(B.table(s, d, "labels").select(F.col("doc_id").alias("id"), F.col("quality").alias("y")), 20), f"WITH l AS (SELECT doc_id AS id, quality AS y, {U.format("'1', doc_id::VARCHAR")} AS u FROM labels), n AS (SELECT *, row_number() OVER (PARTITION BY y ORDER BY u, id) AS nth FROM l) SELECT id, y FROM n ORDER BY CASE WHEN nth = 1 THEN 0 ELSE 1 END, u, id LIMIT 20")
simple("knn_graph", lambda s, d: A.knn_graph(B.table(s, d, "embeddings"), 20).edges)


@query("nearest_label")
def nearest_label(spark, d):
    g, member, _ = planted_scores(spark, 1)
    labelled = A.pick_labelled(member.withColumnRenamed("comm", "y"), 20)
    scores = M.restart_walk(g, labelled.select("id"), None, c=C, stop=STOP).state
    return K.accuracy(A.nearest_label(scores, labelled), member.withColumnRenamed("comm", "y"))


# -- surrounding operators ----------------------------------------------------------------------

simple("tumbling_counts", lambda s, d: B.table(s, d, "events").groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n"), "SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
simple("edges_new", lambda s, d: (x := A.time_split(B.first_dates(s, d), "ts", "1999-01-01"))[1].select("src", "dst"), f"WITH {O.TRADES} SELECT o_custkey AS src, l_suppkey AS dst FROM trades GROUP BY 1, 2 HAVING min(o_orderdate) >= TIMESTAMP '1999-01-01'")
simple("mass_rollup", mixed(lambda s, g, m: M.pagerank(g, m, c=C, stop=STOP).state.groupBy("query_id", "id").agg(F.sum("r").alias("r")).rollup((F.col("id") % 5).alias("region")).agg(F.sum("r").alias("mass"))), MIXED + f"{O.edge_steps(STEPS, C, O.UNIFORM)}, rr AS ({O.recovered(STEPS, C)}) SELECT id % 5 AS region, round(sum(r), 6) AS mass FROM rr GROUP BY ROLLUP (1)")
simple("common_nb", lambda s, d: (e := nation(s, d).edges).select(F.col("src").alias("a"), "dst").join(e.select(F.col("src").alias("b"), "dst"), "dst").where("a < b").groupBy("a", "b").agg(F.count("*").alias("n")), f"WITH {O.NATION} SELECT x.src AS a, y.src AS b, count(*) AS n FROM e x JOIN e y ON x.dst = y.dst AND x.src < y.src GROUP BY 1, 2")
simple("degree_rank", lambda s, d: R.numbered(R.degrees(nation(s, d)).select("id", "w_in"), [F.desc("w_in"), "id"], "rank").select("id", "rank"), f"WITH {O.NATION} SELECT id, rank() OVER (ORDER BY coalesce(w, 0) DESC, id) AS rank FROM nodes LEFT JOIN (SELECT dst, sum(w) AS w FROM e GROUP BY 1) ON id = dst")


@query("gap_trigrams", f"WITH {O.STATE_VISITS}, t AS (SELECT node AS i, ts AS t0, lead(node, 1) OVER w AS j, lead(node, 2) OVER w AS k, lead(ts, 2) OVER w AS t2 FROM visits WINDOW w AS (PARTITION BY seq_id ORDER BY ts, event_id)) SELECT i, j, k, count(*) AS cnt FROM t WHERE k IS NOT NULL AND t2 - t0 <= INTERVAL 2 DAY GROUP BY ALL")
def gap_trigrams(spark, d):
    w = Window.partitionBy("seq_id").orderBy("ord")
    t = B.event_visits(spark, d).select(F.col("node").alias("i"), F.col("ts").alias("t0"), F.lead("node", 1).over(w).alias("j"), F.lead("node", 2).over(w).alias("k"), F.lead("ts", 2).over(w).alias("t2"))
    return t.where(F.col("k").isNotNull() & (F.col("t2") - F.col("t0") <= F.expr("INTERVAL 2 DAYS"))).groupBy("i", "j", "k").agg(F.count("*").alias("cnt"))


@query("stream_trigrams", ORACLE_SQL["trigrams_event"])
def stream_trigrams(spark, d):
    from walkprox.streaming.trigrams import replay

    return replay(spark, d)


# -- experiments ----------------------------------------------------------------------------------


def supplier_gains(spark, d, k: int) -> DataFrame:
    """Suppliers by quantity sold: the first k are listed, fifths are grades."""
    v = B.supplier_revenue(spark, d)
    return v.select("id", (F.col("rank") > v.count() - k).cast("long").alias("listed"), "grade")


@query("w1_ranking_rivals")
def w1(spark, d):
    g, flow, _ = W.flow_model(B.supplier_visits(spark, d))
    return W.ranking_rivals(g, flow, supplier_gains(spark, d, 20), k=20, c=C, stop=Stop(exact_steps=8, cut_every=1))


@query("w2_topk_quality")
def w2(spark, d):
    """All states are queries."""
    visits = B.event_visits(spark, d)
    g, flow, back = W.flow_models(visits)
    return W.topk_quality(W.proximity_scores(g, g.nodes, flow, back, c_walk=C, c_pair=CS, steps=4), W.hub_pairs(visits, g.nodes), 20)


@query("w3_follower_links")
def w3(spark, d):
    """Up to a thousand keys are queries: all hundred of them."""
    visits = B.event_key_visits(spark, d)
    early, late = A.time_split(visits, "ts", "2024-01-16")
    g, flow, back = W.flow_models(early)
    later = B.succession(late).edges.select(F.col("src").alias("query_id"), F.col("dst").alias("id"))
    q = kept(A.sample_queries(g, 1000))
    return W.link_quality(g, q, W.proximity_scores(g, q, flow, back, c_walk=C, c_pair=CS, steps=4), later, 10)


@query("w4_community_nation")
def w4_nation(spark, d):
    g = nation(spark, d).symmetric().stored()
    member = B.table(spark, d, "nation").select(F.col("n_nationkey").cast("long").alias("id"), F.col("n_regionkey").cast("long").alias("comm"))
    return W.community_quality(g, member, g.nodes, (0.0, ALPHA), steps=4, max_size=25)


ALPHAS = tuple(k / 10 for k in range(10))


@query("w4_community_labels")
def w4_labels(spark, d):
    """The neighbour graph by label; queries are up to two hundred vectors drawn by a hash."""
    v = B.table(spark, d, "embeddings")
    g = A.knn_graph(v, 20).stored()
    member = v.select(F.col("vec_id").alias("id"), F.col("label").cast("long").alias("comm"))
    return W.community_quality(g, member, kept(A.sample_queries(g, 200)), (0.0, ALPHA), steps=4, max_size=60)


@query("w4_community_brand")
def w4_brand(spark, d):
    """Parts bought together, by brand; queries are up to two hundred parts drawn by a hash."""
    g = B.co_purchase(spark, d).stored()
    brands = B.table(spark, d, "part").select(F.col("p_partkey").alias("id"), F.xxhash64("p_brand").alias("comm"))
    return W.community_quality(g, brands, kept(A.sample_queries(g, 200)), (0.0, ALPHA), steps=4, max_size=60)


@query("w5_alpha_neighbours")
def w5(spark, d):
    """Ten strengths of mixing; queries are up to a hundred vectors drawn by a hash."""
    v = B.table(spark, d, "embeddings")
    g = A.knn_graph(v, 20).stored()
    member = v.select(F.col("vec_id").alias("id"), F.col("label").cast("long").alias("comm"))
    return W.community_quality(g, member, kept(A.sample_queries(g, 100)), ALPHAS, steps=4, max_size=60, finders={k: W.FINDERS[k] for k in ("biased prefix", "sweep")})


simple("w6_mixing_sweep", lambda s, d: W.mixing_sweep(s, (0.3, 0.6), n=512, m=5_120, queries=30, steps=4))


@query("w7_copurchase_links")
def w7(spark, d):
    """Each measure in both orders; queries are up to fifty parts drawn by a hash."""
    g = B.co_purchase(spark, d, 2, before="1999-01-01").stored()
    later = B.co_purchase(spark, d, 1, since="1999-01-01").edges.select(F.col("src").alias("query_id"), F.col("dst").alias("id"))
    q, model = kept(A.sample_queries(g, 50)), T.FactoredMix(g, ALPHA)
    return W.link_quality(g, q, W.proximity_scores(g, q, model, model, c_walk=C, c_pair=CS, steps=4), later, 10)


@query("w8_label_rounds")
def w8(spark, d):
    v = B.table(spark, d, "embeddings")
    return W.label_rounds(A.knn_graph(v, 20).stored(), v.select(F.col("vec_id").alias("id"), F.col("label").alias("y")), rounds=20, steps=4)


@query("w8_label_measures")
def w8_measures(spark, d):
    """Nearest labels by each measure in both orders, on a planted graph whose communities are the labels."""
    g, member = G.planted_uneven(spark, 512, 5_120, 0.3, least=32, most=128)
    g = g.symmetric().stored()
    return W.label_measures(g, member.withColumnRenamed("comm", "y"), labelled=40, rounds=3, steps=4)


simple("w9_walk_cost", lambda s, d: W.walk_cost({"co-purchase": B.co_purchase(s, d).stored(), "event keys": B.succession(B.event_key_visits(s, d)).stored()}, queries=10, tol=1e-4))
simple("w10_pair_cost", lambda s, d: W.pair_cost({"event states": events(s, d)}, queries=10, eta=20, repeats=0))
simple("w11_walk_cost_synthetic", lambda s, d: W.walk_cost({f"2^{k}": G.rmat(s, k, 10 << k, mode="fast").stored() for k in (12, 14)}, queries=4, tol=1e-3, stored=False))
simple("w12_all_pairs_synthetic", lambda s, d: W.pair_cost({f"2^{k}": G.rmat(s, k, 10 << k, mode="fast").stored() for k in (5, 6)}, eta=5, all_nodes=True, repeats=0))
simple("w13_sampler_race", lambda s, d: W.sampler_race("2^9", g := G.rmat(s, 9, 10 << 9, mode="fast").stored(), seeds=kept(A.sample_queries(g, 2)), one=(1_000, 30_000), two=(10, 100), eta=4))
simple("community_peel", lambda s, d: K.f_score(A.community_peel(*planted_scores(s, 2)[::2], max_size=40), planted_scores(s, 2)[1]))

# -- more of the algebra, sources, windows and functions ---------------------------------------------

simple("mix_matrix", lambda s, d: T.mix_matrix(nation(s, d), ALPHA), MIXED + IDS.removeprefix(", ") + " SELECT a.eid AS u, b.eid AS v, round(m.p, 6) AS p FROM m JOIN ids a ON a.src = m.i AND a.dst = m.j JOIN ids b ON b.src = m.j AND b.dst = m.k")
simple("meeting_mass", mixed(lambda s, g, m: M.meeting_mass(g, seeds(s, 0), 1, 2, m)), MIXED + "two AS (SELECT p.src, m.k AS dst, sum(p.p * m.p) AS p FROM p JOIN m ON p.src = m.i AND p.dst = m.j GROUP BY ALL) SELECT p.src AS query_id, two.src AS id, round(sum(p.p * two.p), 6) AS r FROM p JOIN two USING (dst) WHERE p.src = 0 GROUP BY ALL")
simple("g_host_slug", lambda s, d: B.host_slug(s, d).edges, f"WITH {HOSTS}, b AS (SELECT 'h' || host AS src, 'l' || href AS dst, 1.0::DOUBLE AS w FROM links) SELECT * FROM b UNION ALL SELECT dst, src, w FROM b")
simple("filter_degree", lambda s, d: (g := B.succession(B.event_key_visits(s, d))).induced(R.degrees(g).where("out_n >= 60").select("id")).edges, f"WITH {_KEYS}, o AS (SELECT src AS id FROM e GROUP BY 1 HAVING count(*) >= 60) SELECT src, dst, w FROM e WHERE src IN (SELECT id FROM o) AND dst IN (SELECT id FROM o)")
simple("mass_cube", lambda s, d: B.table(s, d, "events").cube("event_type", F.hour("ts").alias("hour")).agg(F.count("*").alias("n"), F.sum("value").alias("mass")), "SELECT event_type, hour(ts)::INTEGER AS hour, count(*) AS n, round(sum(value), 6) AS mass FROM events GROUP BY CUBE (event_type, hour(ts)::INTEGER)")
simple("sliding_counts", lambda s, d: V.window_counts(B.table(s, d, "events"), ["event_type"], "2 days", "1 day"), "SELECT start, start + INTERVAL 2 DAY AS stop, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL 1 DAY, ts), time_bucket(INTERVAL 1 DAY, ts) - INTERVAL 1 DAY]) AS start FROM events) GROUP BY ALL")
simple("session_counts", lambda s, d: V.session_counts(B.table(s, d, "events"), ["user_id"], "6 hours"), "WITH a AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events), b AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM a) SELECT min(ts) AS start, max(ts) + INTERVAL 6 HOUR AS stop, user_id, count(*) AS n FROM b GROUP BY user_id, s")
simple("degree_sketch", lambda s, d: B.trades(s, d).groupBy(F.col("l_suppkey").alias("id")).agg(F.approx_count_distinct("o_custkey", 0.02).alias("customers"), F.percentile_approx("l_quantity", 0.5, 1000).alias("median")))


@query("asof_visit", "SELECT e.user_id, e.event_id, max_by(p.event_id, struct_pack(t := p.ts, i := p.event_id)) AS last_purchase FROM events e LEFT JOIN events p ON p.user_id = e.user_id AND p.event_type = 'purchase' AND (p.ts < e.ts OR (p.ts = e.ts AND p.event_id < e.event_id)) WHERE e.event_type <> 'purchase' GROUP BY 1, 2")
def asof_visit(spark, d):
    """Each event with the last purchase of its user before it: one sort by user and time, no pairs of events."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    e = B.table(spark, d, "events").select("user_id", "event_id", "ts", "event_type")
    known = e.withColumn("last_purchase", F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w))
    return known.where("event_type != 'purchase'").select("user_id", "event_id", "last_purchase")


def halves(spark, d):
    early, late = A.time_split(B.event_key_visits(spark, d), "ts", "2024-01-16")
    return B.succession(early).edges.select("src", "dst"), B.succession(late).edges.select("src", "dst")


_HALF = "SELECT src, dst FROM (SELECT k AS src, lead(k) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst FROM (SELECT *, json_extract_string(props, '$.k')::BIGINT AS k FROM events WHERE ts {} TIMESTAMP '2024-01-16')) WHERE src IS NOT NULL AND dst IS NOT NULL"
simple("edges_kept", lambda s, d: (x := halves(s, d))[0].intersect(x[1]), f"{_HALF.format('<')} INTERSECT {_HALF.format('>=')}")
simple("edges_lost", lambda s, d: (x := halves(s, d))[0].exceptAll(x[1]), f"{_HALF.format('<')} EXCEPT {_HALF.format('>=')}")


@query("walk_paths", f"WITH {O.NATION}, {O.P}, {O.walks('SELECT 0::BIGINT AS q', 0.6, 50, 12, False)} SELECT walk, step::BIGINT AS step, cur AS node FROM (" + " UNION ALL ".join(f"SELECT walk, {t} AS step, cur FROM w{t}" for t in range(13)) + ")")
def walk_paths(spark, d):
    """Steps of fifty walks by the table function, through a lateral join."""
    from walkprox.functions.walk_tables import walk_path_function

    spark.udtf.register("walk_path", walk_path_function(nation(spark, d), c=0.6))
    return spark.sql("SELECT w.id AS walk, p.step, p.node FROM range(50) w, LATERAL walk_path(0L, w.id) p")


@query("sql_lengths", ORACLE_SQL["geo_length"])
def sql_lengths(spark, d):
    from walkprox.functions.walk_tables import register_sql

    register_sql(spark)
    return B.table(spark, d, "orders").select(F.expr(f"walk_length(walk_u01(concat_ws(':', '7', o_orderkey)), {C}D)").alias("len")).groupBy("len").count()


@query("scan_quadrants")
def scan_quadrants(spark, d):
    from walkprox.sources.generated import quadrant_rows

    return quadrant_rows(B.table(spark, d, "orders"), "o_orderkey", scale=8).groupBy("src", "dst").agg(F.sum("w").alias("w"))


@query("stream_rank")
def stream_rank(spark, d):
    """Ranking of co-traded nations kept up over a stream of edges."""
    g, place = nation(spark, d), f"{shared_dir(spark)}/edges-{uuid.uuid4().hex}"
    g.edges.repartition(2).write.parquet(place)
    stream = spark.readStream.schema(g.edges.schema).option("maxFilesPerTrigger", 1).parquet(place)
    return V.RankKeeper(spark, stop=Stop(tol=1e-4)).follow(stream)


# -- SQL of queries whose text needs the relations above ------------------------------------------

_SHARES = " SELECT q AS query_id, id, round(count(*) / 400.0, 6) AS r FROM ends GROUP BY q, id"
_FIRST = O.node_steps(STEPS, C, "SELECT 1").replace("jump AS MATERIALIZED (SELECT 1), ", "")
_BOTH = RR0 + f", {_FIRST}, one AS MATERIALIZED (SELECT q, id, r FROM r{STEPS}), "
_PAIR = f"ra AS MATERIALIZED (SELECT q, id, {_RANK} AS a FROM rr), rb AS MATERIALIZED (SELECT q, id, {_RANK} AS b FROM one) "
_DRAW = lambda *keys: O.drawn("'1'", "e::VARCHAR", *keys)


def _rmat_sql(scale: int, draws: str) -> str:
    """Quadrant odds 0.45, 0.15, 0.15: bits of both ends from one draw a level."""
    bits = lambda test: " + ".join(f"CASE WHEN {test.format(u=f'u{k}')} THEN {1 << (scale - 1 - k)} ELSE 0 END" for k in range(scale))
    level = lambda k: _DRAW(f"'{k}'")
    us = ", ".join(f"{level(k)} AS u{k}" for k in range(scale))
    return f"SELECT src, dst, count(*)::DOUBLE AS w FROM (SELECT ({bits('{u} >= 0.6')})::BIGINT AS src, ({bits('({u} >= 0.45 AND {u} < 0.6 OR {u} >= 0.75)')})::BIGINT AS dst FROM (SELECT {us} FROM {draws})) GROUP BY 1, 2"


def _planted_sql(n: int, draws: str, mu: float, size: int) -> str:
    lane = lambda name: _DRAW(f"'{name}'")
    far = f"CASE WHEN {lane('out')} < {mu} THEN floor({lane('d')} * {n}) ELSE home + floor({lane('d')} * (least({n}, home + {size}) - home)) END"
    ends = f"SELECT src, ({far})::BIGINT AS dst FROM (SELECT *, floor(src / {size}) * {size} AS home FROM (SELECT e, floor({lane('s')} * {n})::BIGINT AS src FROM {draws}))"
    return f"SELECT src, dst, count(*)::DOUBLE AS w FROM (SELECT * FROM ({ends}) UNION ALL SELECT dst, src FROM ({ends})) WHERE src <> dst GROUP BY 1, 2"


ORACLE_SQL |= {
    "multilinear_pr": MIXED + O.multilinear_steps(4, 0.45) + " SELECT 0::BIGINT AS query_id, id, round(r, 6) AS r FROM x4",
    "rr1_sampled": f"WITH {O.NATION}, {O.P}, " + O.walks("SELECT 0::BIGINT AS q", 0.6, 400, 8, False) + _SHARES,
    "rr2_sampled": MIXED + O.walks("SELECT 0::BIGINT AS q", 0.6, 400, 8, True) + _SHARES,
    "pr2_sampled": MIXED + O.walks("SELECT id AS q FROM nodes", 0.6, 20, 8, True) + " SELECT 0::BIGINT AS query_id, id, round(count(*) / 20.0 / (SELECT count(*) FROM nodes), 6) AS r FROM ends GROUP BY id",
    "rel_l1": _BOTH + "g AS (SELECT coalesce(rr.q, one.q) AS q, coalesce(rr.r, 0) AS e, coalesce(one.r, 0) AS a FROM rr FULL JOIN one ON rr.q = one.q AND rr.id = one.id) SELECT q AS query_id, round(sum(abs(e - a)) / sum(abs(e)), 6) AS rel_l1 FROM g GROUP BY q",
    "overlap_k": _BOTH + _PAIR + "SELECT q AS query_id, count(*) / 10.0 AS overlap FROM ra JOIN rb USING (q, id) WHERE a <= 10 AND b <= 10 GROUP BY q",
    "rank_corr": _BOTH + _PAIR + "SELECT q AS query_id, round(corr(a, b), 6) AS rho FROM ra JOIN rb USING (q, id) GROUP BY q",
    "components": f"WITH RECURSIVE {CO}, reach(id, other) AS (SELECT DISTINCT src, src FROM e UNION SELECT reach.id, e.dst FROM reach JOIN e ON e.src = reach.other) SELECT id, min(other) AS component FROM reach GROUP BY id",
    "knn_graph": "WITH v AS (SELECT vec_id AS id, embedding::DOUBLE[] AS v FROM embeddings WHERE embedding IS NOT NULL), d AS MATERIALIZED (SELECT src, dst, d2 FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY d2, dst) AS n FROM (SELECT a.id AS src, b.id AS dst, round(pow(list_distance(a.v, b.v), 2), 9) AS d2 FROM v a JOIN v b ON a.id <> b.id)) WHERE n <= 20), h AS (SELECT pow(quantile_cont(sqrt(d2), 0.5), 2) AS h2 FROM d) SELECT src, dst, round(max(exp(-d2 / (2 * h2))), 6) AS w FROM (SELECT * FROM d UNION ALL SELECT dst, src, d2 FROM d), h GROUP BY 1, 2",
    "rmat": _rmat_sql(6, "(SELECT o_orderkey AS e FROM orders)"),
    "planted": _planted_sql(256, "(SELECT o_orderkey AS e FROM orders)", 0.2, 32),
}

_ALL = "SELECT id AS q, id, 1.0::DOUBLE AS r FROM nodes"


def _hops(t: int) -> str:
    """``hop``: node mass after each number of hops from every node."""
    return O.edge_steps(t - 1, 1.0, _ALL, 0.0) + ", hop AS MATERIALIZED (SELECT 0 AS t, id AS q, id, 1.0::DOUBLE AS r FROM nodes UNION ALL " + " UNION ALL ".join(f"SELECT {k + 1}, q, dst, sum(s) FROM s{k} GROUP BY q, dst" for k in range(t)) + ")"


_TOY_REV = f"WITH {O.TOY}, p AS MATERIALIZED (SELECT dst AS src, src AS dst, w / sum(w) OVER (PARTITION BY dst) AS p FROM e), {O.mix(ALPHA)}, "
_SERIES = " SELECT a.q AS query_id, b.q AS id, round(sum({weight} * a.r * b.r), 6) AS r FROM hop a JOIN hop b ON a.id = b.id AND {meet} GROUP BY ALL"
_FALL = f"{1 - CS} * pow({CS}, a.t)"
_STAR = f"{1 - CS} * pow({CS / 2}, a.t + b.t) * factorial((a.t + b.t)::INTEGER) / factorial(a.t::INTEGER) / factorial(b.t::INTEGER)"
ORACLE_SQL |= {
    "sr2_from": _REV + O.mix(ALPHA) + ", " + _hops(4) + _SERIES.format(weight=_FALL, meet="a.t = b.t WHERE a.q = 0"),
    "ss2_from": _REV + O.mix(ALPHA) + ", " + _hops(4) + _SERIES.format(weight=_STAR, meet="a.t + b.t <= 4 WHERE a.q = 0"),
    # six steps of the edge recursion and the last one to nodes: paths of up to seven hops each way
    "sr2_toy": _TOY_REV + _hops(7) + _SERIES.format(weight=_FALL, meet="a.t = b.t"),
}

import walkprox.more_queries  # noqa: E402, F401  registers its own
