"""More queries: samplers, finders and link prediction with DuckDB counterparts, further metrics, and the surrounding operators."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from walkprox import oracle as O
from walkprox import workloads as W
from walkprox.functions.rng import u01
from walkprox.operators import applications as A
from walkprox.operators import generators as G
from walkprox.operators import graph as R
from walkprox.operators import measures as M
from walkprox.operators import metrics as K
from walkprox.operators import sampling as S
from walkprox.operators import transition as T
from walkprox.plans.iterate import Stop, kept, shared_dir
from walkprox.plans.planner import explained, heavy_heads
from walkprox.registry import ALPHA, CS, ORACLE_SQL, STEPS, STOP, C, event_flow, events, mixed, nation, query, seeds, simple
from walkprox.sources import tables as B
from walkprox.streaming import windows as V

MIXED = f"WITH {O.NATION}, {O.P}, {O.mix(ALPHA)}, "
FLOWED = f"WITH {O.EVENT}, {O.P}, {O.FLOW}"
BACKED = f"WITH {O.NATION}, p AS MATERIALIZED (SELECT dst AS src, src AS dst, w / sum(w) OVER (PARTITION BY dst) AS p FROM e), "
ZERO = "SELECT 0::BIGINT AS q"
RR0 = MIXED + O.edge_steps(STEPS, C, O.seeded("0::BIGINT", "3::BIGINT")) + f", rr AS MATERIALIZED ({O.recovered(STEPS, C)})"
_RANK = "row_number() OVER (PARTITION BY q ORDER BY round(r, 9) DESC, id)"


def rr0(spark, g, m) -> DataFrame:
    return M.restart_walk(g, seeds(spark, 0, 3), m, c=C, stop=STOP).state


def both_orders(spark, d) -> tuple[DataFrame, DataFrame]:
    g = nation(spark, d)
    return rr0(spark, g, T.mix_transition(g, ALPHA).stored()), rr0(spark, g, None)


_FIRST = O.node_steps(STEPS, C, "SELECT 1").replace("jump AS MATERIALIZED (SELECT 1), ", "")
BOTH = RR0 + f", {_FIRST}, one AS MATERIALIZED (SELECT q, id, r FROM r{STEPS}), gap AS MATERIALIZED (SELECT coalesce(rr.q, one.q) AS q, coalesce(rr.id, one.id) AS id, coalesce(rr.r, 0) AS e, coalesce(one.r, 0) AS a FROM rr FULL JOIN one ON rr.q = one.q AND rr.id = one.id)"

# -- samplers -----------------------------------------------------------------------------------------

_MEETING = " SELECT q AS query_id, id, round(sum(delta) / 400.0, 6) AS r FROM over_ GROUP BY ALL"
ORACLE_SQL |= {
    "rr2_sampled_factored": f"WITH {O.NATION}, {O.P}, " + O.factored_walks(ZERO, 0.6, 400, 8, ALPHA) + " SELECT q AS query_id, id, round(count(*) / 400.0, 6) AS r FROM ends GROUP BY q, id",
    "sr1_sampled": BACKED + O.meeting_walks(ZERO, 0.5, 400, 5) + _MEETING,
    "ss1_sampled": BACKED + O.meeting_walks(ZERO, 0.5, 400, 5, star=True) + _MEETING,
    "sr2_sampled": BACKED + O.mix(ALPHA) + ", " + O.meeting_walks(ZERO, 0.5, 400, 5, second=True) + _MEETING,
    "sr_two_sided": BACKED + O.pair_walks(ZERO, 50, 4) + " SELECT q AS query_id, id, round(sum(c) / 50.0, 6) AS r FROM (" + " UNION ALL ".join(f"SELECT q, id, pow(0.5, {k}) AS c FROM t{k} WHERE a = b" for k in range(1, 5)) + ") GROUP BY ALL UNION ALL SELECT 0, 0, 1.0",
}
simple("ss2_sampled", lambda s, d: S.meeting_sampled(g := nation(s, d), seeds(s, 0), T.mix_transition(g.reverse(), ALPHA).stored(), kind="star", c=0.5, n_paths=400, eta=5), BACKED + O.mix(ALPHA) + ", " + O.meeting_walks(ZERO, 0.5, 400, 5, star=True, second=True) + _MEETING)
_LONG = f"SELECT count(*) FROM (SELECT floor(ln(1.0 - {O._u('q', 'walk', chr(39) + 'len' + chr(39))}) / ln(0.6)) AS len FROM range(0, 2) a(q), range(0, 300) b(walk)) WHERE len > 6"
simple(
    "walk_counters", mixed(lambda s, g, m: S.walk_counters(g, seeds(s, 0, 1), m, c=0.6, n_paths=300, max_len=6)),
    MIXED + O.walks("SELECT unnest([0, 1])::BIGINT AS q", 0.6, 300, 6, True) + ", born AS (SELECT q::BIGINT AS q, " + f"floor(ln(1.0 - {O._u('q', 'walk', chr(39) + 'len' + chr(39))}) / ln(0.6))::BIGINT AS len FROM range(0, 2) a(q), range(0, 300) b(walk)), "
    "hops AS (SELECT q, count(*) AS hops FROM (" + " UNION ALL ".join(f"SELECT q FROM w{t}" for t in range(1, 7)) + ") GROUP BY q), done AS (SELECT q, count(*) AS ended FROM ends GROUP BY q) "
    "SELECT born.q AS query_id, count(*) AS paths, any_value(hops) AS hops, any_value(ended) AS ended, count(*) FILTER (len <= 6) - any_value(ended) AS stuck, count(*) FILTER (len > 6) AS too_long FROM born JOIN hops USING (q) JOIN done USING (q) GROUP BY born.q",
)
_PICKED = "SELECT n_nationkey::BIGINT AS walk, n_nationkey::BIGINT AS cur, (n_nationkey + 1) % 25 AS prev FROM nation"


def _walkers(spark, d) -> DataFrame:
    key = F.col("n_nationkey").cast("long")
    return B.table(spark, d, "nation").select(key.alias("walk"), key.alias("cur"), ((key + 1) % 25).alias("prev"))


simple("hop_first", lambda s, d: S.pick(_walkers(s, d), S.pick_table(R.transition1(nation(s, d)), ["src"], "dst"), {"cur": "src"}, u01(1, F.col("walk"), F.lit("f")), "next").select("walk", "next"), f"WITH {O.NATION}, {O.P}, {O.options('first', 'p', 'src', 'dst')} SELECT walk, option AS next FROM (SELECT *, {O._u('walk', chr(39) + 'f' + chr(39))} AS u FROM ({_PICKED})) JOIN first ON cur = src AND u >= lo AND u < hi")
simple("hop_second", mixed(lambda s, g, m: S.pick(g.nodes.select(F.col("id").alias("walk"), F.col("id").alias("cur"), ((F.col("id") + 1) % 25).alias("prev")), S.pick_table(m.rows, ["i", "j"], "k"), {"prev": "i", "cur": "j"}, u01(1, F.col("walk"), F.lit("f")), "next").select("walk", "next")), MIXED + f"{O.options('second', 'm', 'i, j', 'k')} SELECT walk, option AS next FROM (SELECT *, {O._u('walk', chr(39) + 'f' + chr(39))} AS u FROM ({_PICKED})) JOIN second ON prev = i AND cur = j AND u >= lo AND u < hi")
simple("paths_needed", lambda s, d: B.table(s, d, "lineitem").groupBy(F.col("l_suppkey").alias("id")).agg((F.count("*") / 10000.0).alias("eps")).select("id", S.paths_needed(F.col("eps"), 0.05).alias("walk"), S.paths_needed(F.col("eps"), 0.05, "simrank_upper", 25, 0.1).alias("pair")), "SELECT id, ceil(ln(2 / 0.05) / (2 * eps * eps))::BIGINT AS walk, ceil((2 * 25 * 0.1 + 2 * 25 * eps / 3) * ln(1 / 0.05) / (eps * eps))::BIGINT AS pair FROM (SELECT l_suppkey AS id, count(*)::DOUBLE / 10000 AS eps FROM lineitem GROUP BY 1)")


@query("sample_merge")
def sample_merge(spark, d):
    """Two estimates of different seeds as one."""
    g = nation(spark, d)
    a, b = (S.restart_walk_sampled(g, seeds(spark, 0), c=0.6, n_paths=n, max_len=8, seed=k) for n, k in ((300, 1), (400, 2)))
    return S.merge_samples(a, 300, b, 400)


_OTHER = O.walks(ZERO, 0.6, 400, 8, False).replace("concat_ws(':', '1'", "concat_ws(':', '2'")
ORACLE_SQL["sample_merge"] = f"WITH {O.NATION}, {O.P} SELECT q AS query_id, id, round(count(*) / 700.0, 6) AS r FROM (SELECT * FROM (WITH {O.walks(ZERO, 0.6, 300, 8, False)} SELECT * FROM ends) UNION ALL SELECT * FROM (WITH {_OTHER} SELECT * FROM ends)) GROUP BY q, id"

# -- transitions and measures ----------------------------------------------------------------------------

simple("flow_m_reverse", lambda s, d: T.flow_transition(T.reverse_counts(T.trigrams(B.event_visits(s, d), ["seq_id"], ["ord"], "node")), events(s, d).reverse(), unseen="zero").rows, f"WITH {O.STATE_VISITS}, {O.EVENT_TRIGRAMS} SELECT k AS i, j, i AS k, round(cnt / sum(cnt) OVER (PARTITION BY k, j), 6) AS p FROM tri")
_BARE = "SELECT a.src AS i, a.dst AS j, b.dst AS k, b.p FROM p a JOIN p b ON b.src = a.dst WHERE (a.src, a.dst) NOT IN (SELECT (i, j) FROM tri)"
simple("flow_m_default", lambda s, d: T.flow_transition(T.trigrams(B.event_visits(s, d), ["seq_id"], ["ord"], "node"), events(s, d)).rows, FLOWED + f" SELECT i, j, k, round(p, 6) AS p FROM (SELECT * FROM m UNION ALL {_BARE})")
simple("flow_m_smoothed", lambda s, d: T.flow_transition(T.trigrams(B.event_visits(s, d), ["seq_id"], ["ord"], "node"), events(s, d), unseen="zero", smoothing=2.0).rows, FLOWED + ", x AS (SELECT i, j, k, cnt::DOUBLE AS x FROM tri UNION ALL SELECT a.src, a.dst, b.dst, 2.0 * b.p FROM p a JOIN p b ON b.src = a.dst WHERE (a.src, a.dst) IN (SELECT (i, j) FROM tri)), y AS (SELECT i, j, k, sum(x) AS x FROM x GROUP BY ALL) SELECT i, j, k, round(x / sum(x) OVER (PARTITION BY i, j), 6) AS p FROM y")
simple("table_m", lambda s, d: T.table_transition(R.line_graph(nation(s, d)).select("i", "j", "k", (1 + (F.col("i") + F.col("j") + F.col("k")) % 3).cast("double").alias("p"))).rows, f"WITH {O.NATION} SELECT i, j, k, round(x / sum(x) OVER (PARTITION BY i, j), 6) AS p FROM (SELECT a.src AS i, a.dst AS j, b.dst AS k, 1.0 + (a.src + a.dst + b.dst) % 3 AS x FROM e a JOIN e b ON b.src = a.dst)")
simple("validate_transition", mixed(lambda s, g, m: T.validate_transition(m).select("rows", F.round("worst", 9).alias("worst"))), MIXED.rstrip(", ") + " SELECT count(*) AS rows, round(max(abs(t - 1)), 9) AS worst FROM (SELECT sum(p) AS t FROM m GROUP BY i, j)")
simple("node_to_edge", lambda s, d: R.edge_ids(g := nation(s, d)).join(R.transition1(g).select("src", "dst", "p"), ["src", "dst"]).select(F.col("src").alias("node"), "eid", "p"), f"WITH {O.NATION}, {O.P} SELECT src AS node, row_number() OVER (ORDER BY src, dst) AS eid, round(p, 6) AS p FROM p")
simple("path_prob1", lambda s, d: T.path_probability(R.line_graph(g := nation(s, d)).select((F.col("i") * 100000 + F.col("j") * 1000 + F.col("k")).alias("path_id"), F.array("i", "j", "k").alias("path")), g), f"WITH {O.NATION}, {O.P} SELECT a.src * 100000 + a.dst * 1000 + b.dst AS path_id, round(a.p * b.p, 6) AS prob FROM p a JOIN p b ON b.src = a.dst")
_TWO = "two AS MATERIALIZED (SELECT p.src, m.k AS dst, sum(p.p * m.p) AS p FROM p JOIN m ON p.src = m.i AND p.dst = m.j GROUP BY ALL)"
simple("meeting_mass_00", mixed(lambda s, g, m: M.meeting_mass(g, seeds(s, 0), 0, 0, m)), "SELECT 0::BIGINT AS query_id, 0::BIGINT AS id, 1.0::DOUBLE AS r")
simple("meeting_mass_aa", mixed(lambda s, g, m: M.meeting_mass(g, seeds(s, 0), 2, 2, m)), MIXED + _TWO + " SELECT a.src AS query_id, b.src AS id, round(sum(a.p * b.p), 6) AS r FROM two a JOIN two b USING (dst) WHERE a.src = 0 GROUP BY ALL")
simple("meeting_mass_0b", mixed(lambda s, g, m: M.meeting_mass(g, seeds(s, 0), 0, 2, m)), MIXED + _TWO + " SELECT dst AS query_id, src AS id, round(p, 6) AS r FROM two WHERE dst = 0")


@query("rank_any_jump", MIXED + O.edge_steps(STEPS, C, "SELECT 0::BIGINT AS q, id, (1.0 + id % 4) / (SELECT sum(1.0 + id % 4) FROM nodes) AS r FROM nodes") + " " + O.rounded(O.recovered(STEPS, C)))
def rank_any_jump(spark, d):
    """Mass jumps back to nodes by given shares."""
    g = nation(spark, d)
    jump = g.nodes.select(F.lit(0).cast("long").alias("query_id"), "id", (1.0 + F.col("id") % 4).alias("x"))
    jump = jump.select("query_id", "id", (F.col("x") / jump.agg(F.sum("x")).scalar()).alias("r"))
    return M.rank(g, kept(jump), T.mix_transition(g, ALPHA).stored(), c=C, stop=STOP).state


_HOPS4 = O.edge_steps(3, 1.0, "SELECT id AS q, id, 1.0::DOUBLE AS r FROM nodes", 0.0) + ", hop AS MATERIALIZED (SELECT 0 AS t, id AS q, id, 1.0::DOUBLE AS r FROM nodes UNION ALL " + " UNION ALL ".join(f"SELECT {k + 1}, q, dst, sum(s) FROM s{k} GROUP BY q, dst" for k in range(4)) + ")"
simple("sr2_pairs", lambda s, d: M.simrank_pairs(g := nation(s, d), g.nodes.where("id < 12").select(F.col("id").alias("i"), (F.col("id") * 2).alias("j")), T.mix_transition(g.reverse(), ALPHA).stored(), c=CS, eta=4), BACKED + O.mix(ALPHA) + ", " + _HOPS4 + f" SELECT n.id AS i, 2 * n.id AS j, round(coalesce(sum({1 - CS} * pow({CS}, a.t) * a.r * b.r), 0), 6) AS r FROM nodes n LEFT JOIN (hop a JOIN hop b ON a.id = b.id AND a.t = b.t AND b.q = 2 * a.q) ON a.q = n.id WHERE n.id < 12 GROUP BY ALL")
simple("giant_component", lambda s, d: R.giant_component(B.co_purchase(s, d).stored()).edges)
simple("heavy_heads", lambda s, d: heavy_heads(events(s, d), 0.05), f"WITH {O.EVENT}, d AS (SELECT id, (SELECT count(*) FROM e WHERE src = id) * (SELECT count(*) FROM e WHERE dst = id) AS wedges FROM nodes) SELECT id, wedges FROM d WHERE wedges > 0.05 * (SELECT sum(wedges) FROM d)")
simple("closed_triads", lambda s, d: R.closed_triads(nation(s, d)), f"WITH {O.NATION}, {O.P} SELECT a.src AS i, a.dst AS j, b.dst AS k, round(c.p, 6) AS p FROM p a JOIN p b ON b.src = a.dst JOIN p c ON c.src = a.src AND c.dst = b.dst")

# six steps of the edge recursion and their way to nodes: each side's hops a and b of up to seven, by one kind of hop at a time
_TOYS = f"WITH {O.TOY}, p AS MATERIALIZED (SELECT dst AS src, src AS dst, w / sum(w) OVER (PARTITION BY dst) AS p FROM e), {O.mix(ALPHA)}, "
_LEAST = "ee AS MATERIALIZED (SELECT a.src AS a, a.dst AS b, c.src AS c, c.dst AS d, 1.0::DOUBLE AS s FROM p a JOIN p c ON a.dst = c.dst), "


def _star_edges(k: int) -> str:
    """Pairs of edges after k steps: half of each side's pull, and the base."""
    pulled = f"SELECT m.i AS a, m.j AS b, c, d, {CS / 2} * m.p * s AS s FROM x{k - 1} JOIN m ON x{k - 1}.a = m.j AND x{k - 1}.b = m.k"
    return f"x{k} AS MATERIALIZED (SELECT a, b, c, d, sum(s) AS s FROM ({pulled} UNION ALL SELECT c, d, a, b, s FROM ({pulled}) UNION ALL SELECT a, b, c, d, {1 - CS} * s FROM ee) GROUP BY ALL)"


def _star_mid(k: int) -> str:
    """Edge (a, b) against node n: the pull on the edge's side, and what stays fixed."""
    return f"y{k} AS MATERIALIZED (SELECT n, a, b, sum(s) AS s FROM (SELECT n, m.i AS a, m.j AS b, {CS / 2} * m.p * s AS s FROM y{k - 1} JOIN m ON y{k - 1}.a = m.j AND y{k - 1}.b = m.k UNION ALL SELECT * FROM fix) GROUP BY ALL)"


ORACLE_SQL["ss2_toy"] = (
    _TOYS + _LEAST + f"x0 AS MATERIALIZED (SELECT a, b, c, d, {1 - CS} * s AS s FROM ee), " + ", ".join(_star_edges(k) for k in range(1, 7))
    + f", fix AS MATERIALIZED (SELECT n, a, b, sum(s) AS s FROM (SELECT p.src AS n, a, b, {CS / 2} * p.p * s AS s FROM x6 JOIN p ON c = p.src AND d = p.dst UNION ALL SELECT dst, src, dst, {1 - CS} FROM p) GROUP BY ALL), y0 AS (SELECT * FROM fix), "
    + ", ".join(_star_mid(k) for k in range(1, 7))
    + f", one AS (SELECT n AS q, p.src AS id, sum({CS / 2} * p.p * s) AS r FROM y6 JOIN p ON a = p.src AND b = p.dst GROUP BY ALL) SELECT q AS query_id, id, round(sum(r), 6) AS r FROM (SELECT * FROM one UNION ALL SELECT id, q, r FROM one UNION ALL SELECT id, id, {1 - CS} FROM nodes) GROUP BY ALL"
)
_DIFF = " UNION ALL ".join(f"SELECT {k}::BIGINT AS step, sum(abs(coalesce(a.s, 0) - coalesce(b.s, 0))) AS residual FROM s{k} a FULL JOIN s{k - 1} b ON a.src = b.src AND a.dst = b.dst" for k in range(1, 16))
ORACLE_SQL["residual_trace"] = MIXED + O.edge_steps(15, 0.5, O.UNIFORM) + f", t AS MATERIALIZED ({_DIFF}) SELECT step, round(residual, 6) AS residual FROM t WHERE step <= (SELECT min(step) FROM t WHERE residual <= 1e-3)"

# -- link prediction, communities, labels ------------------------------------------------------------------

_SOME = "trades AS MATERIALIZED (SELECT l_orderkey, l_partkey, o_orderdate < TIMESTAMP '1999-01-01' AS early FROM lineitem JOIN orders ON l_orderkey = o_orderkey), parts AS MATERIALIZED (SELECT DISTINCT * FROM trades), "
_PAIRS = "SELECT a.l_partkey AS src, b.l_partkey AS dst, count(*)::DOUBLE AS w FROM parts a JOIN parts b USING (l_orderkey) WHERE a.l_partkey <> b.l_partkey AND {} GROUP BY 1, 2"
BOUGHT = f"WITH {_SOME}e AS MATERIALIZED (SELECT * FROM ({_PAIRS.format('a.early')}) WHERE w >= 2), new AS MATERIALIZED ({_PAIRS.format('NOT a.early')}), nodes AS MATERIALIZED (SELECT DISTINCT src AS id FROM e), asked AS MATERIALIZED ({O.sampled_nodes(1000)}), {O.P}, "
_JUMP = "SELECT id AS q, id, 1.0::DOUBLE AS r FROM asked"
_CANDIDATES = "scored AS MATERIALIZED (SELECT a.id AS q, n.id, round(coalesce(rr.r, 0), 9) AS r, new.src IS NOT NULL AS positive FROM asked a JOIN nodes n ON n.id <> a.id LEFT JOIN rr ON rr.q = a.id AND rr.id = n.id LEFT JOIN new ON new.src = a.id AND new.dst = n.id WHERE NOT EXISTS (SELECT 1 FROM e WHERE e.src = a.id AND e.dst = n.id))"
_LINKS = {
    1: BOUGHT + O.node_steps(STEPS, C, _JUMP) + f", rr AS (SELECT * FROM r{STEPS}), " + _CANDIDATES,
    2: BOUGHT + O.mix(ALPHA) + ", " + O.edge_steps(STEPS, C, _JUMP) + f", rr AS ({O.recovered(STEPS, C)}), " + _CANDIDATES,
}
ORACLE_SQL |= {f"link_auc_{k}": sql + f" SELECT round(avg(auc), 6) AS auc, count(*) AS queries FROM ({O.area('SELECT * FROM scored')})" for k, sql in _LINKS.items()}
ORACLE_SQL["link_precision"] = _LINKS[2] + f" SELECT q AS query_id, round(count(*) FILTER (positive) / 10.0, 6) AS precision FROM (SELECT *, {_RANK} AS n FROM scored) WHERE n <= 10 GROUP BY q"


def _planted(order: int, alpha: float = ALPHA) -> str:
    """``e``, ``member`` and ``rr`` of the small planted graph, for queries 3, 40 and 90."""
    lane = lambda name: O.drawn("'1'", "e::VARCHAR", f"'{name}'")
    far = f"CASE WHEN {lane('out')} < 0.3 THEN floor({lane('d')} * 128) ELSE home + floor({lane('d')} * 16) END"
    ends = f"SELECT src, ({far})::BIGINT AS dst FROM (SELECT *, floor(src / 16) * 16 AS home FROM (SELECT e, floor({lane('s')} * 128)::BIGINT AS src FROM range(0, 900) t(e)))"
    graph = f"ends0 AS MATERIALIZED ({ends}), e AS MATERIALIZED (SELECT src, dst, count(*)::DOUBLE AS w FROM (SELECT * FROM ends0 UNION ALL SELECT dst, src FROM ends0) WHERE src <> dst GROUP BY 1, 2), nodes AS (SELECT DISTINCT src AS id FROM e), member AS MATERIALIZED (SELECT id, floor(id / 16)::BIGINT AS comm FROM nodes), {O.P}, "
    jump = O.seeded("3::BIGINT", "40::BIGINT", "90::BIGINT")
    if order == 1:
        return graph + O.node_steps(STEPS, C, jump) + f", rr AS MATERIALIZED (SELECT * FROM r{STEPS}), "
    return graph + O.mix(alpha) + ", " + O.edge_steps(STEPS, C, jump) + f", rr AS MATERIALIZED ({O.recovered(STEPS, C)}), "


_SCORES = " SELECT q AS query_id, comm, round(f, 6) AS f FROM fs"
for _o in (1, 2):
    ORACLE_SQL[f"community_sweep_{_o}"] = "WITH " + _planted(_o) + O.sweep_sets(40) + ", " + O.f_scores() + _SCORES
    ORACLE_SQL[f"community_qb_{_o}"] = "WITH RECURSIVE " + _planted(_o) + O.biased_sets(40) + ", " + O.f_scores() + _SCORES
ORACLE_SQL["alpha_sweep"] = " UNION ALL ".join(f"SELECT {a}::DOUBLE AS alpha, round(avg(f), 6) AS f FROM (WITH {_planted(2, a)}{O.sweep_sets(40)}, {O.f_scores()} SELECT * FROM fs)" for a in (0.0, 0.2, 0.5))


def planted_sets(spark) -> tuple[DataFrame, DataFrame]:
    g, member = G.planted(spark, 128, 900, 0.3, size=16, mode="portable")
    g = g.stored()
    return A.community_sweep(g, M.restart_walk(g, seeds(spark, 3, 40, 90), None, c=C, stop=STOP).state, 40), kept(member)


simple("f_score", lambda s, d: K.f_score(*planted_sets(s)), ORACLE_SQL["community_sweep_1"])


@query("consistency", "WITH f AS (SELECT o_custkey % 7 AS comm, o_totalprice / 600000 AS f FROM orders) SELECT comm, round(1 - stddev_pop(f), 6) AS consistency, round(stddev_pop(f), 6) AS spread FROM f GROUP BY comm")
def consistency(spark, d):
    f = B.table(spark, d, "orders").select((F.col("o_custkey") % 7).alias("comm"), (F.col("o_totalprice") / 600000).alias("f"))
    return K.consistency(f)


_LABELLED = "asked AS MATERIALIZED (SELECT id, y FROM (SELECT *, row_number() OVER (PARTITION BY y ORDER BY u, id) AS nth FROM (SELECT id, comm AS y, " + O._u("id") + " AS u FROM member)) ORDER BY CASE WHEN nth = 1 THEN 0 ELSE 1 END, u, id LIMIT 20)"
_NEAREST = f"WITH {_planted(1).split(', jump AS')[0]}, {_LABELLED}, {O.node_steps(STEPS, C, _JUMP)}, near AS (SELECT s.id, max({{'r': round(s.r, 9), 'q': -s.q, 'y': y}}).y AS y FROM r{STEPS} s JOIN asked ON asked.id = s.q WHERE s.id NOT IN (SELECT id FROM asked) GROUP BY s.id)"
ORACLE_SQL["nearest_label"] = _NEAREST + " SELECT round(avg(CASE WHEN y = comm THEN 1.0 ELSE 0.0 END), 6) AS accuracy, count(*) AS n FROM near JOIN member USING (id)"


@query("accuracy", "SELECT round(avg(CASE WHEN quality = toxic THEN 1.0 ELSE 0.0 END), 6) AS accuracy, count(*) AS n FROM labels")
def accuracy(spark, d):
    v = B.table(spark, d, "labels")
    return K.accuracy(v.select(F.col("doc_id").alias("id"), F.col("toxic").alias("y")), v.select(F.col("doc_id").alias("id"), F.col("quality").alias("y")))


_CORE = O.TRADES + ", parts AS MATERIALIZED (SELECT DISTINCT l_orderkey, l_partkey FROM trades), e AS MATERIALIZED (SELECT a.l_partkey AS src, b.l_partkey AS dst, count(*)::DOUBLE AS w FROM parts a JOIN parts b USING (l_orderkey) WHERE a.l_partkey <> b.l_partkey GROUP BY 1, 2 HAVING count(*) >= 2)"
_PEELS = ", ".join(f"k{t} AS MATERIALIZED (SELECT * FROM k{t - 1} WHERE src IN (SELECT src FROM k{t - 1} GROUP BY src HAVING count(*) >= 3) AND dst IN (SELECT src FROM k{t - 1} GROUP BY src HAVING count(*) >= 3))" for t in range(1, 41))
ORACLE_SQL["k_core"] = f"WITH {_CORE}, k0 AS (SELECT * FROM e), {_PEELS} SELECT src, dst, round(w, 6) AS w FROM k40"
ORACLE_SQL["giant_component"] = f"WITH RECURSIVE {_CORE}, reach(id, other) AS (SELECT DISTINCT src, src FROM e UNION SELECT reach.id, e.dst FROM reach JOIN e ON e.src = reach.other), c AS MATERIALIZED (SELECT id, min(other) AS component FROM reach GROUP BY id), big AS (SELECT component FROM c GROUP BY 1 ORDER BY count(*) DESC, component LIMIT 1), own AS MATERIALIZED (SELECT id FROM c WHERE component = (SELECT component FROM big)) SELECT src, dst, round(w, 6) AS w FROM e WHERE src IN (SELECT id FROM own)"

# -- metrics ------------------------------------------------------------------------------------------------

simple("topk_global", lambda s, d: A.top_k(M.pagerank(g := nation(s, d), T.mix_transition(g, ALPHA).stored(), c=C, stop=STOP).state, 10), MIXED + O.edge_steps(STEPS, C, O.UNIFORM) + f", rr AS ({O.recovered(STEPS, C)}) SELECT q AS query_id, id, round(r, 6) AS r, n AS rank FROM (SELECT *, {_RANK} AS n FROM rr) WHERE n <= 10")
_DCG = "1 / (ln(1.0 + {}) / ln(2.0))"
simple("ndcg_binary", mixed(lambda s, g, m: K.ndcg(rr0(s, g, m), g.nodes.select("id", F.when(F.col("id") % 4 == 0, 1).otherwise(0).alias("g")), 10)), RR0 + f" SELECT q AS query_id, round(sum({_DCG.format('n')}) / (SELECT sum({_DCG.format('k')}) FROM range(1, 8) t(k)), 6) AS ndcg FROM (SELECT *, {_RANK} AS n FROM rr) WHERE n <= 10 AND id % 4 = 0 GROUP BY q")
simple("precision_k", mixed(lambda s, g, m: K.precision_at_k(A.top_k(rr0(s, g, m), 10), g.nodes.where("id % 3 = 0").select(F.explode(F.array(F.lit(0).cast("long"), F.lit(3).cast("long"))).alias("query_id"), "id"), 10)), RR0 + f" SELECT q AS query_id, round(count(*) FILTER (id % 3 = 0) / 10.0, 6) AS precision FROM (SELECT *, {_RANK} AS n FROM rr) WHERE n <= 10 GROUP BY q")
simple("max_gap", lambda s, d: K.max_gap(*both_orders(s, d)), BOTH + " SELECT q AS query_id, round(max(abs(e - a)), 6) AS max_gap FROM gap GROUP BY q")
simple("coverage", lambda s, d: K.coverage(*both_orders(s, d), 1e-3), BOTH + " SELECT round(avg(CASE WHEN abs(e - a) >= 1e-3 THEN 1.0 ELSE 0.0 END), 6) AS share FROM gap")
simple("tail_bound", lambda s, d: B.table(s, d, "orders").groupBy(F.col("o_custkey").alias("id")).agg(F.count("*").alias("eta")).select("id", "eta", K.tail_bound(0.6, F.col("eta")).alias("bound")), "SELECT o_custkey AS id, count(*) AS eta, round(pow(0.6, count(*) + 1), 6) AS bound FROM orders GROUP BY 1")
_BOTH_RANKS = f", ra AS MATERIALIZED (SELECT q, id, {_RANK} AS a FROM rr), rb AS MATERIALIZED (SELECT q, id, {_RANK} AS b FROM one), rk AS MATERIALIZED (SELECT q, id, a, b FROM ra JOIN rb USING (q, id))"
simple("kendall", lambda s, d: K.kendall_tau(*both_orders(s, d)), BOTH + _BOTH_RANKS + " SELECT x.q AS query_id, round(avg(sign((x.a - y.a) * (x.b - y.b))), 6) AS tau FROM rk x JOIN rk y ON x.q = y.q AND x.a < y.a GROUP BY x.q")


@query("auc_udaf", ORACLE_SQL["auc"])
def auc_udaf(spark, d):
    """The same area by a pandas aggregate over one query's candidates, for lists that a task can hold."""
    g = nation(spark, d)
    r = rr0(spark, g, T.mix_transition(g, ALPHA).stored()).where("query_id != id")
    return r.groupBy("query_id").agg(K.auc_of_list()(F.round("r", 9), F.col("id") % 3 == 0).alias("auc"))


# -- experiments with counterparts ----------------------------------------------------------------------------


def _methods(model: str | None, jump: str, steps: int) -> dict[str, str]:
    """``q, id, r`` of walk, SimRank and SimRank* of both orders; ``p``, ``m`` and the reversed ``bp``, ``bm`` must be there."""
    every = "SELECT id AS q, id, 1.0::DOUBLE AS r FROM nodes"
    hops = {
        1: O.node_steps(steps, 1.0, every, 0.0) + ", hop AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT {k} AS t, q, id, r FROM r{k}" for k in range(steps + 1)) + ")",
        2: O.edge_steps(steps - 1, 1.0, every, 0.0) + ", hop AS MATERIALIZED (SELECT 0 AS t, id AS q, id, 1.0::DOUBLE AS r FROM nodes UNION ALL " + " UNION ALL ".join(f"SELECT {k + 1}, q, dst, sum(s) FROM s{k} GROUP BY q, dst" for k in range(steps)) + ")",
    }
    own = "WHERE a.q IN (SELECT q FROM (" + jump + "))"
    fall = f"SELECT a.q, b.q AS id, sum({1 - CS} * pow({CS}, a.t) * a.r * b.r) AS r FROM hop a JOIN hop b ON a.id = b.id AND a.t = b.t {own} GROUP BY ALL"
    star = f"SELECT a.q, b.q AS id, sum({1 - CS} * pow({CS / 2}, a.t + b.t) * factorial((a.t + b.t)::INTEGER) / factorial(a.t::INTEGER) / factorial(b.t::INTEGER) * a.r * b.r) AS r FROM hop a JOIN hop b ON a.id = b.id AND a.t + b.t <= {steps} {own} GROUP BY ALL"
    out = {"walk 1": f"WITH {O.node_steps(steps, C, jump)} SELECT q, id, r FROM r{steps}", "walk 2": f"WITH {O.edge_steps(steps, C, jump)} {O.recovered(steps, C)}"}
    for order in (1, 2):
        back = "p AS (SELECT * FROM bp), m AS (SELECT * FROM bm), " + hops[order]
        out[f"simrank {order}"], out[f"simrank* {order}"] = f"WITH {back} {fall}", f"WITH {back} {star}"
    return out


_BACK = "bp AS MATERIALIZED (SELECT dst AS src, src AS dst, w / sum(w) OVER (PARTITION BY dst) AS p FROM e), bm0 AS (SELECT k AS i, j, i AS k, cnt FROM tri), bm1 AS (SELECT i, j, k, cnt / sum(cnt) OVER (PARTITION BY i, j) AS p FROM bm0), bm AS MATERIALIZED (SELECT * FROM bm1 UNION ALL SELECT a.src, a.dst, b.dst, b.p FROM bp a JOIN bp b ON b.src = a.dst WHERE (a.src, a.dst) NOT IN (SELECT (i, j) FROM bm0))"
_FLOW1 = "m0 AS (SELECT i, j, k, cnt / sum(cnt) OVER (PARTITION BY i, j) AS p FROM tri), m AS MATERIALIZED (SELECT * FROM m0 UNION ALL SELECT a.src, a.dst, b.dst, b.p FROM p a JOIN p b ON b.src = a.dst WHERE (a.src, a.dst) NOT IN (SELECT (i, j) FROM tri))"
_EVERY = "SELECT id AS q, id, 1.0::DOUBLE AS r FROM nodes"
_HUBS = "seen AS (SELECT DISTINCT seq_id, node AS id FROM visits), pair AS (SELECT a.id AS q, b.id, count(*) AS n FROM seen a JOIN seen b USING (seq_id) WHERE a.id <> b.id GROUP BY 1, 2), gains AS MATERIALIZED (SELECT q, id, ntile(5) OVER (PARTITION BY q ORDER BY n, id DESC) AS g FROM pair)"
_TERM = "(pow(2.0, g) - 1) / (ln(1.0 + {}) / ln(2.0))"
ORACLE_SQL["w2_topk_quality"] = (
    f"WITH {O.EVENT}, {O.P}, {O.EVENT_TRIGRAMS}, {_FLOW1}, {_BACK}, {_HUBS}, scores AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT '{name}' AS method, q, id, r FROM ({sql})" for name, sql in _methods("m", _EVERY, 4).items())
    + f"), best AS (SELECT q, sum({_TERM.format('n')}) AS ideal FROM (SELECT q, g, row_number() OVER (PARTITION BY q ORDER BY g DESC) AS n FROM gains) WHERE n <= 20 GROUP BY q), "
    f"got AS (SELECT method, q, sum({_TERM.format('n')}) AS dcg FROM (SELECT *, row_number() OVER (PARTITION BY method, q ORDER BY round(r, 9) DESC, id) AS n FROM scores WHERE q <> id) JOIN gains USING (q, id) WHERE n <= 20 GROUP BY 1, 2) "
    "SELECT method, round(avg(coalesce(dcg, 0) / ideal), 6) AS ndcg, count(*) AS queries FROM best JOIN (SELECT DISTINCT method FROM scores) USING () LEFT JOIN got USING (method, q) GROUP BY method"
).replace("JOIN (SELECT DISTINCT method FROM scores) USING ()", "CROSS JOIN (SELECT DISTINCT method FROM scores)")
_KEYS = "visits AS MATERIALIZED (SELECT user_id AS seq_id, ts, event_id, json_extract_string(props, '$.k')::BIGINT AS node FROM events WHERE ts < TIMESTAMP '2024-01-16'), late AS MATERIALIZED (SELECT user_id AS seq_id, ts, event_id, json_extract_string(props, '$.k')::BIGINT AS node FROM events WHERE ts >= TIMESTAMP '2024-01-16')"
_NEXT = "SELECT src, dst, count(*)::DOUBLE AS w FROM (SELECT node AS src, lead(node) OVER (PARTITION BY seq_id ORDER BY ts, event_id) AS dst FROM {}) WHERE dst IS NOT NULL AND src IS NOT NULL GROUP BY 1, 2"
ORACLE_SQL["w3_follower_links"] = (
    f"WITH {_KEYS}, e AS MATERIALIZED ({_NEXT.format('visits')}), new AS MATERIALIZED ({_NEXT.format('late')}), nodes AS (SELECT DISTINCT unnest([src, dst]) AS id FROM e), asked AS MATERIALIZED ({O.sampled_nodes(1000)}), {O.P}, {O.EVENT_TRIGRAMS}, {_FLOW1}, {_BACK}, scores AS MATERIALIZED ("
    + " UNION ALL ".join(f"SELECT '{name}' AS method, q, id, r FROM ({sql})" for name, sql in _methods("m", _JUMP, 4).items())
    + "), scored AS MATERIALIZED (SELECT method, a.id AS q0, n.id, round(coalesce(s.r, 0), 9) AS r, new.src IS NOT NULL AS positive FROM asked a JOIN nodes n ON n.id <> a.id CROSS JOIN (SELECT DISTINCT method FROM scores) k LEFT JOIN scores s USING (method) LEFT JOIN new ON new.src = a.id AND new.dst = n.id WHERE 1 = 1)"
).replace("LEFT JOIN scores s USING (method) LEFT JOIN new", "LEFT JOIN scores s ON s.method = k.method AND s.q = a.id AND s.id = n.id LEFT JOIN new").replace("SELECT method, a.id AS q0", "SELECT k.method, a.id AS q0").replace("WHERE 1 = 1", "WHERE NOT EXISTS (SELECT 1 FROM e WHERE e.src = a.id AND e.dst = n.id)") + (
    " SELECT method, round(avg(auc), 6) AS auc, round(any_value(precision), 6) AS precision, count(*) AS queries FROM (SELECT q.method, auc FROM (" + O.area("SELECT {'method': method, 'q': q0} AS q, r, positive FROM scored") + ")) JOIN "
    "(SELECT method, avg(hit) AS precision FROM (SELECT method, q0, count(*) FILTER (positive) / 10.0 AS hit FROM (SELECT *, row_number() OVER (PARTITION BY method, q0 ORDER BY r DESC, id) AS n FROM scored) WHERE n <= 10 GROUP BY 1, 2) GROUP BY method) USING (method) GROUP BY method"
)

# -- surrounding operators ---------------------------------------------------------------------------------------

simple("time_slice", lambda s, d: B.succession(B.event_visits(s, d).where("ts >= '2024-01-10' AND ts < '2024-01-20'")).edges, f"WITH {O.STATE_VISITS} SELECT src, dst, count(*)::DOUBLE AS w FROM (SELECT node AS src, lead(node) OVER {O._EVENT_ORDER} AS dst FROM visits WHERE ts >= TIMESTAMP '2024-01-10' AND ts < TIMESTAMP '2024-01-20') WHERE dst IS NOT NULL GROUP BY 1, 2")
simple("attr_join", lambda s, d: nation(s, d).edges.join(B.table(s, d, "nation").select(F.col("n_nationkey").cast("long").alias("src"), "n_name", "n_regionkey"), "src").join(B.table(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name").agg(F.count("*").alias("edges"), F.sum("w").alias("w")), f"WITH {O.NATION} SELECT r_name, count(*) AS edges, round(sum(w), 6) AS w FROM e JOIN nation ON src = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1")
simple("sample_range", lambda s, d: B.table(s, d, "orders").select("o_orderkey", u01(7, F.col("o_orderkey")).alias("u")).where("u < 0.1"), f"SELECT o_orderkey, round(u, 6) AS u FROM (SELECT o_orderkey, {O.drawn(chr(39) + '7' + chr(39), 'o_orderkey::VARCHAR')} AS u FROM orders) WHERE u < 0.1")
simple("mass_sets", lambda s, d: _sets(s, d), "SELECT event_type, hour(ts)::INTEGER AS hour, count(*) AS n, round(sum(value), 6) AS mass FROM events GROUP BY GROUPING SETS ((event_type), (hour(ts)::INTEGER), ())")


def _sets(spark, d) -> DataFrame:
    e = B.table(spark, d, "events").select("event_type", F.hour("ts").alias("hour"), "value")
    return e.groupingSets([["event_type"], ["hour"], []], "event_type", "hour").agg(F.count("*").alias("n"), F.sum("value").alias("mass"))


simple("running_mass", mixed(lambda s, g, m: A.ranked(rr0(s, g, m)).withColumn("mass", F.sum("r").over(Window.partitionBy("query_id").orderBy("rank"))).select("query_id", "rank", "mass")), RR0 + f" SELECT q AS query_id, n AS rank, round(sum(r) OVER (PARTITION BY q ORDER BY n), 6) AS mass FROM (SELECT *, {_RANK} AS n FROM rr)")
simple("rank_all", mixed(lambda s, g, m: A.ranked(rr0(s, g, m)).select("query_id", "id", "rank")), RR0 + f" SELECT q AS query_id, id, {_RANK} AS rank FROM rr")
simple("non_neighbours", lambda s, d: A.non_neighbours(g := events(s, d), g.nodes.select(F.lit("click/0").alias("query_id"), "id")).select("id"), f"WITH {O.EVENT} SELECT id FROM nodes WHERE id <> 'click/0' AND id NOT IN (SELECT dst FROM e WHERE src = 'click/0')")
simple("degree_dist", lambda s, d: R.degrees(B.succession(B.event_key_visits(s, d))).groupBy("out_n").agg(F.count("*").alias("nodes")), f"WITH e AS MATERIALIZED ({_NEXT.format('(SELECT user_id AS seq_id, ts, event_id, json_extract_string(props, chr(36) || chr(46) || chr(107))::BIGINT AS node FROM events)')}), nodes AS (SELECT DISTINCT unnest([src, dst]) AS id FROM e) SELECT out_n, count(*) AS nodes FROM (SELECT id, (SELECT count(*) FROM e WHERE src = id) AS out_n FROM nodes) GROUP BY 1")
simple("host_extract", lambda s, d: B.table(s, d, "pages").select("page_id", F.lower(F.regexp_extract("url", r"//([^/?#]+)", 1)).alias("host")), "SELECT page_id, lower(regexp_extract(url, '//([^/?#]+)', 1)) AS host FROM pages")
simple("event_json", lambda s, d: B.table(s, d, "events").select(F.get_json_object("props", "$.k").cast("long").alias("k")).groupBy("k").agg(F.count("*").alias("n")), "SELECT json_extract_string(props, '$.k')::BIGINT AS k, count(*) AS n FROM events GROUP BY 1")
_SEEDS = "SELECT item_id, unnest(list_distinct(list_filter(string_split_regex(lower(text), '[^a-z]+'), lambda w: length(w) >= 6))) AS word FROM benchmark"
simple("g_doc_overlap", lambda s, d: B.text_overlap(s, d), f"WITH w AS MATERIALIZED ({_SEEDS}) SELECT a.item_id AS src, b.item_id AS dst, count(*)::DOUBLE AS w FROM w a JOIN w b USING (word) WHERE a.item_id <> b.item_id GROUP BY 1, 2")


@query("path_recursive", ORACLE_SQL["bfs"].replace("hops < 4", "hops < 2"))
def path_recursive(spark, d):
    """Hop distance by one recursive SQL statement."""
    view = f"hops_{uuid.uuid4().hex}"
    events(spark, d).edges.createOrReplaceTempView(view)
    return spark.sql(f"WITH RECURSIVE b(id, hops) AS (SELECT 'click/0', 0L UNION ALL SELECT dst, hops + 1 FROM b JOIN (SELECT DISTINCT src, dst FROM {view}) e ON id = src WHERE hops < 2) SELECT id, min(hops) AS hops FROM b GROUP BY id")


@query("meeting_paths", BACKED + O.pair_walks(ZERO, 3, 4) + " SELECT id AS node, walk, step::BIGINT AS step, a, b FROM (" + " UNION ALL ".join(f"SELECT id, walk, {k} AS step, a, b FROM t{k}" for k in range(5)) + ")")
def meeting_paths(spark, d):
    """Pairs of walks by the table function, through a lateral join."""
    from walkprox.functions.walk_tables import meeting_path_function

    spark.udtf.register("meeting_path", meeting_path_function(nation(spark, d), eta=4))
    return spark.sql("SELECT n.id AS node, w.id AS walk, p.step, p.a, p.b FROM range(1, 25) n, range(3) w, LATERAL meeting_path(0L, n.id, w.id) p")


simple("approx_neighbours", lambda s, d: A.near_by_hash(B.table(s, d, "embeddings"), 20))
simple("plan_of_a_step", mixed(lambda s, g, m: explained(m.step(T.jump_edges(R.transition1(g), M.uniform(g))))))


@query("stream_refresh", f"WITH {O.NATION}, {O.P}, {O.node_steps(40, 0.5, O.UNIFORM)} " + O.rounded("SELECT * FROM r40"))
def stream_refresh(spark, d):
    """Ranking kept up over a stream of edges, to the last digit compared."""
    g, place = nation(spark, d), f"{shared_dir(spark)}/edges-{uuid.uuid4().hex}"
    g.edges.repartition(2).write.parquet(place)
    stream = spark.readStream.schema(g.edges.schema).option("maxFilesPerTrigger", 1).parquet(place)
    return V.RankKeeper(spark, c=0.5, stop=Stop(tol=1e-9)).follow(stream)


# -- measures on graphs that grow with the tables -------------------------------------------------------------------

_ORDER = "(PARTITION BY o_custkey ORDER BY o_orderdate, l_orderkey, l_linenumber, l_partkey, l_suppkey)"
SUPPLIERS = f"WITH {O.TRADES}, hop3 AS MATERIALIZED (SELECT l_suppkey AS i, lead(l_suppkey, 1) OVER {_ORDER} AS j, lead(l_suppkey, 2) OVER {_ORDER} AS k FROM trades), e AS MATERIALIZED (SELECT i AS src, j AS dst, count(*)::DOUBLE AS w FROM hop3 WHERE j IS NOT NULL GROUP BY 1, 2), nodes AS MATERIALIZED (SELECT DISTINCT unnest([src, dst]) AS id FROM e), {O.P}, tri AS MATERIALIZED (SELECT i, j, k, count(*) AS cnt FROM hop3 WHERE k IS NOT NULL GROUP BY ALL), m AS MATERIALIZED (SELECT i, j, k, cnt / sum(cnt) OVER (PARTITION BY i, j) AS p FROM tri), "
BOUGHT_TOGETHER = f"WITH {_CORE}, nodes AS MATERIALIZED (SELECT DISTINCT src AS id FROM e), {O.P}, "


def suppliers(spark, d) -> tuple[R.Graph, T.StoredTransition]:
    visits = B.supplier_visits(spark, d)
    g = B.succession(visits).stored()
    return g, T.flow_transition(T.trigrams(visits, ["seq_id"], ["ord"], "node"), g, unseen="zero").stored()


simple("pr1_suppliers", lambda s, d: M.pagerank(B.succession(B.supplier_visits(s, d)).stored(), c=C, stop=STOP).state, SUPPLIERS + f"{O.node_steps(STEPS, C, O.UNIFORM)} " + O.rounded(f"SELECT * FROM r{STEPS}"))
simple("pr2_suppliers", lambda s, d: M.pagerank(*suppliers(s, d), c=C, stop=STOP).state, SUPPLIERS + f"{O.edge_steps(STEPS, C, O.UNIFORM)} " + O.rounded(O.recovered(STEPS, C)))
simple("rr2_co_purchase", lambda s, d: M.restart_walk(g := B.co_purchase(s, d).stored(), kept(A.sample_queries(g, 20)), T.FactoredMix(g, ALPHA), c=C, stop=Stop(exact_steps=4, cut_every=2)).state, BOUGHT_TOGETHER + f"{O.mix(ALPHA)}, asked AS MATERIALIZED ({O.sampled_nodes(20)}), {O.edge_steps(4, C, _JUMP)} " + O.rounded(O.recovered(4, C)))
simple("rr2_sampled_quadrants", lambda s, d: S.restart_walk_sampled(g := G.rmat(s, 16, 10 << 16, mode="fast").stored(), g.nodes.where("id < 4"), T.FactoredMix(g, ALPHA), c=0.6, n_paths=1 << 18, mode="fast"))
