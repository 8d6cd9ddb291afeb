"""DuckDB texts for the queries: a fixed number of steps written out as materialised tables."""

from __future__ import annotations

TRADES = "trades AS MATERIALIZED (SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, o_custkey, o_orderdate FROM lineitem JOIN orders ON l_orderkey = o_orderkey)"
NATION = TRADES + ", e AS MATERIALIZED (SELECT c_nationkey::BIGINT AS src, s_nationkey::BIGINT AS dst, sum(l_quantity)::DOUBLE AS w FROM trades JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1, 2), nodes AS (SELECT n_nationkey::BIGINT AS id FROM nation)"
STATE_VISITS = "visits AS MATERIALIZED (SELECT user_id AS seq_id, ts, event_id, event_type || '/' || least(3, floor(value / 20)::BIGINT)::VARCHAR AS node FROM events)"
_EVENT_ORDER = "(PARTITION BY seq_id ORDER BY ts, event_id)"
EVENT = STATE_VISITS + f", e AS MATERIALIZED (SELECT src, dst, count(*)::DOUBLE AS w FROM (SELECT node AS src, lead(node) OVER {_EVENT_ORDER} AS dst FROM visits) WHERE dst IS NOT NULL GROUP BY 1, 2), nodes AS (SELECT DISTINCT unnest([src, dst]) AS id FROM e)"
TOY = "e AS (SELECT src::BIGINT AS src, dst::BIGINT AS dst, 1.0::DOUBLE AS w FROM (VALUES (1, 4), (2, 1), (3, 1), (3, 5), (4, 2), (5, 3)) t(src, dst)), nodes AS (SELECT DISTINCT unnest([src, dst]) AS id FROM e)"
EVENT_TRIGRAMS = f"tri AS MATERIALIZED (SELECT i, j, k, count(*) AS cnt FROM (SELECT node AS i, lead(node, 1) OVER {_EVENT_ORDER} AS j, lead(node, 2) OVER {_EVENT_ORDER} AS k FROM visits) WHERE k IS NOT NULL GROUP BY ALL)"
P = "p AS MATERIALIZED (SELECT src, dst, w, w / sum(w) OVER (PARTITION BY src) AS p FROM e)"
REVERSED = "e0 AS (SELECT * FROM {e}), "


def mix(alpha: float) -> str:
    return (
        f"x AS (SELECT a.src AS i, a.dst AS j, b.dst AS k, {1 - alpha} * b.p + {alpha} * coalesce(c.p, 0) AS x FROM p a JOIN p b ON a.dst = b.src LEFT JOIN p c ON c.src = a.src AND c.dst = b.dst), "
        "m AS MATERIALIZED (SELECT i, j, k, x / sum(x) OVER (PARTITION BY i, j) AS p FROM x)"
    )


FLOW = EVENT_TRIGRAMS + ", m AS MATERIALIZED (SELECT i, j, k, cnt / sum(cnt) OVER (PARTITION BY i, j) AS p FROM tri)"


def node_steps(t: int, c: float, jump: str, add: float | None = None) -> str:
    """r0 … rt: mass over nodes, ``jump`` being the relation of columns q, id, r."""
    add = 1 - c if add is None else add
    out = [f"jump AS MATERIALIZED ({jump})", "r0 AS MATERIALIZED (SELECT * FROM jump)"]
    for k in range(1, t + 1):
        parts = f"SELECT q, dst AS id, {c} * r * p AS r FROM r{k - 1} JOIN p ON id = src" + (f" UNION ALL SELECT q, id, {add} * r FROM jump" if add else "")
        out.append(f"r{k} AS MATERIALIZED (SELECT q, id, sum(r) AS r FROM ({parts}) GROUP BY q, id)")
    return ", ".join(out)


def edge_steps(t: int, c: float, jump: str, add: float | None = None, on_edges: str | None = None) -> str:
    """s0 … st: mass over edges."""
    add = 1 - c if add is None else add
    out = [f"jump AS MATERIALIZED ({jump})", f"j0 AS MATERIALIZED ({on_edges or 'SELECT q, src, dst, r * p AS s FROM jump JOIN p ON id = src'})", "s0 AS MATERIALIZED (SELECT * FROM j0)"]
    for k in range(1, t + 1):
        parts = f"SELECT q, j AS src, k AS dst, {c} * s * p AS s FROM s{k - 1} JOIN m ON src = i AND dst = j" + (f" UNION ALL SELECT q, src, dst, {add} * s FROM j0" if add else "")
        out.append(f"s{k} AS MATERIALIZED (SELECT q, src, dst, sum(s) AS s FROM ({parts}) GROUP BY ALL)")
    return ", ".join(out)


def recovered(t: int, c: float) -> str:
    return f"SELECT q, id, sum(r) AS r FROM (SELECT q, dst AS id, {c} * s AS r FROM s{t} UNION ALL SELECT q, id, {1 - c} * r FROM jump) GROUP BY ALL"


UNIFORM = "SELECT 0::BIGINT AS q, id, 1.0 / (SELECT count(*) FROM nodes) AS r FROM nodes"


def seeded(*values: str) -> str:
    return " UNION ALL ".join(f"SELECT {v} AS q, {v} AS id, 1.0::DOUBLE AS r" for v in values)


def rounded(body: str, digits: int = 6) -> str:
    return f"SELECT q AS query_id, id, round(r, {digits}) AS r FROM ({body})"


def all_pairs_step(k: int, c: float, pinned: bool) -> str:
    """r(k) from r(k-1): c P R P' with the diagonal added or pinned."""
    half = f"SELECT a.src AS q, b.src AS id, sum(a.p * b.p * r) * {c} AS r FROM r{k - 1} JOIN p a ON a.dst = q JOIN p b ON b.dst = id GROUP BY 1, 2"
    diagonal = "SELECT id AS q, id, 1.0::DOUBLE AS r FROM nodes" if pinned else f"SELECT id AS q, id, {1 - c}::DOUBLE AS r FROM nodes"
    where = " WHERE q <> id" if pinned else ""
    return f"r{k} AS MATERIALIZED (SELECT q, id, sum(r) AS r FROM (SELECT * FROM ({half}){where} UNION ALL {diagonal}) GROUP BY q, id)"


def star_step(k: int, c: float) -> str:
    one = f"SELECT src AS q, id, {c / 2} * p * r AS r FROM r{k - 1} JOIN p ON dst = q"
    return f"r{k} AS MATERIALIZED (SELECT q, id, sum(r) AS r FROM ({one} UNION ALL SELECT id AS q, q AS id, r FROM ({one}) UNION ALL SELECT id AS q, id, {1 - c}::DOUBLE AS r FROM nodes) GROUP BY q, id)"


def multilinear_steps(t: int, c: float) -> str:
    """x0 … xt of the rank whose edge mass is the product of its ends' masses; other pairs hop first-order."""
    out = ["known AS MATERIALIZED (SELECT DISTINCT i, j FROM m)", f"base AS MATERIALIZED ({UNIFORM})", "x0 AS MATERIALIZED (SELECT id, r FROM base)"]
    for k in range(1, t + 1):
        x = f"x{k - 1}"
        out += [
            f"on{k} AS MATERIALIZED (SELECT i, j, a.r * b.r AS s FROM known JOIN {x} a ON i = a.id JOIN {x} b ON j = b.id)",
            f"rest{k} AS MATERIALIZED (SELECT id, r - coalesce(u, 0) AS r FROM {x} LEFT JOIN (SELECT j, sum(s) AS u FROM on{k} GROUP BY j) ON id = j)",
            f"y{k} AS MATERIALIZED (SELECT id, sum(r) AS r FROM (SELECT k AS id, {c} * s * p AS r FROM on{k} JOIN m USING (i, j) UNION ALL SELECT dst, {c} * r * p FROM rest{k} JOIN p ON id = src UNION ALL SELECT id, {1 - c} * r FROM base) GROUP BY id)",
            f"x{k} AS MATERIALIZED (SELECT id, r / (SELECT sum(r) FROM y{k}) AS r FROM y{k})",
        ]
    return ", ".join(out)


def drawn(*keys: str) -> str:
    """The portable uniform number of these keys."""
    return "(('0x' || substr(md5(concat_ws(':', " + ", ".join(keys) + ")), 1, 8))::BIGINT / 4294967296.0)"


def options(name: str, rows: str, keys: str, value: str) -> str:
    """Running probabilities of each key's options, the last one open at the top."""
    return (
        f"{name}_c AS (SELECT {keys}, {value} AS option, round(sum(p) OVER (PARTITION BY {keys} ORDER BY {value} ROWS UNBOUNDED PRECEDING), 12) AS top FROM {rows}), "
        f"{name} AS MATERIALIZED (SELECT {keys}, option, coalesce(lag(top) OVER w, 0) AS lo, CASE WHEN lead(top) OVER w IS NULL THEN 2 ELSE top END AS hi FROM {name}_c WINDOW w AS (PARTITION BY {keys} ORDER BY option))"
    )


def walks(starts: str, c: float, n_paths: int, max_len: int, second: bool) -> str:
    """``ends``: where restart walks from ``starts`` (q) end, with the same draws as the sampler."""
    length = f"floor(ln(1.0 - {drawn(chr(39) + '1' + chr(39), 'q::VARCHAR', 'walk::VARCHAR', chr(39) + 'len' + chr(39))}) / ln({c}))::BIGINT"
    out = [options("first", "p", "src", "dst")]
    if second:
        out.append(options("second", "m", "i, j", "k"))
    out.append(f"w0 AS MATERIALIZED (SELECT * FROM (SELECT q, walk, {length} AS len, q AS prev, q AS cur FROM ({starts}), range(0, {n_paths}) t(walk)) WHERE len <= {max_len})")
    for t in range(1, max_len + 1):
        u = drawn("'1'", "q::VARCHAR", "walk::VARCHAR", f"'{t}'", "'f'")
        join = "second ON prev = i AND cur = j" if second and t > 1 else "first ON cur = src"
        out.append(f"w{t} AS MATERIALIZED (SELECT q, walk, len, cur AS prev, option AS cur FROM (SELECT *, {u} AS u FROM w{t - 1} WHERE len >= {t}) JOIN {join} AND u >= lo AND u < hi)")
    out.append("ends AS (" + " UNION ALL ".join(f"SELECT q, cur AS id FROM w{t} WHERE len = {t}" for t in range(max_len + 1)) + ")")
    return ", ".join(out)


def _u(*keys: str) -> str:
    return drawn("'1'", *[k if k.startswith("'") else f"{k}::VARCHAR" for k in keys])


def _stepped(name: str, t: int, where: str, columns: str, join: str, lanes: dict[str, str], keys: str = "q, walk") -> str:
    """Walkers of step t - 1 that satisfy ``where``, moved on; ``lanes`` names the draws."""
    us = ", ".join(f"{_u(*keys.split(', '), chr(39) + str(t) + chr(39), chr(39) + lane + chr(39))} AS {u}" for u, lane in lanes.items())
    return f"{name}{t} AS MATERIALIZED (SELECT {columns} FROM (SELECT *, {us} FROM {name}{t - 1} WHERE {where}) z JOIN {join})"


def factored_walks(starts: str, c: float, n_paths: int, max_len: int, alpha: float) -> str:
    """``ends`` of restart walks whose second-order hops are drawn from the current node's list or from closed triads."""
    length = f"floor(ln(1.0 - {_u('q', 'walk', chr(39) + 'len' + chr(39))}) / ln({c}))::BIGINT"
    out = [
        options("first", "p", "src", "dst"),
        f"nrm AS MATERIALIZED (SELECT a.src, a.dst, {1 - alpha} + {alpha} * sum(coalesce(x.p, 0)) AS n FROM p a JOIN p b ON b.src = a.dst LEFT JOIN p x ON x.src = a.src AND x.dst = b.dst GROUP BY 1, 2)",
        "tri0 AS (SELECT a.src AS i, a.dst AS j, b.dst AS k, x.p FROM p a JOIN p b ON b.src = a.dst JOIN p x ON x.src = a.src AND x.dst = b.dst), tri AS MATERIALIZED (SELECT i, j, k, p / sum(p) OVER (PARTITION BY i, j) AS p FROM tri0)",
        options("shared", "tri", "i, j", "k"),
        f"w0 AS MATERIALIZED (SELECT * FROM (SELECT q, walk, {length} AS len, q AS prev, q AS cur FROM ({starts}), range(0, {n_paths}) t(walk)) WHERE len <= {max_len})",
        _stepped("w", 1, "len >= 1", "q, walk, len, cur AS prev, option AS cur", "first ON cur = src AND u >= lo AND u < hi", {"u": "f"}),
    ]
    for t in range(2, max_len + 1):
        us = f"{_u('q', 'walk', chr(39) + str(t) + chr(39), chr(39) + 'm' + chr(39))} AS way, {_u('q', 'walk', chr(39) + str(t) + chr(39), chr(39) + 'f' + chr(39))} AS u"
        out.append(f"z{t} AS MATERIALIZED (SELECT w.*, n.n FROM (SELECT *, {us} FROM w{t - 1} WHERE len >= {t}) w JOIN nrm n ON n.src = prev AND n.dst = cur)")
        own = f"SELECT q, walk, len, cur AS prev, option AS cur FROM z{t} JOIN first ON cur = src AND u >= lo AND u < hi WHERE way * n < {1 - alpha}"
        far = f"SELECT q, walk, len, cur AS prev, option AS cur FROM z{t} JOIN shared ON prev = i AND cur = j AND u >= lo AND u < hi WHERE way * n >= {1 - alpha}"
        out.append(f"w{t} AS MATERIALIZED ({own} UNION ALL {far})")
    out.append("ends AS (" + " UNION ALL ".join(f"SELECT q, cur AS id FROM w{t} WHERE len = {t}" for t in range(max_len + 1)) + ")")
    return ", ".join(out)


def meeting_walks(starts: str, c: float, n_paths: int, eta: int, *, star: bool = False, second: bool = False) -> str:
    """``over(q, id, delta)``: one-sided meeting paths with the sampler's draws; needs ``p`` and ``nodes`` of the graph walked on, and ``m`` of order 2."""
    length = f"floor(ln(1.0 - {_u('q', 'walk', chr(39) + 'len' + chr(39))}) / ln({c}))::BIGINT"
    onward = f"(SELECT count(*) FROM range(1, len + 1) t(k) WHERE {_u('q', 'walk', 'k', chr(39) + 'coin' + chr(39))} < 0.5)" if star else "len"
    count = "(SELECT count(*) FROM nodes)"
    out = [
        options("first", "p", "src", "dst"),
        f"born AS MATERIALIZED (SELECT * FROM (SELECT q, walk, {length} AS len FROM ({starts}), range(0, {n_paths}) t(walk)) WHERE len <= {eta})",
        f"w0 AS MATERIALIZED (SELECT q, walk, a, len - a AS b, q AS prev, q AS cur FROM (SELECT *, {onward}::BIGINT AS a FROM born))",
    ]
    if second:
        out.append(options("second", "m", "i, j", "k"))
    for t in range(1, eta + 1):
        join = "second ON prev = i AND cur = j AND u >= lo AND u < hi" if second and t > 1 else "first ON cur = src AND u >= lo AND u < hi"
        out.append(_stepped("w", t, f"a >= {t}", "q, walk, a, b, cur AS prev, option AS cur", join, {"u": "f"}))
    out.append("turned AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT q, walk, b, cur FROM w{t} WHERE a = {t}" for t in range(eta + 1)) + ")")
    if not second:
        out += [
            node_steps(eta, 1.0, UNIFORM, 0.0),
            "prior AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT {k}::BIGINT AS t, id, r AS x FROM r{k}" for k in range(eta + 1)) + ")",
            "backp AS MATERIALIZED (SELECT k, t, j, q0 / sum(q0) OVER (PARTITION BY k, t) AS p FROM (SELECT p.dst AS k, t + 1 AS t, p.src AS j, p.p * x AS q0 FROM p JOIN prior ON p.src = id))",
            options("back", "backp", "k, t", "j"),
            f"b0 AS MATERIALIZED (SELECT q, walk, cur, b AS t, CASE WHEN b = 0 THEN 1.0 ELSE x * {count} END AS delta FROM turned JOIN prior ON id = cur AND prior.t = b)",
        ]
        for s in range(eta):
            draw = _u("q", "walk", f"'{s}'", "'b'")
            out.append(f"b{s + 1} AS MATERIALIZED (SELECT q, walk, option AS cur, z.t - 1 AS t, delta FROM (SELECT *, {draw} AS u FROM b{s} WHERE t > 0) z JOIN back ON z.cur = back.k AND z.t = back.t AND u >= lo AND u < hi)")
        out.append("over_ AS (" + " UNION ALL ".join(f"SELECT q, cur AS id, delta FROM b{s} WHERE t = 0" for s in range(eta + 1)) + ")")
        return ", ".join(out)
    out += [
        edge_steps(eta - 1, 1.0, UNIFORM, 0.0),
        "y AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT {k + 1}::BIGINT AS t, src, dst, s AS y FROM s{k}" for k in range(eta)) + ")",
        "x_ AS MATERIALIZED (SELECT dst AS id, t, sum(y) AS x FROM y GROUP BY ALL)",
        "inward AS MATERIALIZED (SELECT y.dst, y.t, y.src, y / x AS p FROM y JOIN x_ ON id = y.dst AND x_.t = y.t)",
        options("enter", "inward", "dst, t", "src"),
        "backp AS MATERIALIZED (SELECT j, k, t, i, q0 / sum(q0) OVER (PARTITION BY j, k, t) AS p FROM (SELECT m.j, m.k, t + 1 AS t, m.i, m.p * y AS q0 FROM m JOIN y ON m.i = src AND m.j = dst))",
        options("back", "backp", "j, k, t", "i"),
        f"b0 AS MATERIALIZED (SELECT q, walk, cur, z.t, delta, option AS tail FROM (SELECT q, walk, cur, b AS t, x * {count} AS delta, {_u('q', 'walk', chr(39) + '0' + chr(39), chr(39) + 'e' + chr(39))} AS u FROM turned JOIN x_ ON id = cur AND x_.t = b WHERE b > 0) z JOIN enter ON enter.dst = z.cur AND enter.t = z.t AND u >= lo AND u < hi)",
    ]
    for s in range(1, eta + 1):
        draw = _u("q", "walk", f"'{s}'", "'b'")
        out.append(f"b{s} AS MATERIALIZED (SELECT q, walk, tail AS cur, z.t - 1 AS t, delta, option AS tail FROM (SELECT *, {draw} AS u FROM b{s - 1} WHERE t > 1) z JOIN back ON back.j = z.tail AND back.k = z.cur AND back.t = z.t AND u >= lo AND u < hi)")
    out.append("over_ AS (SELECT q, cur AS id, 1.0 AS delta FROM turned WHERE b = 0 UNION ALL " + " UNION ALL ".join(f"SELECT q, tail AS id, delta FROM b{s} WHERE t = 1" for s in range(eta + 1)) + ")")
    return ", ".join(out)


def pair_walks(starts: str, n_paths: int, eta: int) -> str:
    """``t0`` … : pairs of walks from each query and each other node, with the two-sided sampler's draws."""
    out = [options("first", "p", "src", "dst"), f"t0 AS MATERIALIZED (SELECT q, id, walk, q AS a, id AS b FROM ({starts}) s JOIN nodes ON id <> q, range(0, {n_paths}) w(walk))"]
    for k in range(1, eta + 1):
        us = ", ".join(f"{_u('q', 'id', 'walk', chr(39) + str(k) + chr(39), chr(39) + lane + chr(39))} AS {u}" for u, lane in (("ua", "q"), ("ub", "i")))
        out.append(f"t{k} AS MATERIALIZED (SELECT q, id, walk, fa.option AS a, fb.option AS b FROM (SELECT *, {us} FROM t{k - 1} WHERE a <> b) z JOIN first fa ON z.a = fa.src AND ua >= fa.lo AND ua < fa.hi JOIN first fb ON z.b = fb.src AND ub >= fb.lo AND ub < fb.hi)")
    return ", ".join(out)


def sampled_nodes(most: int) -> str:
    """The stated queries of an experiment: nodes drawn by a hash."""
    return f"SELECT id FROM nodes ORDER BY {_u('id')}, id LIMIT {most}"


def area(scored: str) -> str:
    """``q, auc`` of ``q, r, positive``, by mid-ranks."""
    return (
        f"SELECT q, (sum(mid) FILTER (WHERE positive) - pos * (pos + 1) / 2) / (pos * (n - pos)) AS auc FROM (SELECT q, positive, rank() OVER (PARTITION BY q ORDER BY r) + (count(*) OVER (PARTITION BY q, r) - 1) / 2.0 AS mid, "
        f"count(*) OVER (PARTITION BY q) AS n, count(*) FILTER (WHERE positive) OVER (PARTITION BY q) AS pos FROM ({scored})) WHERE pos > 0 AND pos < n GROUP BY q, pos, n"
    )


def sweep_sets(most: int) -> str:
    """``sets(q, id)``: the least conductance prefix of ``rr(q, id, r)`` over undirected ``e``, prefixes up to ``most`` nodes."""
    return (
        "deg AS MATERIALIZED (SELECT src AS id, sum(w) AS d FROM e GROUP BY 1), "
        f"ord AS MATERIALIZED (SELECT * FROM (SELECT q, rr.id, d, row_number() OVER (PARTITION BY q ORDER BY round(r / d, 9) DESC, rr.id) AS n FROM rr JOIN deg USING (id) WHERE r > 0) WHERE n <= {most}), "
        "ent AS (SELECT a.q, greatest(a.n, b.n) AS n, sum(w) AS enter FROM e JOIN ord a ON a.id = src JOIN ord b ON b.id = dst AND b.q = a.q WHERE src < dst GROUP BY 1, 2), "
        "run AS (SELECT q, n, sum(d) OVER w AS vol, sum(coalesce(enter, 0)) OVER w AS inside FROM ord LEFT JOIN ent USING (q, n) WINDOW w AS (PARTITION BY q ORDER BY n)), "
        "cond AS (SELECT q, n, round((vol - 2 * inside) / least(vol, (SELECT sum(d) FROM deg) - vol), 9) AS c FROM run WHERE vol < (SELECT sum(d) FROM deg)), "
        "cut AS (SELECT q, min({'c': c, 'n': n}).n AS n FROM cond GROUP BY q), sets AS MATERIALIZED (SELECT ord.q, ord.id, ord.n FROM ord JOIN cut ON cut.q = ord.q AND ord.n <= cut.n)"
    )


def biased_sets(most: int, floor: float = 1e-6) -> str:
    """``sets(q, id)``: the densest prefix by mass, a node costing the inverse of its mass, as far as its own edges join it to the query."""
    return (
        f"ord AS MATERIALIZED (SELECT * FROM (SELECT q, id, r, row_number() OVER (PARTITION BY q ORDER BY round(r, 9) DESC, id) AS n FROM rr) WHERE n <= {most}), "
        "ent AS (SELECT a.q, greatest(a.n, b.n) AS n, sum(w) AS enter FROM e JOIN ord a ON a.id = src JOIN ord b ON b.id = dst AND b.q = a.q WHERE src < dst GROUP BY 1, 2), "
        f"run AS (SELECT q, n, round(sum(coalesce(enter, 0)) OVER w / sum(1 / greatest(r, {floor})) OVER w, 9) AS d FROM ord LEFT JOIN ent USING (q, n) WINDOW w AS (PARTITION BY q ORDER BY n)), "
        "cut AS (SELECT q, min({'d': -d, 'n': n}).n AS n FROM run GROUP BY q), pre AS MATERIALIZED (SELECT ord.q, ord.id FROM ord JOIN cut ON cut.q = ord.q AND ord.n <= cut.n), "
        "inner_ AS MATERIALIZED (SELECT a.q, src, dst FROM e JOIN pre a ON a.id = src JOIN pre b ON b.id = dst AND b.q = a.q), "
        "sets(q, id) AS (SELECT q, id FROM pre WHERE id = q UNION SELECT sets.q, dst FROM sets JOIN inner_ ON inner_.q = sets.q AND inner_.src = sets.id)"
    )


def f_scores() -> str:
    """``fs(q, comm, f)`` of ``sets`` against ``member(id, comm)``."""
    return (
        "fa AS (SELECT q, count(*) AS a FROM sets GROUP BY q), fb AS (SELECT comm, count(*) AS b FROM member GROUP BY comm), fx AS (SELECT q, comm, count(*) AS x FROM sets JOIN member USING (id) GROUP BY 1, 2), "
        "fs AS MATERIALIZED (SELECT q, max({'f': f, 'c': comm}).c AS comm, max({'f': f, 'c': comm}).f AS f FROM (SELECT fa.q, fb.comm, 2.0 * coalesce(x, 0) / (a + b) AS f FROM fa JOIN member ON member.id = fa.q JOIN fb USING (comm) LEFT JOIN fx ON fx.q = fa.q AND fx.comm = fb.comm) GROUP BY q)"
    )
