"""Table functions over small graphs: the steps of a drawn walk, and SQL names for the random draws."""

from __future__ import annotations

import bisect
import math
from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from walkprox.functions.rng import digest
from walkprox.operators.graph import Graph, transition1

#: Most edges of a graph that a table function may hold in each worker.
SMALL = 200_000


def walk_path_function(g: Graph, *, c: float = 0.85, seed: int = 1):
    """``walk_path(query, walk)``: rows ``step, node`` of one restart walk, the same draws as the sampler's.

    The graph goes to every worker, so it is refused above ``SMALL`` edges; larger graphs use ``restart_walk_sampled``.
    """
    edges = transition1(g).select("src", "dst", "p").limit(SMALL + 1).collect()
    if len(edges) > SMALL:
        raise ValueError(f"more than {SMALL} edges; use restart_walk_sampled")
    near: dict[int, tuple[list[float], list[int]]] = {}
    for e in sorted(edges, key=lambda e: (e.src, e.dst)):
        tops, heads = near.setdefault(e.src, ([], []))
        tops.append((tops[-1] if tops else 0.0) + e.p)
        heads.append(e.dst)

    @udtf(returnType="step long, node long")
    class WalkPath:
        def eval(self, query: int, walk: int) -> Iterator[tuple[int, int]]:
            length, at = math.floor(math.log(1.0 - digest(seed, query, walk, "len")) / math.log(c)), query
            yield 0, at
            for t in range(1, length + 1):
                if at not in near:
                    return
                tops, heads = near[at]
                at = heads[min(bisect.bisect_right([round(x, 12) for x in tops], digest(seed, query, walk, t, "f")), len(heads) - 1)]
                yield t, at

    return WalkPath


def register_sql(spark: SparkSession) -> None:
    """SQL functions without Python: ``walk_u01(key)`` and ``walk_length(u, c)``."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION walk_u01(k STRING) RETURNS DOUBLE RETURN CAST(conv(substr(md5(k), 1, 8), 16, 10) AS BIGINT) / 4294967296.0D")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION walk_length(u DOUBLE, c DOUBLE) RETURNS BIGINT RETURN CAST(floor(ln(1.0D - u) / ln(c)) AS BIGINT)")


def meeting_path_function(g: Graph, *, c: float = 0.6, eta: int = 20, seed: int = 1):
    """``meeting_path(query, node, walk)``: rows ``step, a, b`` of a pair of walks on reversed edges, until they meet, one is stuck or ``eta`` hops are made."""
    edges = transition1(g.reverse()).select("src", "dst", "p").limit(SMALL + 1).collect()
    if len(edges) > SMALL:
        raise ValueError(f"more than {SMALL} edges; use simrank_two_sided")
    near: dict[int, tuple[list[float], list[int]]] = {}
    for e in sorted(edges, key=lambda e: (e.src, e.dst)):
        tops, heads = near.setdefault(e.src, ([], []))
        tops.append((tops[-1] if tops else 0.0) + e.p)
        heads.append(e.dst)

    @udtf(returnType="step long, a long, b long")
    class MeetingPath:
        def eval(self, query: int, node: int, walk: int) -> Iterator[tuple[int, int, int]]:
            at = [query, node]
            yield 0, at[0], at[1]
            for t in range(1, eta + 1):
                if at[0] == at[1] or at[0] not in near or at[1] not in near:
                    return
                for side, lane in enumerate("qi"):
                    tops, heads = near[at[side]]
                    at[side] = heads[min(bisect.bisect_right([round(x, 12) for x in tops], digest(seed, query, node, walk, t, lane)), len(heads) - 1)]
                yield t, at[0], at[1]

    return MeetingPath
