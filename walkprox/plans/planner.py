"""Choice of strategy for a measure: which storage, which order, exact or sampled."""

from __future__ import annotations

import math
import re
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from walkprox.operators.graph import Graph, graph_stats
from walkprox.operators.transition import FactoredMix, StoredTransition, mix_transition


@dataclass(frozen=True)
class Budget:
    """Most rows of a stored transition table, and most edge pairs of an all-pairs state."""

    stored_rows: int = 50_000_000
    pair_rows: int = 100_000_000


def choose_mix(g: Graph, alpha: float, budget: Budget = Budget()) -> StoredTransition | FactoredMix:
    """No table at alpha 0; a stored one while its rows are few; else the factored form, whose cost is edges and closed triads."""
    if alpha == 0:
        return FactoredMix(g, 0.0)
    sigma = graph_stats(g).first()["sigma"] or 0
    return mix_transition(g, alpha).stored() if sigma <= budget.stored_rows else FactoredMix(g, alpha)


def check_all_pairs(g: Graph, budget: Budget = Budget()) -> None:
    """All pairs of order 2 hold a row for each pair of edges; beyond the budget a single-source series is to be used."""
    m = g.edges.count()
    if m * m > budget.pair_rows:
        raise ValueError(f"{m} edges make {m * m} pairs; use simrank_from or meeting_sampled for chosen queries")


def eta_for(c: float, tol: float) -> int:
    """Fewest hops after which the series' tail is within ``tol``."""
    return max(0, math.ceil(math.log(tol) / math.log(c)) - 1)


def heavy_heads(g: Graph, share: float = 0.001):
    """Middle nodes that alone make more than this share of all transitions: where joins are skewed."""
    out = g.edges.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("o"))
    into = g.edges.groupBy(F.col("dst").alias("id")).agg(F.count("*").alias("i"))
    both = out.join(into, "id").select("id", (F.col("o") * F.col("i")).alias("wedges"))
    total = both.agg(F.sum("wedges").alias("t"))
    return both.withColumn("t", total.scalar()).where(F.col("wedges") > share * F.col("t")).select("id", "wedges")


def explained(df: DataFrame) -> DataFrame:
    """``line, node``: the executed physical plan of a result as rows, to be kept beside its figures."""
    text = df._jdf.queryExecution().executedPlan().toString()
    lines = [x.rstrip() for x in text.split("\n") if x.strip()]
    return df.sparkSession.createDataFrame([(i, re.sub(r"#\d+L?|\[plan_id=\d+\]|state-[0-9a-f]+|file:\S+", "", x)) for i, x in enumerate(lines)], "line long, node string")
