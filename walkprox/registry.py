"""Where queries and their DuckDB counterparts are registered, and the graphs and models that they share."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from walkprox.operators import transition as T
from walkprox.operators.graph import Graph, round_values
from walkprox.plans.iterate import Stop
from walkprox.sources import tables as B

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}
STEPS, ALPHA, C, CS = 6, 0.2, 0.85, 0.6
STOP = Stop(exact_steps=STEPS, cut_every=3)


def query(name: str, sql: str | None = None):
    def put(f: Callable[[SparkSession, str], DataFrame]):
        QUERIES[name] = lambda spark, sf_dir: round_values(f(spark, sf_dir))
        if sql:
            ORACLE_SQL[name] = sql
        return f

    return put


def simple(name: str, f: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    query(name, sql)(f)


def nation(spark: SparkSession, sf_dir: str) -> Graph:
    return B.nation_trade(spark, sf_dir).stored()


def events(spark: SparkSession, sf_dir: str) -> Graph:
    return B.succession(B.event_visits(spark, sf_dir)).stored()


def event_flow(spark: SparkSession, sf_dir: str, g: Graph) -> T.StoredTransition:
    return T.flow_transition(T.trigrams(B.event_visits(spark, sf_dir), ["seq_id"], ["ord"], "node"), g, unseen="zero").stored()


def seeds(spark: SparkSession, *ids) -> DataFrame:
    return spark.createDataFrame([(i,) for i in ids], "id " + ("string" if isinstance(ids[0], str) else "long"))


def mixed(f):
    def go(spark, d):
        g = nation(spark, d)
        return f(spark, g, T.mix_transition(g, ALPHA).stored())

    return go
