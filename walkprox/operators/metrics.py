"""Accuracy measures."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from walkprox.operators.applications import ranked


def ndcg(scores: DataFrame, gains: DataFrame, k: int) -> DataFrame:
    """``query_id, ndcg``: discounted gain of the first k over that of the best order. ``gains(id, g)``, or with a ``query_id``."""
    keys = ["query_id", "id"] if "query_id" in gains.columns else ["id"]
    term = lambda r: (F.pow(F.lit(2.0), F.col("g")) - 1) / (F.log(1.0 + F.col(r)) / F.log(F.lit(2.0)))
    got = ranked(scores).where(F.col("rank") <= k).join(gains, keys).groupBy("query_id").agg(F.sum(term("rank")).alias("dcg"))
    if len(keys) == 1:
        best = gains.orderBy(F.desc("g")).limit(k).select(F.col("g"), F.row_number().over(Window.orderBy(F.desc("g"))).alias("n")).agg(F.sum(term("n")).alias("ideal"))
        queries = scores.select("query_id").distinct().withColumn("ideal", best.scalar())
    else:
        best = gains.withColumn("n", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("g")))).where(F.col("n") <= k)
        queries = best.groupBy("query_id").agg(F.sum(term("n")).alias("ideal"))
    return queries.join(got, "query_id", "left").select("query_id", F.when(F.col("ideal") > 0, F.coalesce("dcg", F.lit(0.0)) / F.col("ideal")).alias("ndcg"))


def auc(candidates: DataFrame) -> DataFrame:
    """``query_id, auc``: chance that a positive outranks a negative, ties half. ``candidates(query_id, id, r, positive)``."""
    c = candidates.withColumn("r", F.round("r", 9))
    # ranks from counts of equal values: exact, and each value is one row
    level = c.groupBy("query_id", "r").agg(F.count("*").alias("n"), F.sum(F.col("positive").cast("long")).alias("p"))
    below = F.coalesce(F.sum("n").over(Window.partitionBy("query_id").orderBy("r").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    mid = level.withColumn("mid", below + (F.col("n") + 1) / 2)
    total = mid.groupBy("query_id").agg(F.sum(F.col("mid") * F.col("p")).alias("s"), F.sum("p").alias("p"), F.sum("n").alias("n"))
    return total.where((F.col("p") > 0) & (F.col("p") < F.col("n"))).select("query_id", ((F.col("s") - F.col("p") * (F.col("p") + 1) / 2) / (F.col("p") * (F.col("n") - F.col("p")))).alias("auc"))


def precision_at_k(predicted: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """``query_id, precision``: hits among the first k, over k."""
    hit = predicted.where(F.col("rank") <= k).join(truth.select("query_id", "id", F.lit(1).alias("hit")).distinct(), ["query_id", "id"], "left")
    return hit.groupBy("query_id").agg((F.sum(F.coalesce("hit", F.lit(0))) / F.lit(float(k))).alias("precision"))


def f_score(found: DataFrame, member: DataFrame) -> DataFrame:
    """``query_id, comm, f``: best match of each found set among its query's true communities. ``member(id, comm)``."""
    size = found.groupBy("query_id").agg(F.count("*").alias("a"))
    true_size = member.groupBy("comm").agg(F.count("*").alias("b"))
    common = found.join(member, "id").groupBy("query_id", "comm").agg(F.count("*").alias("x"))
    own = member.select(F.col("id").alias("query_id"), "comm")
    both = size.join(own, "query_id").join(true_size, "comm").join(common, ["query_id", "comm"], "left")
    f = both.withColumn("f", 2.0 * F.coalesce("x", F.lit(0)) / (F.col("a") + F.col("b")))
    return f.groupBy("query_id").agg(F.max(F.struct("f", "comm")).alias("m")).select("query_id", F.col("m")["comm"].alias("comm"), F.col("m")["f"].alias("f"))


def consistency(fscores: DataFrame) -> DataFrame:
    """``comm, consistency, spread``: one less the deviation of scores over a community's queries, for two queries or more."""
    spread = fscores.groupBy("comm").agg(F.stddev_pop("f").alias("spread"), F.count("*").alias("n")).where("n >= 2")
    return spread.select("comm", (1 - F.col("spread")).alias("consistency"), "spread")


def accuracy(predicted: DataFrame, truth: DataFrame) -> DataFrame:
    both = predicted.select("id", F.col("y").alias("guess")).join(truth.select("id", "y"), "id")
    return both.agg(F.avg(F.when(F.col("guess") == F.col("y"), 1.0).otherwise(0.0)).alias("accuracy"), F.count("*").alias("n"))


def _both(exact: DataFrame, approx: DataFrame) -> DataFrame:
    joined = exact.select("query_id", "id", F.col("r").alias("e")).join(approx.select("query_id", "id", F.col("r").alias("a")), ["query_id", "id"], "full")
    return joined.select("query_id", "id", F.coalesce("e", F.lit(0.0)).alias("e"), F.coalesce("a", F.lit(0.0)).alias("a"))


def rel_l1(exact: DataFrame, approx: DataFrame) -> DataFrame:
    return _both(exact, approx).groupBy("query_id").agg((F.sum(F.abs(F.col("e") - F.col("a"))) / F.sum(F.abs("e"))).alias("rel_l1"))


def max_gap(exact: DataFrame, approx: DataFrame) -> DataFrame:
    return _both(exact, approx).groupBy("query_id").agg(F.max(F.abs(F.col("e") - F.col("a"))).alias("max_gap"))


def tail_bound(c: float, eta: int | Column) -> float | Column:
    """Largest error of a series cut after ``eta`` hops."""
    return c ** (eta + 1)


def coverage(exact: DataFrame, approx: DataFrame, eps: float) -> DataFrame:
    """Share of nodes whose error is ``eps`` or more."""
    return _both(exact, approx).agg(F.avg(F.when(F.abs(F.col("e") - F.col("a")) >= eps, 1.0).otherwise(0.0)).alias("share"))


def overlap_at_k(a: DataFrame, b: DataFrame, k: int) -> DataFrame:
    x, y = (ranked(d).where(F.col("rank") <= k).select("query_id", "id") for d in (a, b))
    return x.join(y, ["query_id", "id"]).groupBy("query_id").agg((F.count("*") / F.lit(float(k))).alias("overlap"))


def rank_correlation(a: DataFrame, b: DataFrame) -> DataFrame:
    """Correlation of the two orders' ranks (Spearman, ties broken by id)."""
    x, y = ranked(a).select("query_id", "id", F.col("rank").alias("x")), ranked(b).select("query_id", "id", F.col("rank").alias("y"))
    return x.join(y, ["query_id", "id"]).groupBy("query_id").agg(F.corr(F.col("x").cast("double"), F.col("y").cast("double")).alias("rho"))


def kendall_tau(a: DataFrame, b: DataFrame) -> DataFrame:
    """Concordant less discordant pairs over all, for short lists: pairs are formed within a query."""
    x, y = ranked(a).select("query_id", "id", F.col("rank").alias("x")), ranked(b).select("query_id", "id", F.col("rank").alias("y"))
    r = x.join(y, ["query_id", "id"])
    s = r.select("query_id", F.col("x").alias("x2"), F.col("y").alias("y2"))
    pairs = r.join(s, "query_id").where("x < x2")
    return pairs.groupBy("query_id").agg(F.avg(F.signum((F.col("x") - F.col("x2")) * (F.col("y") - F.col("y2")).cast("double"))).alias("tau"))


def auc_of_list():
    """A pandas aggregate: area of one list of scores and marks that a task can hold; ``auc`` needs no such limit."""

    @F.pandas_udf("double")
    def area(r: pd.Series, positive: pd.Series) -> float:
        rank, hit = r.rank(method="average").to_numpy(), positive.to_numpy(dtype=bool)
        n, p = len(r), int(hit.sum())
        return float((rank[hit].sum() - p * (p + 1) / 2) / (p * (n - p))) if 0 < p < n else float(np.nan)

    return area
