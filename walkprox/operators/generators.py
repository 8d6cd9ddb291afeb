"""Synthetic graphs, drawn by counter so that any task can be repeated."""

from __future__ import annotations

from itertools import accumulate

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from walkprox.functions.rng import digest, u01
from walkprox.operators.graph import Graph


def rmat(spark: SparkSession, scale: int, m: int, *, odds: tuple[float, float, float] = (0.45, 0.15, 0.15), seed: int = 1, mode: str = "portable", draws: DataFrame | None = None) -> Graph:
    """Recursive quadrants: 2^scale nodes, m edge draws, repeated draws summed. ``draws(e)`` are counters to draw by, in place of the first ``m``."""
    a, b, c = odds
    e = spark.range(m).withColumnRenamed("id", "e") if draws is None else draws
    src, dst = F.lit(0).cast("long"), F.lit(0).cast("long")
    drawn = e.select("e", *[u01(seed, F.col("e"), F.lit(level), mode=mode).alias(f"u{level}") for level in range(scale)])
    for level in range(scale):
        u = F.col(f"u{level}")
        src = src * 2 + F.when(u >= a + b, 1).otherwise(0)
        dst = dst * 2 + F.when((u >= a) & (u < a + b) | (u >= a + b + c), 1).otherwise(0)
    nodes = spark.range(1 << scale)
    return Graph.from_edges(drawn.select(src.alias("src"), dst.alias("dst")), nodes=nodes)


def planted(spark: SparkSession, n: int, m: int, mu: float, *, size: int = 32, seed: int = 1, mode: str = "portable", draws: DataFrame | None = None) -> tuple[Graph, DataFrame]:
    """Communities of ``size`` nodes; an edge leaves its own with chance ``mu``. Also ``member(id, comm)``. ``draws(e)`` are counters to draw by, in place of the first ``m``."""
    e = spark.range(m).withColumnRenamed("id", "e") if draws is None else draws
    u = lambda lane: u01(seed, F.col("e"), F.lit(lane), mode=mode)
    src = F.floor(u("s") * n).cast("long")
    home = F.floor(src / size) * size
    room = F.least(F.lit(n), home + size) - home
    dst = F.when(u("out") < mu, F.floor(u("d") * n)).otherwise(home + F.floor(u("d") * room)).cast("long")
    g = Graph.from_edges(e.select(src.alias("src"), dst.alias("dst")), directed=False, self_loops="drop")
    return g, g.nodes.select("id", F.floor(F.col("id") / size).cast("long").alias("comm"))


def planted_uneven(spark: SparkSession, n: int, m: int, mu: float, *, least: int = 16, most: int = 256, size_power: float = 2.0, degree_power: float = 2.5, seed: int = 1) -> tuple[Graph, DataFrame]:
    """The same with community sizes and degrees by power laws, as real networks have: few large communities and few nodes of many links.

    Sizes fall between ``least`` and ``most`` with density s^-size_power; inside a community the nodes' shares of its links
    fall so that degrees have a tail of exponent ``degree_power``. Also ``member(id, comm)``.
    """
    sizes, at = [], 0
    low, high = least ** (1 - size_power), most ** (1 - size_power)
    while at < n:
        u = digest(seed, "size", len(sizes))
        sizes.append(min(n - at, int((low - u * (low - high)) ** (1 / (1 - size_power)))))
        at += sizes[-1]
    comms = spark.createDataFrame([(k, int(x), s) for k, (x, s) in enumerate(zip(accumulate([0, *sizes]), sizes))], "comm long, lo long, size long")
    member = comms.select("comm", "lo", "size", F.explode(F.sequence("lo", F.col("lo") + F.col("size") - 1)).alias("id"))
    e = spark.range(m).withColumnRenamed("id", "e")
    u = lambda lane: u01(seed, F.col("e"), F.lit(lane), mode="fast")
    # a node's rank in its community is the size times a power of a uniform number: the first ranks are drawn most often
    tilt = (degree_power - 1) / (degree_power - 2)
    spot = lambda lane: F.col("lo") + F.least(F.col("size") - 1, F.floor(F.col("size") * F.pow(u(lane), F.lit(tilt))).cast("long"))
    home = e.withColumn("id", F.floor(u("s") * n).cast("long")).join(member, "id").select("e", "lo", "size", spot("sp").alias("src"), spot("dp").alias("near"))
    far = e.withColumn("id", F.floor(u("d") * n).cast("long")).join(member, "id").select("e", spot("fp").alias("far"))
    ends = home.join(far, "e").select("src", F.when(u("out") < mu, F.col("far")).otherwise(F.col("near")).alias("dst"))
    g = Graph.from_edges(ends, directed=False, self_loops="drop", parallel_edges="max")
    return g, g.nodes.join(member.select("id", "comm"), "id")
