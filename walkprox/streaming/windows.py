"""Counts of visits and of hops by time window, and a ranking kept up as edges arrive.

The window functions take a batch or a stream alike. On a stream a watermark bounds the
state, and rows later than it are dropped.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from walkprox.operators.graph import Graph
from walkprox.operators.measures import rank, uniform
from walkprox.plans.iterate import Stop, kept, shared_dir


def window_counts(visits: DataFrame, keys: list[str], width: str, slide: str | None = None, *, ts: str = "ts", delay: str = "1 hour") -> DataFrame:
    """``start, stop, keys, n`` over tumbling windows, or sliding ones."""
    marked = visits.withWatermark(ts, delay) if visits.isStreaming else visits
    return _counted(marked, F.window(ts, width, slide) if slide else F.window(ts, width), keys)


def session_counts(visits: DataFrame, keys: list[str], gap: str, *, ts: str = "ts", delay: str = "1 hour") -> DataFrame:
    """The same over sessions that end after ``gap`` without a visit."""
    marked = visits.withWatermark(ts, delay) if visits.isStreaming else visits
    return _counted(marked, F.session_window(ts, gap), keys)


def _counted(visits: DataFrame, w: Column, keys: list[str]) -> DataFrame:
    counted = visits.groupBy(w.alias("_w"), *keys).agg(F.count("*").alias("n"))
    return counted.select(F.col("_w")["start"].alias("start"), F.col("_w")["end"].alias("stop"), *keys, "n")


class RankKeeper:
    """PageRank of all edges seen so far, begun anew from the last ranking with each micro-batch.

    Batches are stored under their number, so a batch that is repeated after a failure replaces itself.
    """

    def __init__(self, spark: SparkSession, *, c: float = 0.85, stop: Stop = Stop(tol=1e-6)):
        self.spark, self.c, self.stop = spark, c, stop
        self.place = f"{shared_dir(spark)}/ranks-{uuid.uuid4().hex}"
        self.last: DataFrame | None = None
        self.steps: list[int] = []

    def put(self, batch: DataFrame, n: int) -> None:
        batch.groupBy("src", "dst").agg(F.sum("w").alias("w")).write.mode("overwrite").parquet(f"{self.place}/edges/batch={n}")
        g = Graph.from_edges(self.spark.read.parquet(f"{self.place}/edges"), w="w").stored()
        if not g.edges.limit(1).count():
            return
        jump = kept(uniform(g))
        start = None
        if self.last is not None:  # new nodes begin with the even mass
            old = self.last.select("query_id", "id", F.col("r").alias("_old"))
            start = jump.join(old, ["query_id", "id"], "left").select("query_id", "id", F.coalesce("_old", "r").alias("r"))
        run = rank(g, jump, c=self.c, stop=self.stop, start=start)
        self.steps.append(run.steps)
        self.last = run.state

    def follow(self, edges: DataFrame) -> DataFrame:
        """Take a stream of ``src, dst, w`` until it is used up."""
        q = edges.writeStream.foreachBatch(self.put).option("checkpointLocation", f"{self.place}/checkpoint").trigger(availableNow=True).start()
        q.awaitTermination()
        return self.last
