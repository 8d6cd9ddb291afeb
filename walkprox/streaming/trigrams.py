"""Trigram counts kept up by a stream of visits.

State per sequence is its last two nodes; each micro-batch's visits, sorted by event
time, yield trigrams. Visits older than the watermark are dropped by Spark. Counts of
batches are appended to a table, which is additive, so a reader sums it.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from walkprox.plans.iterate import shared_dir


def _advance(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    last = list(state.get) if state.exists else [None, None]
    visits = pd.concat(list(batches)).sort_values(["ts", "tie"])
    i, j, out = last[0], last[1], []
    for node in visits["node"]:
        if i is not None:
            out.append((i, j, node))
        i, j = j, node
    state.update((i, j))
    yield pd.DataFrame(out, columns=["i", "j", "k"])


def stream_trigrams(visits: DataFrame, delay: str = "1 hour") -> DataFrame:
    """``i, j, k`` rows from a stream of ``seq_id, ts, tie, node``."""
    marked = visits.select(F.col("seq_id").cast("string").alias("seq_id"), F.col("ts").cast("timestamp").alias("ts"), F.col("tie").cast("long").alias("tie"), "node").withWatermark("ts", delay)
    return marked.groupBy("seq_id").applyInPandasWithState(_advance, "i string, j string, k string", "i string, j string", "append", GroupStateTimeout.NoTimeout)


def replay(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream until it is used up; counts of all batches."""
    place = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    events = spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").parquet(f"{sf_dir}/events.parque[t]")
    state = F.concat("event_type", F.lit("/"), F.least(F.lit(3), F.floor(F.col("value") / 20)).cast("string"))
    rows = stream_trigrams(events.select(F.col("user_id").alias("seq_id"), "ts", F.col("event_id").alias("tie"), state.alias("node")))

    def put(batch: DataFrame, n: int) -> None:
        batch.groupBy("i", "j", "k").agg(F.count("*").alias("cnt")).write.mode("overwrite").parquet(f"{place}/counts/batch={n}")

    q = rows.writeStream.foreachBatch(put).option("checkpointLocation", f"{place}/checkpoint").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(f"{place}/counts").groupBy("i", "j", "k").agg(F.sum("cnt").alias("cnt"))
