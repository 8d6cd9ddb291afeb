"""A reader that Spark SQL can name: ``spark.read.format("quadrant_edges")`` draws a random graph. Edge lists in files are read by ``edge_list``."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from walkprox.functions.walk_kernel import digest


class _Range(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class _QuadrantReader(DataSourceReader):
    def __init__(self, scale: int, m: int, odds: tuple[float, float, float], seed: int, slices: int):
        self.scale, self.m, self.odds, self.seed, self.slices = scale, m, odds, seed, slices

    def partitions(self) -> list[InputPartition]:
        step = max(1, -(-self.m // self.slices))
        return [_Range(a, min(self.m, a + step)) for a in range(0, self.m, step)] or [_Range(0, 0)]

    def read(self, partition: _Range) -> Iterator:
        import numpy as np
        import pyarrow as pa

        a, b, c = self.odds
        for first in range(partition.first, partition.last, 65536):
            size = min(65536, partition.last - first)
            # a block is drawn from its own place, so that a task that runs again draws the same
            u = np.random.default_rng([self.seed, first]).random((self.scale, size))
            bit = 1 << np.arange(self.scale - 1, -1, -1, dtype="int64")
            src = (bit[:, None] * (u >= a + b)).sum(0)
            dst = (bit[:, None] * (((u >= a) & (u < a + b)) | (u >= a + b + c))).sum(0)
            yield pa.RecordBatch.from_arrays([pa.array(src, pa.int64()), pa.array(dst, pa.int64()), pa.array(np.ones(size))], names=["src", "dst", "w"])


class QuadrantEdges(DataSource):
    """Options ``scale`` (2^scale nodes), ``edges``, ``seed``, ``slices``, ``odds`` as three numbers."""

    @classmethod
    def name(cls) -> str:
        return "quadrant_edges"

    def schema(self) -> str:
        return "src long, dst long, w double"

    def reader(self, schema) -> DataSourceReader:
        get = self.options.get
        odds = tuple(float(x) for x in get("odds", "0.45,0.15,0.15").split(","))
        return _QuadrantReader(int(get("scale", 10)), int(get("edges", 10000)), odds, int(get("seed", 1)), int(get("slices", 8)))


def quadrant_rows(keys: DataFrame, key: str, *, scale: int, odds: tuple[float, float, float] = (0.45, 0.15, 0.15), seed: int = 1) -> DataFrame:
    """``src, dst, w``: one edge for each row of a table, drawn by its key with numpy in the tasks; null keys draw none."""

    def draw(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        a, b, c = odds
        for batch in batches:
            own, src, dst = batch.column(0).to_numpy(), 0, 0
            for level in range(scale):
                u = digest(seed, own, level)
                src, dst = 2 * src + (u >= a + b), 2 * dst + (((u >= a) & (u < a + b)) | (u >= a + b + c))
            yield pa.RecordBatch.from_arrays([pa.array(src.astype("int64")), pa.array(dst.astype("int64")), pa.array(np.ones(len(own)))], names=["src", "dst", "w"])

    return keys.select(F.col(key).cast("long")).where(F.col(key).isNotNull()).mapInArrow(draw, "src long, dst long, w double")


def register(spark: SparkSession) -> None:
    spark.dataSource.register(QuadrantEdges)
