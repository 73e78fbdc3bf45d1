"""A data source that makes up points of the mixture: ``spark.read.format("clouds")`` and ``spark.readStream``.

Options: ``rows``, ``seed``, ``partitions``; as a stream ``per_batch`` rows come with each micro-batch.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

from .fixtures import CENTERS

BLOCK = 1 << 14
SPREAD = 3.0**-0.5


def points(start: int, end: int, seed: int) -> Iterator[list[tuple]]:
    """Lists of (row_id, x, label); a row is the same whichever range or partition asks for it."""
    for block in range(start // BLOCK, -(-end // BLOCK)):
        rnd = np.random.default_rng([seed, block])
        label = rnd.integers(0, len(CENTERS), BLOCK)
        x = np.array(CENTERS)[label] + SPREAD * rnd.standard_normal((BLOCK, 2))
        low, high = max(start, block * BLOCK), min(end, (block + 1) * BLOCK)
        yield [(i, x[i - block * BLOCK].tolist(), int(label[i - block * BLOCK])) for i in range(low, high)]


def numbers(df: DataFrame, key: str) -> DataFrame:
    """(row_id): for each row of a table with an integer key the number of a point, below the table's count of rows."""
    return df.select(F.pmod(F.col(key).cast("long"), F.lit(max(1, df.count()))).alias("row_id"))


class Range(InputPartition):
    def __init__(self, start: int, end: int):
        super().__init__((start, end))


class CloudReader(DataSourceReader):
    def __init__(self, options: dict):
        self.rows, self.seed, self.parts = int(options.get("rows", 1000)), int(options.get("seed", 0)), int(options.get("partitions", 4))

    def partitions(self) -> list[InputPartition]:
        edge = [self.rows * i // self.parts for i in range(self.parts + 1)]
        return [Range(a, b) for a, b in zip(edge[:-1], edge[1:], strict=True)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        for batch in points(*partition.value, self.seed):
            yield from batch


class CloudStream(SimpleDataSourceStreamReader):
    def __init__(self, options: dict):
        self.rows, self.seed, self.step = int(options.get("rows", 1000)), int(options.get("seed", 0)), int(options.get("per_batch", 500))

    def initialOffset(self) -> dict:
        return {"at": 0}

    def _range(self, start: int, end: int) -> Iterator[tuple]:
        return iter([row for batch in points(start, end, self.seed) for row in batch])  # Spark copies it, so no generator

    def read(self, start: dict) -> tuple[Iterator[tuple], dict]:
        end = min(start["at"] + self.step, self.rows)
        return self._range(start["at"], end), {"at": end}

    def readBetweenOffsets(self, start: dict, end: dict) -> Iterator[tuple]:
        return self._range(start["at"], end["at"])


class CloudSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "clouds"

    def schema(self) -> str:
        return "row_id long, x array<double>, label int"

    def reader(self, schema) -> DataSourceReader:
        return CloudReader(self.options)

    def simpleStreamReader(self, schema) -> SimpleDataSourceStreamReader:
        return CloudStream(self.options)
