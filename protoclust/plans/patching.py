"""Cutting points in patches and dealing patches to rounds of workers."""

from __future__ import annotations

from collections.abc import Iterator
from math import ceil, sqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.batch import masses_of, points_of


def plan_rounds(pts: DataFrame, workers: int, patches: int | None = None, key: str = "row_id", order: str = "hash") -> DataFrame:
    """``pts`` with patch_id, round_id = patch div workers and run_id = patch mod workers; a projection.

    ``hash`` deals rows by a hash of their key into patches of about equal size; ``given`` takes the column patch_id as it
    is; ``arrival`` cuts by a sequence number ``seq`` of the rows, ``sorted`` by rank of the column ``sort`` (small tables:
    both need a place for each row).
    """
    if order == "hash":
        h = F.md5(F.md5(F.col(key).cast("string")))
        pts = pts.withColumn("patch_id", F.pmod(F.conv(F.substring(h, 1, 8), 16, 10).cast("long"), F.lit(patches)).cast("int"))
    elif order in ("arrival", "sorted"):
        from pyspark.sql.window import Window as W

        by = "seq" if order == "arrival" else "sort"
        pts = pts.withColumn("patch_id", F.ntile(patches).over(W.orderBy(by, key)) - 1)
    elif order != "given":
        raise ValueError(order)
    return pts.withColumn("round_id", F.floor(F.col("patch_id") / workers).cast("int")).withColumn("run_id", F.pmod("patch_id", F.lit(workers)).cast("int"))


def patches_for(rows: int, patch_rows: int | None = None, fraction: float | None = None) -> int:
    """How many patches hold ``rows``, for a size in rows or as a share."""
    size = patch_rows or max(1, round(rows * (fraction or 0.01)))
    return max(1, ceil(rows / size))


def epochs_for(patch_rows: int, rule: int | str = 10) -> int:
    """A fixed number of epochs, or about the root of the patch size."""
    return max(1, ceil(sqrt(patch_rows))) if rule == "sqrt" else int(rule)


def reblock(batches: Iterator[pa.RecordBatch], rows: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Blocks of exactly ``rows`` rows (the last may be shorter) from a task's Arrow batches, held one at a time."""
    held, size = [], 0
    for b in batches:
        at = 0
        while at < b.num_rows:
            take = min(rows - size, b.num_rows - at)
            held.append(b.slice(at, take))
            at += take
            size += take
            if size == rows:
                yield _block(held)
                held, size = [], 0
    if held:
        yield _block(held)


def _block(held: list[pa.RecordBatch]) -> tuple[np.ndarray, np.ndarray]:
    return np.concatenate([points_of(b) for b in held]), np.concatenate([masses_of(b) for b in held])
