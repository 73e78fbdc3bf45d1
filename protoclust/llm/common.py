"""Helpers shared by the corpus operators: tables, lineage cuts, Arrow text blocks, 64-bit mixing."""

from __future__ import annotations

import tempfile
from collections.abc import Iterator
from itertools import count

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Text bytes that a Python task works on at once: of long windows, and of a block of rows.
BLOCK_BYTES, TEXT_BYTES = 1 << 20, 1 << 18

#: Cuts after which the driver's garbage is collected: only then does Spark delete the files of shuffles and checkpoints that no plan needs any more.
RELEASE = 4
_cuts = count(1)

MASK64 = (1 << 64) - 1


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The session's ``spark.checkpoint.dir``; where it is unset, a temporary folder, but only if all runs on one machine."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        folder = tempfile.mkdtemp(prefix="protoclust-")
    return folder.rstrip("/")


def cut(df: DataFrame) -> DataFrame:
    """``df`` computed and stored in the shared checkpoint folder, so that later plans start from files."""
    context = df.sparkSession.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        context.setCheckpointDir(shared_folder(df.sparkSession))
    out = df.checkpoint(eager=True)
    if next(_cuts) % RELEASE == 0:
        context._jvm.java.lang.System.gc()
    return out


def free_name(df: DataFrame, name: str) -> str:
    """``name``, lengthened as long as ``df`` has a column of this name."""
    taken = {c.lower() for c in df.columns}
    while name in taken:
        name += "_"
    return name


def broadcast_if(df: DataFrame, rows: int, limit: int = 50_000) -> DataFrame:
    """A broadcast hint on a side whose row count has been measured; beyond ``limit`` Spark joins by shuffle."""
    return F.broadcast(df) if rows <= limit else df


def shuffle_parts(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def text_of(name: str = "text") -> Column:
    return F.coalesce(F.col(name).cast("string"), F.lit("")).alias("text")


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of unsigned 64-bit values (the public splitmix finaliser)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def mix64_int(x: int) -> int:
    return int(mix64(np.array([x & MASK64], dtype=np.uint64))[0])


def buffers(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string or binary column without a copy; nulls count as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    n = len(column)
    if not n:
        return np.empty(0, np.uint8), np.zeros(1, np.int64)
    off = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.empty(0, np.uint8)
    return raw, off


def blocks(batch: pa.RecordBatch, name: str = "text", most: int = TEXT_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Cut a batch in runs of rows of about ``most`` text bytes: (first row, end row, bytes, offsets from 0)."""
    raw, off = buffers(batch.column(batch.schema.get_field_index(name)))
    n, a = len(off) - 1, 0
    while a < n:
        b = max(a + 1, int(np.searchsorted(off, off[a] + most, side="right")) - 1)
        b = min(b, n)
        yield a, b, raw[off[a] : off[b]], off[a : b + 1] - off[a]
        a = b


def sliced(batches: Iterator[pa.RecordBatch], name: str = "text", most: int = BLOCK_BYTES) -> Iterator[pa.RecordBatch]:
    """All rows of the batches, in runs of about ``most`` text bytes."""
    for batch in batches:
        for a, b, _, _ in blocks(batch, name, most):
            yield batch.slice(a, b - a)


def doc_of(off: np.ndarray) -> np.ndarray:
    """For each byte of a block the row that holds it."""
    return np.repeat(np.arange(len(off) - 1), np.diff(off))
