"""Reading and writing: tables, point files, staged rounds."""

from __future__ import annotations

import tempfile
import uuid
from functools import lru_cache

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

POINTS = T.StructType([T.StructField("row_id", T.StringType(), False), T.StructField("x", T.ArrayType(T.DoubleType(), False), False)])


@lru_cache(maxsize=None)
def _own_folder(application: str) -> str:
    return tempfile.mkdtemp(prefix="protoclust-")


def shared_folder(spark: SparkSession) -> str:
    """The session's ``spark.checkpoint.dir``; where it is unset, a temporary folder, but only if all runs on one machine."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        folder = _own_folder(spark.sparkContext.applicationId)
    return folder.rstrip("/")


def new_folder(spark: SparkSession, kind: str) -> str:
    return f"{shared_folder(spark)}/{kind}-{uuid.uuid4().hex}"


def _path(spark: SparkSession, path: str):
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()), at


def exists(spark: SparkSession, path: str) -> bool:
    fs, at = _path(spark, path)
    return fs.exists(at)


def remove(spark: SparkSession, path: str) -> None:
    """Deletes a folder of working files made by ``new_folder``."""
    fs, at = _path(spark, path)
    fs.delete(at, True)


def table(spark: SparkSession, sf_dir: str, name: str, cols: list[str] | None = None) -> DataFrame:
    """One of the given tables; with ``cols`` the scan reads these only."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def read_points(spark: SparkSession, path: str, fmt: str, schema: T.StructType = POINTS, **options) -> DataFrame:
    """Points from parquet, orc, json, csv (arrays as ``;`` lists) or any other Spark format (jdbc, kafka) by its options."""
    if fmt == "csv":
        flat = T.StructType([T.StructField(f.name, T.StringType() if isinstance(f.dataType, T.ArrayType) else f.dataType) for f in schema])
        df = spark.read.schema(flat).options(header=True, **options).csv(path)
        return df.select(*[F.split(f.name, ";").cast(f.dataType).alias(f.name) if isinstance(f.dataType, T.ArrayType) else F.col(f.name) for f in schema])
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def with_position(df: DataFrame) -> DataFrame:
    """Rows of a file source with the file and place they come from."""
    return df.select("*", F.col("_metadata.file_path").alias("file_path"), F.col("_metadata.row_index").alias("row_index"))


def write(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "error", partition_by=(), bucket_by: tuple[int, str] | None = None) -> None:
    """To files, or with ``bucket_by`` (buckets, column) to a table named ``path``, sorted by that column."""
    if fmt == "csv":
        df = df.select(*[F.array_join(F.col(f.name).cast("array<string>"), ";").alias(f.name) if isinstance(f.dataType, T.ArrayType) else F.col(f.name) for f in df.schema])
    out = df.write.mode(mode).format(fmt)
    if fmt == "csv":
        out = out.option("header", True)
    if partition_by:
        out = out.partitionBy(*partition_by)
    if bucket_by:
        out.bucketBy(*bucket_by).sortBy(bucket_by[1]).saveAsTable(path)
    else:
        out.save(path)


def stage_rounds(pts: DataFrame, path: str, key: str = "row_id", patches: int | None = None) -> DataFrame:
    """Planned points in one folder a round, each patch in one task's files; reading a round prunes to its folder.

    The one scan and the one shuffle of the source that a fit needs. ``patches`` is their number if the plan knows it;
    otherwise the session's shuffle partitions are taken, several patches each.
    """
    cols = dict.fromkeys(["round_id", "run_id", "patch_id", key, "x", *(["m"] if "m" in pts.columns else [])])
    dealt = pts.select(*cols)
    dealt = dealt.repartition(patches, "patch_id") if patches else dealt.repartition("patch_id")
    dealt.sortWithinPartitions("patch_id", key).write.mode("overwrite").partitionBy("round_id").parquet(path)
    return pts.sparkSession.read.parquet(path)


def invalid_points(pts: DataFrame, n: int) -> DataFrame:
    """Points of another length than ``n`` or with a missing, NaN or infinite value; NaN distances would spoil all ranks."""
    bad = F.exists("x", lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == float("inf")))
    return pts.where(F.col("x").isNull() | (F.size("x") != n) | bad)


def validate_points(pts: DataFrame) -> int:
    """The common length of ``x``; raises where lengths differ or values aren't finite."""
    low, high, bad = pts.agg(F.min(F.size("x")), F.max(F.size("x")), F.count_if(F.exists("x", lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == float("inf"))))).first()
    if low is not None and (low != high or bad):
        raise ValueError(f"points have {low} to {high} values, {bad} rows with values that aren't finite")
    return low or 0


def to_double(df: DataFrame, col: str) -> Column:
    """Any scalar as a double: flags 0 and 1, intervals in seconds, dates in days, times in seconds."""
    kind, c = df.schema[col].dataType, F.col(col)
    if isinstance(kind, T.BooleanType):
        return c.cast("int").cast("double")
    if isinstance(kind, T.DayTimeIntervalType):
        return c.cast("long").cast("double") if kind.startField == kind.endField else (F.lit(0).cast("timestamp") + c).cast("double")
    if isinstance(kind, T.DateType):
        return F.unix_date(c).cast("double")
    if isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        return c.cast("timestamp").cast("double")
    return c.cast("double")
