"""Applying codebooks: assignment, cluster statistics, pseudo-points, codebooks as tables and files."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.ml.functions import array_to_vector, vector_to_array
from pyspark.ml.stat import Summarizer

from ..functions import geometry

CODEBOOK = T.StructType([T.StructField("proto_id", T.IntegerType()), T.StructField("center", T.ArrayType(T.DoubleType())), T.StructField("mass", T.DoubleType())])
STATS = T.StructType([T.StructField("round_id", T.IntegerType()), T.StructField("run_id", T.IntegerType()), T.StructField("proto_id", T.IntegerType()), T.StructField("vsum", T.ArrayType(T.DoubleType())), T.StructField("n", T.DoubleType())])


def codebook(spark: SparkSession, centers: list, masses: list | None = None) -> DataFrame:
    rows = [(i, [float(v) for v in c], None if masses is None else float(masses[i])) for i, c in enumerate(centers)]
    return spark.createDataFrame(rows, CODEBOOK)


def centers_of(cb: DataFrame) -> list[list[float]]:
    """A codebook table's centres in order; k rows."""
    return [list(r.center) for r in cb.orderBy("proto_id").select("center").collect()]


def assign(pts: DataFrame, centers: list) -> DataFrame:
    """``pts`` with the nearest prototype (lowest id among ties) and its squared distance; no row moves."""
    at = pts.withColumn("_d", geometry.sq_distances(F.col("x"), centers))
    return at.withColumn("proto_id", geometry.winner(F.col("_d"))).withColumn("sq_dist", F.array_min("_d")).drop("_d")


def nearest_by_join(pts: DataFrame, cb: DataFrame, key: str = "row_id") -> DataFrame:
    """(key, proto_id, sq_dist) by the relational route: a codebook's k rows broadcast to every point."""
    pairs = pts.crossJoin(F.broadcast(cb.select("proto_id", "center"))).withColumn("sq_dist", geometry.sq_distance(F.col("x"), F.col("center")))
    best = pairs.groupBy(key).agg(F.min(F.struct("sq_dist", "proto_id")).alias("b"))
    return best.select(key, F.col("b.proto_id").alias("proto_id"), F.col("b.sq_dist").alias("sq_dist"))


def cluster_stats(pts: DataFrame, centers: list, by: tuple[str, ...] = ()) -> DataFrame:
    """(by.., proto_id, vsum, n) of hard clusters; each task sends its sums, empty clusters have no row."""
    at = assign(pts, centers)
    m = F.col("m").cast("double") if "m" in pts.columns else F.lit(1.0)
    at = at.select(*by, "proto_id", array_to_vector("x").alias("v"), m.alias("m"))
    out = at.groupBy(*by, "proto_id").agg(Summarizer.metrics("sum").summary(F.col("v"), F.col("m")).alias("s"), F.sum("m").alias("n"))
    return out.select(*by, "proto_id", vector_to_array("s.sum").alias("vsum"), "n")


def as_points(st: DataFrame, scale: float = 1.0) -> DataFrame:
    """Statistics as weighted points at their centres; empty ones are left out."""
    return st.where(F.col("n") > 0).select(
        F.concat(F.lit("carry:"), F.col("proto_id").cast("string")).alias("row_id"), F.transform("vsum", lambda v: v / F.col("n")).alias("x"), (F.col("n") * scale).alias("m")
    )


def save(path: str, cb: DataFrame, config: dict) -> None:
    """A codebook and how it was made, as Parquet and one line of JSON."""
    cb.write.mode("overwrite").parquet(f"{path}/codebook")
    cb.sparkSession.createDataFrame([(json.dumps(config, sort_keys=True),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/config")


def load(spark: SparkSession, path: str) -> tuple[DataFrame, dict]:
    return spark.read.schema(CODEBOOK).parquet(f"{path}/codebook"), json.loads(spark.read.text(f"{path}/config").first()[0])
