"""The methods in SQL: scalar functions, table functions, a vectorised function, and views of the experiment data."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.udtf import AnalyzeArgument, AnalyzeResult

from .functions import neighborhood
from .operators import kernel
from .sources import fixtures, synthetic

#: Name, parameters, type and body of the scalar functions; ``cb`` is an array of centres.
FUNCTIONS = {
    "pc_sq_distance": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", "aggregate(zip_with(a, b, (p, q) -> (p - q) * (p - q)), 0D, (s, v) -> s + v)"),
    "pc_sq_distances": ("a ARRAY<DOUBLE>, cb ARRAY<ARRAY<DOUBLE>>", "ARRAY<DOUBLE>", "transform(cb, w -> aggregate(zip_with(a, w, (p, q) -> (p - q) * (p - q)), 0D, (s, v) -> s + v))"),
    "pc_winner": ("d ARRAY<DOUBLE>", "INT", "CAST(array_position(d, array_min(d)) - 1 AS INT)"),
    "pc_ranks": ("d ARRAY<DOUBLE>", "ARRAY<INT>", "transform(d, v -> size(filter(d, u -> u <= v)))"),
    "pc_rank_weight": ("r ARRAY<INT>, lam DOUBLE", "ARRAY<DOUBLE>", "transform(r, v -> exp(-(v - array_min(r)) / (lam * lam)))"),
}


class PatchCluster:
    """``patch_cluster(TABLE (...) PARTITION BY (patch_id), k, epochs)``: the statistics of each patch's clusters.

    The table has an integer ``patch_id`` and a column ``x`` of doubles. A partition's rows are held in one task, and the points are shuffled to get
    there: for data that grows, the fits of ``plans.parallel`` are the way.
    """

    @staticmethod
    def analyze(rows: AnalyzeArgument, k: AnalyzeArgument, epochs: AnalyzeArgument) -> AnalyzeResult:
        if not rows.isTable or not {"patch_id", "x"} <= set(rows.dataType.names):
            raise ValueError("patch_cluster takes a table with columns patch_id and x")
        if not isinstance(rows.dataType["x"].dataType, T.ArrayType) or k.value is None or k.value < 1:
            raise ValueError("x is to be an array of doubles, and k 1 or more")
        return AnalyzeResult(T.StructType([T.StructField("patch_id", T.IntegerType()), T.StructField("proto_id", T.IntegerType()), T.StructField("vsum", T.ArrayType(T.DoubleType())), T.StructField("n", T.DoubleType())]))

    def __init__(self) -> None:
        self.rows: list = []
        self.patch, self.k, self.epochs = 0, 1, 1

    def eval(self, row, k: int, epochs: int) -> None:
        self.rows.append(row["x"])
        self.patch, self.k, self.epochs = row["patch_id"], k, epochs

    def terminate(self) -> Iterator[tuple]:
        if not self.rows:
            return
        x = np.array(sorted(self.rows), float)
        m, w = np.ones(len(x)), x[np.linspace(0, len(x) - 1, self.k).astype(int)]
        s, n = kernel.stats(x, m, kernel.batch_ng(x, m, w, neighborhood.schedule(epochs=self.epochs)))
        for i in range(self.k):
            yield self.patch, i, s[i].tolist(), float(n[i])


class SynthClouds:
    """``synth_clouds(rows, seed)``: points (row_id, x, label) of the mixture, made up."""

    def eval(self, rows: int, seed: int) -> Iterator[tuple]:
        for batch in synthetic.points(0, rows, seed):
            yield from batch


class SynthBlock:
    """``synth_block(start, end, seed)``: those of the same points whose numbers lie in a range, so that many tasks can make them up."""

    def eval(self, start: int, end: int, seed: int) -> Iterator[tuple]:
        for batch in synthetic.points(start, end, seed):
            yield from batch


def nearest(centers: list):
    """A vectorised function of a point column: the position of the nearest of ``centers``."""
    w = np.array(centers, float)

    @F.arrow_udf("int")
    def pc_nearest(x: pa.Array) -> pa.Array:
        flat = np.asarray(x.flatten(), dtype=np.float64).reshape(len(x), -1)
        return pa.array(kernel.winners(flat, w), pa.int32()) if len(x) else pa.array([], pa.int32())

    return pc_nearest


def register(spark: SparkSession, sf_dir: str | None = None) -> None:
    """Makes the functions known to the session, and with ``sf_dir`` the views ``pc_clouds11`` and ``pc_letters39``."""
    for name, (parameters, kind, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({parameters}) RETURNS {kind} RETURN {body}")
    spark.udtf.register("patch_cluster", F.udtf(PatchCluster))
    spark.udtf.register("synth_clouds", F.udtf(SynthClouds, returnType="row_id long, x array<double>, label int"))
    spark.udtf.register("synth_block", F.udtf(SynthBlock, returnType="row_id long, x array<double>, label int"))
    spark.dataSource.register(synthetic.CloudSource)
    if sf_dir:
        fixtures.stored_clouds11(spark, sf_dir, 20).createOrReplaceTempView("pc_clouds11")
        fixtures.letters39(spark, sf_dir).createOrReplaceTempView("pc_letters39")


def query(spark: SparkSession, text: str, sf_dir: str | None = None) -> DataFrame:
    register(spark, sf_dir)
    return spark.sql(text)
