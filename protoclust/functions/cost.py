"""Objectives over a table of points, and predicted work."""

from __future__ import annotations

from math import sqrt

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import geometry, neighborhood


def _mass(pts: DataFrame):
    return F.col("m") if "m" in pts.columns else F.lit(1.0)


def ng_cost(pts: DataFrame, centers: list, lam: float, rank_mode: str = "inclusive", shift: str = "none") -> DataFrame:
    """One row: half the sum of rank-weighted squared distances of all points to all centres."""
    at = pts.withColumn("d", geometry.sq_distances(F.col("x"), centers)).withColumn("r", geometry.ranks(F.col("d"), rank_mode))
    h = neighborhood.rank_weight(F.col("r"), lam, shift)
    each = F.aggregate(F.zip_with(h, F.col("d"), lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v)
    return at.agg((F.sum(_mass(pts) * each) / 2).alias("ng_cost"))


def quantization(pts: DataFrame, centers: list) -> DataFrame:
    """One row with all forms of the mean quantization error: squared, half of it, root of each, squared per dimension."""
    at = pts.select(F.array_min(geometry.sq_distances(F.col("x"), centers)).alias("d"), _mass(pts).cast("double").alias("m"))
    n = F.sum("m")
    sq = F.sum(F.col("m") * F.col("d")) / n
    return at.agg(n.alias("n"), sq.alias("qe_sq"), (sq / 2).alias("qe_half_sq"), (F.sum(F.col("m") * F.sqrt("d")) / n).alias("qe_l2"), (sq / len(centers[0])).alias("qe_sq_per_dim"))


def predict(n: int, k: int, patch: int, workers: int) -> dict[str, float]:
    """Orders of work: batch, patch, per worker, and of the three merges (the third as derived and as it is printed)."""
    carry = workers * k
    return {
        "batch": k * n * sqrt(n),
        "patch": k * n * sqrt(patch),
        "parallel_patch": k * n * sqrt(patch) / workers,
        "merge_concat": float(carry),
        "merge_greedy": float(workers * k * k),
        "merge_recluster": workers * k * k * sqrt(carry),
        "merge_recluster_printed": workers * workers * k * sqrt(carry),
    }
