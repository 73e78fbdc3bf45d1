"""Batch epochs over tables of any size: one aggregation an epoch, k rows to the driver.

Two plans give the same sums. ``arrow``, the default, lets each task sum its Arrow batches in numpy and sends k rows a task;
``expr`` needs no Python workers: distances, ranks and weights are expressions and k * (n + 1) columns one global aggregate.
Ranks go through lambdas there, which Spark interprets: at 60,000 points and k = 11 it takes about four times as long.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import geometry, neighborhood
from . import kernel

PARTIAL = T.StructType([T.StructField("proto_id", T.IntegerType()), T.StructField("dim", T.IntegerType()), T.StructField("v", T.DoubleType())])


def points_of(batch: pa.RecordBatch, name: str = "x") -> np.ndarray:
    """A list column of equal lengths as a matrix."""
    c = batch.column(batch.schema.get_field_index(name))
    flat = np.asarray(c.flatten(), dtype=np.float64)
    return flat.reshape(len(c), -1) if len(c) else np.empty((0, 0))


def masses_of(batch: pa.RecordBatch) -> np.ndarray:
    i = batch.schema.get_field_index("m")
    return np.asarray(batch.column(i), dtype=np.float64) if i >= 0 else np.ones(batch.num_rows)


def _needed(pts: DataFrame) -> DataFrame:
    return pts.select("x", "m") if "m" in pts.columns else pts.select("x")


def init_codebook(pts: DataFrame, k: int, key: str = "row_id", seed: int = 0, how: str = "sample", jitter: float = 0.05) -> list[list[float]]:
    """Start centres: the k rows of smallest hashed key (top-k, no sort of the table), or the mean with small shifts."""
    if how == "sample":
        h = F.md5(F.col(key).cast("string")) if seed == 0 else F.md5(F.concat(F.col(key).cast("string"), F.lit(f":{seed}")))
        rows = pts.select(h.alias("h"), "x").orderBy("h").limit(k).collect()
        out = [list(r.x) for r in rows]
        return [out[i % len(out)] for i in range(k)]
    if how == "mean_jitter":
        n = len(pts.select("x").first().x)
        row = pts.agg(*[F.avg(F.col("x")[i]) for i in range(n)], *[F.stddev_pop(F.col("x")[i]) for i in range(n)]).first()
        rnd = np.random.default_rng(seed)
        return (np.array(row[:n]) + jitter * np.array(row[n:]) * rnd.standard_normal((k, n))).tolist()
    raise ValueError(how)


def partial_sums(pts: DataFrame, centers: list, lam: float, rank_mode: str = "inclusive", shift: str = "row", plan: str | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Rank-weighted vector sums and masses of all points."""
    k, n = len(centers), len(centers[0])
    pts = _needed(pts)
    if plan == "expr":
        m = F.col("m") if "m" in pts.columns else F.lit(1.0)
        at = pts.select("x", m.alias("m"), geometry.sq_distances(F.col("x"), centers).alias("d")).withColumn("r", geometry.ranks(F.col("d"), rank_mode))
        at = at.select("x", "m", neighborhood.rank_weight(F.col("r"), lam, shift).alias("h"))
        at = at.select(*[F.col("x")[i].alias(f"x{i}") for i in range(n)], *[(F.col("m") * F.col("h")[j]).alias(f"h{j}") for j in range(k)])
        row = at.agg(*[F.sum(F.col(f"h{j}") * F.col(f"x{i}")) for j in range(k) for i in range(n)], *[F.sum(f"h{j}") for j in range(k)]).first()
        values = np.array([0.0 if v is None else v for v in row])
        return values[: k * n].reshape(k, n), values[k * n :]
    w = np.array(centers, float)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        top, low = np.zeros((k, n)), np.zeros(k)
        for b in batches:
            if b.num_rows:
                s, c = kernel.partial_sums(points_of(b), masses_of(b), w, lam, rank_mode, shift)
                top += s
                low += c
        values = np.hstack([top, low[:, None]])
        proto, dim = np.indices(values.shape, dtype=np.int32)
        yield pa.RecordBatch.from_arrays([pa.array(proto.ravel()), pa.array(dim.ravel()), pa.array(values.ravel())], names=PARTIAL.names)

    out = np.zeros((k, n + 1))
    for r in pts.mapInArrow(work, PARTIAL).groupBy("proto_id", "dim").agg(F.sum("v").alias("v")).collect():
        out[r.proto_id, r.dim] = r.v
    return out[:, :n], out[:, n]


def ng_epoch(pts: DataFrame, centers: list, lam: float, **how) -> list[list[float]]:
    """The codebook after one epoch: rank-weighted means; a centre without weight stays."""
    top, low = partial_sums(pts, centers, lam, **how)
    return kernel.step(top, low, np.array(centers, float)).tolist()


def fit_batch_ng(pts: DataFrame, k: int, epochs: int = 15, lam0: float = neighborhood.LAM0, lam_end: float = neighborhood.LAM_END, init=None, key: str = "row_id", seed: int = 0, tol: float | None = None, persist: bool = False, **how) -> tuple[list[list[float]], list[dict]]:
    """(codebook, trace): ``epochs`` aggregations under the annealed range; ``init`` is a codebook or a way to make one."""
    data = pts.persist() if persist else pts
    w = init if isinstance(init, list) else init_codebook(data, k, key, seed, init or "sample")
    trace = []
    for e, lam in enumerate(neighborhood.schedule(lam0, lam_end, epochs)):
        new = ng_epoch(data, w, lam, **how)
        moved = float(np.abs(np.array(new) - np.array(w)).max())
        w = new
        trace.append({"epoch": e, "lam": lam, "moved": moved, "scans": 1})
        if tol is not None and moved <= tol:
            break
    if persist:
        data.unpersist()
    return w, trace


def fit_kmeans(pts: DataFrame, k: int, epochs: int = 15, init=None, key: str = "row_id", seed: int = 0, restarts: int = 1, **how) -> list[list[float]]:
    """The limit of a vanishing range (Lloyd); of several restarts the codebook of least error."""
    best = None
    for r in range(restarts):
        w = init if isinstance(init, list) else init_codebook(pts, k, key, seed + r, init or "sample")
        for _ in range(epochs):
            w = ng_epoch(pts, w, 0.0, **how)
        if restarts == 1:
            return w
        error = pts.agg(F.avg(F.array_min(geometry.sq_distances(F.col("x"), w)))).first()[0]
        if best is None or error < best[0]:
            best = (error, w)
    return best[1]


def fit_online_ng(pts: DataFrame, k: int, passes: int = 3, eps0: float = 0.5, eps_end: float = 0.005, lam0: float = neighborhood.LAM0, lam_end: float = neighborhood.LAM_END, init=None, key: str = "row_id", seed: int = 0) -> list[list[float]]:
    """Stochastic gradient steps, row after row in hashed order; sequential by nature, a baseline.

    Hashing, sorting and packing are shared by all tasks; one task gets the packed blocks in order, one at a time if there
    is one pass.
    """
    w0 = np.array(init if isinstance(init, list) else init_codebook(pts, k, key, seed))
    n, rows = w0.shape[1], pts.count()
    schema = T.StructType([T.StructField("proto_id", T.IntegerType()), T.StructField("center", T.ArrayType(T.DoubleType()))])
    packed = T.StructType([T.StructField("h", T.StringType()), T.StructField("i", T.LongType()), T.StructField("x", T.BinaryType())])

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for i, b in enumerate(b for b in batches if b.num_rows):
            yield pa.RecordBatch.from_arrays([b.column(0).slice(0, 1), pa.array([i], pa.int64()), pa.array([points_of(b).tobytes()], pa.binary())], names=packed.names)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        blocks = (np.frombuffer(v).reshape(-1, n) for b in batches for v in b.column(2).to_pylist())
        blocks = list(blocks) if passes > 1 else blocks
        w, total, t = w0.copy(), max(1, passes * rows - 1), 0
        for _ in range(passes):
            for x in blocks:
                s = np.arange(t, t + len(x)) / total
                w = kernel.online_ng(x, w, lam0 * (lam_end / lam0) ** s, eps0 * (eps_end / eps0) ** s)
                t += len(x)
        yield pa.RecordBatch.from_arrays([pa.array(range(k), pa.int32()), pa.array(w.tolist(), pa.list_(pa.float64()))], names=schema.names)

    ordered = pts.select(F.md5(F.col(key).cast("string")).alias("h"), "x").repartitionByRange("h").sortWithinPartitions("h")
    blocks = ordered.mapInArrow(pack, packed).repartition(1).sortWithinPartitions("h", "i")
    return [r.center for r in sorted(blocks.mapInArrow(work, schema).collect())]
