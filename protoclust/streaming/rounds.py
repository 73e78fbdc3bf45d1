"""The single-pass fit on streams: a micro-batch is a round, or each worker keeps its own chain in state.

What is carried between micro-batches is k statistics a run; a replayed batch finds its statistics stored and is not run again.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import StreamingQuery

from ..functions import geometry
from ..operators import merge
from ..operators.assign import assign
from ..plans import parallel
from ..sources import tables

SNAPSHOT = "run_id int, patches int, rows long, waiting long, vsum array<array<double>>, n array<double>"
_STATE = "patches int, rows long, vsum binary, n binary, held binary"


def source(spark: SparkSession, path: str, schema: T.StructType | str, max_files: int = 1, fmt: str = "parquet", **options) -> DataFrame:
    """Files of a folder as a stream, oldest first, so many a micro-batch; files need a given schema."""
    return spark.readStream.schema(schema).options(maxFilesPerTrigger=max_files, **options).format(fmt).load(path)


def sink(df: DataFrame, path: str, checkpoint: str, fmt: str = "parquet", mode: str = "append", once: bool = True, every: str | None = None) -> StreamingQuery:
    """To files; ``once`` takes what is there and ends, ``every`` is the time between micro-batches."""
    trigger = {"availableNow": True} if once else {"processingTime": every or "0 seconds"}
    return df.writeStream.format(fmt).outputMode(mode).option("path", path).option("checkpointLocation", checkpoint).trigger(**trigger).start()


def score(stream: DataFrame, centers: list) -> DataFrame:
    """A stream's points with their nearest prototype; a projection, so no state."""
    return assign(stream, centers)


def step(rows: DataFrame, batch_id: int, store: str, cfg: parallel.Config, key: str = "row_id", alarm: float = 2.0) -> None:
    """One round from one micro-batch; the statistics of batch n are stored as round n.

    The error of the new rows under the centres known so far goes to the trace, with an alarm where it is more than
    ``alarm`` times the mean of earlier ones. A micro-batch without rows carries the statistics on as they are.
    """
    spark = rows.sparkSession
    if parallel._load(spark, store, batch_id) is not None:
        return
    known = parallel._load(spark, store, batch_id - 1) if batch_id else None
    st, past = (None, {"errors": []}) if known is None else known
    h = F.md5(F.md5(F.col(key).cast("string")))
    dealt = rows.withColumn("run_id", F.pmod(F.conv(F.substring(h, 1, 8), 16, 10).cast("long"), F.lit(cfg.workers)).cast("int"))
    seen = {r.run_id: r["count"] for r in dealt.groupBy("run_id").count().collect()}
    if not seen:
        if st is not None:
            parallel._save(spark, store, batch_id, st, past)
        return
    before = None
    if st is not None and len(st.live()):
        centers = merge.finalize(st, cfg.k, cfg.final_merge).centers().tolist()
        before = rows.agg(F.avg(F.array_min(geometry.sq_distances(F.col("x"), centers))).alias("e")).first().e
        if cfg.gamma != 1.0:
            st = merge.decay(st, cfg.gamma)
    carry = parallel._carry(st, cfg, len(seen))
    out = parallel.round_job(dealt, carry, cfg, key)
    errors = past["errors"]
    drift = bool(before is not None and errors and before > alarm * float(np.mean(errors)))
    row = {"round": batch_id, "receivers": len(seen), "rows": sum(seen.values()), "error_before": before, "drift": drift, "errors": [*errors, *([before] if before is not None else [])][-20:]}
    parallel._save(spark, store, batch_id, parallel._stats_of(out), row)


def fit_stream(stream: DataFrame, store: str, checkpoint: str, cfg: parallel.Config, key: str = "row_id", once: bool = True, alarm: float = 2.0) -> StreamingQuery:
    """Start a fit in which each micro-batch is a round; ``store`` holds the statistics of each."""
    trigger = {"availableNow": True} if once else {"processingTime": "0 seconds"}
    return stream.writeStream.foreachBatch(lambda rows, n: step(rows, n, store, cfg, key, alarm)).option("checkpointLocation", checkpoint).trigger(**trigger).start()


def result(spark: SparkSession, store: str, cfg: parallel.Config) -> parallel.Fit:
    """The codebook from the last stored round, with the trace of all rounds."""
    trace, st, n = [], None, 0
    while (got := parallel._load(spark, store, n)) is not None:
        st, row = got
        trace.append(row)
        n += 1
    if st is None:
        raise ValueError(f"no rounds in {store}")
    return parallel._finish(st, cfg, trace)


def fit_stateful(stream: DataFrame, cfg: parallel.Config, patch_rows: int, key: str = "row_id") -> DataFrame:
    """Each of C workers runs its own chain of patches of ``patch_rows`` rows; a snapshot a worker and micro-batch.

    State is k statistics and the rows of an unfinished patch. A snapshot counts these rows too (clustered on top of the
    statistics without being taken into the state), so no row is missing from the last one. Patches are cut in the order of
    arrival.
    """
    h = F.md5(F.md5(F.col(key).cast("string")))
    dealt = stream.select(F.pmod(F.conv(F.substring(h, 1, 8), 16, 10).cast("long"), F.lit(cfg.workers)).cast("int").alias("run_id"), "x")
    return dealt.groupBy("run_id").applyInPandasWithState(_chain(cfg, patch_rows), SNAPSHOT, _STATE, "append", "NoTimeout")


def _chain(cfg: parallel.Config, patch_rows: int):
    def on_top(x: np.ndarray, st: tuple | None) -> tuple[np.ndarray, np.ndarray]:
        carry = None if st is None else (st[0][st[1] > 0] / st[1][st[1] > 0, None], st[1][st[1] > 0])
        _, s, n, _ = parallel.cluster_block(x, np.ones(len(x)), carry, cfg)
        return s, n

    def work(group: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        patches, rows, st, held = 0, 0, None, None
        if state.exists:
            patches, rows, s, n, h = state.get
            n = np.frombuffer(n)
            st = (np.frombuffer(s).reshape(len(n), -1), n) if len(n) else None
            held = h
        parts = []
        for frame in frames:
            if len(frame):
                parts.append(np.stack(frame["x"].to_numpy()).astype(float))
            if not parts:
                continue
            x = np.vstack(parts)
            if held:
                x, held = np.vstack([np.frombuffer(held).reshape(-1, x.shape[1]), x]), None
            while len(x) >= patch_rows:
                st, x = on_top(x[:patch_rows], st), x[patch_rows:]
                patches, rows = patches + 1, rows + patch_rows
            parts = [x]
        x = parts[0] if parts else np.empty((0, 0))
        s, n = (np.empty((0, 0)), np.empty(0)) if st is None else st
        state.update((patches, rows, s.tobytes(), n.tobytes(), x.tobytes() if len(x) else b""))
        if len(x):
            s, n = on_top(x, st)
        yield pd.DataFrame({"run_id": [int(group[0])], "patches": [patches], "rows": [rows + len(x)], "waiting": [len(x)], "vsum": [s.tolist()], "n": [n.tolist()]})

    return work


def fuse_snapshots(snapshots: DataFrame, k: int) -> merge.Stats:
    """The last snapshot of each worker, fused to k clusters; C rows reach the driver."""
    last = snapshots.groupBy("run_id").agg(F.max_by(F.struct("vsum", "n"), "rows").alias("s")).collect()
    parts = [merge.Stats(np.array(r.s.vsum), np.array(r.s.n), np.full(len(r.s.n), r.run_id)) for r in sorted(last, key=lambda r: r.run_id)]
    return merge.finalize(merge.together(parts), k)


def split_late(rows: DataFrame, batch_id: int, store: str, delay: str = "1 hour") -> None:
    """Append a micro-batch to ``store/on_time`` or, where older than the mark, to ``store/late``; none is dropped.

    The mark is the latest time of earlier micro-batches less ``delay``, as a watermark's; each batch overwrites its own
    folder, so a replay changes nothing.
    """
    spark = rows.sparkSession
    mark = None  # each mark holds the latest time of all batches up to its own, so the one before is enough
    if batch_id and tables.exists(spark, f"{store}/marks/part={batch_id - 1}/_SUCCESS"):
        mark = spark.read.schema("top timestamp").parquet(f"{store}/marks/part={batch_id - 1}").first().top
    late = (F.col("ts") < F.lit(mark) - F.expr(f"interval {delay}")) if mark is not None else F.lit(False)
    out = rows.withColumn("late", F.coalesce(late, F.lit(False)))
    out.write.mode("overwrite").partitionBy("late").parquet(f"{store}/rows/batch={batch_id}")
    rows.agg(F.max("ts").alias("top")).select(F.greatest("top", F.lit(mark).cast("timestamp")).alias("top")).coalesce(1).write.mode("overwrite").parquet(f"{store}/marks/part={batch_id}")
