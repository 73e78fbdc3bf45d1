"""Single-pass fits in patches, one after another or many at once, by three engines of one contract.

A round gives C patches to C workers; each clusters its own block of patch rows and carried pseudo-points; their statistics
are merged and carried, scaled by the number of the next round's receivers, into every block of the next round. The last
round's statistics are fused to k centres.

``rounds``: points are staged once, a folder a round, and each job reads its round alone, so the source is scanned once;
statistics go to the driver, and a fit restarts from any round. For very many rounds patches are packed, a partition each, and
a round is a job over its partitions without a plan of its own.
``barrier``: one job of C tasks that walk their own partition block by block and exchange statistics among themselves.
``expr``: distances to statistics as Catalyst expressions, a job an epoch, no Python workers.
"""

from __future__ import annotations

import base64
import json
import time
from collections import namedtuple
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import BarrierTaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import from_arrow_type

from ..functions import geometry, neighborhood
from ..operators import kernel as kernels
from ..operators import merge
from ..operators.batch import masses_of, points_of
from ..sources import tables
from . import patching

_COLUMNS = (("run_id", pa.int32()), ("proto_id", pa.int32()), ("vsum", pa.list_(pa.float64())), ("n", pa.float64()), ("rows", pa.int64()), ("ms", pa.float64()), ("err", pa.float64()), ("seen", pa.int64()), ("evals", pa.int64()))
_ARROW = pa.schema(_COLUMNS)
OUT = T.StructType([T.StructField(name, from_arrow_type(kind)) for name, kind in _COLUMNS])
#: Rows of a patch if none are given, and those beyond which a patch isn't taken: it is held by one task.
PATCH_ROWS, MAX_ROWS = 100_000, 20_000_000
#: Rounds beyond which patches are packed.
MANY_ROUNDS = 60
#: Ways of a fit that hold at ten epochs a patch: the range falls along slices of a patch, a first patch is tried from several
#: starts, and a later one also from the carried centres; the least error over rows and carried points, labels unseen, wins.
#: The range ends at a tenth, where a second rank already weighs nothing, so that no steps are spent below.
STEADY = {"slices": 30, "starts": 2, "guard": True, "lam_end": 0.1}


@dataclass(frozen=True)
class Config:
    """How a fit runs; by default whole-patch epochs from one start, and with STEADY's options those of the experiments."""

    k: int
    workers: int = 1
    epochs: int | str = 10
    lam0: float = neighborhood.LAM0
    lam_end: float = neighborhood.LAM_END
    merge: str = "concat"
    final_merge: str = "greedy"
    feedback: bool = True
    restart: str = "reinit"
    gamma: float = 1.0
    seed: int = 0
    kernel: object = None
    start: tuple | None = None
    slices: int = 1
    starts: int = 1
    guard: bool = False

    @property
    def steady(self) -> bool:
        return self.kernel is None and (self.slices > 1 or self.starts > 1 or self.guard)

    def kernel_for(self, rows: int):
        if self.kernel is not None:
            return self.kernel
        return kernels.NgKernel(tuple(neighborhood.schedule(self.lam0, self.lam_end, patching.epochs_for(rows, self.epochs))))


@dataclass
class Fit:
    """A codebook with its masses, the last statistics, and one trace row a round."""

    centers: list[list[float]]
    masses: list[float]
    stats: merge.Stats
    trace: list[dict] = field(default_factory=list)


def first_distinct(x: np.ndarray) -> np.ndarray:
    """Places, in order, of the rows that differ from all before them."""
    order = np.lexsort(x.T[::-1])
    new = np.zeros(len(x), bool)
    new[:1] = True
    for v in x.T:
        s = v[order]
        new[1:] |= s[1:] != s[:-1]
    return np.sort(order[new])


def start_centers(x: np.ndarray, carry: tuple | None, k: int, start: tuple | None, warm: np.ndarray | None, seed: int) -> np.ndarray:
    """Given ones, those of the last round, or k rows of the patch (its first ones in hashed order; rows come so ordered),
    filled up by the heaviest carried centres and then by repeats."""
    if start is not None:
        return np.array(start, float)
    if warm is not None:
        return warm
    if seed:
        first = first_distinct(x)
        w = x[first[np.random.default_rng(seed).permutation(len(first))[:k]]]
    else:
        n = 4 * k
        while len(first := first_distinct(x[:n])) < k and n < len(x):
            n *= 8
        w = x[first[:k]]
    if len(w) < k and carry is not None and len(carry[0]):
        w = np.vstack([w, carry[0][np.argsort(-carry[1], kind="stable")[: k - len(w)]]])
    return w[np.arange(k) % len(w)]


def cluster_block(x: np.ndarray, m: np.ndarray, carry: tuple | None, cfg: Config, warm: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, int]:
    """(codebook, sums, masses, distances computed) of one patch on top of the carried points (centres, masses, runs)."""
    if carry is not None and not len(carry[0]):
        carry = None
    if len(x) > MAX_ROWS:
        raise ValueError(f"a patch of {len(x)} rows is more than a task should hold; cut the points in more patches")
    both = (x, m) if carry is None else (np.vstack([x, carry[0]]), np.concatenate([m, carry[1]]))
    if cfg.steady:
        w, seen = _steady(x, m, carry, both, cfg, warm)
        return (w, *kernels.stats(*both, w), seen * cfg.k)
    ker = cfg.kernel_for(len(x))
    w = ker.fit(*both, start_centers(x, carry, cfg.k, cfg.start, warm, cfg.seed))
    passes = len(ker.lambdas) if hasattr(ker, "lambdas") else getattr(ker, "epochs", 1)
    return (w, *ker.stats(*both, w), passes * len(both[0]) * len(w))


def _steady(x: np.ndarray, m: np.ndarray, carry: tuple | None, both: tuple, cfg: Config, warm: np.ndarray | None) -> tuple[np.ndarray, int]:
    """(centres of least error, rows seen) of a few fits of one patch, as ``cfg`` says."""
    epochs, seen, tried = patching.epochs_for(len(x), cfg.epochs), 0, []
    guard = cfg.guard and carry is not None and epochs > 4
    lambdas_of = lambda steps: neighborhood.schedule(cfg.lam0, cfg.lam_end, steps)
    for s in range(cfg.starts if carry is None else 1):
        w = start_centers(x, carry, cfg.k, cfg.start, warm, cfg.seed + s)
        w, n = kernels.sliced_ng(x, m, carry, w, lambdas_of, epochs - 2 * guard, 2, cfg.slices)
        tried.append(w)
        seen += n
    if guard:
        st = merge.Stats(carry[0] * carry[1][:, None], carry[1], carry[2] if len(carry) > 2 else np.zeros(len(carry[1]), np.int64))
        w = merge.greedy(st, cfg.k).centers()
        if len(w) < cfg.k:
            w = np.vstack([w, start_centers(x, None, cfg.k, None, None, cfg.seed)[: cfg.k - len(w)]])
        tried.append(kernels.batch_kmeans(*both, w, 2))
        seen += 2 * len(both[0])
    if len(tried) == 1:
        return tried[0], seen
    return min(tried, key=lambda w: kernels.quantization_error(*both, w)), seen + len(tried) * len(both[0])


def _emit(run: int, s: np.ndarray, n: np.ndarray, rows: int, ms: float, err: float, seen: int, evals: int) -> pa.RecordBatch:
    k = len(n)
    each = [[run] * k, range(k), s.tolist(), n, [rows] * k, [ms] * k, [err] * k, [seen] * k, [evals] * k]
    return pa.RecordBatch.from_arrays([pa.array(v, kind) for v, (_, kind) in zip(each, _COLUMNS, strict=True)], schema=_ARROW)


def _carry(st: merge.Stats | None, cfg: Config, receivers: int) -> tuple | None:
    if st is None or not cfg.feedback:
        return None
    got = merge.midway(st, cfg.merge, cfg.k, receivers)
    return got.centers(), got.n, got.run


def _finish(st: merge.Stats, cfg: Config, trace: list[dict]) -> Fit:
    start = time.perf_counter()
    out = merge.finalize(st, cfg.k, cfg.final_merge)
    if trace:
        trace[-1]["merge_ms"] = trace[-1].get("merge_ms", 0.0) + (time.perf_counter() - start) * 1000
    if cfg.final_merge == "aligned":  # places of a lattice: an empty one has no centre and keeps its place
        centers = np.where(out.n[:, None] > 0, out.vsum / np.where(out.n > 0, out.n, 1.0)[:, None], np.nan)
        return Fit(centers.tolist(), out.n.tolist(), st, trace)
    order = np.lexsort(out.centers().T[::-1])
    return Fit(out.centers()[order].tolist(), out.n[order].tolist(), st, trace)


def round_job(pts: DataFrame, carry: tuple | None, cfg: Config, key: str, warm: dict | None = None) -> list:
    """Cluster the patches of one round, each in one task; k rows a run come back."""
    shared = pts.sparkSession.sparkContext.broadcast((carry, warm))

    def work(group: tuple, rows: pa.Table) -> pa.Table:
        began = time.perf_counter()
        rows = rows.sort_by(key).combine_chunks()
        b = rows.to_batches()[0]
        x, m, run = points_of(b), masses_of(b), int(group[0].as_py())
        carried, earlier = shared.value
        w, s, n, evals = cluster_block(x, m, carried, cfg, None if earlier is None else earlier.get(run, next(iter(earlier.values()))))
        err = kernels.quantization_error(x, m, w)
        seen = len(x) + (0 if carried is None else len(carried[0]))
        return pa.Table.from_batches([_emit(run, s, n, len(x), (time.perf_counter() - began) * 1000, err, seen, evals)])

    cols = ["run_id", key, "x", *(["m"] if "m" in pts.columns else [])]
    out = pts.select(*dict.fromkeys(cols)).groupBy("run_id").applyInArrow(work, OUT).collect()
    shared.destroy()
    return sorted(out, key=lambda r: (r.run_id, r.proto_id))


def _stats_of(rows: list) -> merge.Stats:
    return merge.Stats(np.array([r.vsum for r in rows]), np.array([r.n for r in rows]), np.array([r.run_id for r in rows]))


def _trace_row(r: int, rows: list, carry: tuple | None, cfg: Config, ms: float, merge_ms: float) -> dict:
    runs = {x.run_id: x for x in rows}
    return {
        "round": r, "receivers": len(runs), "rows": sum(x.rows for x in runs.values()), "carry_rows": 0 if carry is None else len(carry[0]) * len(runs),
        "carry_mass": 0.0 if carry is None else float(carry[1].sum()) * len(runs), "mass": float(sum(x.n for x in rows)), "max_block": max(x.seen for x in runs.values()),
        "dist_evals": sum(x.evals for x in runs.values()), "ms": ms, "task_ms": sum(x.ms for x in runs.values()), "merge_ms": merge_ms, "error": sum(x.err * x.rows for x in runs.values()) / max(1, sum(x.rows for x in runs.values())),
    }


def fit_rounds(pts: DataFrame, cfg: Config, key: str = "row_id", store: str | None = None) -> Fit:
    """A job a round. ``pts`` has round_id and run_id and is staged by ``tables.stage_rounds``, so each job reads its round only.

    With ``store`` the statistics of each round are written there, and rounds found there are not run again.
    """
    spark = pts.sparkSession
    sizes: dict[int, dict[int, int]] = {}
    for r in pts.groupBy("round_id", "run_id").count().collect():
        sizes.setdefault(r.round_id, {})[r.run_id] = r["count"]
    if (most := max((n for runs in sizes.values() for n in runs.values()), default=0)) > MAX_ROWS:
        raise ValueError(f"a patch of {most} rows is more than a task should hold; cut the points in more patches")
    plan = {r: len(runs) for r, runs in sizes.items()}
    st, trace, warm = None, [], None
    for r in sorted(plan):
        kept = _load(spark, store, r)
        if kept is not None:
            st, row = kept
            trace.append(row)
            continue
        begin = time.perf_counter()
        if st is not None and cfg.gamma != 1.0:
            st = merge.decay(st, cfg.gamma)
        carry = _carry(st, cfg, plan[r])
        merged = time.perf_counter()
        rows = round_job(pts.where(F.col("round_id") == r), carry, cfg, key, warm)
        if cfg.feedback or st is None:
            st = _stats_of(rows)
        else:
            st = merge.together([st, merge.Stats(_stats_of(rows).vsum, _stats_of(rows).n, _stats_of(rows).run + cfg.workers * r)])
        if cfg.restart == "warm":
            warm = {c: np.array([[v / x.n if x.n else 0.0 for v in x.vsum] for x in rows if x.run_id == c]) for c in {x.run_id for x in rows}}
        trace.append(_trace_row(r, rows, carry, cfg, (time.perf_counter() - begin) * 1000, (merged - begin) * 1000))
        _save(spark, store, r, st, trace[-1])
    return _finish(st, cfg, trace)


def pack_patches(pts: DataFrame, path: str, key: str = "row_id") -> DataFrame:
    """(patch_id, n, x, m) in the folder ``path``: a row a patch, its points in order of their key and their masses as bytes."""
    masses = "m" in pts.columns
    schema = "patch_id int, n int, x binary, m binary"

    def packed(held: list[pa.RecordBatch]) -> pa.RecordBatch:
        t = pa.Table.from_batches(held)
        b = t.take(pc.sort_indices(t, [(key, "ascending")])).combine_chunks().to_batches()[0]
        cols = [pa.array([b.column(0)[0].as_py()], pa.int32()), pa.array([len(t)], pa.int32()), pa.array([points_of(b).tobytes()], pa.binary()), pa.array([masses_of(b).tobytes() if masses else None], pa.binary())]
        return pa.RecordBatch.from_arrays(cols, names=["patch_id", "n", "x", "m"])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from map(packed, _by_patch(batches))

    cols = dict.fromkeys(["patch_id", key, "x", *(["m"] if masses else [])])
    dealt = pts.select(*cols).repartition("patch_id").sortWithinPartitions("patch_id")
    dealt.mapInArrow(work, schema).write.parquet(path)
    return pts.sparkSession.read.parquet(path)


def _by_patch(batches: Iterator[pa.RecordBatch]) -> Iterator[list[pa.RecordBatch]]:
    """Rows of one patch after another, as slices of batches that are ordered by their first column."""
    held, at = [], None
    for b in batches:
        ids = np.asarray(b.column(0))
        for a, e in zip(*_runs_of(ids), strict=True):
            if held and ids[a] != at:
                yield held
                held = []
            at = ids[a]
            held.append(b.slice(a, e - a))
    if held:
        yield held


def fit_packed(packed: DataFrame, cfg: Config) -> Fit:
    """Rounds over ``pack_patches``, whose patches are dealt to partitions once; a job runs those of its round alone.

    A partition has one patch of a round, or as many as let all of them begin at once on the cores there are.
    """
    sizes = {r.patch_id: r.n for r in packed.select("patch_id", "n").collect()}  # a number a patch
    if (most := max(sizes.values(), default=0)) > MAX_ROWS:
        raise ValueError(f"a patch of {most} rows is more than a task should hold; cut the points in more patches")
    rounds = -(-(max(sizes, default=-1) + 1) // cfg.workers)
    each = -(-cfg.workers // packed.sparkSession.sparkContext.defaultParallelism)
    tasks = -(-cfg.workers // each)
    place = F.floor(F.col("patch_id") / cfg.workers) * tasks + F.floor(F.pmod("patch_id", F.lit(cfg.workers)) / each)
    rdd = packed.select("patch_id", "n", "x", "m").repartitionById(max(1, rounds * tasks), place.cast("int")).rdd
    st, trace = None, []
    for r in range(rounds):
        own = [p for p in range(r * cfg.workers, (r + 1) * cfg.workers) if p in sizes]
        if not own:
            continue
        begin = time.perf_counter()
        if st is not None and cfg.gamma != 1.0:
            st = merge.decay(st, cfg.gamma)
        carry = _carry(st, cfg, len(own))
        merged = time.perf_counter()
        got = sorted(packed.sparkSession.sparkContext.runJob(rdd, _work_on(carry, cfg), range(r * tasks, (r + 1) * tasks)))
        rows = [_Row(run, i, *v) for run, sums, *rest in got for i, v in enumerate(zip(np.frombuffer(sums[0]).reshape(len(sums[1]) // 8, -1), np.frombuffer(sums[1]), *([x] * (len(sums[1]) // 8) for x in rest), strict=True))]
        new = _stats_of(rows)
        if not cfg.feedback and st is not None:
            new = merge.together([st, merge.Stats(new.vsum, new.n, new.run + cfg.workers * r)])
        st = new
        trace.append(_trace_row(r, rows, carry, cfg, (time.perf_counter() - begin) * 1000, (merged - begin) * 1000))
    return _finish(st, cfg, trace)


_Row = namedtuple("_Row", [name for name, _ in _COLUMNS])


def _work_on(carry: tuple | None, cfg: Config):
    def work(rows: Iterator) -> Iterator[tuple]:
        for row in rows:
            began = time.perf_counter()
            x = np.frombuffer(row.x).reshape(row.n, -1)
            m = np.ones(row.n) if row.m is None else np.frombuffer(row.m)
            w, s, n, evals = cluster_block(x, m, carry, cfg)
            err = kernels.quantization_error(x, m, w)
            seen = len(x) + (0 if carry is None else len(carry[0]))
            yield row.patch_id % cfg.workers, (s.tobytes(), n.tobytes()), len(x), (time.perf_counter() - began) * 1000, err, seen, evals

    return work


def _save(spark: SparkSession, store: str | None, r: int, st: merge.Stats, row: dict) -> None:
    if store:
        text = json.dumps({"vsum": st.vsum.tolist(), "n": st.n.tolist(), "run": st.run.tolist(), "trace": row})
        spark.createDataFrame([(text,)], "value string").coalesce(1).write.mode("overwrite").text(f"{store}/round={r}")


def _load(spark: SparkSession, store: str | None, r: int):
    if not store:
        return None
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{store}/round={r}/_SUCCESS")
    if not path.getFileSystem(spark._jsc.hadoopConfiguration()).exists(path):
        return None
    got = json.loads(spark.read.text(f"{store}/round={r}").first()[0])
    return merge.Stats(np.array(got["vsum"]), np.array(got["n"]), np.array(got["run"])), got["trace"]


def fit_barrier(pts: DataFrame, cfg: Config, key: str = "row_id", patch_rows: int | None = None) -> Fit:
    """One job: C tasks over C partitions, statistics exchanged by all-gather after every block; points are read once.

    With ``patch_rows`` partitions are taken as they are (``pts`` has C of them) and cut in blocks of so many rows; without,
    ``pts`` has patch and run ids, is dealt by run, and blocks are its patches.
    """
    dealt = patch_rows is None
    names = ["patch_id", key, "x"] if dealt else ["x"]
    names += ["m"] if "m" in pts.columns else []
    if dealt:
        src = pts.repartitionById(cfg.workers, F.col("run_id")).sortWithinPartitions("patch_id", key).select(*names)
    else:
        src = pts.select(*names)

    def patches(batches: Iterator[pa.RecordBatch]):
        yield from map(patching._block, _by_patch(batches))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ctx = BarrierTaskContext.get()
        me, blocks = ctx.partitionId(), patches(batches) if dealt else patching.reblock(batches, patch_rows)
        st, r = None, 0
        block = next(blocks, None)
        while True:
            flags = ctx.allGather("1" if block is not None else "0")
            receivers = flags.count("1")
            if not receivers:
                break
            if st is not None and cfg.gamma != 1.0:
                st = merge.decay(st, cfg.gamma)
            began, text, carry = time.perf_counter(), "", _carry(st, cfg, receivers)
            if block is not None:
                x, m = block
                w, s, n, evals = cluster_block(x, m, carry, cfg)
                ms, err = (time.perf_counter() - began) * 1000, kernels.quantization_error(x, m, w)
                seen = len(x) + (0 if carry is None else len(carry[0]))
                text = json.dumps([len(x), ms, err, seen, evals, base64.b64encode(np.hstack([s, n[:, None]]).tobytes()).decode()])
            got = [(i, json.loads(t)) for i, t in enumerate(ctx.allGather(text)) if t]
            parts = []
            for i, (*_, raw) in got:
                a = np.frombuffer(base64.b64decode(raw)).reshape(cfg.k, -1)
                parts.append(merge.Stats(a[:, :-1].copy(), a[:, -1].copy(), np.full(cfg.k, i)))
            new = merge.together(parts)
            st = new if cfg.feedback or st is None else merge.together([st, merge.Stats(new.vsum, new.n, new.run + cfg.workers * r)])
            if me == 0:
                for (i, (rows, ms, err, seen, evals, _)), p in zip(got, parts, strict=True):
                    yield _emit(r * cfg.workers + i, p.vsum, p.n, rows, ms, err, seen, evals)
            block, r = next(blocks, None), r + 1

    rows = sorted(src.mapInArrow(work, OUT, barrier=True).collect(), key=lambda x: (x.run_id, x.proto_id))
    trace, st = [], None
    for r in sorted({x.run_id // cfg.workers for x in rows}):
        own = [x for x in rows if x.run_id // cfg.workers == r]
        st = _stats_of(own) if cfg.feedback or st is None else merge.together([st, _stats_of(own)])
        trace.append({"round": r, "receivers": len({x.run_id for x in own}), "rows": sum({x.run_id: x.rows for x in own}.values()), "mass": sum(x.n for x in own), "max_block": max(x.seen for x in own), "ms": max(x.ms for x in own), "dist_evals": sum({x.run_id: x.evals for x in own}.values())})
    return _finish(st, cfg, trace)


def _runs_of(ids: np.ndarray) -> tuple[list[int], list[int]]:
    edge = np.flatnonzero(np.diff(ids)) + 1
    return [0, *edge.tolist()] if len(ids) else [], [*edge.tolist(), len(ids)] if len(ids) else []


def fit_expr(pts: DataFrame, cfg: Config, key: str = "row_id") -> Fit:
    """Rounds as Catalyst plans: rows and carried points of all runs of a round together, codebooks joined by run.

    One aggregation an epoch with (run, prototype) as key; what moves is one row a task, run and prototype.
    """
    if cfg.steady or cfg.kernel is not None:
        raise ValueError("this engine runs whole-patch epochs of the rank-weighted method alone")
    spark = pts.sparkSession
    plan = {}
    for r in pts.select("round_id", "run_id").distinct().collect():
        plan.setdefault(r.round_id, []).append(r.run_id)
    n = len(pts.select("x").first().x)
    m = F.col("m").cast("double") if "m" in pts.columns else F.lit(1.0)
    st, trace = None, []
    for r in sorted(plan):
        began = time.perf_counter()
        if st is not None and cfg.gamma != 1.0:
            st = merge.decay(st, cfg.gamma)
        runs = sorted(plan[r])
        carry = _carry(st, cfg, len(runs))
        own = pts.where(F.col("round_id") == r).select("run_id", F.col(key).alias("k"), "x", m.alias("m"))
        books = _starts(own, runs, carry, cfg)
        rows = own.select("run_id", "x", "m")
        if carry is not None and len(carry[0]):
            extra = spark.createDataFrame([(c.tolist(), float(v)) for c, v in zip(*carry[:2], strict=True)], "x array<double>, m double")
            rows = rows.unionByName(extra.crossJoin(spark.createDataFrame([(c,) for c in runs], "run_id int")).select("run_id", "x", "m"))
        count = own.groupBy("run_id").count().collect()
        sizes = {x.run_id: x["count"] for x in count}
        for lam in neighborhood.schedule(cfg.lam0, cfg.lam_end, patching.epochs_for(max(sizes.values()), cfg.epochs)):
            got = _epoch(rows, books, lam, n)
            books = {c: kernels.step(*got[c], books[c]) for c in runs}
        hard = _epoch(rows, books, None, n)
        st = merge.together([merge.Stats(hard[c][0], hard[c][1], np.full(cfg.k, c)) for c in runs])
        trace.append({"round": r, "receivers": len(runs), "rows": sum(sizes.values()), "mass": float(st.n.sum()), "ms": (time.perf_counter() - began) * 1000})
    return _finish(st, cfg, trace)


def _starts(own: DataFrame, runs: list[int], carry: tuple | None, cfg: Config) -> dict[int, np.ndarray]:
    """Start centres of each run: its k distinct rows that come first by key; at most k rows a run reach the driver."""
    if cfg.start is not None:
        return {c: np.array(cfg.start, float) for c in runs}
    from pyspark.sql.window import Window as W

    first = own.groupBy("run_id", "x").agg(F.min("k").alias("k")).withColumn("r", F.row_number().over(W.partitionBy("run_id").orderBy("k"))).where(F.col("r") <= cfg.k)
    rows = sorted(first.collect(), key=lambda x: (x.run_id, x.r))
    return {c: start_centers(np.array([x.x for x in rows if x.run_id == c]), carry, cfg.k, None, None, 0) for c in runs}


def _epoch(rows: DataFrame, books: dict[int, np.ndarray], lam: float | None, n: int) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """Weighted sums and masses by run; without ``lam`` those of the winners alone."""
    spark = rows.sparkSession
    cb = spark.createDataFrame([(c, w.tolist()) for c, w in books.items()], "run_id int, cb array<array<double>>")
    at = rows.join(F.broadcast(cb), "run_id")  # one row a run
    at = at.withColumn("d", F.transform("cb", lambda w: geometry.sq_distance(F.col("x"), w)))
    if lam is None:
        at = at.withColumn("w", geometry.winner(F.col("d"))).withColumn("h", F.transform("d", lambda v, i: F.when(i == F.col("w"), F.lit(1.0)).otherwise(F.lit(0.0))))
    else:
        at = at.withColumn("r", geometry.ranks(F.col("d"))).withColumn("h", neighborhood.rank_weight(F.col("r"), lam))
    at = at.select("run_id", "x", "m", F.posexplode("h").alias("proto_id", "h")).where(F.col("h") > 0).withColumn("h", F.col("h") * F.col("m"))
    sums = at.groupBy("run_id", "proto_id").agg(*[F.sum(F.col("h") * F.col("x")[i]).alias(f"s{i}") for i in range(n)], F.sum("h").alias("n"))
    out = {c: (np.zeros_like(w), np.zeros(len(w))) for c, w in books.items()}
    for r in sums.collect():
        out[r.run_id][0][r.proto_id] = [r[f"s{i}"] for i in range(n)]
        out[r.run_id][1][r.proto_id] = r.n
    return out


ENGINES = {"rounds": fit_rounds, "barrier": fit_barrier, "expr": fit_expr}


def fit_parallel_patch_ng(pts: DataFrame, k: int, workers: int, patches: int | None = None, engine: str = "rounds", key: str = "row_id", order: str = "hash", patch_rows: int = PATCH_ROWS, **options) -> Fit:
    """The parallel single-pass fit; ``pts`` gets its patches here unless ``order`` is ``given``.

    Without ``patches`` the rows are counted and cut in patches of about ``patch_rows``, so that a patch, which one task
    holds, doesn't grow with the data. Engine ``rounds`` stages the points in the shared folder first and deletes them after.
    """
    cfg = Config(k=k, workers=workers, **options)
    if patches is None and order != "given":
        patches = patching.patches_for(pts.count(), patch_rows)
    planned = patching.plan_rounds(pts, workers, patches, key, order)
    if engine != "rounds":
        return ENGINES[engine](planned, cfg, key=key)
    path = tables.new_folder(pts.sparkSession, "rounds")
    try:
        many = patches is not None and patches > MANY_ROUNDS * workers and order != "given" and cfg.restart == "reinit"
        fit = fit_packed(pack_patches(planned, path, key), cfg) if many else fit_rounds(tables.stage_rounds(planned, path, key, patches), cfg, key)
    finally:
        tables.remove(pts.sparkSession, path)
    for i, row in enumerate(fit.trace):
        row["scans"] = int(i == 0)
    return fit


def fit_patch_ng(pts: DataFrame, k: int, patches: int, **options) -> Fit:
    """One worker: patch after patch."""
    return fit_parallel_patch_ng(pts, k, 1, patches, **options)


def fit_patch_kmeans(pts: DataFrame, k: int, patches: int, epochs: int = 10, **options) -> Fit:
    return fit_parallel_patch_ng(pts, k, 1, patches, kernel=kernels.KMeansKernel(epochs), **options)


def fit_parallel_patch_kmeans(pts: DataFrame, k: int, workers: int, patches: int | None, epochs: int = 10, restarts: int = 1, seed: int = 0, **options) -> Fit:
    """Hard clusters in parallel patches; sensitive to its start, so of several restarts the one of least error over all rows."""
    fits = [fit_parallel_patch_ng(pts, k, workers, patches, kernel=kernels.KMeansKernel(epochs), seed=seed + r, **options) for r in range(restarts)]
    if restarts == 1:
        return fits[0]
    errors = pts.agg(*[F.avg(F.array_min(geometry.sq_distances(F.col("x"), f.centers))) for f in fits]).first()
    return fits[int(np.argmin(errors))]


def grow(fit_once, k0: int, k_max: int, max_error: float, pts: DataFrame, key: str = "row_id") -> tuple[list[list[float]], list[dict]]:
    """Round after round, split the prototype of the largest error while the error is above ``max_error`` and k below ``k_max``.

    ``fit_once(round_points, centers)`` clusters one round from given centres; errors add up over runs like statistics.
    """
    centers, trace = None, []
    for r in sorted(x.round_id for x in pts.select("round_id").distinct().collect()):
        own = pts.where(F.col("round_id") == r)
        if centers is None:
            centers = [list(x.x) for x in own.select(F.md5(F.col(key).cast("string")).alias("h"), "x").orderBy("h").limit(k0).collect()]
        centers = fit_once(own, centers)
        d = geometry.sq_distances(F.col("x"), centers)
        errors = own.select(d.alias("d")).select(geometry.winner(F.col("d")).alias("w"), F.array_min("d").alias("e")).groupBy("w").agg(F.sum("e").alias("e"), F.count("*").alias("n")).collect()
        mean = sum(x.e for x in errors) / sum(x.n for x in errors)
        trace.append({"round": r, "k": len(centers), "error": mean})
        if mean > max_error and len(centers) < k_max:
            worst = max(errors, key=lambda x: x.e)
            far = (worst.e / worst.n) ** 0.5 / 2
            old = centers[worst.w]
            centers[worst.w] = [v + (far if i == 0 else 0.0) for i, v in enumerate(old)]
            centers.append([v - (far if i == 0 else 0.0) for i, v in enumerate(old)])
    return centers, trace
