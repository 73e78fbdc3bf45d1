"""Many fits side by side: every setting (workers, patches, fold, merge, order, start) advances by one round in one job.

A sweep of S settings costs as many jobs as its longest setting has rounds, not their sum. Points are staged once, packed in
blocks, in folders by their place in the hashed order; a job reads the folders that its round needs and deals their blocks
to tasks, once for all settings that train on the same patches. A batch fit is a setting of one patch; beyond WHOLE_ROWS
its rows stay spread over tasks.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark import inheritable_thread_target
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import neighborhood
from ..operators import kernel as kernels
from ..operators import merge
from ..operators.batch import points_of
from ..sources import tables
from . import parallel, patching

#: Folders that points are staged in, by place in the hashed order, and parts that a folder's blocks are dealt to, so that a step over few folders has work for all cores.
STAGES, FILES = 100, 4
#: Bytes of points that a task packs at a time, and rows up to which a fit over all of them is one task's.
PACKED, WHOLE_ROWS = 32 << 20, 4_000_000
#: Columns of a block, their types, and what stands for no label.
KIND = {"place": np.int64, "x": np.float64, "fold": np.int8, "m": np.float64, "label": np.int32}
BLOCK, NO_LABEL = list(KIND), -(1 << 31)
COUNTS = "cfg int, w int, label int, trained long, tested long, e double"

OUT = "cfg int, " + ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in parallel.OUT)


@dataclass(frozen=True)
class Setting:
    """One fit of a sweep; ``fold`` is left out of it, ``order`` deals rows by ``hash`` or by the column ``sort`` (0 to 1)."""

    name: str
    workers: int
    patches: int
    fold: int | None = None
    order: str = "hash"
    options: dict = field(default_factory=dict)

    def config(self, k: int) -> parallel.Config:
        return parallel.Config(k=k, workers=self.workers, **self.options)


def _unit(h: Column, start: int) -> Column:
    """Eight hex digits of a hash as a number from 0 to below 1."""
    return F.conv(F.substring(h, start, 8), 16, 10).cast("long") / F.lit(float(1 << 32))


def _cells(settings: list[Setting]) -> dict[str, Column]:
    """A patch number for each way to cut the rows that the settings have; rows alike in all of them may share a block."""
    by = {(s.order, s.patches): F.col("u") if s.order == "hash" else F.col("sort") for s in settings}
    return {_cell(*c): F.least(F.floor(v * c[1]), F.lit(c[1] - 1)).cast("int") for c, v in sorted(by.items(), key=lambda e: e[0])}


def _cell(order: str, patches: int) -> str:
    return f"p_{order}_{patches}"


def pack(pts: DataFrame, settings: list[Setting], key: str = "row_id") -> DataFrame:
    """Points in blocks: a row a block, whose points lie in one stage and in one patch of every cut.

    A block has its points' place in hashed order, values, folds, masses and labels as bytes, so that what later moves
    between tasks is a few large values and no work is done a row outside numpy.
    """
    h, cells, masses, labels = F.md5(F.md5(F.col(key).cast("string"))), _cells(settings), "m" in pts.columns, "label" in pts.columns
    at = pts.withColumn("u", _unit(h, 1))
    at = at.select(
        F.floor(F.col("u") * STAGES).cast("int").alias("stage"), *[c.alias(n) for n, c in cells.items()], F.conv(F.substring(h, 17, 15), 16, 10).cast("long").alias("place"), F.floor(_unit(h, 9) * 10).cast("int").alias("fold"),
        *([F.col("label").cast("int").alias("label")] if labels else []), *([F.col("m").cast("double").alias("m")] if masses else []), "x",
    )
    ids = ["stage", *cells]
    schema = T.StructType([T.StructField(n, T.IntegerType()) for n in ids] + [T.StructField("n", T.IntegerType())] + [T.StructField(n, T.BinaryType()) for n in BLOCK])

    def blocks(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(held).combine_chunks().to_batches()[0]
        where = np.stack([np.asarray(t.column(i)) for i in range(len(ids))])
        order = np.lexsort(where[::-1])
        where, x = where[:, order], points_of(t)[order]
        edge = [0, *(np.flatnonzero((where[:, 1:] != where[:, :-1]).any(axis=0)) + 1).tolist(), len(x)]
        column = lambda name, kind: np.asarray(t.column(t.schema.get_field_index(name)).fill_null(NO_LABEL if name == "label" else 0), dtype=kind)[order]
        parts = {"place": column("place", np.int64), "x": x, "fold": column("fold", np.int8), "m": column("m", np.float64) if masses else None, "label": column("label", np.int32) if labels else None}
        for a, e in zip(edge[:-1], edge[1:], strict=True):
            row = [pa.array([v], pa.int32()) for v in where[:, a].tolist()] + [pa.array([e - a], pa.int32())]
            row += [pa.array([None if parts[n] is None else parts[n][a:e].tobytes()], pa.binary()) for n in BLOCK]
            yield pa.RecordBatch.from_arrays(row, names=schema.names)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for b in batches:
            if b.num_rows:
                held.append(b)
                size += b.nbytes
            if size > PACKED:
                yield from blocks(held)
                held, size = [], 0
        if held:
            yield from blocks(held)

    return at.mapInArrow(work, schema)


def stage(pts: DataFrame, settings: list[Setting], key: str = "row_id") -> tuple[DataFrame, str]:
    """The packed points in a folder a stage, so that a round reads only the folders of its patches; and where they are."""
    path = tables.new_folder(pts.sparkSession, "sweep")
    tasks = max(FILES * pts.sparkSession.sparkContext.defaultParallelism, int(pts.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    pack(pts, settings, key).repartition(tasks, "stage", F.pmod(F.spark_partition_id(), F.lit(FILES))).write.partitionBy("stage").parquet(path)
    return pts.sparkSession.read.parquet(path), path


def _load(batches: Iterator[pa.RecordBatch]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(points, masses, folds) of blocks in hashed order."""
    got, n = {name: [] for name in BLOCK}, 0
    for b in batches:
        for name in ("place", "x", "fold", "m"):
            i = b.schema.get_field_index(name)
            got[name] += [np.frombuffer(v, KIND[name]) for v in b.column(i).to_pylist() if v is not None]
    if not got["place"]:
        return np.empty((0, 0)), np.empty(0), np.empty(0, np.int8)
    order = np.argsort(np.concatenate(got.pop("place")), kind="stable")
    n, flat = len(order), np.concatenate(got.pop("x"))
    x = flat.reshape(n, -1)[order]
    del flat
    return x, np.concatenate(got["m"])[order] if got["m"] else np.ones(n), np.concatenate(got["fold"])[order]


def fit_many(pts: DataFrame, settings: list[Setting], k: int, key: str = "row_id") -> list[parallel.Fit]:
    """A fit for each setting."""
    staged, path = stage(pts, settings, key)
    try:
        return _advance(staged, settings, k)
    finally:
        tables.remove(pts.sparkSession, path)


def _advance(staged: DataFrame, settings: list[Setting], k: int) -> list[parallel.Fit]:
    cfgs = [s.config(k) for s in settings]
    fits: list = [None] * len(settings)
    whole = [i for i, s in enumerate(settings) if s.patches == 1 and s.workers == 1]
    if whole and staged.agg(F.sum("n")).first()[0] <= WHOLE_ROWS:
        whole = []
    rest = [i for i in range(len(settings)) if i not in whole]
    # side by side: neither the steps over all rows nor the later rounds have work for all cores
    with ThreadPoolExecutor(2) as pool:
        for which, fit in [(own, pool.submit(inheritable_thread_target(staged.sparkSession)(f), staged, [settings[i] for i in own], [cfgs[i] for i in own])) for own, f in ((whole, fit_whole), (rest, _in_rounds)) if own]:
            for i, got in zip(which, fit.result(), strict=True):
                fits[i] = got
    return fits


def _in_rounds(staged: DataFrame, settings: list[Setting], cfgs: list[parallel.Config]) -> list[parallel.Fit]:
    last = max(-(-s.patches // s.workers) for s in settings)
    stats, traces = [None] * len(settings), [[] for _ in settings]
    for r in range(last):
        runs = {i: min(s.workers, s.patches - r * s.workers) for i, s in enumerate(settings) if r * s.workers < s.patches}
        began = time.perf_counter()
        carry = {i: parallel._carry(stats[i], cfgs[i], n) for i, n in runs.items()}
        merge_ms = (time.perf_counter() - began) * 1000 / len(runs)
        got: dict[int, list] = {}
        for row in _round(staged, settings, r, carry, cfgs):
            got.setdefault(row.cfg, []).append(row)
        for i, rows in got.items():
            new = parallel._stats_of(rows)
            if not cfgs[i].feedback and stats[i] is not None:
                new.run = new.run + cfgs[i].workers * r
                new = merge.together([stats[i], new])
            stats[i] = new
            by_run = {x.run_id: x for x in rows}
            traces[i].append({
                "round": r, "receivers": len(by_run), "rows": sum(x.rows for x in by_run.values()), "ms": max(x.ms for x in by_run.values()), "task_ms": sum(x.ms for x in by_run.values()), "merge_ms": merge_ms,
                "dist_evals": sum(x.evals for x in by_run.values()), "max_block": max(x.seen for x in by_run.values()), "carry_rows": sum(x.seen - x.rows for x in by_run.values()), "mass": float(sum(x.n for x in rows)),
            })
    return [parallel._finish(st, cfg, tr) for st, cfg, tr in zip(stats, cfgs, traces, strict=True)]


def _round(staged: DataFrame, settings: list[Setting], r: int, carry: dict, cfgs: list) -> list:
    """The patches of one round of all settings; k rows a patch come back.

    Settings of one cut and number of workers train on the same patches, which move once for them, or in as many copies as
    leave no core idle; a task has one copy of one patch and some of those settings.
    """
    alike: dict[tuple, list[int]] = {}
    for i in carry:
        alike.setdefault((settings[i].order, settings[i].patches, settings[i].workers), []).append(i)
    cores = staged.sparkSession.sparkContext.defaultParallelism
    work = {a: len(members) * min(a[2], a[1] - r * a[2]) / a[1] for a, members in alike.items()}
    each = sum(work.values()) / (4 * cores)  # about the work of a job: one patch of all rows would keep the others waiting
    jobs, picks, low, high = [], [], 1.0, 0.0
    for (order, patches, workers), members in alike.items():
        at, first, last = F.col(_cell(order, patches)), r * workers, min((r + 1) * workers, patches)
        for c in range(n := min(cores, len(members), max(1, round(len(members) / patches / each)))):
            picks.append(F.when((at >= first) & (at < last), at - first + F.lit(len(jobs))))
            jobs += [(p - first, members[c::n]) for p in range(first, last)]
        low, high = min(low, first / patches if order == "hash" else 0.0), max(high, last / patches if order == "hash" else 1.0)
    here = staged.where(F.col("stage").between(int(low * STAGES), int(high * STAGES)))
    here = here.select(F.explode(F.array_compact(F.array(*picks))).alias("job"), "place", "x", "fold", "m").repartitionById(len(jobs), F.col("job"))
    shared = staged.sparkSession.sparkContext.broadcast((carry, cfgs, jobs, [s.fold for s in settings]))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        carried, known, dealt, folds = shared.value
        job = None

        def seen_first():
            nonlocal job
            for b in batches:
                if b.num_rows:
                    job = b.column(0)[0].as_py()
                    yield b

        every, masses, fold = _load(seen_first())
        if job is None:
            return
        run, members = dealt[job]
        for i in members:
            x, m = (every, masses) if folds[i] is None else (every[fold != folds[i]], masses[fold != folds[i]])
            if not len(x):
                continue
            began = time.process_time()
            w, s, n, evals = parallel.cluster_block(x, m, carried.get(i), known[i])
            ms = (time.process_time() - began) * 1000
            seen = len(x) + (0 if carried.get(i) is None else len(carried[i][0]))
            out = parallel._emit(run, s, n, len(x), ms, kernels.quantization_error(x, m, w), seen, evals)
            yield pa.RecordBatch.from_arrays([pa.array([i] * len(n), pa.int32()), *out.columns], names=["cfg", *out.schema.names])

    out = here.mapInArrow(work, OUT).collect()
    shared.destroy()
    return sorted(out, key=lambda x: (x.cfg, x.run_id, x.proto_id))


def _program(cfg: parallel.Config, rows: int) -> list[tuple[int, float | None]]:
    """Steps of a fit over all rows: (number of slices or 0 for all rows at once, range or None for hard clusters)."""
    if not cfg.steady:
        ker = cfg.kernel_for(rows)
        return [(0, lam) for lam in ker.lambdas] if isinstance(ker, kernels.NgKernel) else [(0, None)] * ker.epochs
    epochs = patching.epochs_for(rows, cfg.epochs)
    slices, hard = max(1, min(cfg.slices, rows // kernels.SLICE_ROWS)), min(2, epochs)
    lambdas = neighborhood.schedule(cfg.lam0, cfg.lam_end, (epochs - hard) * slices) or neighborhood.schedule(cfg.lam0, cfg.lam_end, 1)
    return [(slices, lam) for lam in lambdas[: (epochs - hard) * slices]] + [(0, lambdas[-1])] * hard


def fit_whole(staged: DataFrame, settings: list[Setting], cfgs: list[parallel.Config]) -> list[parallel.Fit]:
    """Fits over all rows as one patch that no task has to hold: a job a step, in which tasks sum block after block.

    All fits go side by side. A left-out fold weighs nothing. A slice is every so many-th stage and alone is read in its
    step. Start rows are the first ones in hashed order of one stage, for another seed in the order of another hash.
    """
    folds = [s.fold for s in settings]
    fits = [(i, c.seed + s) for i, c in enumerate(cfgs) for s in range(c.starts if c.steady else 1)]
    every = range(len(fits))

    def over(rows: DataFrame, each) -> dict[int, np.ndarray]:
        """Sums over blocks of the arrays that ``each(stage, points, masses, folds)`` yields with their number."""

        def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total, began = {}, time.process_time()
            for b in batches:
                for at, flat, fold, m in zip(*(b.column(i).to_pylist() for i in range(4)), strict=True):
                    fold = np.frombuffer(fold, np.int8)
                    m = np.ones(len(fold)) if m is None else np.frombuffer(m, np.float64)
                    for j, v in each(at, np.frombuffer(flat, np.float64).reshape(len(fold), -1), m, fold):
                        total[j] = total[j] + v if j in total else v
            ms = (time.process_time() - began) * 1000
            yield pa.RecordBatch.from_arrays([pa.array([-1, *total], pa.int32()), pa.array([np.array([ms]).tobytes(), *(v.tobytes() for v in total.values())], pa.binary())], names=["j", "v"])

        out: dict[int, np.ndarray] = {}
        for j, v in sorted((r.j, bytes(r.v)) for r in rows.select("stage", "x", "fold", "m").mapInArrow(work, "j int, v binary").collect()):
            out[j] = out.get(j, 0.0) + np.frombuffer(v, np.float64)
        return out

    def kept(i: int, m: np.ndarray, fold: np.ndarray) -> np.ndarray:
        return m if folds[i] is None else m * (fold != folds[i])

    spent = 0.0
    count = over(staged, lambda at, x, m, fold: ((i, np.array([len(x) if f is None else (fold != f).sum(), kept(i, m, fold).sum()], float)) for i, f in enumerate(folds)))
    programs = [_program(cfgs[i], int(count[i][0])) for i, _ in fits]
    books = _first_rows(staged, fits, cfgs, folds)
    for step in range(max(map(len, programs))):
        now = {j: programs[j][step] for j in every if step < len(programs[j])}
        cuts = {slices for slices, _ in now.values()}

        def sums(at, x, m, fold, now=now, step=step, books=books):
            for j, (slices, lam) in now.items():
                if not slices or at % slices == step % slices:
                    ms = kept(fits[j][0], m, fold)
                    top, low = kernels.stats(x, ms, books[j]) if lam is None else kernels.partial_sums(x, ms, books[j], lam)
                    yield j, np.hstack([top, low[:, None]])

        n = cuts.pop() if len(cuts) == 1 else 0
        got = over(staged.where(F.col("stage").isin(list(range(step % n, STAGES, n)))) if n else staged, sums)
        spent += got.pop(-1)[0]
        for j in got:
            v = got[j].reshape(len(books[j]), -1)
            books[j] = kernels.step(v[:, :-1], v[:, -1], books[j])

    def last(at, x, m, fold):
        for j, (i, _) in enumerate(fits):
            ms = kept(i, m, fold)
            s, n = kernels.stats(x, ms, books[j])
            yield j, np.append(np.hstack([s, n[:, None]]).ravel(), (kernels.nearest(x, books[j])[1] * ms).sum())

    got = over(staged, last)
    spent += got.pop(-1)[0]
    out = []
    for i, cfg in enumerate(cfgs):
        tried = [j for j, f in enumerate(fits) if f[0] == i]
        best = min(tried, key=lambda j: got[j][-1])
        v, rows = got[best][:-1].reshape(cfg.k, -1), int(count[i][0])
        passes = sum(1 / slices if slices else 1 for slices, _ in programs[best]) * len(tried) + (len(tried) if len(tried) > 1 else 0)
        ms = spent * len(tried) / len(fits)
        trace = {"round": 0, "receivers": 1, "rows": rows, "ms": ms, "task_ms": ms, "merge_ms": 0.0, "dist_evals": round(passes * rows * cfg.k), "max_block": rows, "carry_rows": 0, "mass": float(v[:, -1].sum())}
        out.append(parallel._finish(merge.Stats(v[:, :-1].copy(), v[:, -1].copy(), np.zeros(cfg.k, np.int64)), cfg, [trace]))
    return out


def _first_rows(staged: DataFrame, fits: list[tuple[int, int]], cfgs: list[parallel.Config], folds: list) -> list[np.ndarray]:
    """Start centres of each (setting, seed); k rows a task and fit reach the driver."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for place, flat, fold in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
                place, fold = np.frombuffer(place, np.int64), np.frombuffer(fold, np.int8)
                x = np.frombuffer(flat, np.float64).reshape(len(place), -1)
                for j, (i, seed) in enumerate(fits):
                    by = place if seed == 0 else (place.astype(np.uint64) * np.uint64(2 * seed + 0x9E3779B97F4A7C15) >> np.uint64(4)).astype(np.int64)
                    found = {}
                    for row in np.argsort(by, kind="stable").tolist():
                        if fold[row] != folds[i]:
                            found.setdefault(x[row].tobytes(), int(by[row]))
                        if len(found) == cfgs[i].k:
                            break
                    yield pa.RecordBatch.from_arrays([pa.array([j] * len(found), pa.int32()), pa.array(list(found.values()), pa.int64()), pa.array(list(found), pa.binary())], names=["j", "o", "x"])

    one = staged.where(F.col("stage") == staged.agg(F.min("stage")).first()[0]).select("place", "x", "fold")
    found = sorted((r.j, r.o, bytes(r.x)) for r in one.mapInArrow(work, "j int, o long, x binary").collect())
    out = []
    for j, (i, _) in enumerate(fits):
        rows = list(dict.fromkeys(x for at, _, x in found if at == j))[: cfgs[i].k]
        rows = [np.frombuffer(x, np.float64) for x in rows]
        out.append(np.array(cfgs[i].start, float) if cfgs[i].start is not None else np.array([rows[c % len(rows)] for c in range(cfgs[i].k)]))
    return out


def measure(pts: DataFrame, settings: list[Setting], books: list[list], key: str = "row_id") -> DataFrame:
    """(cfg, rows, error, accuracy): on the left-out fold where a setting has one, else on all rows.

    Prototypes get the most frequent label of the rows trained on (the smaller of equals). One pass over the points for all
    settings: what is shuffled is counts by setting, prototype and label, a few rows a task.
    """
    return _measured(pack(pts, settings, key), settings, books)


def _measured(packed: DataFrame, settings: list[Setting], books: list[list]) -> DataFrame:
    each = [(np.array(b, float), s.fold) for s, b in zip(settings, books, strict=True)]

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[tuple, np.ndarray] = {}
        for b in batches:
            for flat, folds, text in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
                fold = np.frombuffer(folds, np.int8)
                x = np.frombuffer(flat, np.float64).reshape(len(fold), -1)
                label = np.full(len(fold), NO_LABEL, np.int32) if text is None else np.frombuffer(text, np.int32)
                names, label = np.unique(label, return_inverse=True)
                for i, (w, out) in enumerate(each):
                    own, e = kernels.nearest(x, w)
                    at, size = own * len(names) + label, len(w) * len(names)
                    train, test = (np.ones(len(x)),) * 2 if out is None else ((fold != out).astype(float), (fold == out).astype(float))
                    sums = np.stack([np.bincount(at, weights=v, minlength=size) for v in (train, test, test * e)], axis=1)
                    for c in np.flatnonzero(np.bincount(at, minlength=size)):
                        to = (i, int(c) // len(names), int(names[c % len(names)]))
                        total[to] = total[to] + sums[c] if to in total else sums[c]
        if total:
            ids, sums = list(zip(*total, strict=True)), np.array(list(total.values()))
            labels = [None if v == NO_LABEL else v for v in ids[2]]
            yield pa.RecordBatch.from_arrays([pa.array(ids[0], pa.int32()), pa.array(ids[1], pa.int32()), pa.array(labels, pa.int32()), *(pa.array(sums[:, i].astype(np.int64)) for i in range(2)), pa.array(sums[:, 2])], names=COUNTS.replace(",", "").split()[::2])

    at = packed.select("x", "fold", "label").mapInArrow(work, COUNTS)
    n = at.groupBy("cfg", "w", "label").agg(F.sum("trained").alias("trained"), F.sum("tested").alias("tested"), F.sum("e").alias("e"))
    best = F.max(F.struct("trained", (-F.col("label")).alias("least"), F.col("tested")))
    by = n.groupBy("cfg", "w").agg(best.alias("b"), F.sum("tested").alias("tested"), F.sum("e").alias("e"))
    hit = F.sum(F.when(F.col("b.least").isNotNull(), F.col("b.tested")))
    return by.groupBy("cfg").agg(F.sum("tested").alias("rows"), (F.sum("e") / F.sum("tested")).alias("error"), (hit / F.sum("tested")).alias("accuracy"))


def sweep(pts: DataFrame, settings: list[Setting], k: int, key: str = "row_id") -> DataFrame:
    """One row a setting: its parameters, measures, work and time.

    ``path_ms`` is the time a machine with C free workers would take: in each round the slowest patch's CPU time, and the
    merges. Fits share the cores here, so this is taken inside the tasks.
    """
    staged, path = stage(pts, settings, key)
    try:
        fits = _advance(staged, settings, k)
        measured = pts.sparkSession.createDataFrame((found := _measured(staged, settings, [f.centers for f in fits])).collect(), found.schema)  # a row a setting
    finally:
        tables.remove(pts.sparkSession, path)
    total = lambda f, name: sum(t.get(name, 0) for t in f.trace)
    rows = [
        (
            i, s.name, s.workers, s.patches, s.fold, len(f.trace), 1, float(total(f, "ms") + total(f, "merge_ms")), float(total(f, "merge_ms")),
            int(total(f, "dist_evals")), int(total(f, "carry_rows")), int(max(t["max_block"] for t in f.trace)), int(total(f, "rows")),
        )
        for i, (s, f) in enumerate(zip(settings, fits, strict=True))
    ]
    names = "cfg int, name string, workers int, patches int, fold int, rounds int, scans int, path_ms double, merge_ms double, dist_evals long, carry_rows long, max_block long, trained long"
    runs = pts.sparkSession.createDataFrame(rows, names)
    return runs.join(F.broadcast(measured), "cfg").drop("cfg")
