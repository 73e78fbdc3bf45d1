"""Sweeps at size: fits over all rows without a task that holds them, patches moved once for settings alike."""

import tracemalloc
from hashlib import md5
from threading import Barrier

import numpy as np
import pytest
from conftest import TINY
from pyspark.sql import functions as F

from protoclust.functions.neighborhood import schedule
from protoclust.operators import batch, kernel
from protoclust.plans import experiments, parallel
from protoclust.sources import fixtures, tables


def points(spark):
    return fixtures.stored_clouds11(spark, TINY, 20).select(F.col("row_key").alias("row_id"), "x", "label")


def test_whole_fits_need_no_whole_task(spark, monkeypatch):
    """Plain epochs and hard clusters over all rows, a fold left out, are the one task's, whose limit of rows doesn't bind."""
    pts = points(spark)
    plain = {"epochs": 6, "start": tuple(map(tuple, fixtures.CENTERS))}
    each = [experiments.Setting("a", 1, 1, options=plain), experiments.Setting("b", 1, 1, 3, options=plain), experiments.Setting("c", 1, 1, options={**plain, "kernel": kernel.KMeansKernel(4)})]
    want = experiments.fit_many(pts, each, 11)
    monkeypatch.setattr(experiments, "WHOLE_ROWS", 0)
    monkeypatch.setattr(parallel, "MAX_ROWS", 100)
    for a, b in zip(want, experiments.fit_many(pts, each, 11), strict=True):
        assert np.allclose(a.centers, b.centers) and np.allclose(a.masses, b.masses)
        assert [a.trace[0][n] for n in ("rows", "dist_evals")] == [b.trace[0][n] for n in ("rows", "dist_evals")]


def test_patches_move_once_for_settings_alike(spark, monkeypatch):
    """Forty starts and folds of one cut: at most as many copies of a patch as there are cores, not forty."""
    each = [experiments.Setting("a", 4, 20, f, options={"epochs": 2, "seed": s}) for s in range(4) for f in range(10)]
    moved, load = spark.sparkContext.accumulator(0), experiments._load

    def counted(batches):
        out = load(batches)
        moved.add(len(out[0]))
        return out

    monkeypatch.setattr(experiments, "_load", counted)
    pts = points(spark)
    fits = experiments.fit_many(pts, each, 11)
    rows = pts.count()
    assert 0 < moved.value <= rows * spark.sparkContext.defaultParallelism
    assert all(sum(f.masses) < rows for f in fits) and sum(sum(f.masses) for f in fits[:10]) == pytest.approx(9 * rows)


def test_weights_by_columns():
    rnd = np.random.default_rng(0)
    x, w = rnd.integers(0, 4, (500, 3)).astype(float), rnd.integers(0, 4, (11, 3)).astype(float)
    for lam in (10.0, 1.0, 0.1, 0.01, 0.0):
        for mode in ("inclusive", "strict", "dense_order"):
            for shift in ("row", "one", "none"):
                d = kernel.sq_distances(x, w)
                assert np.allclose(kernel._column_weights(kernel._columns(x, w), lam, mode, shift).T, kernel.weights(d, lam, mode, shift), atol=0, rtol=1e-12)


def test_settled_ranks_need_no_passes(monkeypatch):
    """A long schedule stops looking at rows once no rank changes any more, and ends where all its passes would end."""
    rnd = np.random.default_rng(0)
    x = np.array(fixtures.CENTERS)[rnd.integers(0, 11, 4000)] + rnd.standard_normal((4000, 2)) / 3
    m, lambdas, passes = rnd.integers(1, 4, 4000).astype(float), schedule(epochs=64), []
    want = x[:11]
    for lam in lambdas:
        want = kernel.step(*kernel.partial_sums(x, m, want, lam), want)
    sums = kernel.partial_sums
    monkeypatch.setattr(kernel, "partial_sums", lambda *a: passes.append(1) or sums(*a))
    assert np.allclose(kernel.batch_ng(x, m, x[:11], lambdas), want, rtol=0, atol=1e-9)
    assert len(passes) < 48


def test_passes_take_the_same_memory_again():
    """A pass over many rows takes new memory for small arrays alone, and two calls don't mix their distances up."""
    rnd = np.random.default_rng(0)
    x, w = rnd.standard_normal((kernel.ROWS * 4, 2)), rnd.standard_normal((11, 2))
    m = np.ones(len(x))
    want = kernel.weights(kernel.sq_distances(x, w), 1.0).T
    top, low = kernel.partial_sums(x, m, w, 1.0)
    assert np.allclose(top, want @ x) and np.allclose(low, want.sum(axis=1))
    tracemalloc.start()
    kernel.partial_sums(x, m, w, 1.0)
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert most < 2 * 8 * 11 * kernel.ROWS


def test_online_steps_are_those_of_single_rows():
    """Runs of rows at once end where a step a row ends, with far fewer looks at ranks than rows."""
    rnd = np.random.default_rng(0)
    x = np.array(fixtures.CENTERS)[rnd.integers(0, 11, 20000)] + rnd.standard_normal((20000, 2)) / 3**0.5
    s = np.arange(len(x)) / (len(x) - 1)
    for eps0 in (0.5, 1.0):
        lam, eps, w = 10 * 0.001**s, eps0 * 0.01**s, x[:11].copy()
        for row, a, e in zip(x, lam, eps, strict=True):
            w += (e * kernel.weights(((w - row) ** 2).sum(axis=1)[None], a)[0])[:, None] * (row - w)
        assert np.allclose(kernel.online_ng(x, x[:11], lam, eps), w, rtol=0, atol=1e-9)


def test_online_fit_sorts_in_many_tasks(spark):
    """All rows once, in hashed order, whatever the tasks that sorted them."""
    pts = points(spark)
    rows = sorted((md5(r.row_id.encode()).hexdigest(), list(r.x)) for r in pts.collect())
    x, s = np.array([v for _, v in rows]), np.arange(len(rows)) / (len(rows) - 1)
    want = kernel.online_ng(x, x[:11], 10 * 0.001**s, 0.5 * 0.01**s)
    assert np.allclose(batch.fit_online_ng(pts, 11, passes=1), want, rtol=0, atol=1e-9)


def test_starts_sort_no_more_rows_than_needed():
    """Start rows are those that a sort of all rows as records gave, without its memory."""
    rnd = np.random.default_rng(0)
    for x in (rnd.integers(0, 3, (5000, 2)).astype(float), rnd.standard_normal((200_000, 2)), np.zeros((50, 2))):
        distinct = x[np.sort(np.unique(x, axis=0, return_index=True)[1])]
        for seed in (0, 1):
            want = distinct[np.random.default_rng(seed).permutation(len(distinct))] if seed else distinct
            tracemalloc.start()
            got = parallel.start_centers(x, None, 7, None, None, seed)
            most = tracemalloc.get_traced_memory()[1]
            tracemalloc.stop()
            assert np.array_equal(got, want[:7][np.arange(7) % len(want[:7])])
            assert len(x) < 200_000 or most < (x.nbytes * 3 if seed else x.nbytes // 10)


def test_grid_ranks_few_rows(monkeypatch):
    """Sums of a grid are those of all rows, also with outliers, masses and equal centres, and few rows are ranked one by one."""
    rnd = np.random.default_rng(0)
    x = np.vstack([np.array(fixtures.CENTERS)[rnd.integers(0, 11, 60_000)] + rnd.standard_normal((60_000, 2)) / 2, rnd.standard_normal((50, 2)) * 1e4, np.zeros((3000, 2))])
    m, w, seen = rnd.integers(1, 4, len(x)).astype(float), x[:11], []
    grid, ordered = kernel.Grid(x, m), kernel._ordered
    line = np.array([[i, 0.0] for i in range(11)])
    for at in (w, w * 1e-3 + 5, w[[0] * 5 + list(range(6))], line, line[:, ::-1], np.vstack([w[:10], w[:1] + 1e-14])):
        for lam in (10.0, 0.5, 0.1, 0.02):
            want, got = kernel.partial_sums(x, m, at, lam), grid.partial_sums(at, lam)
            assert all(np.allclose(a, b, rtol=1e-9, atol=1e-6) for a, b in zip(got, want, strict=True))
    monkeypatch.setattr(kernel, "_ordered", lambda v, c: seen.append(len(v)) or ordered(v, c))
    grid.partial_sums(np.array(fixtures.CENTERS), 1.0)
    assert 0 < sum(seen) < len(x) * 0.7


def test_long_schedules_end_when_nothing_moves(monkeypatch):
    """A codebook that a step of the nearest rows leaves as it is ends the fit, where all its steps would end."""
    rnd = np.random.default_rng(0)
    x = np.array(fixtures.CENTERS)[rnd.integers(0, 11, 60_000)] + rnd.standard_normal((60_000, 2)) / 3
    m, lambdas, steps = np.ones(len(x)), schedule(epochs=120), []
    want = x[:11]
    for lam in lambdas:
        want = kernel.step(*kernel.partial_sums(x, m, want, lam), want)
    one = kernel.step
    monkeypatch.setattr(kernel, "step", lambda *a: steps.append(1) or one(*a))
    assert np.allclose(kernel.batch_ng(x, m, x[:11], lambdas), want, rtol=0, atol=1e-9)
    assert len(steps) < 90


def test_whole_fits_and_rounds_go_side_by_side(spark, monkeypatch):
    """Steps over all rows don't wait for the rounds of patches nor these for them, and a step's few folders make work for several tasks."""
    pts, began = points(spark).repartition(8), Barrier(2)
    each = [experiments.Setting("a", 1, 1, options={"epochs": 2}), experiments.Setting("b", 4, 4, options={"epochs": 2})]
    want = experiments.fit_many(pts, each, 11)
    staged, path = experiments.stage(pts, each)
    files = [f for f in staged.inputFiles() if "stage=7/" in f]
    tables.remove(spark, path)
    assert len(files) > 1
    monkeypatch.setattr(experiments, "WHOLE_ROWS", 0)
    for name in ("fit_whole", "_in_rounds"):
        monkeypatch.setattr(experiments, name, lambda *a, f=getattr(experiments, name): began.wait(60) is None or f(*a))
    got = experiments.fit_many(pts, each, 11)
    assert [sum(f.masses) for f in got] == [sum(f.masses) for f in want] and np.allclose(got[1].centers, want[1].centers)


def test_sums_of_many_values_by_products(monkeypatch):
    """Hard sums of 56 values take no pass a value, ties go to the first centre, and a second rank too light to be seen isn't ranked."""
    rnd = np.random.default_rng(0)
    x, m = rnd.standard_normal((3000, 56)), rnd.integers(1, 4, 3000).astype(float)
    w = np.vstack([x[:9], x[:1]])
    own = kernel.sq_distances(x, w[:9]).argmin(axis=1)
    monkeypatch.setattr(np, "bincount", None)
    top, low = kernel.stats(x, m, w)
    assert low[9] == 0 and np.allclose(low[:9], [m[own == j].sum() for j in range(9)]) and np.allclose(top[:9], [(x * m[:, None])[own == j].sum(axis=0) for j in range(9)])
    monkeypatch.setattr(kernel, "_column_ranks", None)
    assert np.allclose(kernel.partial_sums(x, m, x[:9], 0.1)[1], low[:9])
