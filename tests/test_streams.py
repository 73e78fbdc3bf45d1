"""Streams against their batch twins, replay, and the sweeps."""

import numpy as np
import pandas as pd
import pytest
from conftest import TINY, duck, same

from protoclust import registry
from protoclust.plans import experiments, parallel
from protoclust.sources import fixtures
from protoclust.streaming import rounds


@pytest.mark.parametrize("name", ["q_stream_late", "q_stream_dedupe"])
def test_stream_and_twin(spark, name):
    df = registry.queries()[name](spark, TINY)
    twin = duck(TINY).execute(registry.oracles()[name])
    names = [c[0] for c in twin.description]
    got = pd.DataFrame([list(r) for r in df.collect()], columns=df.columns, dtype=object)
    same(got, pd.DataFrame(twin.fetchall(), columns=names, dtype=object))


@pytest.mark.parametrize("name", ["q_stream_rounds", "q_stream_state"])
def test_streams_keep_mass(spark, name):
    rows = registry.queries()[name](spark, TINY).collect()
    assert len(rows) == 5
    assert sum(r.mass for r in rows) == pytest.approx(1000, abs=1e-2)


def test_replayed_batch_changes_nothing(spark, tmp_path):
    pts, cfg, store = fixtures.events9(spark, TINY), parallel.Config(k=3, workers=2), str(tmp_path)
    rounds.step(pts, 0, store, cfg)
    first = rounds.result(spark, store, cfg)
    rounds.step(pts.limit(10), 0, store, cfg)
    assert rounds.result(spark, store, cfg).centers == first.centers


def test_empty_batch_carries_on(spark, tmp_path):
    pts, cfg, store = fixtures.events9(spark, TINY), parallel.Config(k=3, workers=2), str(tmp_path)
    rounds.step(pts, 0, store, cfg)
    rounds.step(pts.where("false"), 1, store, cfg)
    fit = rounds.result(spark, store, cfg)
    assert len(fit.trace) == 2 and sum(fit.masses) == pytest.approx(1000)


def test_sweep_keeps_mass_and_measures(spark):
    pts = fixtures.clouds11(spark, TINY, 20).selectExpr("row_key AS row_id", "x", "label")
    settings = [experiments.Setting("a", 1, 6), experiments.Setting("b", 3, 6), experiments.Setting("c", 2, 4, fold=0)]
    fits = experiments.fit_many(pts, settings, 11)
    n = pts.count()
    assert [round(sum(f.masses)) for f in fits[:2]] == [n, n]
    rows = sorted(experiments.measure(pts, settings, [fixtures.CENTERS] * 3).collect(), key=lambda r: r.cfg)
    assert rows[0].rows == n and rows[2].rows + round(sum(fits[2].masses)) == n
    assert min(r.accuracy for r in rows) > 0.99 and np.isfinite(rows[0].error)
