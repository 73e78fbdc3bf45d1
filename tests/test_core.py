"""Worked examples of ranks, weights and merges, and a few queries against their SQL twins."""

import numpy as np
import pandas as pd
import pytest
from conftest import TINY, duck, same
from pyspark.sql import functions as F

from protoclust import registry
from protoclust.functions import geometry, neighborhood
from protoclust.operators import merge
from protoclust.plans import parallel
from protoclust.queries import core

TWINS = ("q_clouds11", "q_ranks_hof", "q_rank_weight", "q_assign", "q_accuracy", "q_parallel_round_concat", "q_merge_concat", "q_mass_invariant", "q_moment_invariant", "q_decay", "q_grouping_sets", "q_asof_model")


def test_ranks_of_ties(spark):
    d = F.array(F.lit(1.0), F.lit(1.0), F.lit(25.0))
    row = spark.range(1).select(*[geometry.ranks(d, mode).alias(mode) for mode in ("inclusive", "strict", "dense_order")], geometry.winner(d).alias("w")).first()
    assert (row.inclusive, row.strict, row.dense_order, row.w) == ([2, 2, 3], [0, 0, 2], [1, 2, 3], 0)


def test_small_range_does_not_underflow(spark):
    r = F.array(F.lit(1), F.lit(2), F.lit(3))
    row = spark.range(1).select(neighborhood.rank_weight(r, 0.01).alias("small"), neighborhood.rank_weight(r, 0).alias("zero")).first()
    assert row.small == row.zero == [1.0, 0.0, 0.0]


def test_merges():
    st = merge.Stats(np.array([[0.0], [20.0], [2.0], [48.0]]), np.array([2.0, 2.0, 2.0, 6.0]), np.array([0, 0, 1, 1]))
    fused = merge.greedy(st, 2)
    assert sorted((fused.vsum[:, 0] / fused.n).tolist()) == [0.5, 8.5]
    assert merge.concat(st, 2).n.tolist() == [1.0, 1.0, 1.0, 3.0]


@pytest.mark.parametrize("name", TWINS)
def test_query_and_twin(spark, name):
    df = registry.queries()[name](spark, TINY)
    twin = duck(TINY).execute(registry.oracles()[name])
    names = [c[0] for c in twin.description]
    got = pd.DataFrame([list(r) for r in df.collect()], columns=df.columns, dtype=object)
    same(got, pd.DataFrame(twin.fetchall(), columns=names, dtype=object), 4)


def brute_rounds(rows, workers: int, lams, scale=True, k=11):
    """Rounds over all patches in plain numpy: {run: (sums, masses)} of the last one."""
    stats = {}
    for r in range(-(-(max(x.patch_id for x in rows) + 1) // workers)):
        runs = sorted({x.patch_id % workers for x in rows if x.patch_id // workers == r})
        carry = [(s[i] / n[i], n[i] / (len(runs) if scale else 1)) for s, n in stats.values() for i in range(k) if n[i] > 0]
        new = {}
        for run in runs:
            own = np.array([x.x for x in sorted(rows, key=lambda x: x.row_key) if x.patch_id == r * workers + run])
            w = own[:k].copy()
            x = np.array([*own, *(c for c, _ in carry)])
            m = np.array([1.0] * len(own) + [v for _, v in carry])
            for lam in [*lams, None]:
                d = ((x[:, None] - w[None]) ** 2).sum(axis=2)
                if lam:
                    rank = (d[:, None, :] <= d[:, :, None]).sum(axis=2)
                    h = np.exp(-(rank - rank.min(axis=1, keepdims=True)) / lam**2) * m[:, None]
                else:
                    h = np.eye(k)[d.argmin(axis=1)] * m[:, None]
                s, n = h.T @ x, h.sum(axis=0)
                if lam is not None:
                    w = np.where(n[:, None] > 1e-300, s / np.maximum(n, 1e-300)[:, None], w)
            new[run] = (s, n)
        stats = new
    return stats


@pytest.mark.parametrize(
    ("name", "workers", "lams", "scale"),
    [
        ("q_patch_ng_chain", 1, neighborhood.schedule(), True),
        ("q_patch_kmeans_chain", 1, [0.0] * 5, True),
        ("q_parallel_round_concat", 3, neighborhood.schedule(), True),
        ("q_merge_unscaled", 3, neighborhood.schedule(), False),
        ("q_barrier_ng", 3, neighborhood.schedule(), True),
        ("q_expr_ng", 3, neighborhood.schedule(epochs=4), True),
    ],
)
def test_fit_over_all_patches(spark, name, workers, lams, scale):
    rows = core.clouds(spark, TINY).collect()
    want = brute_rounds(rows, workers, lams, scale)
    got = {(r.run_id, r.proto_id): (r.s1, r.s2, r.n) for r in registry.queries()[name](spark, TINY).collect()}
    assert sorted(got) == [(run, i) for run, (_, n) in sorted(want.items()) for i in range(11) if n[i] > 0]
    for (run, i), v in got.items():
        assert v == pytest.approx((*want[run][0][i], want[run][1][i]), abs=1e-2)
    if scale:
        assert sum(v[2] for v in got.values()) == pytest.approx(len(rows), abs=1e-2)


@pytest.mark.parametrize("name", ("q_merge_recluster", "q_parallel_2rounds_greedy", "q_som", "q_fuzzy", "q_parallel_patch_kmeans"))
def test_untwinned_fits_see_every_patch(spark, monkeypatch, name):
    traces, finish = [], parallel._finish
    monkeypatch.setattr(parallel, "_finish", lambda st, cfg, trace: traces.append(trace) or finish(st, cfg, trace))
    registry.queries()[name](spark, TINY)
    assert traces and all(sum(t["rows"] for t in trace) == core.clouds(spark, TINY).count() for trace in traces)


def test_grow_sees_every_patch(spark):
    assert registry.queries()["q_grow"](spark, TINY).count() == core.PATCHES


def test_all_members(spark):
    test_query_and_twin(spark, "q_collect_members")
    got = [key for r in registry.queries()["q_collect_members"](spark, TINY).collect() for key in r.members.split(",")]
    assert sorted(got) == sorted(r.row_key for r in core.clouds(spark, TINY).collect())
