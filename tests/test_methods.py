"""The method's variants: steady fits, engines, staging, restarts, merges, kernels, files, the SQL surface."""

import numpy as np
import pytest
from conftest import SMALL, TINY
from pyspark.sql import functions as F
from test_core import test_query_and_twin

from protoclust import sqlapi
from protoclust.functions import neighborhood
from protoclust.operators import batch, evaluate, kernel, merge
from protoclust.plans import experiments, parallel, patching
from protoclust.queries import core
from protoclust.sources import features, fixtures, synthetic, tables

TWINS = ("q_merge_greedy", "q_work_counters", "q_cost_table", "q_running_moments", "q_point_files", "q_model_store", "q_sql_functions", "q_arrow_udf", "q_udtf_patch_cluster", "q_write_bucketed", "q_center_recall_start")


@pytest.mark.parametrize("name", TWINS)
def test_twins(spark, name):
    test_query_and_twin(spark, name)


def mixture(n, seed=0):
    rows = [r for b in synthetic.points(0, n, seed) for r in b]
    return np.array([r[1] for r in rows]), np.array([r[2] for r in rows])


def rounds_in_memory(x, patches, cfg):
    """The rounds of the engines on one block, without Spark."""
    st, size = None, len(x) // patches
    for first in range(0, patches, cfg.workers):
        runs = range(first, min(first + cfg.workers, patches))
        carry = parallel._carry(st, cfg, len(runs))
        parts = [parallel.cluster_block(x[p * size : (p + 1) * size], np.ones(size), carry, cfg) for p in runs]
        st = merge.together([merge.Stats(s, n, np.full(cfg.k, i)) for i, (_, s, n, _) in enumerate(parts)])
    return parallel._finish(st, cfg, [])


@pytest.mark.parametrize("workers", [1, 2, 3, 4, 5, 6])
def test_steady_fits_find_all_components(workers):
    """Accuracy within 0.3 points of the nearest generating centre's, for each number of workers and several data sets."""
    for seed in range(3):
        x, label = mixture(24000, seed)
        fit = rounds_in_memory(x, 12, parallel.Config(k=11, workers=workers, **parallel.STEADY))
        own = kernel.winners(x, np.array(fit.centers))
        right = sum(np.bincount(label[own == i]).max() for i in range(11)) / len(x)
        best = (kernel.winners(x, np.array(fixtures.CENTERS)) == label).mean()
        assert evaluate.center_recall(fit.centers, fixtures.CENTERS, 0.3) == 1.0
        assert right >= best - 0.003 and sum(fit.masses) == pytest.approx(len(x))


def test_slices_cost_no_more_passes():
    x, _ = mixture(6000)
    cfg = parallel.Config(k=11, slices=30)
    assert parallel.cluster_block(x, np.ones(len(x)), None, cfg)[3] == 10 * 6000 * 11
    plain = parallel.cluster_block(x, np.ones(len(x)), None, parallel.Config(k=11))
    assert plain[3] == 10 * 6000 * 11 and plain[2].sum() == 6000


def test_one_patch_is_batch(spark):
    """A single patch is the batch method from the same start."""
    p = core.clouds(spark, TINY)
    start = core.start(p)
    whole = batch.fit_batch_ng(p, 11, 10, init=start)[0]
    one = parallel.fit_parallel_patch_ng(p.withColumn("patch_id", F.lit(0)), 11, 1, 1, key="row_key", order="given", start=tuple(map(tuple, start)))
    x = np.array([r.x for r in p.collect()])
    own = kernel.winners(x, np.array(whole))
    means = np.array([x[own == i].mean(axis=0) for i in range(11) if (own == i).any()])
    assert np.allclose(np.array(sorted(means.tolist())), np.array(sorted(c for c, n in zip(one.centers, one.masses, strict=True) if n)), atol=1e-9)


def test_plans_of_batch_agree(spark):
    p = core.clouds(spark, TINY)
    w = core.start(p)
    for lam in (3.0, 0.5, 0.0):
        a, b = (batch.partial_sums(p, w, lam, plan=plan) for plan in ("arrow", "expr"))
        assert np.allclose(a[0], b[0], atol=1e-9) and np.allclose(a[1], b[1], atol=1e-9)


def test_engines_agree(spark):
    p = core.clouds(spark, TINY)
    for options in ({}, dict(parallel.STEADY)):
        a, b = (parallel.fit_parallel_patch_ng(p, 11, 3, core.PATCHES, engine=e, key="row_key", order="given", **options) for e in ("rounds", "barrier"))
        assert np.allclose(a.centers, b.centers, atol=1e-9) and np.allclose(a.masses, b.masses, atol=1e-9)
    assert [t["dist_evals"] for t in a.trace] == [t["dist_evals"] for t in b.trace]
    with pytest.raises(ValueError):
        parallel.fit_parallel_patch_ng(p, 11, 3, core.PATCHES, engine="expr", key="row_key", order="given", **parallel.STEADY)


def test_source_is_scanned_once(spark):
    """Rounds read staged folders: the plan of a round prunes by partition, and only the staging reads the source."""
    planned = patching.plan_rounds(core.clouds(spark, TINY), 4, order="given")
    path = tables.new_folder(spark, "test-rounds")
    staged = tables.stage_rounds(planned, path, "row_key", core.PATCHES)
    text = staged.where("round_id = 2").select("x")._jdf.queryExecution().toString()
    assert "PartitionFilters: [isnotnull(round_id" in text and "(round_id" in text.split("PartitionFilters")[1][:80]
    assert staged.count() == planned.count()
    tables.remove(spark, path)
    assert not tables.exists(spark, path)
    fit = parallel.fit_parallel_patch_ng(core.clouds(spark, TINY), 11, 4, core.PATCHES, key="row_key", order="given")
    assert sum(t["scans"] for t in fit.trace) == 1 and max(t["max_block"] for t in fit.trace) < 600


def test_patches_by_rows(spark, monkeypatch):
    p = core.clouds(spark, TINY).drop("patch_id")
    fit = parallel.fit_parallel_patch_ng(p, 5, 2, key="row_key", patch_rows=1500)
    assert len(fit.trace) == 2 and sum(fit.masses) == pytest.approx(p.count())
    monkeypatch.setattr(parallel, "MAX_ROWS", 100)
    with pytest.raises(ValueError, match="more patches"):
        parallel.fit_parallel_patch_ng(p, 5, 2, key="row_key", patch_rows=1500)


def test_fit_restarts_from_stored_rounds(spark, tmp_path, monkeypatch):
    pts = patching.plan_rounds(core.clouds(spark, TINY), 4, order="given")
    cfg = parallel.Config(k=11, workers=4)
    whole = parallel.fit_rounds(pts, cfg, "row_key")
    parallel.fit_rounds(pts.where("round_id < 3"), cfg, "row_key", str(tmp_path))
    jobs, job = [], parallel.round_job
    monkeypatch.setattr(parallel, "round_job", lambda *a: jobs.append(1) or job(*a))
    assert np.allclose(parallel.fit_rounds(pts, cfg, "row_key", str(tmp_path)).centers, whole.centers) and len(jobs) == 2


def test_restarts_have_their_own_seeds(spark, monkeypatch):
    seeds, fit = [], parallel.fit_parallel_patch_ng
    monkeypatch.setattr(parallel, "fit_parallel_patch_ng", lambda *a, **o: seeds.append(o["seed"]) or fit(*a, **o))
    p = core.clouds(spark, TINY)
    best = parallel.fit_parallel_patch_kmeans(p, 11, 3, None, restarts=3, seed=4, key="row_key", order="given")
    assert seeds == [4, 5, 6]
    errors = [evaluate.quantization_error(p, parallel.fit_parallel_patch_kmeans(p, 11, 3, None, seed=s, key="row_key", order="given").centers).qe_sq for s in (4, 5, 6)]
    assert evaluate.quantization_error(p, best.centers).qe_sq == pytest.approx(min(errors))


def test_schedules():
    assert neighborhood.schedule(8, 2, 3) == [8, 4, 2] and neighborhood.schedule(8, 2, 3, "linear") == [8, 5, 2]
    assert neighborhood.schedule(8, 2, 2, "constant") == [8, 8] and neighborhood.schedule(8, 2, 3, final_hard=True) == [8, 4, 0.0]
    assert neighborhood.schedule(epochs=0) == [] and len(neighborhood.schedule(epochs=patching.epochs_for(2500, "sqrt"))) == 50
    with pytest.raises(ValueError):
        neighborhood.schedule(kind="other")


def test_root_rule_fits_longer():
    x, _ = mixture(900)
    assert parallel.cluster_block(x, np.ones(900), None, parallel.Config(k=11, epochs="sqrt"))[3] == 30 * 900 * 11


def test_aligned_merge_keeps_places():
    st = merge.Stats(np.array([[1.0], [10.0], [3.0], [0.0]]), np.array([1.0, 2.0, 1.0, 0.0]), np.array([0, 0, 1, 1]))
    out = merge.aligned(st, 2)
    assert out.vsum.tolist() == [[4.0], [10.0]] and out.n.tolist() == [2.0, 2.0]


def test_greedy_tree_keeps_mass():
    rnd = np.random.default_rng(0)
    st = merge.Stats(rnd.random((70 * 3, 2)), np.ones(210), np.repeat(np.arange(70), 3))
    for out in (merge.greedy(st, 3), merge.greedy_tree(st, 3), merge.recluster(st, 3)):
        assert len(out) <= 3 and out.n.sum() == pytest.approx(210) and np.allclose(out.vsum.sum(axis=0), st.vsum.sum(axis=0))


def test_relational_is_the_vector_method():
    x, _ = mixture(300)
    w = x[:5]
    lams = neighborhood.schedule(3.0, 0.3, 6)
    coef, _ = kernel.relational_ng(kernel.sq_distances(x, x), np.ones(300), np.eye(300)[:5], lams)
    assert np.allclose(coef @ x, kernel.batch_ng(x, np.ones(300), w, lams), atol=1e-6)
    with pytest.raises(ValueError):
        kernel.RelationalKernel(tuple(lams)).fit(np.zeros((1 << 14, 2)), np.ones(1 << 14), w)


def test_supervised_without_weight_is_the_plain_method():
    x, y = mixture(400)
    lams = neighborhood.schedule(epochs=5)
    assert np.allclose(kernel.supervised_ng(x, np.ones(400), y, 11, x[:6], lams, 0.0)[0], kernel.batch_ng(x, np.ones(400), x[:6], lams))


def test_copies_count_as_masses():
    x, _ = mixture(200)
    lams = neighborhood.schedule(epochs=4)
    assert np.allclose(kernel.batch_ng(np.repeat(x, 2, axis=0), np.ones(400), x[:5], lams), kernel.batch_ng(x, np.full(200, 2.0), x[:5], lams))


def test_labels_of_nearest_centers(spark):
    p = core.clouds(spark, TINY)
    by_center = {r.proto_id: r.label for r in evaluate.label_prototypes(p, fixtures.CENTERS, "nearest_center", fixtures.CENTERS).collect()}
    assert by_center == {r.proto_id: r.label for r in evaluate.label_prototypes(p, fixtures.CENTERS).collect()} == {i: i for i in range(11)}


def test_moments_add_up():
    x, _ = mixture(500)
    a, b = features.RunningMoments.of(x[:100]), features.RunningMoments.of(x[100:])
    assert np.allclose((a + b).scale(), (x.mean(axis=0), x.std(axis=0)))


def test_measures_of_runs(spark):
    rows = [{"workload": "w", "engine": e, "C": c, "patch_rows": 0, "fold": f, "fit_ms": t + f, "qe_sq": q, "accuracy": a} for e, c, t, q, a in (("batch", 1, 100.0, 1.0, 0.99), ("patch", 1, 80.0, 1.02, 0.98), ("patch", 2, 40.0, 1.01, 0.985)) for f in (0, 2)]
    runs = evaluate.runs_table(spark, rows)
    two = evaluate.speedup(runs.where("engine = 'patch'")).where("C = 2").first()
    assert two.speedup == pytest.approx(81 / 41) and two.efficiency == pytest.approx(81 / 82)
    loss = {r.C: r for r in evaluate.loss_vs(runs).collect()}
    assert loss[2].accuracy_points == pytest.approx(0.5) and loss[1].error_percent == pytest.approx(2.0)
    assert {r.engine: r.var_ms for r in evaluate.summary(runs).where("C = 1").collect()} == {"batch": 2.0, "patch": 2.0}


def test_cross_validation(spark):
    p = core.clouds(spark, TINY)
    out = evaluate.cross_validate(p, lambda train: fixtures.CENTERS, folds=10, only=2)
    assert [r["fold"] for r in out] == [0, 1] and min(r["accuracy"] for r in out) > 0.98 and all(r["fit_ms"] >= 0 for r in out)


def test_rows_know_their_file(spark, tmp_path):
    spark.range(5).coalesce(1).write.parquet(str(tmp_path / "t"))
    rows = tables.with_position(spark.read.parquet(str(tmp_path / "t"))).collect()
    assert sorted(r.row_index for r in rows) == list(range(5)) and all(r.file_path.endswith(".parquet") for r in rows)


def test_synthetic_source(spark):
    sqlapi.register(spark)
    a = {r.row_id: tuple(r.x) for r in spark.read.format("clouds").option("rows", 20000).option("seed", 3).option("partitions", 3).load().collect()}
    b = {r.row_id: tuple(r.x) for r in spark.sql("SELECT * FROM synth_clouds(20000, 3)").collect()}
    assert a == b and len(a) == 20000
    run = spark.readStream.format("clouds").option("rows", 1000).option("per_batch", 400).load().writeStream.format("memory").queryName("pc_made").trigger(availableNow=True).start()
    run.awaitTermination()
    assert 0 < spark.table("pc_made").count() <= 1000 and {r.row_id for r in spark.table("pc_made").collect()} <= set(range(1000))


def test_patch_cluster_checks_its_table(spark):
    sqlapi.register(spark, TINY)
    with pytest.raises(Exception, match="patch_id and x"):
        spark.sql("SELECT * FROM patch_cluster(TABLE (SELECT x FROM pc_clouds11) WITH SINGLE PARTITION, 3, 2)").collect()


def test_sweep_measures_batch_and_patches(spark):
    """On the small tables: batch, one and four workers end within 0.3 points of each other."""
    pts = fixtures.stored_clouds11(spark, SMALL, 20).select(F.col("row_key").alias("row_id"), "x", "label")
    each = [experiments.Setting("batch", 1, 1, options={"epochs": 15, "slices": 30, "starts": 2})] + [experiments.Setting("patch", c, 20, options=dict(parallel.STEADY)) for c in (1, 4)]
    rows = experiments.sweep(pts, each, 11).collect()
    accuracy = [r.accuracy for r in rows]
    assert min(accuracy) > 0.995 and max(accuracy) - min(accuracy) < 0.003 and all(r.scans == 1 for r in rows)


def test_many_rounds_are_jobs_over_packed_patches(spark, monkeypatch):
    """Packed patches give the fit of staged rounds, with no plan and no staged folder a round; masses and empty patches stay right."""
    p = core.clouds(spark, TINY).drop("patch_id").withColumn("m", F.when(F.col("label") == 3, 2.0).otherwise(1.0))
    how = {"key": "row_key", "patch_rows": 90, "kernel": kernel.RelationalKernel(tuple(neighborhood.schedule(epochs=4)))}
    monkeypatch.setattr(parallel, "MANY_ROUNDS", 10**9)
    want = parallel.fit_parallel_patch_ng(p, 5, 16, **how)
    monkeypatch.setattr(parallel, "MANY_ROUNDS", 3)
    monkeypatch.setattr(parallel, "fit_rounds", None)
    got = parallel.fit_parallel_patch_ng(p, 5, 16, **how)
    assert np.allclose(got.centers, want.centers) and np.allclose(got.masses, want.masses) and sum(got.masses) == p.agg(F.sum("m")).first()[0]
    assert [[t[n] for n in ("round", "receivers", "rows", "max_block", "dist_evals")] for t in got.trace] == [[t[n] for n in ("round", "receivers", "rows", "max_block", "dist_evals")] for t in want.trace]
    few = parallel.fit_parallel_patch_ng(p.limit(40), 3, 2, 200, key="row_key")
    assert sum(t["rows"] for t in few.trace) == 40 and len(few.trace) < 100
