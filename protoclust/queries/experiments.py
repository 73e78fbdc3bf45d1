"""The experiments: workers, patch sizes, merges, orders, seeds, cross-validation and speed-up, each with the batch baseline."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import cost
from ..operators import evaluate
from ..operators.kernel import KMeansKernel
from ..plans import experiments as ex
from ..plans.parallel import STEADY
from ..sources import features, fixtures

K, PATCHES, WORKERS, FOLDS = 11, 20, (1, 2, 3, 4, 5, 6), 10
#: The batch baseline: 15 epochs over all rows as one patch, annealed along slices like the patches.
BATCH = {"epochs": 15, "slices": STEADY["slices"], "starts": STEADY["starts"], "lam_end": STEADY["lam_end"]}
QUERIES: dict = {}
ORACLES: dict = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


def clouds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fixtures.stored_clouds11(spark, sf_dir, PATCHES).select(F.col("row_key").alias("row_id"), "x", "label")


def orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return features.orders56(spark, sf_dir).select("row_id", "x")


def patch(workers: int, patches: int = PATCHES, fold: int | None = None, name: str = "patch", order: str = "hash", **options) -> ex.Setting:
    return ex.Setting(name, workers, patches, fold, order, {**STEADY, **options})


def batch_of_all(fold: int | None = None, name: str = "batch", **options) -> ex.Setting:
    return ex.Setting(name, 1, 1, fold, options={**BATCH, **options})


@query()
def q_worker_sweep(spark, sf_dir):
    """One to six workers on the mixture, and batch: accuracy, error, time and work."""
    return ex.sweep(clouds(spark, sf_dir), [batch_of_all(), *(patch(c) for c in WORKERS)], K)


@query()
def q_plain_sweep(spark, sf_dir):
    """The same with whole-patch epochs from one start: ten epochs anneal too fast for this mixture."""
    plain = {"slices": 1, "starts": 1, "guard": False}
    return ex.sweep(clouds(spark, sf_dir), [batch_of_all(**{**plain, "guard": False}), *(patch(c, **plain) for c in WORKERS)], K)


@query()
def q_epoch_rule(spark, sf_dir):
    """Whole-patch epochs by number: 10, 15, 50 and the root of the patch size."""
    rules = (10, 15, 50, "sqrt")
    return ex.sweep(clouds(spark, sf_dir), [ex.Setting(f"{e} epochs", c, PATCHES, options={"epochs": e}) for e in rules for c in (1, 4)], K)


@query()
def q_seed_study(spark, sf_dir):
    """Twenty starts each of the method and of hard clusters in patches and over all rows: how far a start decides."""
    pts, seeds = clouds(spark, sf_dir), range(20)
    each = [patch(4, name="rank-weighted", seed=s) for s in seeds] + [ex.Setting("hard patches", 4, PATCHES, options={"kernel": KMeansKernel(10), "seed": s}) for s in seeds]
    each += [ex.Setting("hard, all rows", 1, 1, options={"kernel": KMeansKernel(15), "seed": s}) for s in seeds] + [batch_of_all(name="rank-weighted, all rows", starts=1, seed=s) for s in range(5)]
    runs = ex.sweep(pts, each, K)
    return runs.groupBy("name").agg(
        F.count("*").alias("seeds"), F.avg("accuracy").alias("avg_accuracy"), F.min("accuracy").alias("least_accuracy"), F.stddev_samp("accuracy").alias("sd_accuracy"), F.avg("error").alias("avg_error"), F.stddev_samp("error").alias("sd_error")
    )


def _speed(runs: DataFrame, workload: str) -> DataFrame:
    """(workload, engine, C, patch_rows, fit_ms, accuracy, qe_sq): the columns that the measures of runs work on."""
    return runs.select(F.lit(workload).alias("workload"), F.col("name").alias("engine"), F.col("workers").alias("C"), F.floor(F.col("trained") / F.col("patches")).alias("patch_rows"), F.col("path_ms").alias("fit_ms"), "accuracy", F.col("error").alias("qe_sq"))


@query()
def q_speedup(spark, sf_dir):
    """Time of one worker over that of C, and that over C, from the slowest patch of each round and the merges."""
    runs = ex.sweep(clouds(spark, sf_dir), [patch(c, 60) for c in WORKERS], K)
    return evaluate.speedup(_speed(runs, "clouds11"))


@query()
def q_patch_sweep(spark, sf_dir):
    """Patches of 1, 5 and 10 % of the rows for each number of workers."""
    return ex.sweep(clouds(spark, sf_dir), [patch(c, 100 // p, name=f"{p}%") for p in (1, 5, 10) for c in WORKERS], K)


def _merges(pts: DataFrame, k: int) -> DataFrame:
    grid = [patch(4, name=f"{a}/{b}", merge=a, final_merge=b) for a in ("concat", "unscaled", "greedy", "recluster") for b in ("greedy", "recluster")]
    return ex.sweep(pts, [*grid, patch(4, name="no feedback", feedback=False)], k)


@query()
def q_merge_grid(spark, sf_dir):
    """Ways to merge between rounds by ways to merge at the end, and without feedback, on the mixture."""
    return _merges(clouds(spark, sf_dir), K)


@query()
def q_merge_grid_orders56(spark, sf_dir):
    """The same on the 56 order features."""
    return _merges(orders(spark, sf_dir), 10)


@query()
def q_order_study(spark, sf_dir):
    """Rows dealt by a hash and, the adverse case, by their component; five starts each."""
    pts = clouds(spark, sf_dir).withColumn("sort", F.col("label") / F.lit(float(K)))
    runs = ex.sweep(pts, [patch(c, name=o, order=o, seed=s) for o in ("hash", "sorted") for c in (1, 4) for s in range(5)], K)
    return runs.groupBy("name", "workers").agg(F.count("*").alias("seeds"), F.avg("accuracy").alias("avg_accuracy"), F.stddev_samp("accuracy").alias("sd_accuracy"), F.avg("error").alias("avg_error"), F.stddev_samp("error").alias("sd_error"))


def _folds(pts: DataFrame, k: int, workload: str) -> DataFrame:
    """Means and variances over ten folds, with speed-up and the loss against batch."""
    settings = [batch_of_all(f) for f in range(FOLDS)] + [patch(c, fold=f) for c in WORKERS for f in range(FOLDS)]
    runs = _speed(ex.sweep(pts, settings, k), workload)
    runs = pts.sparkSession.createDataFrame(runs.collect(), runs.schema)  # a row a fold and setting
    runs = runs.withColumn("patch_rows", F.lit(0))
    out = evaluate.summary(runs).drop("patch_rows")
    fast = evaluate.speedup(runs.where("engine <> 'batch'")).select("engine", "C", "speedup", "efficiency")
    loss = evaluate.loss_vs(runs).select("engine", "C", "accuracy_points", "error_percent")
    return out.join(fast, ["engine", "C"], "left").join(loss, ["engine", "C"], "left")


@query()
def q_cv_summary(spark, sf_dir):
    """Ten-fold cross-validation on the mixture: batch and one to six workers."""
    return _folds(clouds(spark, sf_dir), K, "clouds11")


@query()
def q_cv_orders56(spark, sf_dir):
    """The same on the 56 order features, ten clusters, without labels."""
    return _folds(orders(spark, sf_dir), 10, "orders56")


_FORMS = f"""SELECT c::INT AS workers, ceil({PATCHES}.0 / c)::INT AS rounds, 1::INT AS scans, n::BIGINT AS trained, ({K} * c * ({PATCHES} - c))::BIGINT AS carry_rows,
  (10 * {K} * (n + {K} * c * ({PATCHES} - c)))::BIGINT AS dist_evals FROM (SELECT count(*) AS n FROM lineitem), (VALUES {", ".join(f"({c})" for c in WORKERS)}) v(c)"""


@query(_FORMS)
def q_work_counters(spark, sf_dir):
    """Counted work of fits by whole-patch epochs: rounds, scans, carried rows, distances; the twin has the closed forms."""
    runs = ex.sweep(clouds(spark, sf_dir), [ex.Setting("patch", c, PATCHES) for c in WORKERS], K)
    return runs.select("workers", "rounds", "scans", "trained", "carry_rows", "dist_evals")


@query()
def q_merge_share(spark, sf_dir):
    """The largest block that a task held, and the share of merging in a fit's time."""
    runs = ex.sweep(clouds(spark, sf_dir), [patch(c) for c in WORKERS], K)
    return runs.select("workers", "max_block", "path_ms", (F.col("merge_ms") / F.col("path_ms")).alias("merge_share"))


_ORDERS = f"""WITH n AS (SELECT count(*)::DOUBLE AS n, floor(count(*) / {PATCHES})::DOUBLE AS p FROM lineitem), c AS (SELECT * FROM n, (VALUES {", ".join(f"({c})" for c in WORKERS)}) v(c))
SELECT c::INT AS workers, quantity, round(operations, 3) AS operations FROM (
  SELECT c, unnest(['batch', 'patch', 'parallel_patch', 'merge_concat', 'merge_greedy', 'merge_recluster', 'merge_recluster_printed']) AS quantity,
    unnest([{K} * n * sqrt(n), {K} * n * sqrt(p), {K} * n * sqrt(p) / c, c * {K}::DOUBLE, c * {K * K}::DOUBLE, c * {K * K} * sqrt(c * {K}), c * c * {K} * sqrt(c * {K})]) AS operations FROM c)"""


@query(_ORDERS)
def q_cost_table(spark, sf_dir):
    """Orders of work of batch, patches and merges for these tables, by number of workers."""
    n = clouds(spark, sf_dir).count()
    rows = [(c, name, round(float(v), 3)) for c in WORKERS for name, v in cost.predict(n, K, n // PATCHES, c).items()]
    return spark.createDataFrame(rows, "workers int, quantity string, operations double")
