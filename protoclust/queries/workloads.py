"""Further workloads: letters, embeddings, drift, pages and dialogues, MLlib's methods for context, and the SQL surface."""

from __future__ import annotations

from pyspark.ml.clustering import BisectingKMeans, GaussianMixture, KMeans
from pyspark.ml.functions import array_to_vector
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import sqlapi
from ..operators import assign as apply
from ..operators import batch, evaluate
from ..plans import experiments as ex
from ..plans import parallel
from ..sources import features, fixtures, synthetic, tables
from . import core
from .experiments import batch_of_all, patch

QUERIES: dict = {}
ORACLES: dict = {}
P, C0, ALL = core.P, core.C0, core.ALL


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


# fits of other tables


@query()
def q_letters39_fit(spark, sf_dir):
    """Languages from letter shares: batch and patches, four and eight clusters."""
    names = F.array(*[F.lit(x) for x in ("de", "en", "es", "fr")])
    pts = fixtures.letters39(spark, sf_dir).withColumn("label", F.array_position(names, F.col("label")).cast("int"))
    out = None
    for k in (4, 8):
        runs = ex.sweep(pts, [batch_of_all(), patch(1, 10), patch(4, 10)], k).withColumn("k", F.lit(k))
        out = runs if out is None else out.unionByName(runs)
    return out


def _mllib(pts: DataFrame, k: int, mixture: bool) -> list[tuple[str, float]]:
    """Errors of MLlib's methods, from their own starts; mixtures only where asked for, as their covariances need many rows."""
    v = pts.select(array_to_vector("x").alias("features"))
    fits = {"mllib k-means": KMeans(k=k, seed=1, maxIter=20), "mllib bisecting k-means": BisectingKMeans(k=k, seed=1)}
    found = {name: [c.tolist() for c in m.fit(v).clusterCenters()] for name, m in fits.items()}
    if mixture:
        found["mllib gaussian mixture"] = [r.mean.toArray().tolist() for r in GaussianMixture(k=k, seed=1, maxIter=20).fit(v).gaussiansDF.collect()]  # k rows
    return [(name, float(evaluate.quantization_error(pts, w).qe_sq)) for name, w in found.items()]


def _with_mllib(spark: SparkSession, pts: DataFrame, k: int, patches: int = 20, mixture: bool = False) -> DataFrame:
    runs = ex.sweep(pts, [batch_of_all(), patch(1, patches), patch(4, patches)], k).select("name", "workers", "error")
    return runs.unionByName(spark.createDataFrame([(n, 1, e) for n, e in _mllib(pts, k, mixture)], "name string, workers int, error double"))


@query()
def q_emb64_compare(spark, sf_dir):
    """Embedding vectors, ten clusters: batch, patches and MLlib by error; their labels are no truth."""
    return _with_mllib(spark, fixtures.emb64(spark, sf_dir).select("row_id", "x"), 10)


@query()
def q_mllib_clouds(spark, sf_dir):
    """The mixture under MLlib's methods, beside batch and patches."""
    return _with_mllib(spark, fixtures.stored_clouds11(spark, sf_dir, 20).select(F.col("row_key").alias("row_id"), "x"), 11, mixture=True)


@query()
def q_drift_decay(spark, sf_dir):
    """Centres that move each year, a year a round: error on the last year's rows by how fast statistics are forgotten."""
    pts = fixtures.clouds11(spark, sf_dir, 3, drift=True).withColumn("patch_id", (F.col("year") - 1992) * 3 + F.col("patch_id"))
    path = tables.new_folder(spark, "drift")
    pts.write.parquet(path)
    pts = spark.read.parquet(path)
    last = pts.where(F.col("year") == pts.agg(F.max("year")).first()[0])
    rows = []
    for gamma in (1.0, 0.9, 0.5, 0.1):
        fit = parallel.fit_parallel_patch_ng(pts, 11, 3, key="row_key", order="given", gamma=gamma, slices=30, starts=2)
        rows.append((gamma, float(evaluate.quantization_error(last, fit.centers).qe_sq), round(float(sum(fit.masses)), 4)))
    return spark.createDataFrame(rows, "gamma double, error_last_year double, mass double")


def _scaled(pts: DataFrame, n: int) -> DataFrame:
    flat = pts.select("row_id", *[F.col("x")[i].alias(f"v{i}") for i in range(n)])
    names = flat.columns[1:]
    return features.apply_zscore(flat, names, *features.fit_zscore(flat, names), "row_id")


def _profile(spark: SparkSession, pts: DataFrame, k: int) -> DataFrame:
    """(proto_id, n, error) of a parallel fit of a table."""
    fit = parallel.fit_parallel_patch_ng(pts, k, 4, 8, **parallel.STEADY)
    return apply.assign(pts, fit.centers).groupBy("proto_id").agg(F.count("*").alias("n"), F.round(F.avg("sq_dist"), 4).alias("error"))


@query()
def q_pages_fit(spark, sf_dir):
    """Clusters of pages by tags, length and address."""
    return _profile(spark, _scaled(fixtures.pages7(spark, sf_dir), 7), 5)


@query()
def q_conversations_fit(spark, sf_dir):
    """Clusters of dialogues by turns, roles and lengths."""
    return _profile(spark, _scaled(fixtures.conversations6(spark, sf_dir), 6), 5)


@query()
def q_label_purity_fit(spark, sf_dir):
    """Letter clusters of documents against the quality labels that some of them have."""
    pts = fixtures.letters39(spark, sf_dir).select("row_id", "x")
    fit = parallel.fit_parallel_patch_ng(pts, 4, 4, 8, **parallel.STEADY)
    at = apply.assign(pts, fit.centers).select("row_id", "proto_id")
    labels = tables.table(spark, sf_dir, "labels", ["doc_id", "quality"])
    return at.join(labels, F.col("row_id") == F.col("doc_id")).groupBy("proto_id").agg(F.count("*").alias("n"), F.round(F.avg("quality"), 4).alias("quality"))


# moments, files, models


@query(f"WITH {P} SELECT count(*)::DOUBLE AS n, round(avg(x1), 6) AS m1, round(avg(x2), 6) AS m2, round(stddev_pop(x1), 6) AS s1, round(stddev_pop(x2), 6) AS s2 FROM p")
def q_running_moments(spark, sf_dir):
    """Scaling without a pass of its own: moments of parts, added up."""
    got = features.moments(core.clouds(spark, sf_dir))
    mean, sd = got.scale()
    return spark.createDataFrame([(got.n, *(round(float(v), 6) for v in (*mean, *sd)))], "n double, m1 double, m2 double, s1 double, s2 double")


@query(f"WITH {P} SELECT f AS fmt, count(*) AS n, round(sum(x1), 2) AS s1, round(sum(x2), 2) AS s2 FROM p, (VALUES ('parquet'), ('orc'), ('json'), ('csv')) v(f) GROUP BY f")
def q_point_files(spark, sf_dir):
    """Points written and read again in four formats."""
    pts, out = core.clouds(spark, sf_dir).select(F.col("row_key").alias("row_id"), "x"), None
    for fmt in ("parquet", "orc", "json", "csv"):
        path = tables.new_folder(spark, f"points-{fmt}")
        tables.write(pts, path, fmt)
        x = F.col("x")
        one = tables.read_points(spark, path, fmt).agg(F.lit(fmt).alias("fmt"), F.count("*").alias("n"), F.round(F.sum(x[0]), 2).alias("s1"), F.round(F.sum(x[1]), 2).alias("s2"))
        out = one if out is None else out.unionByName(one)
    return out


@query(f"WITH {P}, {C0} SELECT proto_id::INT AS proto_id, round(c1, 4) AS c1, round(c2, 4) AS c2 FROM c0")
def q_model_store(spark, sf_dir):
    """A codebook stored with its settings and loaded again."""
    path = tables.new_folder(spark, "model")
    apply.save(path, apply.codebook(spark, core.start(core.clouds(spark, sf_dir))), {"k": core.K})
    cb, config = apply.load(spark, path)
    if config != {"k": core.K}:
        raise ValueError(f"other settings came back: {config}")
    return cb.select("proto_id", core.r4(F.col("center")[0]).alias("c1"), core.r4(F.col("center")[1]).alias("c2"))


# SQL


@query(f"WITH {P}, {C0}, {ALL}, {core.distances('a', 'c0', 'z')} SELECT key AS row_key, (arg_min(proto_id, (d, proto_id)))::INT AS w, round(sum(d), 4) AS total, max(r)::INT AS far FROM zr GROUP BY key")
def q_sql_functions(spark, sf_dir):
    """Distances, winners and ranks by the registered functions."""
    centers = core.start(core.clouds(spark, sf_dir))
    cb = "array(" + ", ".join("array(" + ", ".join(f"{v!r}D" for v in w) + ")" for w in centers) + ")"
    return sqlapi.query(
        spark,
        f"SELECT row_key, pc_winner(d) AS w, round(aggregate(d, 0D, (s, v) -> s + v), 4) AS total, array_max(pc_ranks(d)) AS far FROM (SELECT row_key, pc_sq_distances(x, {cb}) AS d FROM pc_clouds11)",
        sf_dir,
    )


@query(core._ASSIGN.replace(", round(d, 4) AS sq_dist", ""))
def q_arrow_udf(spark, sf_dir):
    """Nearest prototypes by a vectorised function."""
    p = core.clouds(spark, sf_dir)
    return p.select("row_key", sqlapi.nearest(core.start(p))("x").alias("proto_id"))


@query(f"WITH {P} SELECT patch_id, count(*)::DOUBLE AS n, round(sum(x1), 3) AS s1, round(sum(x2), 3) AS s2 FROM p GROUP BY patch_id")
def q_udtf_patch_cluster(spark, sf_dir):
    """Statistics of each patch by the table function, summed up by patch: its mass and sums."""
    out = sqlapi.query(spark, "SELECT * FROM patch_cluster(TABLE (SELECT patch_id, x FROM pc_clouds11) PARTITION BY (patch_id), 11, 3)", sf_dir)
    return out.groupBy("patch_id").agg(F.sum("n").alias("n"), F.round(F.sum(F.col("vsum")[0]), 3).alias("s1"), F.round(F.sum(F.col("vsum")[1]), 3).alias("s2"))


@query()
def q_synthetic_source(spark, sf_dir):
    """A made-up point for each order, from as many as there are orders, by the data source and by the table function: as many and as far out by component."""
    sqlapi.register(spark)
    orders = synthetic.numbers(tables.table(spark, sf_dir, "orders", ["o_orderkey"]), "o_orderkey")
    n = orders.count()
    a = spark.read.format("clouds").option("rows", n).option("seed", 3).option("partitions", max(4, n // synthetic.BLOCK)).load()
    b = spark.sql(f"SELECT p.* FROM range(0, {n}, {synthetic.BLOCK}) r, LATERAL synth_block(r.id, least(r.id + {synthetic.BLOCK}, {n}), 3) p")
    both = a.withColumn("by", F.lit("source")).unionByName(b.withColumn("by", F.lit("function"))).join(orders, "row_id")
    return both.groupBy("by", "label").agg(F.count("*").alias("n"), F.round(F.avg(F.col("x")[0]), 6).alias("m1"))
