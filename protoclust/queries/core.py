"""The methods as queries over the experiment data, with DuckDB twins built from windows and unrolled epochs."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import cost, geometry, neighborhood
from ..operators import assign as apply
from ..operators import batch, evaluate, kernel, merge
from ..plans import parallel, patching
from ..sources import features, fixtures

K, PATCHES = 11, 20
QUERIES: dict = {}
ORACLES: dict = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


def r4(c):
    return F.round(c, 4)


# SQL parts

P = f"p AS MATERIALIZED (SELECT * FROM {fixtures.clouds11_sql(PATCHES)})"
C0 = f"c0 AS MATERIALIZED (SELECT 0 AS g, row_number() OVER (ORDER BY md5(row_key)) - 1 AS proto_id, x1 AS c1, x2 AS c2 FROM p ORDER BY md5(row_key) LIMIT {K})"
ALL = "a AS MATERIALIZED (SELECT 0 AS g, row_key AS key, x1, x2, 1.0::DOUBLE AS m FROM p)"


def distances(pts: str, cb: str, out: str) -> str:
    return f"""{out}d AS MATERIALIZED (SELECT q.g, q.key, q.x1, q.x2, q.m, c.proto_id, c.c1, c.c2, (q.x1 - c.c1) * (q.x1 - c.c1) + (q.x2 - c.c2) * (q.x2 - c.c2) AS d FROM {pts} q JOIN {cb} c ON q.g = c.g),
{out}r AS MATERIALIZED (SELECT *, count(*) OVER (PARTITION BY g, key ORDER BY d RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS r FROM {out}d)"""


def epoch(pts: str, cb: str, out: str, lam: float) -> str:
    """CTEs of one epoch: ``out`` holds (g, proto_id, c1, c2)."""
    weight = f"exp(-(r - min(r) OVER (PARTITION BY g, key)) / {lam * lam!r}::DOUBLE)" if lam else "CASE WHEN r = min(r) OVER (PARTITION BY g, key) THEN 1.0::DOUBLE ELSE 0.0::DOUBLE END"
    return f"""{distances(pts, cb, out)},
{out} AS MATERIALIZED (SELECT g, proto_id, CASE WHEN sum(h) > 1e-300 THEN sum(h * x1) / sum(h) ELSE any_value(c1) END AS c1, CASE WHEN sum(h) > 1e-300 THEN sum(h * x2) / sum(h) ELSE any_value(c2) END AS c2
  FROM (SELECT *, m * {weight} AS h FROM {out}r) GROUP BY g, proto_id)"""


def epochs(pts: str, cb: str, out: str, lams: list[float]) -> tuple[str, str]:
    parts, at = [], cb
    for i, lam in enumerate(lams):
        parts.append(epoch(pts, at, f"{out}e{i}_", lam))
        at = f"{out}e{i}_"
    return ",\n".join(parts), at


def hard(pts: str, cb: str, out: str) -> str:
    """(g, proto_id, s1, s2, n) of the winners, the lowest id among ties."""
    return f"""{out}w AS MATERIALIZED (SELECT g, key, x1, x2, m, proto_id, d, row_number() OVER (PARTITION BY g, key ORDER BY d, proto_id) AS w FROM (
  SELECT q.g, q.key, q.x1, q.x2, q.m, c.proto_id, (q.x1 - c.c1) * (q.x1 - c.c1) + (q.x2 - c.c2) * (q.x2 - c.c2) AS d FROM {pts} q JOIN {cb} c ON q.g = c.g)),
{out} AS MATERIALIZED (SELECT g, proto_id, sum(m * x1) AS s1, sum(m * x2) AS s2, sum(m) AS n FROM {out}w WHERE w = 1 GROUP BY g, proto_id)"""


def rounds_sql(workers: int, rounds: int, lams: list[float], scale: bool = True, lam_hard: bool = False) -> tuple[str, str]:
    """CTEs of whole rounds over the patches in order; the last one's statistics have (g = run, proto_id, s1, s2, n)."""
    parts, last = [P], None
    for r in range(rounds):
        t = f"t{r}_"
        parts.append(f"{t}own AS MATERIALIZED (SELECT patch_id % {workers} AS g, row_key AS key, x1, x2, 1.0::DOUBLE AS m FROM p WHERE patch_id // {workers} = {r})")
        parts.append(f"{t}c AS MATERIALIZED (SELECT g, o - 1 AS proto_id, x1 AS c1, x2 AS c2 FROM (SELECT *, row_number() OVER (PARTITION BY g ORDER BY key) AS o FROM {t}own) WHERE o <= {K})")
        block = f"SELECT * FROM {t}own"
        if last:
            share = f"(SELECT count(DISTINCT g) FROM {t}own)" if scale else "1"
            block += f" UNION ALL SELECT u.g, 'carry' || s.g || ':' || s.proto_id, s.s1 / s.n, s.s2 / s.n, s.n / {share} FROM {last} s, (SELECT DISTINCT g FROM {t}own) u WHERE s.n > 0"
        parts.append(f"{t}b AS MATERIALIZED ({block})")
        text, at = epochs(f"{t}b", f"{t}c", t, lams)
        parts += [text, hard(f"{t}b", at, f"{t}s")]
        last = f"{t}s"
    return ",\n".join(parts), last


def clouds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fixtures.stored_clouds11(spark, sf_dir, PATCHES)


def start(pts: DataFrame) -> list:
    return batch.init_codebook(pts, K, key="row_key")


def book(spark: SparkSession, centers: list) -> DataFrame:
    return apply.codebook(spark, centers).select("proto_id", r4(F.col("center")[0]).alias("c1"), r4(F.col("center")[1]).alias("c2"))


def stats_rows(spark: SparkSession, st: merge.Stats) -> DataFrame:
    rows = [(int(r), i, *map(float, v), float(n)) for r in np.unique(st.run) for i, (v, n) in enumerate(zip(st.vsum[st.run == r], st.n[st.run == r], strict=True)) if n > 0]
    return spark.createDataFrame(rows, "run_id int, proto_id int, s1 double, s2 double, n double").select("run_id", "proto_id", *[r4(F.col(c)).alias(c) for c in ("s1", "s2", "n")])


# experiment data


@query(f"SELECT row_key, x1, x2, label, patch_id, fold FROM {fixtures.clouds11_sql(100)}")
def q_clouds11(spark, sf_dir):
    return fixtures.clouds11(spark, sf_dir).select("row_key", F.col("x")[0].alias("x1"), F.col("x")[1].alias("x2"), "label", "patch_id", "fold")


@query(f"SELECT label, count(*) AS n, round(avg(x1), 4) AS m1, round(avg(x2), 4) AS m2, round(stddev_pop(x1), 4) AS s1 FROM {fixtures.clouds11_sql(100)} GROUP BY label")
def q_clouds_sizes(spark, sf_dir):
    p = fixtures.clouds11(spark, sf_dir)
    x1, x2 = F.col("x")[0], F.col("x")[1]
    return p.groupBy("label").agg(F.count("*").alias("n"), r4(F.avg(x1)).alias("m1"), r4(F.avg(x2)).alias("m2"), r4(F.stddev_pop(x1)).alias("s1"))


_56 = features.orders56_names()


@query(f"SELECT o_orderkey, {', '.join(f'round({n}, 6) AS {n}' for n in _56)} FROM {features.orders56_raw_sql()}")
def q_orders56_raw(spark, sf_dir):
    return features.orders56_raw(spark, sf_dir).select("o_orderkey", *[F.round(n, 6).alias(n) for n in _56])


@query(f"SELECT row_id, {', '.join(f'round(x[{i + 1}], 4) + 0.0 AS z{i}' for i in range(56))} FROM {features.orders56_sql()}")
def q_orders56_z(spark, sf_dir):
    return features.orders56(spark, sf_dir).select("row_id", *[(r4(F.col("x")[i]) + F.lit(0.0)).alias(f"z{i}") for i in range(56)])


@query(f"SELECT row_id, lang AS label, {', '.join(f'round(x[{i + 1}], 4) AS f{i}' for i in range(39))} FROM {fixtures.letters39_sql()}")
def q_letters39(spark, sf_dir):
    return fixtures.letters39(spark, sf_dir).select("row_id", "label", *[r4(F.col("x")[i]).alias(f"f{i}") for i in range(39)])


@query(f"SELECT row_id, round(x[1], 4) AS f_a, round(x[27], 4) AS f_ae, round(list_sum(x), 4) AS total FROM {fixtures.letters39_sql('benchmark', 'item_id')}")
def q_benchmark_letters(spark, sf_dir):
    p = fixtures.letters39(spark, sf_dir, "benchmark", "item_id", None)
    return p.select("row_id", r4(F.col("x")[0]).alias("f_a"), r4(F.col("x")[26]).alias("f_ae"), r4(F.aggregate("x", F.lit(0.0), lambda a, v: a + v)).alias("total"))


# distances, ranks, weights, objectives


@query(f"WITH {P}, {C0}, {ALL}, {distances('a', 'c0', 'z')} SELECT key AS row_key, proto_id::INT AS proto_id, round(d, 4) AS d FROM zd")
def q_sq_dist(spark, sf_dir):
    p = clouds(spark, sf_dir)
    d = geometry.sq_distances(F.col("x"), start(p))
    return p.select("row_key", F.posexplode(d).alias("proto_id", "d")).withColumn("d", r4("d"))


@query("SELECT vec_id AS row_id, round(sqrt(list_sum(list_transform(embedding, lambda v: v::DOUBLE * v::DOUBLE))), 4) AS norm FROM embeddings")
def q_vec_norm(spark, sf_dir):
    p = fixtures.emb64(spark, sf_dir)
    return p.select("row_id", r4(F.sqrt(geometry.sq_distance(F.col("x"), F.transform("x", lambda v: F.lit(0.0))))).alias("norm"))


_RANKS = f"WITH {P}, {C0}, {ALL}, {distances('a', 'c0', 'z')} SELECT key AS row_key, proto_id::INT AS proto_id, r::INT AS r, (rank() OVER (PARTITION BY key ORDER BY d) - 1)::INT AS strict_rank, row_number() OVER (PARTITION BY key ORDER BY d, proto_id)::INT AS place FROM zr"


@query(_RANKS)
def q_ranks_hof(spark, sf_dir):
    p = clouds(spark, sf_dir)
    at = p.select("row_key", geometry.sq_distances(F.col("x"), start(p)).alias("d"))
    each = F.arrays_zip(geometry.ranks(F.col("d")).alias("r"), geometry.ranks(F.col("d"), "strict").alias("strict_rank"), geometry.ranks(F.col("d"), "dense_order").alias("place"))
    return at.select("row_key", F.posexplode(each).alias("proto_id", "e")).select("row_key", "proto_id", "e.r", "e.strict_rank", "e.place")


@query(_RANKS)
def q_rank_prototypes(spark, sf_dir):
    """The relational twin of the ranks: windows over exploded pairs."""
    from pyspark.sql.window import Window as W

    p = clouds(spark, sf_dir)
    pairs = p.select("row_key", F.posexplode(geometry.sq_distances(F.col("x"), start(p))).alias("proto_id", "d"))
    w = W.partitionBy("row_key").orderBy("d")
    upto = w.rangeBetween(W.unboundedPreceding, W.currentRow)
    last = W.partitionBy("row_key").orderBy("d", "proto_id")
    return pairs.select("row_key", "proto_id", F.count("*").over(upto).cast("int").alias("r"), (F.rank().over(w) - 1).alias("strict_rank"), F.row_number().over(last).alias("place"))


@query(f"""WITH {P}, {C0}, {ALL}, {distances('a', 'c0', 'z')}
SELECT proto_id::INT AS proto_id, round(sum(exp(-(r - 1) / 4.0::DOUBLE)), 4) AS h_one, round(sum(exp(-r / 4.0::DOUBLE)), 4) AS h_none, sum(CASE WHEN r = 1 THEN 1 ELSE 0 END)::BIGINT AS won FROM zr GROUP BY proto_id""")
def q_rank_weight(spark, sf_dir):
    p = clouds(spark, sf_dir)
    r = geometry.ranks(geometry.sq_distances(F.col("x"), start(p)))
    each = F.arrays_zip(neighborhood.rank_weight(F.col("r"), 2.0, "one").alias("one"), neighborhood.rank_weight(F.col("r"), 2.0, "none").alias("none"), F.col("r").alias("r"))
    at = p.select(r.alias("r")).select(F.posexplode(each).alias("proto_id", "e"))
    return at.groupBy("proto_id").agg(r4(F.sum("e.one")).alias("h_one"), r4(F.sum("e.none")).alias("h_none"), F.count_if(F.col("e.r") == 1).alias("won"))


@query(f"WITH {P}, {C0}, {ALL}, {distances('a', 'c0', 'z')} SELECT l::DOUBLE AS lam, round(sum(exp(-r / (l * l)::DOUBLE) * d) / 2 / 1000, 4) AS cost FROM zr, (VALUES (0.5), (1.0), (10.0)) v(l) GROUP BY l")
def q_ng_cost(spark, sf_dir):
    p = clouds(spark, sf_dir)
    w = start(p)
    out = [cost.ng_cost(p, w, lam).select(F.lit(lam).alias("lam"), r4(F.col("ng_cost") / 1000).alias("cost")) for lam in (0.5, 1.0, 10.0)]
    return out[0].unionByName(out[1]).unionByName(out[2])


@query(f"""WITH {P}, {C0}, {ALL}, {distances('a', 'c0', 'z')}, n AS (SELECT key, min(d) AS d FROM zd GROUP BY key)
SELECT count(*)::DOUBLE AS n, round(avg(d), 4) AS qe_sq, round(avg(d) / 2, 4) AS qe_half_sq, round(avg(sqrt(d)), 4) AS qe_l2, round(avg(d) / 2, 4) AS qe_sq_per_dim FROM n""")
def q_quantization_forms(spark, sf_dir):
    p = clouds(spark, sf_dir)
    q = cost.quantization(p, start(p))
    return q.select("n", *[r4(F.col(c)).alias(c) for c in q.columns[1:]])


# batch fits


def _fit_sql(lams: list[float]) -> str:
    text, at = epochs("a", "c0", "f", lams)
    return f"WITH {P}, {C0}, {ALL}, {text} SELECT proto_id::INT AS proto_id, round(c1, 4) AS c1, round(c2, 4) AS c2 FROM {at}"


@query(_fit_sql([2.0]))
def q_ng_epoch(spark, sf_dir):
    p = clouds(spark, sf_dir)
    return book(spark, batch.ng_epoch(p, start(p), 2.0))


@query(_fit_sql(neighborhood.schedule(epochs=3)))
def q_batch_ng_3(spark, sf_dir):
    p = clouds(spark, sf_dir)
    return book(spark, batch.fit_batch_ng(p, K, 3, init=start(p))[0])


@query(_fit_sql(neighborhood.schedule(epochs=15)))
def q_batch_ng_15(spark, sf_dir):
    p = clouds(spark, sf_dir)
    return book(spark, batch.fit_batch_ng(p, K, 15, init=start(p), plan="arrow")[0])


@query(_fit_sql([0.0] * 5))
def q_kmeans_5(spark, sf_dir):
    p = clouds(spark, sf_dir)
    return book(spark, batch.fit_kmeans(p, K, 5, init=start(p)))


_WEIGHTED = f"w AS MATERIALIZED (SELECT 0 AS g, row_key AS key, x1, x2, (1 + label % 3)::DOUBLE AS m FROM p)"


@query(f"WITH {P}, {C0}, {_WEIGHTED}, {epochs('w', 'c0', 'f', [3.0, 1.0])[0]} SELECT proto_id::INT AS proto_id, round(c1, 4) AS c1, round(c2, 4) AS c2 FROM fe1_")
def q_weighted_ng(spark, sf_dir):
    p = clouds(spark, sf_dir).withColumn("m", (1 + F.pmod("label", F.lit(3))).cast("double"))
    w = start(p)
    for lam in (3.0, 1.0):
        w = batch.ng_epoch(p, w, lam)
    return book(spark, w)


@query()
def q_online_ng(spark, sf_dir):
    """One row after the other, all of them once: the sequential baseline that patches take the place of."""
    return book(spark, batch.fit_online_ng(clouds(spark, sf_dir), K, passes=1, key="row_key"))


# statistics and application


@query(f"WITH {P}, {C0}, {ALL}, {hard('a', 'c0', 'z')} SELECT proto_id::INT AS proto_id, round(s1, 4) AS s1, round(s2, 4) AS s2, n FROM z")
def q_cluster_stats(spark, sf_dir):
    p = clouds(spark, sf_dir)
    return apply.cluster_stats(p, start(p)).select("proto_id", r4(F.col("vsum")[0]).alias("s1"), r4(F.col("vsum")[1]).alias("s2"), "n")


@query(f"WITH {P}, {C0}, {ALL}, {hard('a', 'c0', 'z')} SELECT 'carry:' || proto_id AS row_id, round(s1 / n, 4) AS x1, round(s2 / n, 4) AS x2, n / 4 AS m FROM z")
def q_stats_as_points(spark, sf_dir):
    p = clouds(spark, sf_dir)
    c = apply.as_points(apply.cluster_stats(p, start(p)), 0.25)
    return c.select("row_id", r4(F.col("x")[0]).alias("x1"), r4(F.col("x")[1]).alias("x2"), "m")


@query(f"""WITH {P}, {C0}, {ALL}, {hard('a', 'c0', 'z')}, u AS (SELECT row_key, m, x1 FROM (SELECT key AS row_key, 1.0::DOUBLE AS m, x1 FROM a) UNION ALL SELECT 'carry:' || proto_id, n, s1 / n FROM z)
SELECT starts_with(row_key, 'carry') AS carried, count(*) AS n, sum(m) AS mass, round(sum(m * x1), 2) AS first FROM u GROUP BY 1""")
def q_union_points_carry(spark, sf_dir):
    p = clouds(spark, sf_dir)
    carry = apply.as_points(apply.cluster_stats(p, start(p))).withColumnRenamed("row_id", "row_key")
    both = p.select("row_key", "x").unionByName(carry, allowMissingColumns=True).withColumn("m", F.coalesce("m", F.lit(1.0)))
    return both.groupBy(F.col("row_key").startswith("carry").alias("carried")).agg(F.count("*").alias("n"), F.sum("m").alias("mass"), F.round(F.sum(F.col("m") * F.col("x")[0]), 2).alias("first"))


_ASSIGN = f"WITH {P}, {C0}, {ALL}, {hard('a', 'c0', 'z')} SELECT key AS row_key, proto_id::INT AS proto_id, round(d, 4) AS sq_dist FROM zw WHERE w = 1"


@query(_ASSIGN)
def q_assign(spark, sf_dir):
    p = clouds(spark, sf_dir)
    return apply.assign(p, start(p)).select("row_key", "proto_id", r4("sq_dist").alias("sq_dist"))


@query(_ASSIGN)
def q_nearest_crossjoin(spark, sf_dir):
    p = clouds(spark, sf_dir)
    return apply.nearest_by_join(p, apply.codebook(spark, start(p)), "row_key").withColumn("sq_dist", r4("sq_dist"))


_TRUE = "ct AS (SELECT 0 AS g, * FROM (VALUES " + ", ".join(f"({i}, {a!r}::DOUBLE, {b!r}::DOUBLE)" for i, (a, b) in enumerate(fixtures.CENTERS)) + ") v(proto_id, c1, c2))"
_LABELLED = f"{P}, {C0}, {ALL}, {hard('a', 'c0', 'z')}, v AS (SELECT proto_id, label, count(*) AS n FROM zw JOIN p ON key = row_key WHERE w = 1 GROUP BY 1, 2), l AS (SELECT proto_id, label FROM (SELECT *, row_number() OVER (PARTITION BY proto_id ORDER BY n DESC, label) AS o FROM v) WHERE o = 1)"


@query(f"WITH {_LABELLED} SELECT proto_id::INT AS proto_id, label FROM l")
def q_majority_label(spark, sf_dir):
    p = clouds(spark, sf_dir)
    return evaluate.label_prototypes(p, start(p))


@query(f"WITH {_LABELLED} SELECT count(*) AS n, round(avg((l.label = p.label)::INT), 6) AS accuracy, round(1 - avg((l.label = p.label)::INT), 6) AS error FROM zw JOIN p ON key = row_key JOIN l USING (proto_id) WHERE w = 1")
def q_accuracy(spark, sf_dir):
    p = clouds(spark, sf_dir)
    w = start(p)
    return evaluate.accuracy(p, w, evaluate.label_prototypes(p, w)).select("n", F.round("accuracy", 6).alias("accuracy"), F.round("error", 6).alias("error"))


@query(f"WITH {P}, {_TRUE}, {ALL}, {hard('a', 'ct', 'z')} SELECT count(*) AS n, round(avg((proto_id = label)::INT), 6) AS ceiling FROM zw JOIN p ON key = row_key WHERE w = 1")
def q_nearest_center_ceiling(spark, sf_dir):
    """Share of points nearest to their own generating centre: the best that a codebook of 11 can reach."""
    at = apply.assign(clouds(spark, sf_dir), fixtures.CENTERS)
    return at.agg(F.count("*").alias("n"), F.round(F.avg((F.col("proto_id") == F.col("label")).cast("double")), 6).alias("ceiling"))


_L = f"l AS MATERIALIZED (SELECT row_id, lang, x FROM {fixtures.letters39_sql()}), s AS MATERIALIZED (SELECT row_number() OVER (ORDER BY md5(row_id::VARCHAR)) - 1 AS proto_id, x AS c FROM l ORDER BY md5(row_id::VARCHAR) LIMIT 4), w AS (SELECT row_id, lang, proto_id, row_number() OVER (PARTITION BY row_id ORDER BY list_distance(x, c), proto_id) AS o FROM l, s)"


@query(f"WITH {_L} SELECT proto_id::INT AS proto_id, count(*) FILTER (lang = 'de') AS de, count(*) FILTER (lang = 'en') AS en, count(*) FILTER (lang = 'es') AS es, count(*) FILTER (lang = 'fr') AS fr FROM w WHERE o = 1 GROUP BY proto_id")
def q_pivot_confusion(spark, sf_dir):
    p = fixtures.letters39(spark, sf_dir)
    at = apply.assign(p, batch.init_codebook(p, 4))
    out = at.groupBy("proto_id").pivot("label", ["de", "en", "es", "fr"]).count()
    return out.select("proto_id", *[F.coalesce(c, F.lit(0)).alias(c) for c in ("de", "en", "es", "fr")])


# patches and rounds


@query(f"WITH {P} SELECT row_key, patch_id, (patch_id // 4)::INT AS round_id, (patch_id % 4)::INT AS run_id FROM p")
def q_patch_assign(spark, sf_dir):
    return patching.plan_rounds(clouds(spark, sf_dir), 4, order="given").select("row_key", "patch_id", "round_id", "run_id")


@query(f"WITH {P} SELECT patch_id, count(*) AS n, min(row_key) AS first FROM (SELECT row_key, (ntile(7) OVER (ORDER BY row_key) - 1)::INT AS patch_id FROM p) GROUP BY patch_id")
def q_ntile_patches(spark, sf_dir):
    p = patching.plan_rounds(clouds(spark, sf_dir).drop("patch_id").withColumn("seq", F.col("row_key")), 1, 7, "row_key", "arrival")
    return p.groupBy("patch_id").agg(F.count("*").alias("n"), F.min("row_key").alias("first"))


@query(" UNION ALL ".join(f"SELECT {m}::INT AS patches, patch_id, count(*) AS n FROM {fixtures.clouds11_sql(m)} GROUP BY patch_id" for m in (100, 20, 10)))
def q_patch_sizes(spark, sf_dir):
    each = [fixtures.clouds11(spark, sf_dir, m).groupBy("patch_id").count().select(F.lit(m).alias("patches"), "patch_id", F.col("count").alias("n")) for m in (100, 20, 10)]
    return each[0].unionByName(each[1]).unionByName(each[2])


def _fit(spark, sf_dir, workers: int, engine: str = "rounds", **options) -> parallel.Fit:
    """The fit over every patch; the last round is short where the workers don't divide their number."""
    return parallel.fit_parallel_patch_ng(clouds(spark, sf_dir), K, workers, engine=engine, key="row_key", order="given", **options)


def _rounds_oracle(workers: int, lams: list[float], scale: bool = True, part: str = "1") -> str:
    """The last round's statistics, all rounds unrolled; sums and masses are divided by ``part``."""
    text, last = rounds_sql(workers, -(-PATCHES // workers), lams, scale)
    return f"WITH {text} SELECT g::INT AS run_id, proto_id::INT AS proto_id, round(s1 / {part}, 4) AS s1, round(s2 / {part}, 4) AS s2, round(n / {part}, 4) AS n FROM {last} WHERE n > 0"


@query(_rounds_oracle(1, neighborhood.schedule()))
def q_patch_ng_chain(spark, sf_dir):
    return stats_rows(spark, _fit(spark, sf_dir, 1).stats)


@query(_rounds_oracle(1, [0.0] * 5))
def q_patch_kmeans_chain(spark, sf_dir):
    return stats_rows(spark, _fit(spark, sf_dir, 1, kernel=kernel.KMeansKernel(5)).stats)


@query(_rounds_oracle(3, neighborhood.schedule()))
def q_parallel_round_concat(spark, sf_dir):
    return stats_rows(spark, _fit(spark, sf_dir, 3).stats)


@query(_rounds_oracle(3, neighborhood.schedule(), scale=False))
def q_merge_unscaled(spark, sf_dir):
    return stats_rows(spark, _fit(spark, sf_dir, 3, merge="unscaled").stats)


@query(_rounds_oracle(3, neighborhood.schedule()))
def q_barrier_ng(spark, sf_dir):
    return stats_rows(spark, _renumber(_fit(spark, sf_dir, 3, engine="barrier").stats, 3))


@query(_rounds_oracle(3, neighborhood.schedule(epochs=4)))
def q_expr_ng(spark, sf_dir):
    return stats_rows(spark, _fit(spark, sf_dir, 3, engine="expr", epochs=4).stats)


def _renumber(st: merge.Stats, workers: int) -> merge.Stats:
    return merge.Stats(st.vsum, st.n, st.run % workers)


@query(_rounds_oracle(3, neighborhood.schedule(), part="3"))
def q_merge_concat(spark, sf_dir):
    return stats_rows(spark, merge.concat(_fit(spark, sf_dir, 3).stats, 3))


_NEXT = f"c1 AS MATERIALIZED (SELECT 1 AS g, o - {K} - 1 AS proto_id, x1 AS c1, x2 AS c2 FROM (SELECT *, row_number() OVER (ORDER BY md5(row_key)) AS o FROM p) WHERE o > {K} AND o <= {2 * K})"
_HALVES = "e AS MATERIALIZED (SELECT 0 AS g, row_key AS key, x1, x2, 1.0::DOUBLE AS m FROM p WHERE fold < 5), f AS MATERIALIZED (SELECT 1 AS g, row_key AS key, x1, x2, 1.0::DOUBLE AS m FROM p WHERE fold >= 5)"


@query(f"""WITH RECURSIVE {P}, {C0}, {_NEXT}, {_HALVES}, {hard('e', 'c0', 'u')}, {hard('f', 'c1', 'v')},
pairs AS MATERIALIZED (SELECT a.proto_id AS i, b.proto_id AS j, row_number() OVER (ORDER BY (a.s1 / a.n - b.s1 / b.n) * (a.s1 / a.n - b.s1 / b.n) + (a.s2 / a.n - b.s2 / b.n) * (a.s2 / a.n - b.s2 / b.n), a.proto_id, b.proto_id) AS o FROM u a, v b),
taken AS (SELECT 0 AS step, -1 AS i, -1 AS j, []::BIGINT[] AS li, []::BIGINT[] AS lj UNION ALL
  SELECT * FROM (SELECT t.step + 1, p.i, p.j, list_append(t.li, p.i), list_append(t.lj, p.j) FROM taken t, pairs p WHERE NOT list_contains(t.li, p.i) AND NOT list_contains(t.lj, p.j) ORDER BY p.o LIMIT 1))
SELECT t.i::INT AS proto_id, round(a.s1 + b.s1, 4) AS s1, round(a.s2 + b.s2, 4) AS s2, a.n + b.n AS n FROM taken t JOIN u a ON a.proto_id = t.i JOIN v b ON b.proto_id = t.j""")
def q_merge_greedy(spark, sf_dir):
    """Hard clusters of two halves of the rows about different start rows, fused by closest pairs."""
    p = clouds(spark, sf_dir)
    w = [list(r.x) for r in p.select(F.md5("row_key").alias("h"), "x").orderBy("h").limit(2 * K).collect()]
    parts = []
    for run, (own, centers) in enumerate(((p.where("fold < 5"), w[:K]), (p.where("fold >= 5"), w[K:]))):
        rows = apply.cluster_stats(own, centers).orderBy("proto_id").collect()
        parts.append(merge.Stats(np.array([r.vsum for r in rows]), np.array([r.n for r in rows]), np.full(len(rows), run)))
    return stats_rows(spark, merge.greedy(merge.together(parts), K)).drop("run_id")


@query()
def q_merge_recluster(spark, sf_dir):
    out = merge.recluster(_fit(spark, sf_dir, 3).stats, K)
    return stats_rows(spark, out)


@query()
def q_parallel_2rounds_greedy(spark, sf_dir):
    return book(spark, _fit(spark, sf_dir, 3, merge="greedy").centers)


def _mass_rows(spark: SparkSession, fit: parallel.Fit) -> DataFrame:
    seen = np.cumsum([t["rows"] for t in fit.trace])
    return spark.createDataFrame([(i + 1, round(float(t["mass"]), 6), float(s)) for i, (t, s) in enumerate(zip(fit.trace, seen, strict=True))], "rounds int, mass double, rows_seen double")


@query(f"WITH {P}, n AS (SELECT patch_id // 4 + 1 AS rounds, count(*) AS n FROM p GROUP BY 1) SELECT rounds::INT AS rounds, (sum(n) OVER (ORDER BY rounds))::DOUBLE AS mass, (sum(n) OVER (ORDER BY rounds))::DOUBLE AS rows_seen FROM n")
def q_mass_invariant(spark, sf_dir):
    """After each round the statistics weigh as much as the rows seen."""
    return _mass_rows(spark, _fit(spark, sf_dir, 4))


@query(f"WITH {P} SELECT round(sum(x1), 3) AS s1, round(sum(x2), 3) AS s2 FROM p")
def q_moment_invariant(spark, sf_dir):
    """Sums over all final clusters are the sums over all rows."""
    return _moment_row(spark, _fit(spark, sf_dir, 4))


def _moment_row(spark: SparkSession, fit: parallel.Fit) -> DataFrame:
    st = merge.finalize(fit.stats, K)
    return spark.createDataFrame([tuple(map(float, st.vsum.sum(axis=0)))], "s1 double, s2 double").select(F.round("s1", 3).alias("s1"), F.round("s2", 3).alias("s2"))


def flagship_fit(p: DataFrame) -> parallel.Fit:
    return parallel.fit_parallel_patch_ng(p, K, 4, PATCHES, key="row_key", order="given", **parallel.STEADY)


@query()
def q_parallel_ng_flagship(spark, sf_dir):
    """The parallel single-pass fit of the mixture over all its patches: centres, masses, labels, accuracy."""
    p = clouds(spark, sf_dir)
    fit = flagship_fit(p)
    labels = spark.createDataFrame(evaluate.label_prototypes(p, fit.centers).collect(), "proto_id int, label int")  # k rows
    acc = evaluate.accuracy(p, fit.centers, labels).first().accuracy
    cb = apply.codebook(spark, fit.centers, fit.masses).join(labels, "proto_id", "left")
    return cb.select("proto_id", F.col("center")[0].alias("c1"), F.col("center")[1].alias("c2"), "mass", "label", F.lit(acc).alias("accuracy"))


@query(f"WITH {P}, {C0}, {_TRUE} SELECT round(avg((d <= 1.0)::INT), 4) AS recall FROM (SELECT t.proto_id, min(sqrt((t.c1 - c.c1) * (t.c1 - c.c1) + (t.c2 - c.c2) * (t.c2 - c.c2))) AS d FROM ct t, c0 c GROUP BY t.proto_id)")
def q_center_recall_start(spark, sf_dir):
    """Share of the generating centres near a start row: where fits come from."""
    return spark.createDataFrame([(round(evaluate.center_recall(start(clouds(spark, sf_dir)), fixtures.CENTERS, 1.0), 4),)], "recall double")


@query()
def q_center_recall(spark, sf_dir):
    """Share of the generating centres near a prototype of the parallel fit, by radius."""
    fit = flagship_fit(clouds(spark, sf_dir))
    return spark.createDataFrame([(r, round(evaluate.center_recall(fit.centers, fixtures.CENTERS, r), 4)) for r in (0.05, 0.1, 0.5, 1.0)], "radius double, recall double")


@query(f"WITH {P}, {C0}, {ALL}, {distances('a', 'c0', 'z')}, o AS (SELECT key, proto_id, row_number() OVER (PARTITION BY key ORDER BY d, proto_id) AS o FROM zd), e AS (SELECT a.proto_id AS a, b.proto_id AS b FROM o a JOIN o b ON a.key = b.key AND a.o = 1 AND b.o = 2) SELECT least(a, b)::INT AS first, greatest(a, b)::INT AS second, count(*) AS n FROM e GROUP BY 1, 2")
def q_topology(spark, sf_dir):
    p = clouds(spark, sf_dir)
    return evaluate.topology(p, start(p))


@query()
def q_pca(spark, sf_dir):
    p = fixtures.emb64(spark, sf_dir)
    w = batch.fit_batch_ng(p, 10, 3)[0]
    return spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(evaluate.pca_2d(w))], "proto_id int, a double, b double")


# other prototype methods in the same engine


def _patch_fit(spark, sf_dir, ker, k=K, workers=3, **options):
    return book(spark, parallel.fit_parallel_patch_ng(clouds(spark, sf_dir), k, workers, key="row_key", order="given", kernel=ker, **options).centers)


@query()
def q_som(spark, sf_dir):
    """A lattice of 3 by 4, spread over two deviations about the mean in all runs alike, so that runs merge place by place."""
    x1, x2 = F.col("x")[0], F.col("x")[1]
    m = clouds(spark, sf_dir).agg(F.avg(x1), F.avg(x2), F.stddev_pop(x1), F.stddev_pop(x2)).first()
    lattice = tuple((m[0] + m[2] * (2 * j / 3 - 1) * 1.5, m[1] + m[3] * (i - 1) * 1.5) for i in range(3) for j in range(4))
    som = kernel.SomKernel((3, 4), tuple(neighborhood.schedule(2.0, 0.1, 10)))
    return _patch_fit(spark, sf_dir, som, 12, start=lattice, merge="aligned", final_merge="aligned")


@query()
def q_fuzzy(spark, sf_dir):
    return _patch_fit(spark, sf_dir, kernel.FuzzyKernel(10))


@query()
def q_parallel_patch_kmeans(spark, sf_dir):
    p = clouds(spark, sf_dir)
    return book(spark, parallel.fit_parallel_patch_kmeans(p, K, 3, None, restarts=2, key="row_key", order="given").centers)


@query()
def q_supervised(spark, sf_dir):
    """Rows with their labels as eleven more dimensions, so that a prototype has a label of its own."""
    p, beta = clouds(spark, sf_dir), 4.0
    one = F.transform(F.sequence(F.lit(0), F.lit(10)), lambda c: F.when(c == F.col("label"), F.lit((beta / 2) ** 0.5)).otherwise(F.lit(0.0)))
    fit = parallel.fit_parallel_patch_ng(p.withColumn("x", F.concat("x", one)), K, 4, PATCHES, key="row_key", order="given", **parallel.STEADY)
    return spark.createDataFrame([(i, c[0], c[1], int(np.argmax(c[2:]))) for i, c in enumerate(fit.centers)], "proto_id int, c1 double, c2 double, label int")


@query()
def q_relational(spark, sf_dir):
    """Clusters from dissimilarities alone, in patches of a thousand rows or so; exemplars are carried from round to round."""
    p = clouds(spark, sf_dir)
    ker = kernel.RelationalKernel(tuple(neighborhood.schedule()))
    fit = parallel.fit_parallel_patch_ng(p.drop("patch_id"), K, 8, key="row_key", patch_rows=1000, kernel=ker, final_merge="greedy")
    return book(spark, fit.centers)


@query()
def q_grow(spark, sf_dir):
    p = patching.plan_rounds(clouds(spark, sf_dir), 1, order="given")
    lams = neighborhood.schedule(1.0, 0.01, 4)

    def once(own, centers):
        for lam in lams:
            centers = batch.ng_epoch(own, centers, lam, plan="arrow")
        return centers

    _, trace = parallel.grow(once, 3, 11, 0.7, p, "row_key")
    return spark.createDataFrame([(t["round"], t["k"], float(t["error"])) for t in trace], "round_id int, k int, error double")


@query(f"WITH {P} SELECT round(sum(n * power(0.9, 6 - round_id)), 6) AS mass FROM (SELECT patch_id // 3 AS round_id, count(*) AS n FROM p GROUP BY 1)")
def q_decay(spark, sf_dir):
    """The mass left after the seven rounds over all patches, each forgetting a tenth of what came before."""
    st = _fit(spark, sf_dir, 3, gamma=0.9).stats
    return spark.createDataFrame([(round(float(st.n.sum()), 6),)], "mass double")
