"""The relational surface around the methods: scans, joins, aggregates, windows, sorts, set operations, scalar functions.

Each query is a DataFrame plan; its twin is DuckDB SQL over the same tables.
"""

from __future__ import annotations

import math
import re

from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from ..functions import geometry
from ..operators import assign as apply
from ..sources import features, fixtures
from ..sources.tables import invalid_points, table
from .core import ALL, C0, K, P, clouds, hard, r4, start

QUERIES: dict = {}
ORACLES: dict = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


# clusters of the mixture (proto_id of each point) and of orders, the relations that profiles are made of

A = f"{P}, {C0}, {ALL}, {hard('a', 'c0', 'z')}, k AS MATERIALIZED (SELECT key AS row_key, proto_id::INT AS proto_id, d AS sq_dist, x1, x2 FROM zw WHERE w = 1)"


def clustered(spark, sf_dir):
    p = clouds(spark, sf_dir)
    return apply.assign(p, start(p)).select("row_key", "label", "patch_id", F.col("x")[0].alias("x1"), F.col("x")[1].alias("x2"), "proto_id", "sq_dist")


#: Clusters of orders by amount and number of lines, from fixed centres, so that both engines get the same ones.
BOOK = [[1.0, 1.0], [2.5, 3.0], [4.0, 6.0]]
O = "o AS MATERIALIZED (SELECT *, (CASE WHEN a <= b AND a <= c THEN 0 WHEN b <= c THEN 1 ELSE 2 END)::INT AS proto_id FROM (SELECT *, " + ", ".join(f"(t - {u}) * (t - {u}) + (l - {v}) * (l - {v}) AS {n}" for n, (u, v) in zip("abc", BOOK, strict=True)) + " FROM (SELECT orders.*, o_totalprice / 100000 AS t, coalesce(n, 0)::DOUBLE AS l FROM orders LEFT JOIN (SELECT l_orderkey, count(*) AS n FROM lineitem GROUP BY 1) ON l_orderkey = o_orderkey)))"


def clustered_orders(spark, sf_dir):
    lines = table(spark, sf_dir, "lineitem", ["l_orderkey"]).groupBy("l_orderkey").count()
    o = table(spark, sf_dir, "orders").join(lines, F.col("l_orderkey") == F.col("o_orderkey"), "left")
    x = F.array(F.col("o_totalprice") / 100000, F.coalesce("count", F.lit(0)).cast("double"))
    return apply.assign(o.withColumn("x", x), BOOK).drop("x", "count", "l_orderkey")


# scans, projections, filters


@query("SELECT l_orderkey, l_quantity, l_extendedprice FROM lineitem")
def q_scan_points(spark, sf_dir):
    return table(spark, sf_dir, "lineitem", ["l_orderkey", "l_quantity", "l_extendedprice"])


@query("SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) AS net, l_quantity::INT AS quantity, CASE WHEN l_quantity < 10 THEN 'small' WHEN l_quantity < 30 THEN 'middle' ELSE 'large' END AS size FROM lineitem")
def q_project_features(spark, sf_dir):
    li = table(spark, sf_dir, "lineitem")
    size = F.when(F.col("l_quantity") < 10, "small").when(F.col("l_quantity") < 30, "middle").otherwise("large")
    return li.select("l_orderkey", "l_linenumber", r4(F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("net"), F.col("l_quantity").cast("int").alias("quantity"), size.alias("size"))


@query("SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity BETWEEN 10 AND 12 AND l_discount >= 0.05")
def q_filter_range(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").where(F.col("l_quantity").between(10, 12) & (F.col("l_discount") >= 0.05)).select("l_orderkey", "l_quantity")


@query("SELECT p_partkey, p_size FROM part WHERE p_size IN (1, 7, 15)")
def q_filter_in(spark, sf_dir):
    return table(spark, sf_dir, "part").where(F.col("p_size").isin(1, 7, 15)).select("p_partkey", "p_size")


@query("SELECT p_partkey, p_name, p_brand FROM part WHERE p_brand LIKE '%1' OR regexp_matches(p_type, '^[A-M]')")
def q_filter_like(spark, sf_dir):
    return table(spark, sf_dir, "part").where(F.col("p_brand").like("%1") | F.col("p_type").rlike("^[A-M]")).select("p_partkey", "p_name", "p_brand")


@query("SELECT doc_id, lang FROM documents LEFT JOIN labels USING (doc_id) WHERE quality IS NULL")
def q_filter_null(spark, sf_dir):
    d = table(spark, sf_dir, "documents", ["doc_id", "lang"])
    return d.join(table(spark, sf_dir, "labels"), "doc_id", "left").where(F.col("quality").isNull()).select("doc_id", "lang")


@query("SELECT event_id, user_id FROM events WHERE ts >= TIMESTAMP '2024-01-08' AND ts < TIMESTAMP '2024-01-15'")
def q_filter_between_ts(spark, sf_dir):
    ts = F.col("ts")
    return table(spark, sf_dir, "events").where((ts >= F.lit("2024-01-08").cast("timestamp_ntz")) & (ts < F.lit("2024-01-15").cast("timestamp_ntz"))).select("event_id", "user_id")


@query("SELECT vec_id AS row_id FROM embeddings WHERE vec_id % 50 IN (0, 1, 2)")
def q_invalid_points(spark, sf_dir):
    """Three kinds of bad points made from the vectors are found, and no other."""
    p = fixtures.emb64(spark, sf_dir)
    kind = F.pmod("row_id", F.lit(50))
    x = F.when(kind == 0, F.slice("x", 1, 63)).when(kind == 1, F.concat(F.slice("x", 1, 63), F.array(F.lit(float("nan"))))).when(kind == 2, F.concat(F.array(F.lit(float("inf"))), F.slice("x", 2, 63))).otherwise(F.col("x"))
    return invalid_points(p.withColumn("x", x), 64).select("row_id")


@query(f"WITH {A} SELECT row_key, proto_id FROM k JOIN (SELECT proto_id, avg(sqrt(sq_dist)) + 2 * stddev_pop(sqrt(sq_dist)) AS top FROM k GROUP BY proto_id) USING (proto_id) WHERE sqrt(sq_dist) > top")
def q_outliers(spark, sf_dir):
    d, w = F.sqrt("sq_dist"), W.partitionBy("proto_id")
    k = clustered(spark, sf_dir).withColumn("top", F.avg(d).over(w) + 2 * F.stddev_pop(d).over(w))
    return k.where(d > F.col("top")).select("row_key", "proto_id")


# joins

_COUNTS = "SELECT c_mktsegment, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment"


def _segments(spark, sf_dir, hint):
    o = table(spark, sf_dir, "orders", ["o_custkey", "o_totalprice"])
    c = table(spark, sf_dir, "customer", ["c_custkey", "c_mktsegment"]).hint(hint)
    return o.join(c, F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query(_COUNTS)
def q_join_hash(spark, sf_dir):
    return _segments(spark, sf_dir, "shuffle_hash")


@query(_COUNTS)
def q_join_smj(spark, sf_dir):
    return _segments(spark, sf_dir, "merge")


@query(_COUNTS)
def q_join_bcast(spark, sf_dir):
    return _segments(spark, sf_dir, "broadcast")


@query("SELECT count(*) AS n FROM region JOIN nation ON n_regionkey <= r_regionkey")
def q_join_nl(spark, sf_dir):
    """A join without equality, by the nested-loop strategy, on the smallest tables."""
    r = table(spark, sf_dir, "region").hint("shuffle_replicate_nl")
    return r.join(table(spark, sf_dir, "nation"), F.col("n_regionkey") <= F.col("r_regionkey")).agg(F.count("*").alias("n"))


@query(f"WITH {P}, {C0} SELECT row_key, proto_id::INT AS proto_id FROM p JOIN c0 ON (x1 - c1) * (x1 - c1) + (x2 - c2) * (x2 - c2) <= 0.25")
def q_radius_join(spark, sf_dir):
    """Points within half a unit of a prototype, by an equi-join on grid cells and an exact check."""
    p = clouds(spark, sf_dir)
    cb = apply.codebook(spark, start(p)).select("proto_id", F.col("center").alias("c"))
    near = F.sequence(F.lit(-1), F.lit(1)).cast("array<bigint>")
    cell = lambda v: F.floor(v / 0.5)
    cells = cb.select("proto_id", "c", F.explode(near).alias("i")).select("*", F.explode(near).alias("j")).select("proto_id", "c", (cell(F.col("c")[0]) + F.col("i")).alias("u"), (cell(F.col("c")[1]) + F.col("j")).alias("v"))
    at = p.select("row_key", "x", cell(F.col("x")[0]).alias("u"), cell(F.col("x")[1]).alias("v"))
    return at.join(cells, ["u", "v"]).where(geometry.sq_distance(F.col("x"), F.col("c")) <= 0.25).select("row_key", "proto_id")


@query("SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
def q_semi_covered(spark, sf_dir):
    return table(spark, sf_dir, "documents", ["doc_id"]).join(table(spark, sf_dir, "labels"), "doc_id", "left_semi")


@query("SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def q_anti_unlabelled(spark, sf_dir):
    return table(spark, sf_dir, "documents", ["doc_id"]).join(table(spark, sf_dir, "labels"), "doc_id", "left_anti")


@query("SELECT event_id, version FROM events ASOF JOIN (SELECT DISTINCT date_trunc('day', ts)::TIMESTAMP + INTERVAL 6 HOUR AS since, dayofyear(ts)::INT AS version FROM events) v ON ts >= since")
def q_asof_model(spark, sf_dir):
    """Each event with the last daily codebook version not later than it: that of its day or of the day before."""
    e = table(spark, sf_dir, "events", ["event_id", "user_id", "ts"])
    since = (F.date_trunc("day", "ts") + F.expr("INTERVAL 6 HOURS")).cast("timestamp_ntz")
    v = e.select(since.alias("ts"), F.dayofyear("ts").alias("version")).distinct()
    days = v.select(F.to_date("ts").alias("day"), F.col("ts").alias("since"), "version")
    at = e.select("event_id", "ts", F.explode(F.array(F.to_date("ts"), F.date_sub("ts", 1))).alias("day"))
    return at.join(days, "day").where(F.col("since") <= F.col("ts")).groupBy("event_id").agg(F.max_by("version", "since").alias("version"))


@query("SELECT v.event_id AS view_id, p.event_id AS purchase_id FROM events v JOIN events p ON v.user_id = p.user_id AND v.event_type = 'view' AND p.event_type = 'purchase' AND v.ts <= p.ts AND v.ts > p.ts - INTERVAL 12 HOUR")
def q_interval_join(spark, sf_dir):
    e = table(spark, sf_dir, "events", ["event_id", "user_id", "event_type", "ts"])
    v = e.where("event_type = 'view'").select("user_id", F.col("event_id").alias("view_id"), F.col("ts").alias("vt"))
    p = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase_id"), F.col("ts").alias("pt"))
    return v.join(p, "user_id").where((F.col("vt") <= F.col("pt")) & (F.col("vt") > F.col("pt") - F.expr("INTERVAL 12 HOURS"))).select("view_id", "purchase_id")


@query("SELECT n_nationkey, count(s_suppkey) AS suppliers FROM supplier RIGHT JOIN nation ON s_nationkey = n_nationkey GROUP BY n_nationkey")
def q_right_join(spark, sf_dir):
    s = table(spark, sf_dir, "supplier", ["s_suppkey", "s_nationkey"])
    return s.join(table(spark, sf_dir, "nation"), F.col("s_nationkey") == F.col("n_nationkey"), "right").groupBy("n_nationkey").agg(F.count("s_suppkey").alias("suppliers"))


@query(f"WITH {P}, {C0} SELECT coalesce(a.proto_id, b.proto_id)::INT AS proto_id, round(a.c1, 4) AS old, round(b.c1, 4) AS new FROM (SELECT * FROM c0 WHERE proto_id < 8) a FULL JOIN (SELECT proto_id + 3 AS proto_id, c1 FROM c0) b ON a.proto_id = b.proto_id")
def q_full_outer_versions(spark, sf_dir):
    cb = apply.codebook(spark, start(clouds(spark, sf_dir)))
    a = cb.where("proto_id < 8").select("proto_id", r4(F.col("center")[0]).alias("old"))
    return a.join(cb.select((F.col("proto_id") + 3).alias("proto_id"), r4(F.col("center")[0]).alias("new")), "proto_id", "full")


@query(f"""WITH {P}, n AS (SELECT patch_id, count(*)::DOUBLE AS n FROM p GROUP BY 1),
r AS (SELECT C, sum(n) AS ms FROM (SELECT C, patch_id // C AS round_id, max(n) AS n FROM n, (VALUES (1), (2), (3), (4)) v(C) GROUP BY 1, 2) GROUP BY 1)
SELECT a.C::INT AS C, round(b.ms / a.ms, 4) AS speedup, round(b.ms / a.ms / a.C, 4) AS efficiency FROM r a JOIN r b ON b.C = 1""")
def q_self_join_speedup(spark, sf_dir):
    """Speed-up in counted rows: a round of C workers takes as long as its largest patch."""
    from ..operators.evaluate import speedup

    n = clouds(spark, sf_dir).groupBy("patch_id").count()
    rounds = n.select(F.explode(F.array(*map(F.lit, (1, 2, 3, 4)))).alias("C"), "patch_id", "count").groupBy("C", F.floor(F.col("patch_id") / F.col("C")).alias("round_id")).agg(F.max("count").alias("n"))
    runs = rounds.groupBy("C").agg(F.sum("n").cast("double").alias("fit_ms")).select(F.lit("clouds11").alias("workload"), F.lit("rounds").alias("engine"), F.lit(1).alias("patch_rows"), "C", "fit_ms")
    return speedup(runs).select("C", r4("speedup").alias("speedup"), r4("efficiency").alias("efficiency"))


@query(f"WITH {P}, {C0}, {ALL}, o AS (SELECT key AS row_key, proto_id, row_number() OVER (PARTITION BY key ORDER BY (x1 - c1) * (x1 - c1) + (x2 - c2) * (x2 - c2), proto_id) AS place FROM a, c0) SELECT row_key, proto_id::INT AS proto_id FROM o WHERE place <= 3")
def q_lateral_topk_proto(spark, sf_dir):
    p = clouds(spark, sf_dir)
    p.select("row_key", geometry.sq_distances(F.col("x"), start(p)).alias("d")).createOrReplaceTempView("_lateral_points")
    # a lateral subquery with a limit would be joined back to its rows by their arrays of distances; a generator stays in its row
    near = "slice(array_sort(transform(d, (v, i) -> struct(v, i AS proto_id))), 1, 3)"
    return spark.sql(f"SELECT row_key, t.near.proto_id FROM _lateral_points LATERAL VIEW explode({near}) t AS near")


# aggregations


@query(f"WITH {A} SELECT proto_id, count(*) AS n, round(avg(x1), 4) AS m, round(min(x1), 4) AS lo, round(max(x1), 4) AS hi, round(stddev_pop(x1), 4) AS sd, round(var_samp(x2), 4) AS v, round(corr(x1, x2), 4) AS r, round(covar_pop(x1, x2), 4) AS c FROM k GROUP BY proto_id")
def q_cluster_profile(spark, sf_dir):
    k = clustered(spark, sf_dir)
    return k.groupBy("proto_id").agg(F.count("*").alias("n"), *[r4(e).alias(n) for n, e in {"m": F.avg("x1"), "lo": F.min("x1"), "hi": F.max("x1"), "sd": F.stddev_pop("x1"), "v": F.var_samp("x2"), "r": F.corr("x1", "x2"), "c": F.covar_pop("x1", "x2")}.items()])


@query(f"WITH {O} SELECT proto_id, count(DISTINCT o_custkey) AS customers, count(DISTINCT o_orderpriority) AS priorities FROM o GROUP BY proto_id")
def q_count_distinct(spark, sf_dir):
    return clustered_orders(spark, sf_dir).groupBy("proto_id").agg(F.countDistinct("o_custkey").alias("customers"), F.countDistinct("o_orderpriority").alias("priorities"))


@query(f"WITH {O} SELECT proto_id, count(DISTINCT o_custkey) AS exact, true AS near FROM o GROUP BY proto_id")
def q_approx_distinct(spark, sf_dir):
    """Whether the sketch's count is within four of its standard errors, and the exact count."""
    both = clustered_orders(spark, sf_dir).groupBy("proto_id").agg(F.approx_count_distinct("o_custkey", 0.02).alias("about"), F.count_distinct("o_custkey").alias("exact"))
    return both.select("proto_id", "exact", (F.abs(F.col("about") / F.col("exact") - 1) <= 0.08).alias("near"))


@query(f"WITH {A} SELECT proto_id, round(quantile_cont(sq_dist, 0.25), 4) AS q1, round(median(sq_dist), 4) AS q2, round(quantile_cont(sq_dist, 0.9), 4) AS p90 FROM k GROUP BY proto_id")
def q_percentiles(spark, sf_dir):
    return clustered(spark, sf_dir).groupBy("proto_id").agg(r4(F.percentile("sq_dist", 0.25)).alias("q1"), r4(F.median("sq_dist")).alias("q2"), r4(F.percentile("sq_dist", 0.9)).alias("p90"))


@query(f"WITH {A} SELECT proto_id, round(median(sq_dist), 4) AS exact, true AS near FROM k GROUP BY proto_id")
def q_percentile_approx(spark, sf_dir):
    """Whether the sketch's median lies between the exact 49th and 51st percentiles, and the exact median."""
    d = F.col("sq_dist")
    each = clustered(spark, sf_dir).groupBy("proto_id").agg(F.percentile_approx(d, 0.5, 1000).alias("about"), F.median(d).alias("m"), F.percentile(d, 0.49).alias("lo"), F.percentile(d, 0.51).alias("hi"))
    return each.select("proto_id", r4("m").alias("exact"), F.col("about").between(F.col("lo"), F.col("hi")).alias("near"))


_REGION = f"{O}, g AS (SELECT r_name, n_name, c_mktsegment, proto_id, o_orderstatus, o_totalprice FROM o JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"


def located(spark, sf_dir):
    o = clustered_orders(spark, sf_dir).join(table(spark, sf_dir, "customer", ["c_custkey", "c_nationkey", "c_mktsegment"]), F.col("o_custkey") == F.col("c_custkey"))
    n = table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return o.join(n, F.col("c_nationkey") == F.col("n_nationkey"))


@query(f"WITH {_REGION} SELECT r_name, proto_id, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM g GROUP BY ROLLUP (r_name, proto_id)")
def q_rollup_region_cluster(spark, sf_dir):
    return located(spark, sf_dir).rollup("r_name", "proto_id").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query(f"WITH {O} SELECT proto_id, o_orderstatus, count(*) AS n FROM o GROUP BY CUBE (proto_id, o_orderstatus)")
def q_cube_cluster_flag(spark, sf_dir):
    return clustered_orders(spark, sf_dir).cube("proto_id", "o_orderstatus").agg(F.count("*").alias("n"))


@query(f"WITH {_REGION} SELECT r_name, c_mktsegment, proto_id, count(*) AS n, (GROUPING(r_name) * 4 + GROUPING(c_mktsegment) * 2 + GROUPING(proto_id))::BIGINT AS level FROM g GROUP BY GROUPING SETS ((r_name, proto_id), (c_mktsegment), ())")
def q_grouping_sets(spark, sf_dir):
    located(spark, sf_dir).createOrReplaceTempView("_located")
    return spark.sql("SELECT r_name, c_mktsegment, proto_id, count(*) AS n, CAST(grouping(r_name) AS BIGINT) * 4 + grouping(c_mktsegment) * 2 + grouping(proto_id) AS level FROM _located GROUP BY GROUPING SETS ((r_name, proto_id), (c_mktsegment), ())")


@query(f"WITH {_REGION} SELECT r_name, n_name, proto_id, count(*) AS n, round(avg(o_totalprice), 2) AS mean FROM g GROUP BY ALL")
def q_region_profile(spark, sf_dir):
    return located(spark, sf_dir).groupBy("r_name", "n_name", "proto_id").agg(F.count("*").alias("n"), F.round(F.avg("o_totalprice"), 2).alias("mean"))


@query(f"WITH {_REGION} SELECT c_mktsegment, proto_id, count(*) AS n FROM g GROUP BY CUBE (c_mktsegment, proto_id)")
def q_segment_cube(spark, sf_dir):
    return located(spark, sf_dir).cube("c_mktsegment", "proto_id").agg(F.count("*").alias("n"))


@query(f"WITH {A}, w AS (SELECT greatest(0, ceil(log2(count(*) / 1000.0) / 4))::INT AS w FROM k) SELECT proto_id, substr(row_key, 1, w) AS chunk, string_agg(row_key, ',' ORDER BY row_key) AS members FROM k, w GROUP BY ALL")
def q_collect_members(spark, sf_dir):
    """All members of every cluster: sorted lists by the first digits of the hashed key, so many that about 1000 rows share them at most."""
    k = clustered(spark, sf_dir)
    width = max(0, math.ceil(math.log2(max(1, k.count()) / 1000) / 4))
    return k.groupBy("proto_id", F.substring("row_key", 1, width).alias("chunk")).agg(F.array_join(F.sort_array(F.collect_list("row_key")), ",").alias("members"))


@query(f"WITH {A} SELECT proto_id, count(*) AS n FROM k GROUP BY proto_id HAVING count(*) > (SELECT count(*) / 11 FROM k)")
def q_having_big_clusters(spark, sf_dir):
    k = clustered(spark, sf_dir)
    n = k.groupBy("proto_id").agg(F.count("*").alias("n"))
    return n.crossJoin(F.broadcast(n.agg((F.sum("n") / 11).alias("mean")))).where("n > mean").select("proto_id", "n")


@query(f"WITH {A} SELECT proto_id, count(*) FILTER (WHERE sq_dist > 1) AS far, sum(CASE WHEN x1 > 0 THEN 1 ELSE 0 END)::BIGINT AS right_side, round(avg(sq_dist) FILTER (WHERE x2 > 0), 4) AS upper FROM k GROUP BY proto_id")
def q_filter_agg(spark, sf_dir):
    k = clustered(spark, sf_dir)
    return k.groupBy("proto_id").agg(F.count_if(F.col("sq_dist") > 1).alias("far"), F.sum(F.when(F.col("x1") > 0, 1).otherwise(0)).alias("right_side"), r4(F.avg(F.when(F.col("x2") > 0, F.col("sq_dist")))).alias("upper"))


@query(f"WITH {A}, v AS (SELECT proto_id, label, count(*) AS n FROM k JOIN p USING (row_key) GROUP BY 1, 2), t AS (SELECT *, sum(n) OVER (PARTITION BY proto_id) AS total FROM v) SELECT proto_id, round(max(n) / any_value(total), 4) AS purity, round(-sum(n / total * ln(n / total)), 4) AS entropy FROM t GROUP BY proto_id")
def q_purity_entropy(spark, sf_dir):
    v = clustered(spark, sf_dir).groupBy("proto_id", "label").agg(F.count("*").alias("n"))
    share = F.col("n") / F.sum("n").over(W.partitionBy("proto_id"))
    t = v.withColumn("s", share)
    return t.groupBy("proto_id").agg(r4(F.max("s")).alias("purity"), r4(-F.sum(F.col("s") * F.ln("s"))).alias("entropy"))


@query("WITH t AS (SELECT lang, quality, count(*) AS n, sum(count(*)) OVER (PARTITION BY lang) AS total FROM documents JOIN labels USING (doc_id) GROUP BY 1, 2) SELECT lang, round(max(n) / any_value(total), 4) AS purity, sum(n)::BIGINT AS n FROM t GROUP BY lang")
def q_label_purity(spark, sf_dir):
    d = table(spark, sf_dir, "documents", ["doc_id", "lang"]).join(table(spark, sf_dir, "labels"), "doc_id").groupBy("lang", "quality").agg(F.count("*").alias("n"))
    t = d.withColumn("total", F.sum("n").over(W.partitionBy("lang")))
    return t.groupBy("lang").agg(r4(F.max(F.col("n") / F.col("total"))).alias("purity"), F.sum("n").alias("n"))


# windows


@query(f"WITH {O} SELECT o_orderkey, dense_rank() OVER (PARTITION BY proto_id ORDER BY o_totalprice)::INT AS r FROM o")
def q_dense_rank(spark, sf_dir):
    return clustered_orders(spark, sf_dir).select("o_orderkey", F.dense_rank().over(W.partitionBy("proto_id").orderBy("o_totalprice")).alias("r"))


@query(f"WITH {O} SELECT o_orderkey, round(percent_rank() OVER w, 6) AS p, round(cume_dist() OVER w, 6) AS c FROM o WINDOW w AS (PARTITION BY proto_id ORDER BY o_totalprice)")
def q_percent_rank_cume(spark, sf_dir):
    w = W.partitionBy("proto_id").orderBy("o_totalprice")
    return clustered_orders(spark, sf_dir).select("o_orderkey", F.round(F.percent_rank().over(w), 6).alias("p"), F.round(F.cume_dist().over(w), 6).alias("c"))


@query("SELECT min(doc_id) AS doc_id, md5(text) AS key FROM documents GROUP BY text")
def q_row_number_dedupe(spark, sf_dir):
    d = table(spark, sf_dir, "documents", ["doc_id", "text"]).select("doc_id", F.md5("text").alias("key"))
    return d.withColumn("r", F.row_number().over(W.partitionBy("key").orderBy("doc_id"))).where("r = 1").select("doc_id", "key")


@query(f"WITH {P}, s AS (SELECT patch_id, avg(x1) AS m FROM p WHERE label = 3 GROUP BY patch_id) SELECT patch_id, round(m - lag(m) OVER (ORDER BY patch_id), 4) AS moved, round(lead(m) OVER (ORDER BY patch_id) - m, 4) AS moves FROM s")
def q_lag_codebook_shift(spark, sf_dir):
    s = clouds(spark, sf_dir).where("label = 3").groupBy("patch_id").agg(F.avg(F.col("x")[0]).alias("m"))
    w = W.orderBy("patch_id")
    return s.select("patch_id", r4(F.col("m") - F.lag("m").over(w)).alias("moved"), r4(F.lead("m").over(w) - F.col("m")).alias("moves"))


@query("SELECT event_id, round(first_value(value) OVER w, 4) AS first, round(last_value(value) OVER w, 4) AS last, round(nth_value(value, 2) OVER w, 4) AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def q_first_last(spark, sf_dir):
    w = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return table(spark, sf_dir, "events").select("event_id", r4(F.first("value").over(w)).alias("first"), r4(F.last("value").over(w)).alias("last"), r4(F.nth_value("value", 2).over(w)).alias("second"))


@query(f"WITH {A} SELECT row_key, round(avg(sq_dist) OVER (PARTITION BY proto_id ORDER BY row_key ROWS UNBOUNDED PRECEDING), 4) AS running FROM k")
def q_running_mean(spark, sf_dir):
    w = W.partitionBy("proto_id").orderBy("row_key").rowsBetween(W.unboundedPreceding, 0)
    return clustered(spark, sf_dir).select("row_key", r4(F.avg("sq_dist").over(w)).alias("running"))


@query(f"WITH {A} SELECT row_key, round(avg(sq_dist) OVER (PARTITION BY proto_id ORDER BY row_key ROWS 9 PRECEDING), 4) AS moving FROM k")
def q_moving_error(spark, sf_dir):
    w = W.partitionBy("proto_id").orderBy("row_key").rowsBetween(-9, 0)
    return clustered(spark, sf_dir).select("row_key", r4(F.avg("sq_dist").over(w)).alias("moving"))


@query("SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 604800 PRECEDING AND CURRENT ROW), 3) AS week FROM events")
def q_range_frame_7d(spark, sf_dir):
    # to the nearest second, halves to the even one, as the twin's cast does
    seconds = F.rint(F.unix_micros(F.col("ts").cast("timestamp")) / F.lit(1e6)).cast("long")
    w = W.partitionBy("user_id").orderBy("s").rangeBetween(-604800, 0)
    return table(spark, sf_dir, "events").withColumn("s", seconds).select("event_id", F.round(F.sum("value").over(w), 3).alias("week"))


@query(f"WITH {O} SELECT o_orderkey, round(o_totalprice / sum(o_totalprice) OVER (PARTITION BY proto_id) * 1000, 6) AS share FROM o")
def q_share_of_cluster(spark, sf_dir):
    return clustered_orders(spark, sf_dir).select("o_orderkey", F.round(F.col("o_totalprice") / F.sum("o_totalprice").over(W.partitionBy("proto_id")) * 1000, 6).alias("share"))


# sorts, limits, set operations


@query(f"WITH {A} SELECT row_key, proto_id FROM k ORDER BY sq_dist DESC, row_key LIMIT 20")
def q_top_far_points(spark, sf_dir):
    return clustered(spark, sf_dir).orderBy(F.desc("sq_dist"), "row_key").limit(20).select("row_key", "proto_id")


@query(f"WITH {A} SELECT row_key, proto_id FROM (SELECT *, row_number() OVER (PARTITION BY proto_id ORDER BY sq_dist, row_key) AS o FROM k) WHERE o <= 5")
def q_topk_per_cluster(spark, sf_dir):
    w = W.partitionBy("proto_id").orderBy("sq_dist", "row_key")
    return clustered(spark, sf_dir).withColumn("o", F.row_number().over(w)).where("o <= 5").select("row_key", "proto_id")


@query(f"WITH {P}, {C0} SELECT proto_id::INT AS proto_id, row_number() OVER (ORDER BY nullif(round(c2), 0) NULLS LAST, c1 DESC)::INT AS place FROM c0")
def q_sort_codebook(spark, sf_dir):
    cb = apply.codebook(spark, start(clouds(spark, sf_dir)))
    key = F.nullif(F.round(F.col("center")[1]), F.lit(0.0))
    return cb.select("proto_id", F.row_number().over(W.orderBy(key.asc_nulls_last(), F.col("center")[0].desc())).alias("place"))


@query(f"WITH {P} SELECT row_key FROM p ORDER BY md5(row_key) LIMIT {K}")
def q_sample_init(spark, sf_dir):
    return clouds(spark, sf_dir).orderBy(F.md5("row_key")).limit(K).select("row_key")


@query("SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 10")
def q_offset_page(spark, sf_dir):
    return table(spark, sf_dir, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(10).limit(10).select("o_orderkey")


_TWO = f"{A}, s AS (SELECT row_key, label % 4 AS proto_id FROM p)"


def two_runs(spark, sf_dir):
    k = clustered(spark, sf_dir)
    return k.select("row_key", "proto_id"), k.select("row_key", F.pmod("label", F.lit(4)).alias("proto_id"))


@query(f"WITH {_TWO} SELECT proto_id FROM k UNION SELECT proto_id + 8 FROM s")
def q_union_distinct(spark, sf_dir):
    a, b = two_runs(spark, sf_dir)
    return a.select("proto_id").union(b.select((F.col("proto_id") + 8).alias("proto_id"))).distinct()


@query(f"WITH {_TWO} SELECT row_key, proto_id FROM k INTERSECT SELECT row_key, proto_id FROM s")
def q_intersect_assign(spark, sf_dir):
    a, b = two_runs(spark, sf_dir)
    return a.intersect(b)


@query(f"WITH {_TWO} SELECT proto_id FROM k INTERSECT ALL SELECT proto_id FROM s")
def q_intersect_all(spark, sf_dir):
    a, b = two_runs(spark, sf_dir)
    return a.select("proto_id").intersectAll(b.select("proto_id"))


@query(f"WITH {_TWO} SELECT row_key, proto_id FROM k EXCEPT SELECT row_key, proto_id FROM s")
def q_except_assign(spark, sf_dir):
    a, b = two_runs(spark, sf_dir)
    return a.subtract(b)


@query(f"WITH {_TWO} SELECT proto_id FROM k EXCEPT ALL SELECT proto_id FROM s")
def q_except_all(spark, sf_dir):
    a, b = two_runs(spark, sf_dir)
    return a.select("proto_id").exceptAll(b.select("proto_id"))


# scalar functions


@query("SELECT page_id, regexp_extract(url, '://([^/?#]*)', 1) AS host, regexp_extract(url, '://[^/?#]*([^?#]*)', 1) AS path, split_part(url, ':', 1) AS scheme, levenshtein(split_part(url, ':', 1), 'https')::INT AS distance FROM pages")
def q_url_parts(spark, sf_dir):
    u = F.col("url")
    return table(spark, sf_dir, "pages", ["page_id", "url"]).select("page_id", F.parse_url(u, F.lit("HOST")).alias("host"), F.parse_url(u, F.lit("PATH")).alias("path"), F.split_part(u, F.lit(":"), F.lit(1)).alias("scheme"), F.levenshtein(F.split_part(u, F.lit(":"), F.lit(1)), F.lit("https")).alias("distance"))


@query("SELECT page_id, len(regexp_extract_all(html, '<p>'))::INT AS p, len(regexp_extract_all(html, '<a[ >]'))::INT AS a, length(regexp_replace(html, '<[^>]*>', '', 'g'))::INT AS plain FROM pages")
def q_html_counts(spark, sf_dir):
    h = F.col("html")
    return table(spark, sf_dir, "pages", ["page_id", "html"]).select("page_id", F.regexp_count(h, F.lit("<p>")).alias("p"), F.regexp_count(h, F.lit("<a[ >]")).alias("a"), F.length(F.regexp_replace(h, "<[^>]*>", "")).alias("plain"))


@query("""SELECT page_id AS row_id, len(regexp_extract_all(html, '<p>'))::DOUBLE AS x0, len(regexp_extract_all(html, '<a[ >]'))::DOUBLE AS x1, length(html) / 1000.0::DOUBLE AS x4,
 len(regexp_extract_all(regexp_extract(url, '://[^/?#]*([^?#]*)', 1), '/'))::DOUBLE AS x5, CASE WHEN regexp_extract(url, '[?]([^#]*)', 1) = '' THEN 0 ELSE len(string_split(regexp_extract(url, '[?]([^#]*)', 1), '&')) END::DOUBLE AS x6 FROM pages""")
def q_pages_features(spark, sf_dir):
    return fixtures.pages7(spark, sf_dir).select("row_id", *[F.col("x")[i].alias(f"x{i}") for i in (0, 1, 4, 5, 6)])


@query("SELECT conv_id AS row_id, count(*)::DOUBLE AS x0, round(avg((role = 'user')::INT), 4) AS x1, round(avg(length(text)) / 100, 4) AS x4, round(max(length(text)) / 100, 4) AS x5 FROM conversations GROUP BY conv_id")
def q_conv_features(spark, sf_dir):
    return fixtures.conversations6(spark, sf_dir).select("row_id", F.col("x")[0].alias("x0"), *[r4(F.col("x")[i]).alias(f"x{i}") for i in (1, 4, 5)])


@query("SELECT o_orderkey, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, (dayofweek(o_orderdate) + 1)::INT AS dow, date_diff('day', DATE '1995-01-01', o_orderdate::DATE)::INT AS days, date_trunc('month', o_orderdate)::DATE AS month_start FROM orders")
def q_date_features(spark, sf_dir):
    d = F.col("o_orderdate")
    return table(spark, sf_dir, "orders", ["o_orderkey", "o_orderdate"]).select("o_orderkey", F.year(d).alias("y"), F.month(d).alias("m"), F.dayofweek(d).alias("dow"), F.datediff(d, F.lit("1995-01-01")).alias("days"), F.date_trunc("month", d).cast("date").alias("month_start"))


@query("SELECT event_id, round(sin(2 * pi() * hour(ts) / 24), 6) + 0.0 AS s, round(cos(2 * pi() * hour(ts) / 24), 6) + 0.0 AS c, round(ln(1 + value), 6) AS v FROM events")
def q_cyclic_hour(spark, sf_dir):
    h = 2 * F.pi() * F.hour("ts") / 24
    return table(spark, sf_dir, "events").select("event_id", (F.round(F.sin(h), 6) + F.lit(0.0)).alias("s"), (F.round(F.cos(h), 6) + F.lit(0.0)).alias("c"), F.round(F.log1p("value"), 6).alias("v"))


@query("SELECT event_id, (props::JSON->>'k')::INT AS k FROM events")
def q_event_props(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query(f"SELECT o_orderkey, round(coalesce(q_avg, (SELECT avg(q_avg) FROM {features.orders56_raw_sql()})), 6) AS q_avg FROM {features.orders56_raw_sql()}")
def q_impute_mean(spark, sf_dir):
    raw = features.orders56_raw(spark, sf_dir).select("o_orderkey", "q_avg")
    return raw.crossJoin(F.broadcast(raw.agg(F.avg("q_avg").alias("mean")))).select("o_orderkey", F.round(F.coalesce("q_avg", "mean"), 6).alias("q_avg"))


@query(f"SELECT row_id, letter, round(f, 4) AS f FROM (SELECT row_id, unnest(x) AS f, unnest(string_split('{','.join(fixtures.LETTERS)}', ',')) AS letter FROM {fixtures.letters39_sql()}) WHERE f > 0.1")
def q_letter_map(spark, sf_dir):
    p = fixtures.letters39(spark, sf_dir)
    m = F.map_filter(F.map_from_arrays(F.array(*[F.lit(c) for c in fixtures.LETTERS]), F.col("x")), lambda k, v: v > 0.1)
    return p.select("row_id", F.explode(m).alias("letter", "f")).withColumn("f", r4("f"))


# windows of events (batch twins of the streams)


@query("SELECT date_trunc('day', ts)::TIMESTAMP AS day, event_type, count(*) AS n, round(sum(value), 3) AS total FROM events GROUP BY ALL")
def q_tumbling_day(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    return e.groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 3).alias("total")).select(F.col("w.start").cast("timestamp_ntz").alias("day"), "event_type", "n", "total")


@query("SELECT s::TIMESTAMP AS since, count(*) AS n FROM (SELECT ts, unnest([time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 6 HOUR * i FOR i IN range(2)]) AS s FROM events) GROUP BY s")
def q_sliding_6h(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    return e.groupBy(F.window("ts", "12 hours", "6 hours").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("since"), "n")


@query("""SELECT user_id, min(ts) AS since, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM (
 SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s""")
def q_session_30m(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    return e.groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").cast("timestamp_ntz").alias("since"), "n")


@query("SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey")
def q_write_bucketed(spark, sf_dir):
    """A table stored in buckets by key, read back and aggregated without an exchange."""
    from ..sources.tables import write

    name = "protoclust_orders_" + re.sub("[^0-9a-z]", "_", spark.sparkContext.applicationId.lower())  # folders of other sessions may be left over
    write(table(spark, sf_dir, "orders", ["o_custkey", "o_totalprice"]), name, mode="overwrite", bucket_by=(8, "o_custkey"))
    return spark.table(name).groupBy("o_custkey").agg(F.count("*").alias("n"))

