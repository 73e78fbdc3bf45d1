"""Streams of events as queries: files of a week each, replayed one a micro-batch."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import assign as apply
from ..plans import parallel
from ..sources import fixtures
from ..sources.tables import new_folder, table
from ..streaming import rounds

K, WORKERS, WEEKS = 5, 3, 5
QUERIES: dict = {}
ORACLES: dict = {}

#: Week of an event in its month, and that of its delivery: one event in twenty comes a week late.
_WEEK = "(dayofmonth(ts) - 1) // 7"
_SENT = f"CASE WHEN event_id % 20 = 0 THEN least({_WEEK} + 1, {WEEKS - 1}) ELSE {_WEEK} END"


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


def scratch(spark: SparkSession) -> str:
    """A new folder in the shared one."""
    return new_folder(spark, "stream")


def replay(spark: SparkSession, df: DataFrame, at: str, place) -> DataFrame:
    """``df`` as a stream whose n-th micro-batch has the rows with ``place`` n: one file each, written in this order."""
    for n in range(WEEKS):
        df.where(place == n).coalesce(1).write.mode("append").parquet(f"{at}/in")
    return rounds.source(spark, f"{at}/in", df.schema)


def week(late: bool = False):
    own = F.floor((F.dayofmonth("ts") - 1) / 7)
    return F.when(F.pmod("row_id", F.lit(20)) == 0, F.least(own + 1, F.lit(WEEKS - 1))).otherwise(own) if late else own


def book(spark: SparkSession, centers: list, masses: list) -> DataFrame:
    return apply.codebook(spark, centers, masses).select("proto_id", F.transform("center", lambda v: F.round(v, 4)).alias("center"), F.round("mass", 4).alias("mass"))


@query()
def q_stream_rounds(spark, sf_dir):
    """Codebook of a stream fit in which each week of events is a round."""
    at, cfg = scratch(spark), parallel.Config(k=K, workers=WORKERS)
    stream = replay(spark, fixtures.events9(spark, sf_dir), at, week())
    rounds.fit_stream(stream, f"{at}/stats", f"{at}/ckpt", cfg).awaitTermination()
    fit = rounds.result(spark, f"{at}/stats", cfg)
    return book(spark, fit.centers, fit.masses)


@query()
def q_stream_state(spark, sf_dir):
    """Codebook of C chains of patches that live in the stream's state."""
    at, cfg = scratch(spark), parallel.Config(k=K, workers=WORKERS)
    stream = replay(spark, fixtures.events9(spark, sf_dir), at, week())
    rounds.sink(rounds.fit_stateful(stream, cfg, patch_rows=500), f"{at}/out", f"{at}/ckpt").awaitTermination()
    st = rounds.fuse_snapshots(spark.read.schema(rounds.SNAPSHOT).parquet(f"{at}/out"), K)
    return book(spark, st.centers().tolist(), st.n.tolist())


@query(
    f"WITH e AS (SELECT event_id, ts, {_SENT} AS sent FROM events), top AS (SELECT sent, max(ts) AS top FROM e GROUP BY sent) "
    "SELECT event_id AS row_id, coalesce(ts < (SELECT max(top) FROM top WHERE top.sent < e.sent) - INTERVAL 1 HOUR, false) AS late FROM e"
)
def q_stream_late(spark, sf_dir):
    """Events with whether they came after the watermark of earlier micro-batches; none is dropped."""
    at = scratch(spark)
    stream = replay(spark, fixtures.events9(spark, sf_dir).select("row_id", "ts"), at, week(late=True))
    run = stream.writeStream.foreachBatch(lambda rows, n: rounds.split_late(rows, n, at)).option("checkpointLocation", f"{at}/ckpt").trigger(availableNow=True).start()
    run.awaitTermination()
    return spark.read.schema("row_id long, ts timestamp, late boolean").parquet(f"{at}/rows").select("row_id", "late")


@query("SELECT DISTINCT event_id, user_id FROM events")
def q_stream_dedupe(spark, sf_dir):
    """Events delivered twice in a micro-batch, each kept once; keys leave the state an hour behind the watermark."""
    at = scratch(spark)
    e = table(spark, sf_dir, "events", ["event_id", "user_id", "ts"]).withColumn("ts", F.col("ts").cast("timestamp"))
    twice = e.withColumn("again", F.explode(F.array(F.lit(0), F.lit(1))))
    stream = replay(spark, twice, at, week())
    once = stream.withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id")
    rounds.sink(once, f"{at}/out", f"{at}/ckpt").awaitTermination()
    return spark.read.schema("event_id long, user_id long").parquet(f"{at}/out")


_KINDS = ", ".join(f"(event_type = '{t}')::INT::DOUBLE" for t in fixtures.EVENT_TYPES)
_HOUR = "hour(ts) * (2 * 3.141592653589793 / 24)"
_POINTS = f"""p AS MATERIALIZED (SELECT event_id AS row_id, [ln(1 + greatest(coalesce(value, 0), 0))::DOUBLE, sin({_HOUR}), cos({_HOUR}), {_KINDS}, coalesce(json_extract_string(props, '$.k')::DOUBLE, 0) / 100] AS x FROM events)"""


@query(
    f"WITH {_POINTS}, c AS MATERIALIZED (SELECT row_number() OVER (ORDER BY md5(row_id::VARCHAR)) - 1 AS proto_id, x AS c FROM p ORDER BY md5(row_id::VARCHAR) LIMIT {K}), "
    "d AS (SELECT row_id, proto_id, list_sum(list_transform(list_zip(x, c), lambda v: (v[1] - v[2]) * (v[1] - v[2]))) AS d FROM p, c) "
    "SELECT row_id, proto_id::INT AS proto_id, round(d, 6) AS sq_dist FROM (SELECT *, row_number() OVER (PARTITION BY row_id ORDER BY d, proto_id) AS o FROM d) WHERE o = 1"
)
def q_stream_score(spark, sf_dir):
    """A stream's events with the nearest of five start centres."""
    from ..operators.batch import init_codebook

    at, pts = scratch(spark), fixtures.events9(spark, sf_dir)
    centers = init_codebook(pts, K)
    out = rounds.score(replay(spark, pts, at, week()), centers).select("row_id", "proto_id", F.round("sq_dist", 6).alias("sq_dist"))
    rounds.sink(out, f"{at}/out", f"{at}/ckpt").awaitTermination()
    return spark.read.schema("row_id long, proto_id int, sq_dist double").parquet(f"{at}/out")


@query(
    "SELECT a.event_id AS click_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id "
    "WHERE a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 DAY"
)
def q_stream_join(spark, sf_dir):
    """Two streams joined: purchases within a day after a click of the same user; rows leave the state behind both watermarks."""
    e = table(spark, sf_dir, "events", ["event_id", "user_id", "ts", "event_type"]).withColumn("ts", F.col("ts").cast("timestamp"))
    sides = []
    for kind in ("click", "purchase"):
        own = e.where(F.col("event_type") == kind).select(F.col("event_id").alias(f"{kind}_id"), F.col("user_id").alias(f"{kind}_user"), "ts")
        stream = replay(spark, own, scratch(spark), week())
        sides.append(stream.withColumnRenamed("ts", f"{kind}_ts").withWatermark(f"{kind}_ts", "1 hour"))
    at = scratch(spark)
    near = F.expr("click_user = purchase_user AND purchase_ts >= click_ts AND purchase_ts <= click_ts + INTERVAL 1 DAY")
    rounds.sink(sides[0].join(sides[1], near).select("click_id", "purchase_id"), f"{at}/out", f"{at}/ckpt").awaitTermination()
    return spark.read.schema("click_id long, purchase_id long").parquet(f"{at}/out")


@query()
def q_stream_drift(spark, sf_dir):
    """One row a week: rows, error under the centres known before, and the alarm, in a fit that forgets by a half a round."""
    at, cfg = scratch(spark), parallel.Config(k=K, workers=WORKERS, gamma=0.5)
    rounds.fit_stream(replay(spark, fixtures.events9(spark, sf_dir), at, week()), f"{at}/stats", f"{at}/ckpt", cfg).awaitTermination()
    trace = rounds.result(spark, f"{at}/stats", cfg).trace
    return spark.createDataFrame([(r["round"], r["rows"], r["error_before"], r["drift"]) for r in trace], "round int, rows long, error double, drift boolean").withColumn("error", F.round("error", 4))
