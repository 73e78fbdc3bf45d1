"""Experiment data as views of the given tables, each with its DuckDB twin.

``clouds11``: an eleven-component mixture in the plane, one point a lineitem row; ``orders56``: 56 features an order;
``letters39``: letter shares a document; ``emb64``: the embedding vectors; events, pages and conversations as small vectors.
"""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import sha1

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .tables import exists, shared_folder, table

HALF = 105_000
#: Centres of the components in units of HALF.
LATTICE = ((0, 0), (2, 0), (4, 0), (6, 0), (1, 2), (3, 2), (5, 2), (0, 4), (2, 4), (4, 4), (6, 4))
UNIT = 65536.0
CENTERS = [[HALF * a / UNIT, HALF * b / UNIT] for a, b in LATTICE]
#: The letters whose shares make a document's vector.
LETTERS = "abcdefghijklmnopqrstuvwxyzäöüßéèêçñáíóú"


def clouds11(spark: SparkSession, sf_dir: str, patches: int = 100, drift: bool = False) -> DataFrame:
    """(row_key, x, label, patch_id, fold) of the mixture; patch and fold come from a second hash, free of the noise digits.

    ``drift`` moves all centres to the right by a quarter of HALF for each year of the ship date.
    """
    li = table(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_extendedprice", "l_shipdate"])
    cents = F.round(F.col("l_extendedprice") * 100).cast("long")
    key = F.md5(F.concat_ws(":", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", cents))
    label = F.pmod(31 * F.col("l_orderkey") + 17 * F.col("l_partkey") + 7 * F.col("l_suppkey") + F.col("l_linenumber"), F.lit(11)).cast("int")
    at = li.select(key.alias("row_key"), label.alias("label"), F.year("l_shipdate").alias("year"))
    # 16 digits at a time as one signed number: its four 16-bit parts are the noise, so that a row converts three texts
    number = lambda text, start: F.conv(F.substring(text, start, 16), 16, -10).cast("long")
    at = at.withColumns({"_h1": number(F.col("row_key"), 1), "_h2": number(F.col("row_key"), 17), "_h3": number(F.md5("row_key"), 1)})
    part = lambda name, i: F.shiftrightunsigned(name, 48 - 16 * i).bitwiseAND(F.lit(0xFFFF))
    bell = lambda name: sum((part(name, i) for i in range(4)), F.lit(0)) - 131_070
    lattice = F.array(*[F.array(F.lit(a), F.lit(b)) for a, b in LATTICE])
    place = F.element_at(lattice, F.col("label") + 1)
    shift = (F.col("year") - 1992) * (HALF // 4) if drift else F.lit(0)
    ticks = F.array((place[0] * HALF + shift + bell("_h1")).cast("double"), (place[1] * HALF + bell("_h2")).cast("double"))
    # a bare array would be taken apart and its hash digits read again at every use of x[i]
    x = F.transform(ticks, lambda v: v / F.lit(UNIT))
    more = [F.col("year")] if drift else []
    return at.select(
        "row_key", x.alias("x"), "label",
        F.pmod(part("_h3", 0), F.lit(patches)).cast("int").alias("patch_id"), F.pmod(part("_h3", 1), F.lit(10)).cast("int").alias("fold"), *more,
    )


def stored_clouds11(spark: SparkSession, sf_dir: str, patches: int = 100) -> DataFrame:
    """``clouds11`` written once for a session to the shared folder: many scans of a fit then hash nothing."""
    path = f"{shared_folder(spark)}/{spark.sparkContext.applicationId}-clouds11-{patches}-{sha1(sf_dir.encode()).hexdigest()[:12]}"
    if not exists(spark, f"{path}/_SUCCESS"):
        clouds11(spark, sf_dir, patches).write.mode("overwrite").parquet(path)
    return spark.read.parquet(path)


def duck_hex(text: str, start: int, digits: int) -> str:
    return f"('0x' || substr({text}, {start}, {digits}))::BIGINT"


def clouds11_sql(patches: int = 100) -> str:
    """DuckDB: (row_key, x1, x2, label, patch_id, fold)."""
    bell = lambda a: " + ".join(duck_hex("row_key", a + 4 * i, 4) for i in range(4)) + " - 131070"
    xs, ys = "[" + ", ".join(str(a) for a, _ in LATTICE) + "]", "[" + ", ".join(str(b) for _, b in LATTICE) + "]"
    return f"""(SELECT row_key, ({xs}[label + 1] * {HALF} + {bell(1)})::DOUBLE / 65536 AS x1, ({ys}[label + 1] * {HALF} + {bell(17)})::DOUBLE / 65536 AS x2,
    label, ({duck_hex("again", 1, 4)} % {patches})::INT AS patch_id, ({duck_hex("again", 5, 4)} % 10)::INT AS fold
    FROM (SELECT *, md5(row_key) AS again FROM (SELECT md5(concat_ws(':', l_orderkey, l_partkey, l_suppkey, l_linenumber, round(l_extendedprice * 100)::BIGINT)) AS row_key,
      ((31 * l_orderkey + 17 * l_partkey + 7 * l_suppkey + l_linenumber) % 11)::INT AS label FROM lineitem)))"""


def letters39(spark: SparkSession, sf_dir: str, name: str = "documents", key: str = "doc_id", label: str | None = "lang") -> DataFrame:
    """(row_id, x, label): shares of the letters among a text's characters; an empty text has zeros."""
    df = table(spark, sf_dir, name)
    rows = df.select(F.col(key).alias("row_id"), (F.col(label) if label else F.lit(None).cast("string")).alias("label"), F.coalesce("text", F.lit("")).alias("text"))
    schema = T.StructType([rows.schema["row_id"], T.StructField("x", T.ArrayType(T.DoubleType())), rows.schema["label"]])
    letters = np.frombuffer(LETTERS.encode("utf-32-le"), np.uint32)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = np.zeros((b.num_rows, len(letters)))
            for i, text in enumerate(b.column(2).to_pylist()):
                codes = np.frombuffer(text.lower().encode("utf-32-le"), np.uint32)
                x[i] = np.bincount(np.minimum(codes, 256), minlength=257)[letters] / max(len(codes), 1)
            offsets = pa.array(np.arange(0, x.size + 1, len(letters)), pa.int32())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.ListArray.from_arrays(offsets, pa.array(x.ravel())), b.column(1)], names=schema.names)

    return rows.mapInArrow(work, schema)


def letters39_sql(name: str = "documents", key: str = "doc_id") -> str:
    low = "lower(coalesce(text, ''))"
    share = ", ".join(f"(length({low}) - length(replace({low}, '{c}', '')))::DOUBLE / greatest(length({low}), 1)" for c in LETTERS)
    return f"(SELECT *, {key} AS row_id, [{share}] AS x FROM {name})"


def emb64(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "embeddings")
    return e.select(F.col("vec_id").alias("row_id"), F.transform("embedding", lambda v: v.cast("double")).alias("x"), "label")


def events9(spark: SparkSession, sf_dir: str) -> DataFrame:
    return event_points(table(spark, sf_dir, "events"))


EVENT_TYPES = ("click", "error", "purchase", "signup", "view")


def event_points(e: DataFrame) -> DataFrame:
    """(row_id, ts, x) of events; the time zone of ``ts`` is the session's."""
    hour = F.hour("ts") * (2 * 3.141592653589793 / 24)
    kinds = [(F.col("event_type") == t).cast("double") for t in EVENT_TYPES]
    k = F.coalesce(F.get_json_object("props", "$.k").cast("double"), F.lit(0.0)) / 100
    x = F.array(F.log1p(F.greatest(F.coalesce("value", F.lit(0.0)), F.lit(0.0))), F.sin(hour), F.cos(hour), *kinds, k)
    return e.select(F.col("event_id").alias("row_id"), F.col("ts").cast("timestamp").alias("ts"), x.alias("x"))


def pages7(spark: SparkSession, sf_dir: str) -> DataFrame:
    count = lambda tag: F.regexp_count("html", F.lit(tag)).cast("double")
    path = F.regexp_extract("url", "://[^/?#]*([^?#]*)", 1)
    query = F.regexp_extract("url", "[?]([^#]*)", 1)
    params = F.when(query == "", 0.0).otherwise(F.size(F.split(query, "&")).cast("double"))
    x = F.array(count("<p>"), count("<a[ >]"), count("<div"), count("<script"), F.length("html") / 1000.0, F.regexp_count(path, F.lit("/")).cast("double"), params)
    return table(spark, sf_dir, "pages").select(F.col("page_id").alias("row_id"), x.alias("x"))


def conversations6(spark: SparkSession, sf_dir: str) -> DataFrame:
    role = lambda r: F.avg((F.col("role") == r).cast("double"))
    n = F.length("text").cast("double")
    x = F.array(F.count("*").cast("double"), role("user"), role("assistant"), role("system"), F.avg(n) / 100.0, F.max(n) / 100.0)
    return table(spark, sf_dir, "conversations").groupBy(F.col("conv_id").alias("row_id")).agg(x.alias("x"))
