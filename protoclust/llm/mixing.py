"""Mixing sources to target weights by Pareto order sampling, in DataFrame functions only.

A source with target t and size S gives every document floor(t / S) certain copies. The rest, a share p of S, is a
fixed-size sample: each document draws odds u / (1 - u) from a hash of its id and is ranked by those odds divided by its
inclusion odds p / (1 - p); the lowest ranks are taken until the words still wanted are used up. What the last whole
document leaves over is filled in further passes over the same ranking among the documents that still fit.

The place where a ranking stops is found without bringing a source's rows together: words are summed per source and key
range (65,536 ranges), then inside the range where the stop lies, then exactly among the few rows left.

Defined results: a null or empty text has size 0 and takes 0 words; a null source is one source of its own, ordered last; a
null id ranks as the text "null"; rows that repeat id and size share a rank and are taken or left together; an empty table
gives an empty result. Extra columns are kept by ``mix`` and its working columns start with ``_mix_``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from .common import broadcast_if, cut, table

WEIGHTS, SHARE, CAP, PASSES, SEED = (3, 1, 2), 1.5, 2.0, 3, 17
WORD = r"[^\x20\x09-\x0D]+"
#: Bits of the ranking key, of its first and of its second ranges.
KEY_BITS, RANGE_BITS = 48, 16


def _sized(docs: DataFrame, id_col: str, text_col: str, source_col: str) -> DataFrame:
    return docs.withColumns(
        {
            "_mix_size": F.regexp_count(F.coalesce(F.col(text_col).cast("string"), F.lit("")), F.lit(WORD)).cast("long"),
            "_mix_source": F.col(source_col).cast("string"),
            "_mix_id": F.coalesce(F.col(id_col).cast("string"), F.lit("null")),
        }
    )


def targets(sizes: DataFrame, weights=WEIGHTS, share: float = SHARE, cap: float = CAP) -> DataFrame:
    """(source, source_size) to (sid, source, source_size, target): water-filling under the caps, one row a source.

    Sources sorted by cap / weight are capped as a prefix, so running sums over the sources give the level in one go.
    """
    every = W.orderBy(F.col("source").asc_nulls_last())
    cycle = F.array(*[F.lit(float(w)) for w in weights])
    s = sizes.withColumn("sid", F.row_number().over(every).cast("int"))
    s = s.withColumn("w", F.element_at(cycle, F.pmod(F.col("sid") - 1, F.lit(len(weights))).cast("int") + 1))
    s = s.withColumn("cap", F.lit(cap) * F.col("source_size").cast("double"))
    whole = W.partitionBy(F.lit(1))
    before = W.orderBy(F.col("cap") / F.col("w"), "sid").rowsBetween(W.unboundedPreceding, -1)
    s = s.withColumn("all_t", F.lit(share) * F.sum("source_size").over(whole).cast("double")).withColumn("all_w", F.sum("w").over(whole))
    s = s.withColumn("used", F.coalesce(F.sum("cap").over(before), F.lit(0.0))).withColumn("used_w", F.coalesce(F.sum("w").over(before), F.lit(0.0)))
    s = s.withColumn("full", F.col("cap") * (F.col("all_w") - F.col("used_w")) <= F.col("w") * (F.col("all_t") - F.col("used")))
    s = s.withColumn("full_t", F.coalesce(F.sum(F.when(F.col("full"), F.col("cap"))).over(whole), F.lit(0.0)))
    s = s.withColumn("full_w", F.coalesce(F.sum(F.when(F.col("full"), F.col("w"))).over(whole), F.lit(0.0)))
    level = F.col("w") * (F.col("all_t") - F.col("full_t")) / (F.col("all_w") - F.col("full_w"))
    return s.select("sid", "source", "source_size", F.when(F.col("full"), F.col("cap")).otherwise(level).alias("target"))


def _key(seed: int):
    """Rank of a row: its random odds over its inclusion odds, pressed into KEY_BITS bits in the same order."""
    draw = F.conv(F.substring(F.md5(F.concat(F.col("_mix_id"), F.lit(f":{seed}"))), 1, 13), 16, 10).cast("long")
    u = (draw.cast("double") + F.lit(0.5)) / F.lit(float(1 << 52))
    p = F.col("_mix_p")
    ratio = (u / (F.lit(1.0) - u)) / (p / (F.lit(1.0) - p))
    top = F.lit(float(1 << KEY_BITS))
    return F.when((p > 0) & (p < 1), F.floor(ratio / (F.lit(1.0) + ratio) * top).cast("long")).otherwise(F.lit(0).cast("long"))


def _stop(rows: DataFrame, gap: str) -> DataFrame:
    """(sid, cut): the first row of each source, in rank order, that no longer fits into the words of ``gap``."""

    def crossing(at: DataFrame, keys: list[str], level: str, start) -> DataFrame:
        sums = at.groupBy(*keys, gap, "base", level).agg(F.sum("size").alias("s"))
        run = sums.withColumn("run", F.col("base") + F.sum("s").over(W.partitionBy("sid").orderBy(level)))
        return run.where((F.col("run") > F.col(gap)) & (F.col("run") - F.col("s") <= F.col(gap))).select(
            *keys, gap, level, (F.col("run") - F.col("s")).alias("base")
        )

    b1 = F.shiftright("key", KEY_BITS - RANGE_BITS)
    b2 = F.shiftright("key", KEY_BITS - 2 * RANGE_BITS)
    rows = rows.withColumn("b1", b1).withColumn("b2", b2)
    first = crossing(rows.withColumn("base", F.lit(0).cast("long")), ["sid"], "b1", 0)
    second = crossing(rows.drop(gap).join(first, ["sid", "b1"]), ["sid", "b1"], "b2", 0)
    last = rows.drop(gap).join(second, ["sid", "b1", "b2"])
    ranked = last.withColumn("run", F.col("base") + F.sum("size").over(W.partitionBy("sid").orderBy("key", "id", "size")))
    return ranked.where(F.col("run") > F.col(gap)).groupBy("sid").agg(F.min(F.struct("key", "id", "size")).alias("cut"))


def plan(rows: DataFrame, weights=WEIGHTS, share: float = SHARE, cap: float = CAP, passes: int = PASSES, seed: int = SEED) -> DataFrame:
    """One row a source with its target, certain copies, sampling share and, for each pass, gap and stop.

    ``rows``: (_mix_id, _mix_source, _mix_size), small columns only; it is read several times and should be stored.
    """
    sizes = rows.groupBy(F.col("_mix_source").alias("source")).agg(F.sum("_mix_size").alias("source_size"))
    t = targets(sizes, weights, share, cap)
    size = F.col("source_size")
    copies = F.when(size > 0, F.floor(F.col("target") / size)).otherwise(F.lit(0)).cast("long")
    t = t.withColumn("copies", copies)
    t = t.withColumn("rest", F.greatest(F.lit(0.0), F.col("target") - F.col("copies") * size))
    t = cut(t.withColumn("p", F.when(size > 0, F.col("rest") / size).otherwise(F.lit(0.0))))
    n = t.count()
    at = _joined(rows, t.select("sid", "source", F.col("p").alias("_mix_p"), F.col("rest").alias("gap0")), n)
    at = at.select("sid", F.col("_mix_id").alias("id"), F.col("_mix_size").alias("size"), _key(seed).alias("key"), "gap0")
    at = cut(at.where((F.col("size") > 0) & (F.col("gap0") > 0)))
    t = t.withColumn("gap0", F.col("rest"))
    for k in range(passes):
        left = at.where(F.col("size") <= F.col(f"gap{k}"))
        stop = cut(_stop(left.select("sid", "id", "size", "key", f"gap{k}"), f"gap{k}"))
        t = t.join(broadcast_if(stop.withColumnRenamed("cut", f"cut{k}"), n), "sid", "left")
        if k + 1 == passes:
            break
        at = at.join(broadcast_if(stop, n), "sid", "left")
        fits = (F.col("size") <= F.col(f"gap{k}")) & (F.col("cut").isNull() | (F.struct("key", "id", "size") < F.col("cut")))
        at = at.withColumn("fits", fits)
        got = at.groupBy("sid").agg(F.sum(F.when(F.col("fits"), F.col("size")).otherwise(0)).alias("got"))
        t = cut(t.join(got, "sid", "left").withColumn(f"gap{k + 1}", F.col(f"gap{k}") - F.coalesce("got", F.lit(0))).drop("got"))
        at = cut(at.where(~F.col("fits")).drop("fits", "cut").join(broadcast_if(t.select("sid", f"gap{k + 1}"), n), "sid"))
    return cut(t)


def _joined(rows: DataFrame, sources: DataFrame, n: int) -> DataFrame:
    named = sources.withColumnRenamed("source", "_mix_name")
    return rows.join(broadcast_if(named, n), F.col("_mix_source").eqNullSafe(F.col("_mix_name"))).drop("_mix_name")


def _picked(passes: int):
    """Whether the sample takes the row, from its key and the columns of its source's plan."""
    me = F.struct(F.col("_mix_key").alias("key"), F.col("_mix_id").alias("id"), F.col("_mix_size").alias("size"))
    out = F.lit(False)
    for k in range(passes):
        gap, stop = F.col(f"_mix_plan.gap{k}"), F.col(f"_mix_plan.cut{k}")
        out = out | ((F.col("_mix_size") <= gap) & (stop.isNull() | (me < stop)))
    return out & (F.col("_mix_size") > 0) & (F.col("_mix_plan.rest") > 0)


def decide(rows: DataFrame, sources: DataFrame, passes: int = PASSES, seed: int = SEED) -> DataFrame:
    """Adds _mix_plan (the source's row of the plan) and _mix_copies to rows of ``_sized``; a projection, no row moves."""
    n = sources.count()
    s = sources.select(F.col("source"), F.struct(*sources.columns).alias("_mix_plan"))
    out = _joined(rows, s, n).withColumn("_mix_p", F.col("_mix_plan.p")).withColumn("_mix_key", _key(seed))
    return out.withColumn("_mix_copies", F.col("_mix_plan.copies") + _picked(passes).cast("long"))


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", **options) -> DataFrame:
    """The mixture itself: every row of ``docs`` as often as the mix takes it, numbered by ``copy``."""
    passes, seed = options.get("passes", PASSES), options.get("seed", SEED)
    sized = _sized(docs, id_col, text_col, source_col)
    rows = cut(sized.select("_mix_id", "_mix_source", "_mix_size"))
    out = decide(sized, plan(rows, **options), passes, seed).where((F.col("_mix_copies") > 0) & (F.col("_mix_size") > 0))
    out = out.withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("_mix_copies").cast("int"))))
    return out.select(*[c for c in docs.columns if c != "copy"], "copy")


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    rows = cut(_sized(docs, "doc_id", "text", "source").select("doc_id", "_mix_id", "_mix_source", "_mix_size"))
    out = decide(rows, plan(rows.drop("doc_id")))
    return out.select(
        "doc_id",
        F.col("_mix_size").alias("size"),
        F.col("_mix_plan.source_size").alias("source_size"),
        F.col("_mix_plan.target").alias("target"),
        (F.col("_mix_copies") * F.col("_mix_size")).alias("taken"),
    )


def _oracle() -> str:
    """The same sample by plain windows over all rows; the weights repeat 3, 1, 2."""
    parts = [
        rf"""WITH sized AS (SELECT doc_id, source, coalesce(cast(doc_id AS varchar), 'null') AS id,
          len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size FROM documents),
        s0 AS (SELECT source, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY source NULLS LAST) AS sid FROM sized GROUP BY source),
        s1 AS (SELECT *, ([3.0, 1.0, 2.0]::DOUBLE[])[((sid - 1) % 3 + 1)::INT] AS w, {CAP}::DOUBLE * source_size AS cap FROM s0),
        s2 AS (SELECT *, {SHARE}::DOUBLE * (sum(source_size) OVER ())::DOUBLE AS all_t, sum(w) OVER () AS all_w,
          coalesce(sum(cap) OVER o, 0) AS used, coalesce(sum(w) OVER o, 0) AS used_w FROM s1
          WINDOW o AS (ORDER BY cap / w, sid ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
        s3 AS (SELECT *, cap * (all_w - used_w) <= w * (all_t - used) AS is_full FROM s2),
        s4 AS (SELECT *, coalesce(sum(CASE WHEN is_full THEN cap END) OVER (), 0) AS full_t, coalesce(sum(CASE WHEN is_full THEN w END) OVER (), 0) AS full_w FROM s3),
        s5 AS (SELECT sid, source, source_size, CASE WHEN is_full THEN cap ELSE w * (all_t - full_t) / (all_w - full_w) END AS target FROM s4),
        s6 AS (SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size)::BIGINT ELSE 0 END AS copies FROM s5),
        s7 AS (SELECT *, greatest(0.0::DOUBLE, target - copies * source_size) AS rest FROM s6),
        s AS (SELECT *, CASE WHEN source_size > 0 THEN rest / source_size ELSE 0 END AS p FROM s7),
        u AS (SELECT z.doc_id, z.id, z.size, s.*, (('0x' || substr(md5(z.id || ':{SEED}'), 1, 13))::BIGINT::DOUBLE + 0.5::DOUBLE) / {1 << 52}::DOUBLE AS u
          FROM sized z JOIN s ON z.source IS NOT DISTINCT FROM s.source),
        v AS (SELECT *, (u / (1.0::DOUBLE - u)) / (p / (1.0::DOUBLE - p)) AS ratio FROM u),
        r0 AS (SELECT *, CASE WHEN p > 0 AND p < 1 THEN floor(ratio / (1.0::DOUBLE + ratio) * {1 << KEY_BITS}::DOUBLE)::BIGINT ELSE 0 END AS key,
          rest AS gap, false AS got FROM v)"""
    ]
    for k in range(PASSES):
        parts.append(
            f"""a{k} AS (SELECT *, NOT got AND size > 0 AND rest > 0 AND size <= gap AS open FROM r{k}),
        b{k} AS (SELECT *, sum(CASE WHEN open THEN size ELSE 0 END) OVER (PARTITION BY sid, open ORDER BY key, id, size) AS run FROM a{k}),
        r{k + 1} AS (SELECT * EXCLUDE (gap, got, open, run), gap - sum(CASE WHEN open AND run <= gap THEN size ELSE 0 END) OVER (PARTITION BY sid) AS gap,
          got OR (open AND run <= gap) AS got FROM b{k})"""
        )
    return ",\n".join(parts) + f"\nSELECT doc_id, size, source_size, target, ((copies + CASE WHEN got THEN 1 ELSE 0 END) * size)::BIGINT AS taken FROM r{PASSES}"


QUERIES = {"op1_mix_sources": op1_mix_sources}
ORACLES = {"op1_mix_sources": _oracle()}
