"""Language ID by Bayesian fusion of text, declared language, address suffix and hierarchically smoothed host priors.

1. Letter trigrams of all texts with a declared language (a code of two or three letters), hashed to a table of fixed
   size, are counted per language by a grouped aggregation; they give the text likelihoods, add-one smoothed. Languages
   are those declared with ENOUGH trigrams, and those of LANGUAGES declared with any.
2. Each text gets its mean log-likelihood under each language; its weight is that of at most EVIDENCE trigrams, since
   neighbouring ones are not independent.
3. From the text's own best language, grouped aggregations count languages per declared language, per address suffix and per
   level of the host (all, suffix, registered name, host), each level smoothed by SMOOTH pseudo-counts of the one above.
4. The logs add up to a posterior. A row is accepted when its text has letters, the best language has LEAST or more,
   and the text fits a language at all: its trigrams are likelier there than where all slots are as likely. Languages
   close to a learned one can pass this, and so can much under a language learned from few texts.

What reaches the driver is the trigram table; the rest stays in tables. Documents take ``lang`` as declared and ``source``
as host; pages the ``lang`` of their markup and their address.

Defined results: null, empty and letterless texts have no language and are rejected; unknown or null declarations, suffixes
and hosts are evidence of no weight, or smoothed like any value; ties go to the first language by name; rows that repeat
pass through row by row; an empty table gives an empty result; extra columns are kept by ``keep_known``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import blocks, broadcast_if, cut, free_name, mix64, table

LANGUAGES = ("de", "en", "es", "fr")
TABLE_BITS = 14
EVIDENCE, SMOOTH, LEAST = 200, 10.0, 0.5
#: Trigrams that a language besides LANGUAGES is learned from at least, as many as the table has slots; languages that a
#: task counts at once; what a declared language looks like; log-likelihood of a trigram where all slots are as likely.
ENOUGH, HELD, _CODE = 1 << TABLE_BITS, 64, "^[a-z]{2,3}$"
BACKGROUND = -TABLE_BITS * float(np.log(2.0))

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_LETTER = np.zeros(256, bool)
_LETTER[97:123] = _LETTER[128:] = True


def trigrams(raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(slot, text) of the byte trigrams over letters, a blank standing for each stretch of others; at least one a letter."""
    low = _LOWER[raw]
    letter = _LETTER[low]
    doc = np.repeat(np.arange(len(off) - 1), np.diff(off))
    keep = letter.copy()
    keep[1:] |= letter[:-1]
    code, doc, letter = np.where(letter, low, 32)[keep].astype(np.uint32), doc[keep], letter[keep]
    if not len(code):
        return np.empty(0, np.int64), np.empty(0, np.int64)
    left, right = np.full(len(code), 32, np.uint32), np.full(len(code), 32, np.uint32)
    left[1:] = np.where(doc[1:] == doc[:-1], code[:-1], 32)
    right[:-1] = np.where(doc[1:] == doc[:-1], code[1:], 32)
    at = np.flatnonzero(letter)
    gram = (left[at].astype(np.uint64) << np.uint64(16)) | (code[at].astype(np.uint64) << np.uint64(8)) | right[at].astype(np.uint64)
    return (mix64(gram) >> np.uint64(64 - TABLE_BITS)).astype(np.int64), doc[at]


def text_model(rows: DataFrame) -> tuple[np.ndarray, tuple[str, ...]]:
    """Log-likelihood of each table slot under each learned language, and their names, from (declared, text)."""
    schema = T.StructType([T.StructField("lang", T.StringType()), T.StructField("slot", T.IntegerType()), T.StructField("n", T.LongType())])

    def flush(total: dict[str, np.ndarray]) -> Iterator[pa.RecordBatch]:
        for lang, n in total.items():
            slot = np.flatnonzero(n)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(slot), pa.string()), pa.array(slot.astype(np.int32)), pa.array(n[slot])], names=schema.names)
        total.clear()

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[str, np.ndarray] = {}
        for batch in batches:
            lang = np.array(batch.column(0).to_pylist(), dtype=object)
            for a, b, raw, off in blocks(batch, "text"):
                slot, doc = trigrams(raw, off)
                names, at = np.unique(lang[a:b], return_inverse=True)
                for k, name in enumerate(names):
                    if name not in total and len(total) >= HELD:
                        yield from flush(total)
                    n = np.bincount(slot[at[doc] == k], minlength=1 << TABLE_BITS)
                    total[name] = total[name] + n if name in total else n
        yield from flush(total)

    known = rows.where(F.col("declared").rlike(_CODE)).select("declared", "text")
    grams = cut(known.mapInArrow(work, schema).groupBy("lang", "slot").agg(F.sum("n").alias("n")))
    totals = {r.lang: r.n for r in grams.groupBy("lang").agg(F.sum("n").alias("n")).collect()}
    languages = tuple(sorted(x for x, n in totals.items() if n >= ENOUGH or x in LANGUAGES)) or LANGUAGES
    counts = np.ones((len(languages), 1 << TABLE_BITS))
    for r in grams.where(F.col("lang").isin(*languages)).toLocalIterator():
        counts[languages.index(r.lang), r.slot] += r.n
    return np.log(counts / counts.sum(axis=1, keepdims=True)), languages


def text_evidence(rows: DataFrame, model: np.ndarray, keys: list[str]) -> DataFrame:
    """``keys`` with ``letters`` (their number) and ``ll`` (weighted log-likelihood by language)."""
    spark = rows.sparkSession
    shared = spark.sparkContext.broadcast(model.T.copy())
    schema = T.StructType([rows.schema[k] for k in keys] + [T.StructField("letters", T.LongType()), T.StructField("ll", T.ArrayType(T.DoubleType()))])
    langs = model.shape[0]

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, raw, off in blocks(batch, "text"):
                slot, doc = trigrams(raw, off)
                n = np.bincount(doc, minlength=b - a)
                ll = np.stack([np.bincount(doc, weights=shared.value[slot, k], minlength=b - a) for k in range(langs)], axis=1).astype(float)
                ll *= (np.minimum(n, EVIDENCE) / np.maximum(n, 1))[:, None]
                array = pa.ListArray.from_arrays(pa.array(np.arange(0, langs * (b - a) + 1, langs), pa.int32()), pa.array(ll.ravel()))
                yield pa.RecordBatch.from_arrays([*(batch.column(i).slice(a, b - a) for i in range(len(keys))), pa.array(n.astype(np.int64)), array], names=schema.names)

    return rows.select(*keys, "text").mapInArrow(work, schema)


def _argmax(scores: Column) -> Column:
    return (F.array_position(scores, F.array_max(scores)) - 1).cast("int")


def _counts(seen: DataFrame, keys: list[str], langs: int) -> DataFrame:
    """Texts by their own best language for each value of ``keys``: an array of numbers."""
    return seen.groupBy(*keys).agg(F.array(*[F.sum((F.col("best") == k).cast("double")) for k in range(langs)]).alias("c"))


def _smoothed(counts: Column, above: Column) -> Column:
    total = F.aggregate(counts, F.lit(0.0), lambda a, x: a + x)
    return F.zip_with(counts, above, lambda c, p: (c + SMOOTH * p) / (total + SMOOTH))


def fuse(seen: DataFrame, levels: list[str], suffix: str | None = "suffix", languages=LANGUAGES) -> DataFrame:
    """Adds ``posterior`` (by language), ``language``, ``probability`` and ``accepted`` to rows of ``text_evidence``.

    ``levels``: columns of the host's hierarchy, general ones first. Tables of counts, a row a value, are joined on, by
    broadcast up to a number of rows that is counted first: values may be hot.
    """
    langs = len(languages)
    seen = cut(seen.withColumn("best", F.when(F.col("letters") > 0, _argmax(F.col("ll")))))
    zero = F.array(*[F.lit(0.0)] * langs)
    flat = F.array(*[F.lit(1.0 / langs)] * langs)
    all_ = _counts(seen, [], langs).select(F.transform("c", lambda x: F.coalesce(x, F.lit(0.0))).alias("c"))
    prior = cut(all_.select(_smoothed(F.col("c"), flat).alias("p0"), F.col("c").alias("c0")))
    out = seen.crossJoin(F.broadcast(prior))  # one row
    table_, on = None, []
    for i, level in enumerate(levels):
        on = [*on, level]
        counts = _counts(seen, on, langs)
        if table_ is None:
            table_ = counts.crossJoin(F.broadcast(prior.select("p0")))
        else:
            table_ = counts.join(table_.withColumnsRenamed({level_: f"_{level_}" for level_ in on[:-1]}), [F.col(x).eqNullSafe(F.col(f"_{x}")) for x in on[:-1]]).drop(*[f"_{x}" for x in on[:-1]])
        table_ = table_.select(*on, _smoothed(F.col("c"), F.col(f"p{i}")).alias(f"p{i + 1}"))
    if table_ is not None:
        host = cut(table_.withColumnsRenamed({x: f"_{x}" for x in levels}).withColumnRenamed(f"p{len(levels)}", "host_p"))
        host = broadcast_if(host, host.count())
        out = out.join(host, [F.col(x).eqNullSafe(F.col(f"_{x}")) for x in levels], "left").drop(*[f"_{x}" for x in levels])
    else:
        out = out.withColumn("host_p", F.col("p0"))
    parts = [F.col("ll"), F.transform("host_p", F.ln)]
    for name in ["declared", *([suffix] if suffix else [])]:
        share = _counts(seen.where(F.col(name).isNotNull()), [name], langs).crossJoin(F.broadcast(prior.select("c0")))
        # of the texts of a language, the share that has this value, against an even chance for values never met
        given = F.zip_with("c", "c0", lambda c, n: F.ln((c + 1.0) / (n + SMOOTH)))
        share = cut(share.select(F.col(name).alias(f"_{name}"), given.alias(f"{name}_l")))
        out = out.join(broadcast_if(share, share.count()), F.col(name) == F.col(f"_{name}"), "left").drop(f"_{name}")
        parts.append(F.coalesce(F.col(f"{name}_l"), zero))
    score = parts[0]
    for p in parts[1:]:
        score = F.zip_with(score, p, lambda a, b: a + b)
    out = out.withColumn("_s", score)
    out = out.withColumn("_e", F.transform("_s", lambda x: F.exp(x - F.array_max("_s"))))
    total = F.aggregate("_e", F.lit(0.0), lambda a, x: a + x)
    out = out.withColumn("posterior", F.transform("_e", lambda x: x / total))
    names = F.array(*[F.lit(x) for x in languages])
    best = F.when(F.col("letters") > 0, F.element_at(names, _argmax(F.col("posterior")) + 1))
    out = out.withColumn("language", best).withColumn("probability", F.when(F.col("letters") > 0, F.array_max("posterior")))
    fits = F.array_max("ll") >= BACKGROUND * F.least("letters", F.lit(EVIDENCE))
    return out.withColumn("accepted", F.coalesce((F.col("probability") >= LEAST) & fits, F.lit(False)))


def _judged(docs: DataFrame, id_col: str, also: tuple[str, ...] = ()) -> DataFrame:
    rows = docs.select(F.col(id_col).alias("id"), *also, F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"), F.col("lang").alias("declared"), F.col("source").alias("host"))
    model, languages = text_model(rows)
    return fuse(text_evidence(rows, model, ["id", *also, "declared", "host"]), ["host"], None, languages)


def identify_documents(docs: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """(id, language, probability, accepted) for every document, from text, declared ``lang`` and ``source``."""
    return _judged(docs, id_col).select(F.col("id").alias(id_col), "language", "probability", "accepted")


#: Markup tags, scripts and styles; the declared language; the host and its parts.
_TAGS = r"(?is)<(script|style)\b.*?</\1\s*>|<[^>]*>"
_DECLARED = r"""(?is)<html[^>]*\slang\s*=\s*["']?([a-z]+)"""


def identify_pages(pages: DataFrame, id_col: str = "page_id") -> DataFrame:
    """(id, declared, suffix, language, probability, accepted) for every page, from markup, address and text."""
    host = F.nullif(F.lower(F.regexp_extract("url", r"://([^/?#]*)", 1)), F.lit(""))
    rows = pages.select(
        F.col(id_col).alias("id"),
        F.coalesce(F.regexp_replace("html", _TAGS, " "), F.lit("")).alias("text"),
        F.nullif(F.lower(F.regexp_extract("html", _DECLARED, 1)), F.lit("")).alias("declared"),
        host.alias("host"),
    )
    rows = rows.withColumn("suffix", F.substring_index("host", ".", -1)).withColumn("name", F.substring_index("host", ".", -2))
    keys = ["id", "declared", "host", "suffix", "name"]
    model, languages = text_model(rows)
    return fuse(text_evidence(rows, model, keys), ["suffix", "name", "host"], languages=languages).select(F.col("id").alias(id_col), "declared", "suffix", "language", "probability", "accepted")


def keep_known(docs: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """``docs`` less the rows that are rejected.

    A row's verdict hangs on its text, declaration and source alone, so it is carried with a key of these beside the id:
    other rows of the same (or no) id have their own.
    """
    parts = [x for c in ("text", "lang", "source") for x in (F.col(c).isNull(), F.col(c))]
    own, other, bad_own = free_name(docs, "_lid_row"), free_name(docs, "_lid_id"), free_name(docs, "_lid_bad")
    keyed = docs.withColumn(own, F.xxhash64(*parts))
    bad = _judged(keyed, id_col, (own,)).where(~F.col("accepted")).select(F.col("id").alias(other), F.col(own).alias(bad_own)).distinct()
    bad = cut(bad)
    bad = broadcast_if(bad, bad.count())
    return keyed.join(bad, F.col(id_col).eqNullSafe(F.col(other)) & (F.col(own) == F.col(bad_own)), "left_anti").select(docs.columns)


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return identify_documents(table(spark, sf_dir, "documents"))


def op10_language_id_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return identify_pages(table(spark, sf_dir, "pages"))


QUERIES = {"op10_language_id": op10_language_id, "op10_language_id_pages": op10_language_id_pages}
ORACLES: dict[str, str] = {}
