"""URL filters: rules first, then hosts split into words by a unigram Viterbi and a multinomial naive Bayes over the tokens.

1. Host and path of each address; rules (host and its subdomains, path prefix) judge by the longest that fits.
2. Words (letters and digits of any script, lowered) of the pages' visible text are counted over all pages: the unigram model.
3. Distinct host names' labels: their substrings meet the counts in a join, and each label is split where the product of
   word shares is largest; a stretch that is no word costs a fixed share per letter.
4. Tokens of host words and of path parts (numbers as one token). Addresses that rules judge teach two token counts; the
   others are blocked when the add-one log-odds of their tokens, with the classes' shares, is above 0.

Models are tables of any size and joins, none is gathered; distinct labels and addresses are worked on once.

Defined results: a null address or one without ``://`` has empty host and path, no rule, and is judged by the class shares;
no taught address gives ``allow``; ties give ``allow``; repeated rows get a row each; extra columns are dropped.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from math import log

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import broadcast_if, cut, table

# The rules (verdict, host, path).
RULES = (("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/"))
#: Longest word that is looked for, as a name's label has 63 letters at most; log-share of each letter that is part of no word.
LONGEST, STRAY = 63, -12.0
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_TAG = re.compile(rb"<(script|style)\b.*?</\1\s*>|<[^>]*>", re.S | re.I)
_LETTERS = re.compile(r"[^\W_]+")


def host_of(url: Column) -> Column:
    rest = F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://([^/?#]*)", 1)
    return F.translate(rest, _UPPER, _LOWER)


def path_of(url: Column) -> Column:
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://[^/?#]*([^?#]*)", 1)


def rule_of(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """(rule, verdict) of the longest rule that fits; nulls where none does."""
    rule = verdict = F.lit(None).cast("string")
    for v, h, p in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((host == h) | host.endswith(f".{h}")) & path.startswith(p)
        rule, verdict = F.when(fits, F.lit(h + p)).otherwise(rule), F.when(fits, F.lit(v)).otherwise(verdict)
    return rule, verdict


def word_counts(pages: DataFrame, html_col: str = "html") -> DataFrame:
    """(word, n) over the visible text of all pages; tasks send their own counts."""
    schema = T.StructType([T.StructField("word", T.StringType()), T.StructField("n", T.LongType())])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            tally: Counter = Counter()
            for html in batch.column(0).cast(pa.binary()).to_pylist():
                if html:
                    tally.update(_LETTERS.findall(_TAG.sub(b" ", html).decode("utf-8", "replace").lower()))
            if tally:
                yield pa.RecordBatch.from_arrays([pa.array(list(tally)), pa.array(list(tally.values()), pa.int64())], names=schema.names)

    return pages.select(html_col).mapInArrow(work, schema).groupBy("word").agg(F.sum("n").alias("n"))


def viterbi(label: str, known: list[tuple[int, int, float]]) -> list[str]:
    """The best split of ``label``, from (start, length, log-share) of its known words; ties take the longer last word."""
    ends: dict[int, list] = {}
    for start, length, share in known:
        ends.setdefault(start + length, []).append((start, share))
    best, back = [0.0], [0]
    for end in range(1, len(label) + 1):
        top = (best[end - 1] + STRAY, end - 1)
        for start, share in sorted(ends.get(end, ()), reverse=True):
            top = max(top, (best[start] + share, start), key=lambda t: (t[0], -t[1]))
        best.append(top[0])
        back.append(top[1])
    out, end = [], len(label)
    while end:
        out.append(label[back[end] : end])
        end = back[end]
    return out[::-1]


def segment(labels: DataFrame, counts: DataFrame) -> DataFrame:
    """(label, words) for distinct ``label``; substrings of up to LONGEST letters meet the counts in a join."""
    words = counts.where(F.length("word").between(2, LONGEST))
    total = counts.agg(F.sum("n").cast("double").alias("total"))
    n = F.length("label")
    at = labels.select("label", F.explode_outer(F.when(n > 0, F.sequence(F.lit(1), n))).alias("start"))
    at = at.select("label", "start", F.explode_outer(F.sequence(F.lit(1), F.least(F.lit(LONGEST), F.length("label") - F.col("start") + 1))).alias("size"))
    at = at.withColumn("word", F.expr("substring(label, start, size)"))
    met = at.join(words, "word").crossJoin(F.broadcast(total))  # one row
    met = met.groupBy("label").agg(F.collect_list(F.struct((F.col("start") - 1).alias("start"), "size", F.ln(F.col("n") / F.col("total")).alias("share"))).alias("known"))
    rows = labels.join(met, "label", "left")
    schema = T.StructType([T.StructField("label", T.StringType()), T.StructField("words", T.ArrayType(T.StringType()))])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(0).to_pylist()
            known = batch.column(1).to_pylist()
            split = [viterbi(x, [(k["start"], k["size"], k["share"]) for k in ks or ()]) for x, ks in zip(texts, known, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(split, pa.list_(pa.string()))], names=schema.names)

    return rows.select("label", "known").mapInArrow(work, schema)


def tokens(addresses: DataFrame, counts: DataFrame) -> DataFrame:
    """(host, path, tokens) of distinct addresses: words of the host's labels, lowered path parts, numbers as ``<n>``."""
    parts = F.filter(F.split("host", r"\."), lambda x: x != "")
    hosts = addresses.select("host").distinct()
    labels = cut(hosts.select(F.explode(parts).alias("label")).distinct())
    words = broadcast_if(segment(labels, counts), labels.count())  # "com" stands in very many hosts
    exploded = hosts.select("host", F.posexplode(parts).alias("i", "label")).join(words, "label")
    by_host = exploded.groupBy("host").agg(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("i", "words"))), lambda x: x["words"])).alias("hw"))
    out = addresses.join(by_host, "host", "left")
    pieces = F.filter(F.split(F.lower("path"), r"[^\p{L}\p{N}]+"), lambda x: x != "")
    pieces = F.transform(pieces, lambda x: F.when(x.rlike("^[0-9]+$"), F.lit("/<n>")).otherwise(F.concat(F.lit("/"), x)))
    return out.select("host", "path", F.concat(F.coalesce("hw", F.array().cast("array<string>")), pieces).alias("tokens"))


def judge(pages: DataFrame, rules=RULES, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(id, host, path, rule, verdict, score) for every row; ``score`` is the log-odds of ``block`` where no rule fits."""
    base = pages.select(id_col, host_of(F.col(url_col)).alias("host"), path_of(F.col(url_col)).alias("path"))
    rule, verdict = rule_of(F.col("host"), F.col("path"), rules)
    base = cut(base.withColumns({"rule": rule, "ruled": verdict}))
    seen = cut(base.groupBy("host", "path", "ruled").agg(F.count("*").alias("n")))
    at = cut(tokens(seen.select("host", "path").distinct(), cut(word_counts(pages, html_col))))
    each = at.join(seen, ["host", "path"]).select("host", "path", "ruled", "n", F.explode("tokens").alias("token"))
    side = lambda v, c: F.sum(F.when(F.col("ruled") == v, F.col(c)).otherwise(0)).cast("double")
    taught = cut(each.where(F.col("ruled").isNotNull()).groupBy("token").agg(side("block", "n").alias("b"), side("allow", "n").alias("a")))
    b, a, types = taught.agg(F.sum("b"), F.sum("a"), F.count("*")).first()
    rows_b, rows_a = seen.agg(side("block", "n"), side("allow", "n")).first()
    b, a, rows_b, rows_a = (x or 0.0 for x in (b, a, rows_b, rows_a))
    base_odds = log((rows_b + 1) / (rows_a + 1)) if rows_a + rows_b else 0.0
    odds = taught.select("token", (F.ln((F.col("b") + 1) / F.lit(b + types)) - F.ln((F.col("a") + 1) / F.lit(a + types))).alias("w"))
    open_ = at.join(seen.where(F.col("ruled").isNull()), ["host", "path"], "left_semi")
    scored = open_.select("host", "path", F.explode("tokens").alias("token")).join(broadcast_if(odds, types), "token")
    scored = scored.groupBy("host", "path").agg(F.round(F.sum("w"), 9).alias("s"))
    out = base.join(scored, ["host", "path"], "left")
    score = F.when(F.col("ruled").isNull(), F.coalesce("s", F.lit(0.0)) + F.lit(base_odds))
    judged = F.coalesce("ruled", F.when(score > 0, F.lit("block")).otherwise(F.lit("allow")))
    return out.select(id_col, "host", "path", "rule", judged.alias("verdict"), score.alias("score"))


def op4_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(table(spark, sf_dir, "pages"))


QUERIES = {"op4_url_filters": op4_url_filters}
ORACLES: dict[str, str] = {}
