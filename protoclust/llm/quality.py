"""Quality classifier: regularised quadratic discriminant over transformed statistics of whole texts.

One pass over the texts makes a row of statistics a document; counts and shares are taken to logs and square roots. The two
classes' sums and products come from a grouped aggregation over all labelled rows that are not held out, so only numbers of
fixed size reach the driver. Each class covariance is shrunk toward the pooled one and that toward its diagonal, factored
once, and the factors are shared by all scoring tasks. The score is the logistic of the log-density difference (Mahalanobis
terms, log-determinants, class shares), divided by TEMPERATURE since the statistics are not independent.

Defined results: null and empty texts have all statistics 0 and get a score; a null id counts as the text "null" in the
split; labels that repeat an id count once with their highest quality, labels without quality don't count; with no labels
the score is 0.5, with one class it is that class's; repeated rows are scored row by row; extra columns are dropped.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import buffers, cut, table

#: Shrinkage of a class covariance to the pooled one, of that to its diagonal, and the least variance.
TO_POOLED, TO_DIAGONAL, LEAST, TEMPERATURE = 0.2, 0.1, 1e-4, 2.0
THRESHOLD, FOLDS = 0.3, 5

_KIND = np.zeros(256, np.int8)  # 0 other ASCII, 1 lower, 2 upper, 3 digit, 4 blank, 5 sentence mark, 6 symbol, 7 beyond ASCII
_KIND[97:123], _KIND[65:91], _KIND[48:58], _KIND[128:] = 1, 2, 3, 7
_KIND[[32, 9, 10, 11, 12, 13]] = 4
_KIND[list(b".,;:'\"()-?")] = 5
_KIND[list(b"!#$%&*+/<=>@[]\\^_`{|}~")] = 6
NAMES = (
    "log_bytes", "log_words", "word_length", "lower", "upper", "digit", "blank", "mark", "symbol", "beyond", "entropy", "distinct_words",
    "top_word", "repeated_lines", "log_line", "symbol_ends", "capital_words", "short_words",
)


def statistics(text: bytes) -> list[float]:
    """The transformed statistics of one text, in the order of NAMES."""
    n = len(text)
    if not n:
        return [0.0] * len(NAMES)
    count = np.bincount(np.frombuffer(text, np.uint8), minlength=256)
    kinds = np.bincount(_KIND, weights=count, minlength=8)
    share = count[count > 0] / n
    words = text.split()
    w = max(1, len(words))
    tally: dict[bytes, int] = {}
    for x in words:
        tally[x] = tally.get(x, 0) + 1
    lines = [x for x in text.split(b"\n") if x.strip()]
    ends = sum(k for x, k in tally.items() if _KIND[x[-1]] == 6)
    capital = sum(k for x, k in tally.items() if len(x) > 1 and x.isupper())
    short = sum(k for x, k in tally.items() if len(x) < 3)
    root = np.sqrt(kinds / n)
    return [
        float(np.log1p(n)), float(np.log1p(len(words))), float(np.log((n - kinds[4]) / w + 1)), *root[1:8].tolist(), float(-(share * np.log(share)).sum()),
        float(np.sqrt(len(tally) / w)), float(np.sqrt(max(tally.values(), default=0) / w)), float(np.sqrt(1 - len(set(lines)) / max(1, len(lines)))),
        float(np.log1p(n / max(1, len(lines)))), float(np.sqrt(ends / w)), float(np.sqrt(capital / w)), float(np.sqrt(short / w)),
    ]


def features(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, f): the statistics of every text."""
    schema = T.StructType([T.StructField(id_col, docs.schema[id_col].dataType), T.StructField("f", T.ArrayType(T.DoubleType()))])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, off = buffers(batch.column(1))
            view = memoryview(raw)
            rows = [statistics(bytes(view[a:b])) for a, b in zip(off[:-1].tolist(), off[1:].tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(rows, pa.list_(pa.float64()))], names=schema.names)

    return docs.select(id_col, text_col).mapInArrow(work, schema)


def moments(rows: DataFrame) -> dict[int, tuple[float, np.ndarray, np.ndarray]]:
    """Class to (rows, sum, sum of products) of (label, f); each task sends its sums, the driver gets their totals."""
    d = len(NAMES)
    schema = T.StructType([T.StructField("label", T.IntegerType()), T.StructField("k", T.IntegerType()), T.StructField("v", T.DoubleType())])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = {c: np.zeros(1 + d + d * d) for c in (0, 1)}
        for batch in batches:
            label = np.asarray(batch.column(0))
            x = np.asarray(batch.column(1).flatten()).reshape(-1, d)
            for c, t in total.items():
                own = x[label == c]
                t += np.concatenate([[len(own)], own.sum(axis=0), (own.T @ own).ravel()])
        for c, t in total.items():
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(t), c, np.int32)), pa.array(np.arange(len(t), dtype=np.int32)), pa.array(t)], names=schema.names)

    got = rows.select(F.col("label").cast("int"), "f").mapInArrow(work, schema).groupBy("label", "k").agg(F.sum("v").alias("v")).collect()
    out = {c: np.zeros(1 + d + d * d) for c in (0, 1)}
    for r in got:
        out[r.label][r.k] = r.v
    return {c: (t[0], t[1 : d + 1], t[d + 1 :].reshape(d, d)) for c, t in out.items()}


class Discriminant:
    """Two class densities with shrunk covariances, as inverse Cholesky factors."""

    def __init__(self, sums: dict, to_pooled: float = TO_POOLED, to_diagonal: float = TO_DIAGONAL, temperature: float = TEMPERATURE):
        self.temperature = temperature
        self.shares = [sums[c][0] for c in (0, 1)]
        if min(self.shares) == 0:
            return
        means = [sums[c][1] / sums[c][0] for c in (0, 1)]
        spread = [sums[c][2] / sums[c][0] - np.outer(m, m) for c, m in enumerate(means)]
        pooled = sum(n * s for n, s in zip(self.shares, spread, strict=True)) / sum(self.shares)
        self.parts = []
        for c in (0, 1):
            s = (1 - to_pooled) * spread[c] + to_pooled * pooled
            s = (1 - to_diagonal) * s + to_diagonal * np.diag(np.diag(s)) + LEAST * np.eye(len(s))
            factor = np.linalg.cholesky(s)
            self.parts.append((means[c], np.linalg.inv(factor), -np.log(np.diag(factor)).sum() + np.log(self.shares[c])))

    def score(self, x: np.ndarray) -> np.ndarray:
        if min(self.shares) == 0:
            return np.full(len(x), 0.5 if not max(self.shares) else float(self.shares[1] > 0))
        log = [level - 0.5 * (((x - mean) @ inverse.T) ** 2).sum(axis=1) for mean, inverse, level in self.parts]
        return 1 / (1 + np.exp(np.clip((log[0] - log[1]) / self.temperature, -500, 500)))


def held_out(id_col: str):
    return F.pmod(F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("null"))), F.lit(FOLDS)) == 0


def fit(rows: DataFrame, labels: DataFrame, id_col: str = "doc_id", **options) -> Discriminant:
    """From the statistics of the documents that have a label and are not held out."""
    known = labels.where(F.col("quality").isin(0, 1)).groupBy(id_col).agg(F.max("quality").alias("label"))
    train = rows.where(~held_out(id_col)).join(known.where(~held_out(id_col)), id_col).select("label", "f")
    return Discriminant(moments(train), **options)


def score(rows: DataFrame, model: Discriminant, id_col: str = "doc_id", threshold: float = THRESHOLD) -> DataFrame:
    shared = rows.sparkSession.sparkContext.broadcast(model)
    schema = T.StructType([T.StructField(id_col, rows.schema[id_col].dataType), T.StructField("score", T.DoubleType())])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = np.asarray(batch.column(1).flatten()).reshape(-1, len(NAMES))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(shared.value.score(x))], names=schema.names)

    out = rows.select(id_col, "f").mapInArrow(work, schema)
    return out.select(id_col, held_out(id_col).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def op7_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = cut(features(table(spark, sf_dir, "documents")))
    return score(rows, fit(rows, table(spark, sf_dir, "labels")))


QUERIES = {"op7_quality_classifier": op7_quality_classifier}
ORACLES: dict[str, str] = {}
