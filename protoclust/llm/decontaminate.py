"""Benchmark decontamination: a generalised suffix automaton over the words of the test items, fed with training words.

The automaton of all items is built once on the driver, in blocks of ITEM_WORDS words, so that what is broadcast has a
bound. Several automata are sent as bytes, and a Python worker holds one at a time, running CHUNK_BYTES of texts through it
before the next. Each text is streamed through. The state and matched length at a word give the longest suffix that occurs in
an item. A matched length of 13 or more marks those words and names the items that hold the last 13 of them; an item of
fewer words is marked where it occurs as a whole.

Defined results: a null or empty text has no words and no hits and is not contaminated; null or empty items have no
windows; a null item id reads "null"; repeated items count once by id; repeated documents are judged row by row; an empty
benchmark hits nothing; extra columns are kept by ``clean``.
"""

from __future__ import annotations

import pickle
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import buffers, sliced, table

WINDOW = 13
#: A text is contaminated when hit words times this reach its words.
COVER = 20
#: Words of the items in one automaton; more items make more automata, each run over all texts.
ITEM_WORDS = 1_000_000
#: Bytes of texts that several automata take in turn.
CHUNK_BYTES = 32 << 20

_TO_WORDS = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))


def words_of(text: bytes) -> list[bytes]:
    return text.translate(_TO_WORDS).split()


class Automaton:
    """Suffix automaton of several word sequences, with the items and whole short items that each state stands for."""

    def __init__(self, items: list[tuple[str, bytes]], window: int = WINDOW):
        self.window = window
        self.vocabulary: dict[bytes, int] = {}
        self.next: list[dict[int, int]] = [{}]
        self.link, self.length = [-1], [0]
        coded = []
        for name, text in items:
            code = [self.vocabulary.setdefault(w, len(self.vocabulary)) for w in words_of(text)]
            if code:
                coded.append((name, code))
        for _, code in coded:
            last = 0
            for w in code:
                last = self._extend(last, w)
        n = len(self.next)
        holders: list[set] = [set() for _ in range(n)]
        whole: list[list] = [[] for _ in range(n)]
        for name, code in coded:
            state = 0
            for w in code:
                state = self.next[state][w]
                s = state
                while s > 0 and name not in holders[s]:
                    holders[s].add(name)
                    s = self.link[s]
            if len(code) < window:
                whole[state].append((len(code), name))
        #: Items whose windows end with the state's last ``window`` words; short items ending here; least length that counts.
        self.windows: list[frozenset | None] = [None] * n
        self.short: list[tuple] = [()] * n
        self.least = [1 << 60] * n
        for s in sorted(range(1, n), key=self.length.__getitem__):
            up = self.link[s]
            if self.length[s] >= window:
                self.windows[s] = self.windows[up] if self.length[up] >= window else frozenset(holders[s])
            self.short[s] = (*whole[s], *self.short[up])
            self.least[s] = min([m for m, _ in self.short[s]] + ([window] if self.windows[s] else []), default=1 << 60)


    def _extend(self, last: int, w: int) -> int:
        nxt, link, length = self.next, self.link, self.length
        if w in nxt[last]:
            q = nxt[last][w]
            return q if length[q] == length[last] + 1 else self._clone(last, q, w)
        cur = len(nxt)
        nxt.append({})
        link.append(0)
        length.append(length[last] + 1)
        p = last
        while p >= 0 and w not in nxt[p]:
            nxt[p][w] = cur
            p = link[p]
        if p >= 0:
            q = nxt[p][w]
            link[cur] = q if length[q] == length[p] + 1 else self._clone(p, q, w)
        return cur

    def _clone(self, p: int, q: int, w: int) -> int:
        nxt, link, length = self.next, self.link, self.length
        c = len(nxt)
        nxt.append(dict(nxt[q]))
        link.append(link[q])
        length.append(length[p] + 1)
        link[q] = c
        while p >= 0 and nxt[p].get(w) == q:
            nxt[p][w] = c
            p = link[p]
        return c

    def match(self, words: list[bytes]) -> tuple[list[tuple[int, int]], set[str]]:
        """Hit stretches (first word, end) in order, possibly touching, and the items met."""
        nxt, link, length, least = self.next, self.link, self.length, self.least
        spans, names = [], set()
        state = matched = 0
        i = -1
        for w in map(self.vocabulary.get, words):
            i += 1
            if w is None:
                state = matched = 0
                continue
            to = nxt[state].get(w)
            while to is None and state:
                state = link[state]
                matched = length[state]
                to = nxt[state].get(w)
            if to is None:
                matched = 0
                continue
            state = to
            matched += 1
            if matched >= least[state]:
                if matched >= self.window:
                    spans.append((i - matched + 1, i + 1))
                    names |= self.windows[state]
                for m, name in self.short[state]:
                    if m <= matched:
                        spans.append((i - m + 1, i + 1))
                        names.add(name)
        return spans, names


def merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


_HELD: dict = {}


def _machine(name: str, sent) -> Automaton:
    """The automaton of a broadcast; a worker keeps the last one only."""
    if _HELD.get("name") != name:
        _HELD.clear()
        _HELD.update(name=name, machine=pickle.loads(sent.value))
    return _HELD["machine"]


def _matches(batches: Iterator[pa.RecordBatch], column: int, machines: list) -> Iterator[tuple[pa.RecordBatch, list]]:
    """Each batch with (words, hit stretches of all automata, items) of its texts, in order."""

    def run(chunk: list[pa.RecordBatch]) -> Iterator[tuple[pa.RecordBatch, list]]:
        found = [[(0, [], set())] * b.num_rows for b in chunk]
        for name, sent in machines:
            machine = _machine(name, sent)
            for b, rows in zip(chunk, found, strict=True):
                raw, off = buffers(b.column(column))
                view = memoryview(raw)
                for i, (x, y) in enumerate(zip(off[:-1].tolist(), off[1:].tolist(), strict=True)):
                    words = words_of(bytes(view[x:y]))
                    spans, names = machine.match(words)
                    rows[i] = (len(words), rows[i][1] + spans, rows[i][2] | names)
        yield from zip(chunk, found, strict=True)

    chunk, size = [], 0
    for b in batches:
        chunk.append(b)
        size += b.column(column).nbytes
        if len(machines) == 1 or size >= CHUNK_BYTES:
            yield from run(chunk)
            chunk, size = [], 0
    yield from run(chunk)


def _automata(benchmark: DataFrame, window: int) -> list:
    """(name, broadcast bytes) of an automaton for each block of items."""
    spark = benchmark.sparkSession
    rows = benchmark.select(F.coalesce(F.col("item_id").cast("string"), F.lit("null")), F.coalesce(F.col("text").cast("string"), F.lit("")))
    out, block, size = [], [], 0
    for name, text in rows.toLocalIterator():
        item = (name, text.encode())
        block.append(item)
        size += len(words_of(item[1]))
        if size >= ITEM_WORDS:
            out.append(Automaton(block, window))
            out[-1] = (uuid.uuid4().hex, spark.sparkContext.broadcast(pickle.dumps(out[-1])))
            block, size = [], 0
    if block or not out:
        out.append((uuid.uuid4().hex, spark.sparkContext.broadcast(pickle.dumps(Automaton(block, window)))))
    return out


def hits(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW) -> DataFrame:
    """(id, n_words, spans of hit words, items): a map over the texts, without a shuffle."""
    machines = _automata(benchmark, window)
    span = T.ArrayType(T.StructType([T.StructField("first", T.LongType()), T.StructField("end", T.LongType())]))
    schema = T.StructType(
        [
            T.StructField(id_col, docs.schema[id_col].dataType),
            T.StructField("n_words", T.LongType()),
            T.StructField("spans", span),
            T.StructField("items", T.ArrayType(T.StringType())),
        ]
    )
    kind = pa.list_(pa.struct([("first", pa.int64()), ("end", pa.int64())]))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, found in _matches(batches, 1, machines):
            n_words = [n for n, _, _ in found]
            spans = [[{"first": x, "end": y} for x, y in merged(s)] for _, s, _ in found]
            items = [sorted(names) for _, _, names in found]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n_words, pa.int64()), pa.array(spans, kind), pa.array(items, pa.list_(pa.string()))], names=schema.names)

    return docs.select(id_col, text_col).mapInArrow(work, schema)


def clean(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", window: int = WINDOW, cover: int = COVER, cut_out: bool = False) -> DataFrame:
    """``docs`` without the contaminated ones; with ``cut_out`` these stay and lose their hit words (n_chars then counts anew)."""
    machines = _automata(benchmark, window)
    names = docs.columns

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        k = names.index(text_col)
        for batch, found in _matches(sliced(batches, text_col), k, machines):
            keep, texts = [], {}
            for i, (words, stretches, _) in enumerate(found):
                spans = merged(stretches)
                bad = bool(spans) and cover * sum(y - x for x, y in spans) >= words
                keep.append(cut_out or not bad)
                if bad and cut_out:
                    texts[i] = _without(batch.column(k)[i].as_py().encode(), spans)
            if texts:
                columns = list(batch.columns)
                columns[k] = pa.array([texts.get(i, t) for i, t in enumerate(batch.column(k).to_pylist())], batch.schema.field(k).type)
                if "n_chars" in names:
                    j = names.index("n_chars")
                    columns[j] = pa.array([len(texts[i]) if i in texts else n for i, n in enumerate(batch.column(j).to_pylist())], batch.schema.field(j).type)
                batch = pa.RecordBatch.from_arrays(columns, schema=batch.schema)
            yield batch.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(work, docs.schema)


def _without(text: bytes, spans: list[tuple[int, int]]) -> str:
    """The text less the bytes from the first to the last word of each stretch."""
    mask = np.frombuffer(text.translate(_TO_WORDS), np.uint8) != 32
    edge = np.flatnonzero(np.diff(np.concatenate([[0], mask.view(np.int8), [0]])))
    starts, ends = edge[::2], edge[1::2]
    out, at = [], 0
    for a, b in spans:
        out.append(text[at : int(starts[a])])
        at = int(ends[b - 1])
    return b"".join([*out, text[at:]]).decode("utf-8", "replace")


def op8_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = hits(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    n_hit = F.aggregate("spans", F.lit(0).cast("long"), lambda n, s: n + s["end"] - s["first"])
    return found.select(
        "doc_id",
        "n_words",
        n_hit.alias("n_hit"),
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join(F.array_sort("items"), ","), 256).alias("items_sha256"),
        ((n_hit > 0) & (COVER * n_hit >= F.col("n_words"))).alias("contaminated"),
    )


_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_WORDS = rf"regexp_extract_all(translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"
ORACLE = f"""
WITH d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
b AS (SELECT coalesce(cast(item_id AS varchar), 'null') AS item, {_WORDS} AS w FROM benchmark),
bw AS (SELECT item, least(len(w), {WINDOW}) AS m, w, unnest(range(1, greatest(len(w) - {WINDOW} + 1, 1) + 1)) AS i FROM b WHERE len(w) > 0),
win AS (SELECT DISTINCT item, m, array_to_string(w[i : i + m - 1], ' ') AS s FROM bw),
dw AS (SELECT doc_id, m, w, unnest(range(1, len(w) - m + 2)) AS i FROM d, (SELECT DISTINCT m FROM win) WHERE len(w) >= m),
hit AS (SELECT dw.doc_id, dw.i, dw.m, win.item FROM dw JOIN win ON dw.m = win.m AND array_to_string(dw.w[dw.i : dw.i + dw.m - 1], ' ') = win.s),
pos AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest(range(i, i + m)) AS p FROM hit) GROUP BY doc_id),
its AS (SELECT doc_id, count(*) AS n, string_agg(item, ',' ORDER BY item) AS s FROM (SELECT DISTINCT doc_id, item FROM hit) GROUP BY doc_id)
SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(pos.n, 0)::BIGINT AS n_hit, coalesce(its.n, 0)::BIGINT AS n_items,
  sha256(coalesce(its.s, '')) AS items_sha256, coalesce(pos.n, 0) > 0 AND {COVER} * coalesce(pos.n, 0) >= len(w) AS contaminated
FROM d LEFT JOIN pos USING (doc_id) LEFT JOIN its USING (doc_id)
"""
QUERIES = {"op8_decontaminate": op8_decontaminate}
ORACLES = {"op8_decontaminate": ORACLE}
