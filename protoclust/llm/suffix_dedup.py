"""Suffix-array dedup: every byte that lies in a 100-byte string which also starts earlier in the collection is removed.

Where repeats can be is found by minimisers: each 100-byte window is filed under the least hash of its 48-byte strings, and
consecutive windows under one hash form a piece. Equal windows are always filed alike, so pieces whose hash occurs once
(and once inside) hold no repeat and are never moved. The other pieces are brought together by hash; equal pieces fall to
their first one, and the different ones of a bucket are sorted as a collection by ``CollectionBwt``, whose common prefixes
of 100 and more are the repeats.

1. documents, in groups of some MB by hashed id: the hashes of each group's pieces, once each, to buckets;
2. buckets: which hashes occur again, back to the groups that have them;
3. groups: the pieces under those hashes, equal ones of the group once, to buckets;
4. buckets: removed stretches, back to the groups; 5. groups: bytes removed and kept.

Groups, buckets and files are bounded; what grows with the data is their number. The same shuffle of documents serves 1, 3
and 5. A hot hash or a huge group of copies sends each bucket one piece a group of documents.

Defined results: a null text is empty; a text under 100 bytes keeps all; ids order documents as integers, null first; rows
that repeat an id are separate documents ordered by their bytes; an empty table gives an empty result; extra columns are
dropped by ``repeats`` and kept by ``remove_repeats``.
"""

from __future__ import annotations

import hashlib
import tempfile
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .collection_bwt import CollectionBwt
from .common import BLOCK_BYTES, buffers, mix64, shuffle_parts, table

WINDOW = 100
GRAM = 48
#: Windows of a piece at most; text bytes of a group of documents; pieces' hashes of a bucket.
PIECE, GROUP_BYTES, BUCKET_HASHES = 100, 8 << 20, 1 << 20
#: Times that a bucket's pieces are cut to what may repeat, before they are sorted.
TRIMS = 4
_NO_ID = -(1 << 63)
#: The column, of a name that no document has, that holds a document's group.
_GROUP = "_sfx_grp"

_HASHES = T.StructType([T.StructField("bucket", T.IntegerType()), T.StructField("grp", T.LongType()), T.StructField("once", T.BinaryType()), T.StructField("more", T.BinaryType())])
_AGAIN = T.StructType([T.StructField("grp", T.LongType()), T.StructField("hashes", T.BinaryType())])
_PARTS = ("hash", "doc", "seq", "pos", "n", "odd", "body")
_PIECES = T.StructType([T.StructField("bucket", T.IntegerType()), T.StructField("grp", T.LongType())] + [T.StructField(p, T.BinaryType()) for p in _PARTS])
_GONE = T.StructType([T.StructField("grp", T.LongType())] + [T.StructField(p, T.BinaryType()) for p in ("doc", "seq", "pos", "n")])


def gram_hashes(raw: np.ndarray, gram: int) -> np.ndarray:
    """A 64-bit hash of the ``gram`` bytes from each position, by doubling."""
    h, n = mix64(raw.astype(np.uint64) + np.uint64(1)), 1
    while n < gram:
        s = min(n, gram - n)
        factor = np.uint64((0x9E3779B97F4A7C15 * (2 * s + 1) | 1) & ((1 << 64) - 1))
        h = h[:-s] * factor + h[s:]
        n += s
    return mix64(h)


def least_in_window(h: np.ndarray, width: int) -> np.ndarray:
    n = 1
    while n < width:
        s = min(n, width - n)
        h = np.minimum(h[:-s], h[s:])
        n += s
    return h


def _stretches(off: np.ndarray, window: int, most: int) -> Iterator[list[tuple[int, int, int]]]:
    """Lists of (document, first window, windows) that make up about ``most`` bytes; long documents are cut, losing no window."""
    out, size = [], 0
    for d, n in enumerate((np.diff(off) - window + 1).tolist()):
        for a in range(0, max(n, 0), most):
            k = min(most, n - a)
            out.append((d, a, k))
            size += k + window - 1
            if size >= most:
                yield out
                out, size = [], 0
    if out:
        yield out


def pieces_of(raw: np.ndarray, off: np.ndarray, window: int, gram: int, most: int = BLOCK_BYTES) -> Iterator[tuple[np.ndarray, ...]]:
    """(hash, document, first window, windows, odd) of the pieces, block by block; odd ones may repeat a window inside."""
    for part in _stretches(off, window, most):
        text = np.concatenate([raw[off[d] + a : off[d] + a + k + window - 1] for d, a, k in part])
        low = least_in_window(h := gram_hashes(text, gram), window - gram + 1)
        size = np.array([k for _, _, k in part])
        end = np.cumsum(size + window - 1)
        begin = end - size - window + 1
        valid = np.zeros(len(text) + 1, np.int8)
        valid[begin] = 1
        valid[end - window + 1] -= 1
        valid = np.cumsum(valid, dtype=np.int8)[: len(low)].astype(bool)
        change = np.ones(len(low), bool)
        change[1:] = (low[1:] != low[:-1]) | ~valid[:-1]
        first = np.flatnonzero(change & valid)
        stop = np.append(np.flatnonzero(change | ~valid), len(low))
        n = stop[np.searchsorted(stop, first, side="right")] - first
        if n.max() > PIECE:
            parts = (n + PIECE - 1) // PIECE
            shift = np.arange(parts.sum()) - np.repeat(np.cumsum(parts) - parts, parts)
            n = np.minimum(np.repeat(n, parts) - shift * PIECE, PIECE)
            first = np.repeat(first, parts) + shift * PIECE
        inner = np.zeros(len(low) + 1, np.int32)
        np.cumsum(h[: len(low)] == low, out=inner[1:])
        odd = inner[first + n - 1] > inner[first]
        which = np.searchsorted(end, first, side="right")
        doc = np.array([d for d, _, _ in part])[which]
        yield low[first], doc, first - begin[which] + np.array([a for _, a, _ in part])[which], n, odd


def _ordered(t: pa.Table) -> tuple[np.ndarray, np.ndarray, list[bytes | None], np.ndarray, np.ndarray]:
    """A group's rows by id and bytes: (row, bytes, offsets, id, place among equal ids)."""
    t = t.combine_chunks()
    ids = np.array([_NO_ID if x is None else int(x) for x in t.column("doc_id").to_pylist()], np.int64)
    raw, off = buffers(t.column("text"))
    order = np.argsort(ids, kind="stable")
    same = np.flatnonzero(np.diff(ids[order]) == 0)
    if len(same):
        order = np.array(sorted(range(len(ids)), key=lambda i: (ids[i], raw[off[i] : off[i + 1]].tobytes())), np.int64)
        run = ids[order]
        new = np.concatenate([[True], run[1:] != run[:-1]])
        seq = np.arange(len(ids)) - np.maximum.accumulate(np.where(new, np.arange(len(ids)), 0))
    else:
        seq = np.zeros(len(ids), np.int64)
    sizes = np.diff(off)[order]
    text = np.concatenate([raw[off[i] : off[i + 1]] for i in order]) if len(order) else np.empty(0, np.uint8)
    return order, text, np.concatenate([[0], np.cumsum(sizes)]), ids[order], seq.astype(np.int32)


def _spread(buckets: int, hashes: np.ndarray) -> np.ndarray:
    return (mix64(hashes ^ np.uint64(0x5851F42D4C957F2D)) % np.uint64(buckets)).astype(np.int32)


def _of_group(key: tuple) -> int:
    return int(key[0].as_py())


def _hash_stage(buckets: int, window: int, gram: int):
    def work(key: tuple, docs: pa.Table) -> pa.Table:
        _, text, off, _, _ = _ordered(docs)
        hashes, odd = [np.empty(0, np.uint64)], [np.empty(0, np.uint64)]
        for h, _, _, _, o in pieces_of(text, off, window, gram):
            hashes.append(h)
            odd.append(h[o])
        values, counts = np.unique(np.concatenate(hashes), return_counts=True)
        more = (counts > 1) | np.isin(values, np.concatenate(odd))
        to = _spread(buckets, values)
        order = np.argsort(to, kind="stable")
        edge = np.searchsorted(to[order], np.arange(buckets + 1))
        rows = []
        for b in np.flatnonzero(np.diff(edge)).tolist():
            k = order[edge[b] : edge[b + 1]]
            rows.append((b, _of_group(key), values[k[~more[k]]].tobytes(), values[k[more[k]]].tobytes()))
        return _table(rows, _HASHES)

    return work


def _table(rows: list[tuple], schema: T.StructType) -> pa.Table:
    kinds = {T.IntegerType: pa.int32(), T.LongType: pa.int64(), T.BinaryType: pa.binary(), T.StringType: pa.string()}
    columns = list(zip(*rows, strict=True)) if rows else [()] * len(schema)
    return pa.table([pa.array(c, kinds[type(f.dataType)]) for c, f in zip(columns, schema, strict=True)], names=schema.names)


def _again_stage(_key: tuple, rows: pa.Table) -> pa.Table:
    groups = rows.column("grp").to_pylist()
    once = [np.frombuffer(x, np.uint64) for x in rows.column("once").to_pylist()]
    more = [np.frombuffer(x, np.uint64) for x in rows.column("more").to_pylist()]
    values, counts = np.unique(np.concatenate(once + more), return_counts=True)
    again = np.union1d(values[counts > 1], np.concatenate(more))
    found: dict[int, list] = {}
    for g, a, b in zip(groups, once, more, strict=True):
        found.setdefault(g, []).extend([a[np.isin(a, again, assume_unique=True)], b])
    return _table([(g, x.tobytes()) for g, parts in found.items() if len(x := np.concatenate(parts))], _AGAIN)


def _piece_stage(buckets: int, window: int, gram: int):
    def work(key: tuple, docs: pa.Table, again: pa.Table) -> pa.Table:
        grp = _of_group(key)
        wanted = np.sort(np.concatenate([np.frombuffer(x, np.uint64) for x in again.column("hashes").to_pylist()] or [np.empty(0, np.uint64)]))
        if not len(wanted) or not docs.num_rows:
            return _table([], _PIECES)
        _, text, off, ids, seq = _ordered(docs)
        body = text.tobytes()
        first: dict[bytes, None] = {}
        keep, gone = [], []
        for h, doc, pos, n, odd in pieces_of(text, off, window, gram):
            k = np.minimum(np.searchsorted(wanted, h), len(wanted) - 1)
            pick = np.flatnonzero(wanted[k] == h)
            for i, a, e in zip(pick.tolist(), (off[doc] + pos)[pick].tolist(), (n + window - 1)[pick].tolist(), strict=True):
                piece = body[a : a + e]  # documents come in order, so the first one met is the earliest of the group
                row = (h[i], doc[i], pos[i], n[i], odd[i], piece)
                if piece in first:
                    gone.append(row)
                else:
                    first[piece] = None
                    keep.append(row)
        rows = []
        for part, held in ((keep, True), (gone, False)):
            if not part:
                continue
            h, doc, pos, n, odd, bodies = zip(*part, strict=True)
            h, doc, pos, n, odd = np.array(h, np.uint64), np.array(doc), np.array(pos, np.int64), np.array(n, np.int64), np.array(odd)
            to = _spread(buckets, h)
            order = np.argsort(to, kind="stable")
            edge = np.searchsorted(to[order], np.arange(buckets + 1))
            for b in np.flatnonzero(np.diff(edge)).tolist():
                k = order[edge[b] : edge[b + 1]]
                text_of_it = b"".join([bodies[i] for i in k.tolist()]) if held else None
                rows.append((b, grp, h[k].tobytes() if held else None, ids[doc[k]].tobytes(), seq[doc[k]].tobytes(), pos[k].tobytes(), n[k].tobytes(), odd[k].tobytes() if held else None, text_of_it))
        return _table(rows, _PIECES)

    return work


def _gone(grp: np.ndarray, doc: np.ndarray, seq: np.ndarray, pos: np.ndarray, n: np.ndarray) -> list[tuple]:
    order = np.argsort(grp, kind="stable")
    values, edge = np.unique(grp[order], return_index=True)
    out = []
    for g, a, b in zip(values.tolist(), edge.tolist(), [*edge[1:].tolist(), len(order)], strict=True):
        k = order[a:b]
        out.append((g, doc[k].tobytes(), seq[k].tobytes(), pos[k].tobytes(), n[k].tobytes()))
    return out


def _trim(k: np.ndarray, body: bytes, begin: np.ndarray, pos: np.ndarray, n: np.ndarray, owner: tuple, window: int) -> tuple[np.ndarray, np.ndarray]:
    """Cut the pieces ``k`` (in place) to their first and last windows whose hash occurs again, and split off equal ones.

    Equal windows have equal hashes, so none that repeats is cut off. Gives the first ones of equal pieces, and the others.
    """
    if not len(k):
        return k, k
    size = n[k] + window - 1
    text = np.concatenate([np.frombuffer(body, np.uint8, e, begin[i]) for i, e in zip(k.tolist(), size.tolist(), strict=True)])
    h = gram_hashes(text, window)
    start = np.cumsum(size) - size
    own = np.repeat(start - np.cumsum(n[k]) + n[k], n[k]) + np.arange(n[k].sum())
    _, inverse, counts = np.unique(h[own], return_inverse=True, return_counts=True)
    again = np.flatnonzero(counts[inverse] > 1)
    piece = np.repeat(np.arange(len(k)), n[k])[again]
    at = again - (np.cumsum(n[k]) - n[k])[piece]
    first = np.full(len(k), 1 << 40)
    last = np.full(len(k), -1)
    np.minimum.at(first, piece, at)
    np.maximum.at(last, piece, at)
    live = last >= 0
    k, first, last = k[live], first[live], last[live]
    begin[k] += first
    pos[k] += first
    n[k] = last - first + 1
    met: dict[bytes, None] = {}
    stay, gone = [], []
    for i in k[np.lexsort((pos[k], owner[1][k], owner[0][k]))].tolist():
        piece_of = body[begin[i] : begin[i] + n[i] + window - 1]
        if piece_of in met:
            gone.append(i)
        else:
            met[piece_of] = None
            stay.append(i)
    return np.array(stay, np.int64), np.array(gone, np.int64)


def _repeat_stage(window: int):
    def work(_key: tuple, rows: pa.Table) -> pa.Table:
        out, loaded = [], []
        for r in rows.to_batches(max_chunksize=1):
            row = {c: r.column(c)[0].as_py() for c in r.schema.names}
            if row["body"] is None:
                out.append(tuple(row[c] for c in ("grp", "doc", "seq", "pos", "n")))
                continue
            n = np.frombuffer(row["n"], np.int64)
            loaded.append((np.full(len(n), row["grp"]), *(np.frombuffer(row[c], t) for c, t in (("doc", np.int64), ("seq", np.int32), ("pos", np.int64))), n, np.frombuffer(row["hash"], np.uint64), np.frombuffer(row["odd"], bool), row["body"]))
        if not loaded:
            return _table(out, _GONE)
        grp, doc, seq, pos, n, h, odd = (np.concatenate([x[i] for x in loaded]) for i in range(7))
        body = b"".join([x[7] for x in loaded])
        del loaded
        end = np.cumsum(n + window - 1)
        begin = end - n - window + 1
        first: dict[bytes, int] = {}
        stay, again = [], []
        for i in np.lexsort((pos, seq, doc)).tolist():
            piece = body[begin[i] : end[i]]
            (again if piece in first else stay).append(i)
            first.setdefault(piece, i)
        del first
        if again:
            k = np.array(again)
            out += _gone(grp[k], doc[k], seq[k], pos[k], n[k])
        k = np.array(stay)
        _, inverse, counts = np.unique(h[k], return_inverse=True, return_counts=True)
        k = k[(counts[inverse] > 1) | odd[k]]
        for _ in range(TRIMS):
            k, gone = _trim(k, body, begin, pos, n, (doc, seq), window)
            if not len(gone):
                break
            out += _gone(grp[gone], doc[gone], seq[gone], pos[gone], n[gone])
        if len(k):
            text = np.concatenate([np.frombuffer(body, np.uint8, n[i] + window - 1, begin[i]) for i in k.tolist()])
            with tempfile.TemporaryDirectory() as folder:
                group, win = CollectionBwt(text, n[k] + window - 1, window, folder).repeats()
            edge = np.concatenate([[0], np.cumsum(n[k])])
            which = np.searchsorted(edge, win, side="right") - 1
            at = pos[k[which]] + win - edge[which]
            owner = k[which]
            order = np.lexsort((at, seq[owner], doc[owner], group))
            later = order[1:][np.diff(group[order]) == 0]
            later = later[np.lexsort((win[later],))]
            if len(later):  # neighbouring windows of a piece as one stretch
                w = win[later]
                new = np.concatenate([[True], (np.diff(w) != 1) | (which[later][1:] != which[later][:-1])])
                start = np.flatnonzero(new)
                size = np.diff(np.append(start, len(w)))
                o = owner[later[start]]
                out += _gone(grp[o], doc[o], seq[o], at[later[start]], size)
        return _table(out, _GONE)

    return work


def _removed(docs: pa.Table, gone: pa.Table, window: int) -> Iterator[tuple[int, bytes, np.ndarray]]:
    """(row, bytes, mask of removed bytes) of each document of a group."""
    order, text, off, ids, seq = _ordered(docs)
    marks = np.zeros(len(text) + 1, np.int32)
    load = lambda c, t: np.concatenate([np.frombuffer(x, t) for x in gone.column(c).to_pylist()] or [np.empty(0, t)])
    doc, place, pos, n = load("doc", np.int64), load("seq", np.int32), load("pos", np.int64), load("n", np.int64)
    row = np.searchsorted(ids, doc) + place
    np.add.at(marks, off[row] + pos, 1)
    np.add.at(marks, off[row] + pos + n + window - 1, -1)
    hit = np.cumsum(marks[:-1]) > 0
    for k, i in enumerate(order.tolist()):
        yield i, text[off[k] : off[k + 1]], hit[off[k] : off[k + 1]]


def _grouped(docs: DataFrame, id_col: str, text_col: str) -> tuple[DataFrame, int, int]:
    """Documents with their group; groups and buckets for the size of the table."""
    spark = docs.sparkSession
    size = docs.select(F.sum(F.octet_length(F.col(text_col).cast("string")))).first()[0] or 0
    groups = max(1, -(-size // GROUP_BYTES))
    buckets = max(shuffle_parts(spark), -(-size // (28 * BUCKET_HASHES)))
    return docs.withColumn(_GROUP, F.pmod(F.xxhash64(F.col(id_col)), F.lit(groups))), groups, buckets


def _found(at: DataFrame, buckets: int, window: int, gram: int) -> DataFrame:
    hashes = at.groupBy(_GROUP).applyInArrow(_hash_stage(buckets, window, gram), _HASHES)
    again = hashes.groupBy("bucket").applyInArrow(_again_stage, _AGAIN)
    pieces = at.groupBy(_GROUP).cogroup(again.groupBy("grp")).applyInArrow(_piece_stage(buckets, window, gram), _PIECES)
    return pieces.groupBy("bucket").applyInArrow(_repeat_stage(window), _GONE)


def repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, gram: int = GRAM) -> DataFrame:
    """(id, n_bytes, n_removed, n_spans, kept_sha256) for every document."""
    at, _, buckets = _grouped(docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text")), "doc_id", "text")
    names = [("n_bytes", T.LongType()), ("n_removed", T.LongType()), ("n_spans", T.LongType()), ("kept_sha256", T.StringType())]
    schema = T.StructType([T.StructField("doc_id", docs.schema[id_col].dataType)] + [T.StructField(n, t) for n, t in names])

    def work(_key: tuple, rows: pa.Table, gone: pa.Table) -> pa.Table:
        out: list = [None] * rows.num_rows
        for i, text, hit in _removed(rows, gone, window):
            spans = int(np.count_nonzero(np.diff(np.concatenate([[0], hit.view(np.int8)])) == 1))
            out[i] = (len(text), int(hit.sum()), spans, hashlib.sha256(text[~hit].tobytes()).hexdigest())
        columns = list(zip(*out, strict=True)) if out else [()] * 4
        return pa.table([rows.column("doc_id"), *(pa.array(c, pa.string() if isinstance(t, T.StringType) else pa.int64()) for c, (_, t) in zip(columns, names, strict=True))], names=schema.names)

    out = at.groupBy(_GROUP).cogroup(_found(at, buckets, window, gram).groupBy("grp")).applyInArrow(work, schema)
    return out.withColumnRenamed("doc_id", id_col)


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, gram: int = GRAM) -> DataFrame:
    """``docs`` with the text less its repeated bytes (cut characters are dropped); other columns stay as they are."""
    if {"doc_id", "text"} != {id_col, text_col} and {"doc_id", "text"} & ({*docs.columns} - {id_col, text_col}):
        raise ValueError("columns doc_id and text are taken by others")
    named = docs.withColumnsRenamed({id_col: "doc_id", text_col: "text"})
    columns = named.columns
    at, _, buckets = _grouped(named, "doc_id", "text")
    found = _found(at.select("doc_id", F.coalesce(F.col("text"), F.lit("")).alias("text"), _GROUP), buckets, window, gram)

    def work(_key: tuple, rows: pa.Table, gone: pa.Table) -> pa.Table:
        texts: list = rows.column("text").to_pylist()
        for i, text, hit in _removed(rows, gone, window):
            if hit.any():
                texts[i] = text[~hit].tobytes().decode("utf-8", "ignore")
        k = rows.schema.get_field_index("text")
        return rows.set_column(k, "text", pa.array(texts, rows.schema.field(k).type)).select(columns)

    out = at.groupBy(_GROUP).cogroup(found.groupBy("grp")).applyInArrow(work, named.schema)
    return out.withColumnsRenamed({"doc_id": id_col, "text": text_col})


def op2_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats(table(spark, sf_dir, "documents"))


QUERIES = {"op2_suffix_dedup": op2_suffix_dedup}
ORACLES: dict[str, str] = {}
