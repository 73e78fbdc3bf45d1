"""Secret scans: an Aho-Corasick keyword prefilter, regular expressions anchored at its hits, checksums of token formats.

Every text is walked once by the keyword automaton, on its UTF-8 bytes with A-Z lowered. A pattern is tried only where one
of its keywords starts (or, for a PEM block, at its header), so clean text costs one automaton step a byte. Hexadecimal
runs have no keyword: a run of 32 covers two neighbours of any grid of step 16, so only grid points are probed and the
pattern is run around those that hold. Tokens with an embedded checksum (six base-62 digits of the CRC-32 of the body)
count only when it agrees; a JSON web token only when its header decodes to an object with ``alg``.

Base kinds, leftmost and non-overlapping each: ``assign`` (value of 8 or more), ``access`` (16 or more), ``hex`` (32 or more).
Added kinds: ``vcs`` and ``package`` (checksummed tokens), ``jwt``, ``pem``.

Defined results: a null text is empty; an empty text has no spans; offsets are code points with the end exclusive; null ids
and repeated rows pass through row by row; extra columns are dropped by ``op3_secret_scans`` and kept by ``redact``.
"""

from __future__ import annotations

import base64
import binascii
import hashlib
import json
import re
import string
import zlib
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from .common import buffers, sliced, table

# Patterns of the base kinds and of public token formats.
ASSIGN = re.compile(rb"""(?:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE)
ACCESS = re.compile(rb"AKIA[A-Z0-9]+")
HEX = re.compile(rb"[0-9a-f]+")
VCS = re.compile(rb"gh[pousr]_([A-Za-z0-9]{30})([A-Za-z0-9]{6})(?![A-Za-z0-9])")
PACKAGE = re.compile(rb"npm_([A-Za-z0-9]{30})([A-Za-z0-9]{6})(?![A-Za-z0-9])")
JWT = re.compile(rb"(eyJ[A-Za-z0-9_-]+)\.[A-Za-z0-9_-]+\.[A-Za-z0-9_-]*")
PEM = re.compile(rb"-----BEGIN ([A-Z ]*PRIVATE KEY)-----[A-Za-z0-9+/=\s]+-----END \1-----")
KINDS = ("assign", "access", "hex", "vcs", "package", "jwt", "pem")
BASE = KINDS[:3]
KEYWORDS = {
    "assign": ("password", "passwd", "secret", "token", "apikey", "api_key"),
    "access": ("akia",),
    "vcs": ("ghp_", "gho_", "ghu_", "ghs_", "ghr_"),
    "package": ("npm_",),
    "jwt": ("eyj",),
    "pem": ("-----begin ",),
}
PATTERNS = {"assign": ASSIGN, "access": ACCESS, "vcs": VCS, "package": PACKAGE, "jwt": JWT, "pem": PEM}
MIN_VALUE, MIN_ACCESS, MIN_HEX = 8, 16, 32
BASE62 = string.digits + string.ascii_uppercase + string.ascii_lowercase

_IS_HEX = np.zeros(256, bool)
_IS_HEX[list(b"0123456789abcdef")] = True


def base62_crc(body: bytes) -> bytes:
    n, out = zlib.crc32(body), ""
    while n:
        n, d = divmod(n, 62)
        out = BASE62[d] + out
    return out.rjust(6, "0").encode()


def _keeps(kind: str, m: re.Match) -> bool:
    if kind == "assign":
        return len(m[1]) >= MIN_VALUE
    if kind == "access":
        return len(m[0]) >= MIN_ACCESS
    if kind in ("vcs", "package"):
        return base62_crc(m[1]) == m[2]
    if kind == "jwt":
        try:
            header = json.loads(base64.urlsafe_b64decode(m[1] + b"=" * (-len(m[1]) % 4)))
        except (ValueError, binascii.Error, RecursionError):  # nested without end is no header
            return False
        return isinstance(header, dict) and "alg" in header
    return True


def automaton() -> ahocorasick.Automaton:
    a = ahocorasick.Automaton()
    for kind, words in KEYWORDS.items():
        for w in words:
            a.add_word(w, (kind, len(w)))
    a.make_automaton()
    return a


def _hex_runs(text: bytes) -> Iterator[tuple[int, int]]:
    half = MIN_HEX // 2
    grid = _IS_HEX[np.frombuffer(text, np.uint8)[::half]]
    end = 0
    for g in np.flatnonzero(grid[:-1] & grid[1:]) if len(grid) > 1 else ():
        at = int(g) * half
        if at < end:
            continue
        start = at
        while start > end and _IS_HEX[text[start - 1]]:
            start -= 1
        end = HEX.match(text, start).end()
        if end - start >= MIN_HEX:
            yield start, end


def find(text: bytes, machine: ahocorasick.Automaton) -> list[tuple[int, int, int]]:
    """(start, end, index of kind) in bytes, by start and kind."""
    found, taken = [], {}
    for end, (kind, length) in machine.iter(text.lower().decode("latin-1")):
        start = end - length + 1
        if start < taken.get(kind, 0):
            continue
        m = PATTERNS[kind].match(text, start)
        if m is None:
            continue
        taken[kind] = m.end()
        if _keeps(kind, m):
            found.append((start, m.end(), KINDS.index(kind)))
    k = KINDS.index("hex")
    found += [(a, b, k) for a, b in _hex_runs(text)]
    return sorted(found, key=lambda x: (x[0], x[2]))


def in_code_points(text: bytes, spans: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    if not spans or text.isascii():
        return spans
    before = np.zeros(len(text) + 1, np.int64)
    np.cumsum((np.frombuffer(text, np.uint8) & 0xC0) != 0x80, out=before[1:])
    return [(int(before[a]), int(before[b]), k) for a, b, k in spans]


def _joined(spans) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, b, k in spans)


def _texts(batch: pa.RecordBatch, name: str) -> Iterator[bytes]:
    raw, off = buffers(batch.column(batch.schema.get_field_index(name)))
    view = memoryview(raw)
    for a, b in zip(off[:-1].tolist(), off[1:].tolist(), strict=True):
        yield bytes(view[a:b])


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, spans): every span of every text as a list of (kind, start, end); a map over the scan, without a shuffle."""
    schema = T.StructType(
        [
            T.StructField(id_col, docs.schema[id_col].dataType),
            T.StructField("spans", T.ArrayType(T.StructType([T.StructField("kind", T.StringType()), T.StructField("start", T.LongType()), T.StructField("end", T.LongType())]))),
        ]
    )
    kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = automaton()
        for batch in batches:
            rows = [[{"kind": KINDS[k], "start": a, "end": b} for a, b, k in in_code_points(t, find(t, machine))] for t in _texts(batch, text_col)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(rows, kind)], names=[id_col, "spans"])

    return docs.select(id_col, text_col).mapInArrow(work, schema)


def redact(docs: DataFrame, text_col: str = "text", length_col: str | None = "n_chars") -> DataFrame:
    """``docs`` with each span (overlaps merged) replaced by ``[secret]`` and the length column set anew where it is there."""
    names = docs.columns
    schema = docs.schema

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = automaton()
        for batch in sliced(batches, text_col):
            texts = list(_texts(batch, text_col))
            hit = {i: s for i, t in enumerate(texts) if (s := find(t, machine))}
            if hit:
                for i, spans in hit.items():
                    out, at = [], 0
                    for a, b, _ in spans:
                        if a >= at:
                            out += [texts[i][at:a], b"[secret]"]
                        at = max(at, b)
                    texts[i] = b"".join([*out, texts[i][at:]])
                columns = list(batch.columns)
                k = names.index(text_col)
                null = np.asarray(batch.column(k).is_null())
                columns[k] = pa.array([None if null[i] else t.decode("utf-8", "replace") for i, t in enumerate(texts)], batch.schema.field(k).type)
                if length_col in names:
                    j = names.index(length_col)
                    old = batch.column(j).to_pylist()
                    columns[j] = pa.array([len(texts[i].decode("utf-8", "replace")) if i in hit else old[i] for i in range(len(texts))], batch.schema.field(j).type)
                batch = pa.RecordBatch.from_arrays(columns, schema=batch.schema)
            yield batch

    return docs.mapInArrow(work, schema)


def digests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    schema = T.StructType(
        [T.StructField(id_col, docs.schema[id_col].dataType)]
        + [T.StructField(f"n_{k}", T.LongType()) for k in BASE]
        + [T.StructField("base_sha256", T.StringType()), T.StructField("spans", T.StringType())]
    )

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, spans = batch.column(0), batch.column(1).to_pylist()
            lists = [[(s["start"], s["end"], KINDS.index(s["kind"])) for s in x] for x in spans]
            base = [[s for s in x if s[2] < len(BASE)] for x in lists]
            columns = [ids, *(pa.array([sum(s[2] == k for s in x) for x in base], pa.int64()) for k in range(len(BASE)))]
            columns += [pa.array([hashlib.sha256(_joined(x).encode()).hexdigest() for x in base]), pa.array([_joined(x) for x in lists])]
            yield pa.RecordBatch.from_arrays(columns, names=schema.names)

    return scan(docs, id_col, text_col).mapInArrow(work, schema)


def op3_secret_scans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(table(spark, sf_dir, "documents"))


QUERIES = {"op3_secret_scans": op3_secret_scans}
ORACLES: dict[str, str] = {}
