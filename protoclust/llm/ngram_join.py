"""N-gram Jaccard join: universe partition and pigeonhole, segments with one-deletion neighbourhoods, exact verification.

Sets of hashed word shingles are filed by size band, so that a pair within the threshold lies in one band or in two
neighbouring ones. For a band the symmetric difference of such a pair is at most H. The universe of shingles is hashed into
m segments, of which a are also indexed with each single element left out. A pair differs by one or more in each exact
segment that it doesn't share, and by two or more in each such segment with deletions, so with m + a > H it shares a
signature. Empty segments would be shared by all: a set that has few of them (a slack t, with m + a > H + t) needs none of
their signatures, the rare others file them too. For each band m, a and t are those of least expected cost: signatures
written and chance meetings of the sets that file empty segments, from the counts of all bands.

Equal sets are one class, named by 16 bytes hashed from the set. Classes that share a signature form a run; its members are
checked against the run's pivot first, the class that meets most others in all its runs (a text and its many variants:
mostly the text itself), and links are drawn together to components. Links between different components of a run are then
looked for among the companions of its pivot, dealt in blocks of bounded size (see ``_suspects`` and ``_links_within``).

A pair is first held against parity maps: a set's map has the bit of a cell set when the cell got an odd number of its
shingles, so two maps differ in at most as many bits as the sets differ in elements, and a pair whose maps differ by more
than H is no link. What passes is verified on the sets themselves. Shingles are 64-bit hashes of words: two different
shingles of one pair are taken for equal with a chance of about 2^-64 for each.

Defined results: null and empty texts and those without words have size 0 and are their own component; fewer words than a
shingle make one shingle; repeated rows fall into their class; rows that share an id, or have none, with other texts are
judged by their own text. A component is named by its smallest id that isn't null; one whose rows all lack an id has none.
An empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import exp

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import blocks, broadcast_if, cut, free_name, mix64, mix64_int, shuffle_parts, table
from .components import components
from .shingles import set_keys, shingle_sets

WORDS, PERCENT = 4, 85
#: Signatures of a bucket.
BUCKET_SIGNATURES = 1 << 20
#: Signatures that a task holds before it hands them over.
HELD_SIGNATURES = 1 << 19
#: Bytes of a signature that are kept beside its bucket.
SIGNATURE_BYTES = 6
BLOB = ["bucket", "sig", "count", "head"]
#: Bytes of maps or sets, and members, of a block that a task holds; a task has two blocks at most.
GROUP_BYTES, GROUP_ROWS = 8 << 20, 2048
#: Cells of a set's parity map for each element that a linked set may differ in.
CELLS = 16
#: Row keys (8 bytes each) that are broadcast to fetch or drop rows; beyond them the texts are joined by shuffle.
BROADCAST_ROWS = 1_000_000


class Band:
    """Allocation of one band: sizes from ``low`` below ``high`` against sizes up to ``top``."""

    def __init__(self, low: int, high: int, top: int, percent: int, sets: int):
        self.low, self.high, self.top = low, high, top
        self.most = (high - 1 + top) * (100 - percent) // (100 + percent)
        self.segments, self.deletions, self.slack = self._allocate(sets) if self.most else (0, 0, 0)

    def _allocate(self, sets: int) -> tuple[int, int, int]:
        need = self.most + 1
        best = None
        for slack in range(0, 41):
            for a in {0, 1, 2, need // 4, need // 2, (need + slack) // 2}:
                m = need + slack - a
                if m < 1 or a > m:
                    continue
                cost = self.signatures(m, a) + sets * self._weak(m, a, slack) ** 2 * m
                if best is None or cost < best[0]:
                    best = (cost, m, a, slack)
        return best[1:]

    def signatures(self, m: int | None = None, a: int | None = None) -> float:
        m, a = self.segments if m is None else m, self.deletions if a is None else a
        return m + a * self.high / m if m else 0.0

    def _weak(self, m: int, a: int, slack: int) -> float:
        """About the chance that a set loses more than ``slack`` to empty segments (Poisson)."""
        if m == 1:
            return 0.0 if self.low > 1 else 1.0
        load = self.low / m
        mean = exp(-load) * (m - a + a * (2 + load))
        below, term = 0.0, exp(-mean)
        for k in range(slack + 1):
            below += term
            term *= mean / (k + 1)
        return max(0.0, 1.0 - below)


def bands(largest: int, percent: int = PERCENT) -> list[tuple[int, int]]:
    """(low, high) of the bands up to ``largest``; a size within the threshold of one band lies in it or in the next."""
    edges = [1, 2]
    while edges[-1] <= largest:
        edges.append(max(edges[-1] + 1, (edges[-1] - 1) * 100 // percent + 1))
    return list(zip(edges[:-1], edges[1:], strict=True))


def plan_bands(counts: dict[int, int], largest: int, percent: int = PERCENT) -> list[Band]:
    """``counts``: sets by band."""
    edges = bands(largest, percent)
    return [Band(a, b, (b - 1) * 100 // percent, percent, counts.get(i, 0) + counts.get(i + 1, 0)) for i, (a, b) in enumerate(edges)]


def signatures(values: np.ndarray, sizes: np.ndarray, band: Band, number: int) -> tuple[np.ndarray, np.ndarray]:
    """(signature, set) of sets, given by their values one after another, in one band's index."""
    m, a, n = band.segments, band.deletions, len(sizes)
    salt = np.uint64(mix64_int(number + 1))
    v = mix64(values ^ salt)
    owner = np.repeat(np.arange(n), sizes)
    seg = (mix64(v + salt) % np.uint64(m)).astype(np.int64)
    place = owner * m + seg
    total = np.zeros(n * m, np.uint64)
    np.add.at(total, place, v)
    count = np.bincount(place, minlength=n * m)
    per = count.reshape(n, m)
    lost = (per[:, a:] == 0).sum(axis=1) + 2 * (per[:, :a] == 0).sum(axis=1) + (per[:, :a] == 1).sum(axis=1)
    weak = lost > band.slack
    name = mix64(np.arange(m, dtype=np.uint64) * np.uint64(0xD1342543DE82EF95) + salt)
    here = np.flatnonzero((count > 0) | np.repeat(weak, m))
    out, sets = [mix64(total[here] ^ name[here % m])], [here // m]
    if a:
        d = np.flatnonzero((seg < a) & ((count[place] > 1) | weak[owner]))
        out.append(mix64((total[place[d]] - v[d]) ^ name[seg[d]]))
        sets.append(owner[d])
    return np.concatenate(out), np.concatenate(sets)


def _allowed(a, b, percent: int):
    """Most elements in which linked sets of sizes ``a`` and ``b`` may differ."""
    return (a + b) * (100 - percent) // (100 + percent)


def parity_maps(values: np.ndarray, at: np.ndarray, percent: int) -> list[bytes]:
    """A map for each set: the bit of each of its cells, a power of two of them, that holds an odd number of its values."""
    size = np.diff(at)
    cells = np.maximum(64, CELLS * _allowed(size, size, percent))
    cells = np.int64(1) << np.ceil(np.log2(cells)).astype(np.int64)
    first = np.concatenate([[0], np.cumsum(cells)])
    place = np.repeat(first[:-1], size) + (values & np.repeat(cells - 1, size).astype(np.uint64)).astype(np.int64)
    bits = np.packbits((np.bincount(place, minlength=first[-1]) & 1).astype(np.uint8))
    return [bits[a:b].tobytes() for a, b in zip((first[:-1] >> 3).tolist(), (first[1:] >> 3).tolist(), strict=True)]


def _folded(maps: np.ndarray, words: int) -> np.ndarray:
    """Maps (a row each) brought to fewer words; cells are numbered by low bits, so halves fall on each other."""
    while maps.shape[-1] > words:
        half = maps.shape[-1] // 2
        maps = maps[..., :half] ^ maps[..., half:]
    return maps


def _binary(parts: np.ndarray, width: int) -> pa.Array:
    """A binary column of values of one width, laid out one after another."""
    raw = np.ascontiguousarray(parts).view(np.uint8).reshape(-1)
    n = len(raw) // width
    return pa.Array.from_buffers(pa.binary(), n, [None, pa.py_buffer((np.arange(n + 1) * width).astype(np.int32)), pa.py_buffer(raw)])


def _key_column(k1: np.ndarray, k2: np.ndarray) -> pa.Array:
    return _binary(np.stack([k1, k2], axis=1), 16)


def _text(name: str):
    return F.coalesce(F.col(name).cast("string"), F.lit("")).alias("text")


def _row_key(id_col: str, text_col: str):
    """One value for a row's id and text; rows that agree in both share it."""
    return F.xxhash64(F.col(id_col).isNull(), F.col(id_col), F.col(text_col).isNull(), F.col(text_col))


def class_keys(docs: DataFrame, id_col: str, text_col: str, words: int, percent: int) -> DataFrame:
    """(id, row, n, key, map): size, name and parity map of every row's shingle set."""
    schema = T.StructType([T.StructField("id", docs.schema[id_col].dataType), T.StructField("row", T.LongType()), T.StructField("n", T.LongType()), T.StructField("key", T.BinaryType()), T.StructField("map", T.BinaryType())])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for first, end, raw, off in blocks(batch, "text"):
                values, at = shingle_sets(raw, off, words)
                own = [batch.column(i).slice(first, end - first) for i in range(2)]
                maps = pa.array(parity_maps(values, at, percent), pa.binary())
                yield pa.RecordBatch.from_arrays([*own, pa.array(np.diff(at)), _key_column(*set_keys(values, at)), maps], names=schema.names)

    return docs.select(F.col(id_col).alias("id"), _row_key(id_col, text_col).alias("row"), _text(text_col)).mapInArrow(work, schema)


def _packed(sig: np.ndarray, owner: np.ndarray, head: np.ndarray, buckets: int) -> Iterator[pa.RecordBatch]:
    """BLOB rows, one a bucket: its signatures by owner, and the owners' numbers of them and heads."""
    to = (sig % np.uint64(buckets)).astype(np.int32)
    order = np.lexsort((owner, to))
    edge = np.searchsorted(to[order], np.arange(buckets + 1))
    sig = sig.view(np.uint8).reshape(-1, 8)[:, :SIGNATURE_BYTES]
    used_by = np.flatnonzero(np.diff(edge)).tolist()
    for x in range(0, len(used_by), 64):
        rows = []
        for j in used_by[x : x + 64]:
            k = order[edge[j] : edge[j + 1]]
            used, count = np.unique(owner[k], return_counts=True)
            rows.append((j, sig[k].tobytes(), count.astype(np.uint32).tobytes(), head[used].tobytes()))
        part = list(zip(*rows, strict=True))
        yield pa.RecordBatch.from_arrays([pa.array(part[0], pa.int32()), *(pa.array(c, pa.binary()) for c in part[1:])], names=BLOB)


def signature_rows(batches: Iterator[pa.RecordBatch], plan: list[Band], words: int, buckets: int) -> Iterator[pa.RecordBatch]:
    """BLOB rows of the texts' signatures, handed over whenever a task holds HELD_SIGNATURES; a batch's equal sets file once."""
    edges = np.array([b.low for b in plan] + [plan[-1].high])
    for batch in batches:
        sig, owner, head = [], [], []
        base, held, seen = 0, 0, set()
        for _, end, raw, off in blocks(batch, "text"):
            values, at = shingle_sets(raw, off, words)
            size = np.diff(at)
            a, b = set_keys(values, at)
            fresh = np.zeros(len(size), bool)
            for i, key in enumerate(zip(a.tolist(), b.tolist(), strict=True)):
                fresh[i] = size[i] > 0 and key not in seen
                seen.add(key)
            band = np.searchsorted(edges, size, side="right") - 1
            for g in np.unique(np.concatenate([band[fresh], band[fresh] - 1])).tolist():
                if g < 0 or not plan[g].most:
                    continue
                pick = np.flatnonzero(fresh & ((band == g) | (band == g + 1)) & (size <= plan[g].top))
                if not len(pick):
                    continue
                own = np.concatenate([values[at[i] : at[i + 1]] for i in pick.tolist()])
                s, o = signatures(own, size[pick], plan[g], g)
                sig.append(s)
                owner.append((base + pick[o]).astype(np.int32))
                held += len(s)
            head.append(a)
            base += len(size)
            if held and (held >= HELD_SIGNATURES or end == batch.num_rows):
                yield from _packed(*(np.concatenate(x) for x in (sig, owner, head)), buckets)
                sig, owner, head, base, held = [], [], [], 0, 0


def _runs(docs: DataFrame, text_col: str, plan: list[Band], words: int) -> DataFrame:
    """(run, head): classes, by the first half of their name, that share a signature; runs of the same classes are one.

    What moves is 6 bytes a signature, beside 12 for a class and bucket. Heads and cut signatures that fall together only
    make more candidates.
    """
    spark = docs.sparkSession
    about = sum(2 * b.signatures() * b.sets for b in plan)
    buckets = max(shuffle_parts(spark), int(about // BUCKET_SIGNATURES))
    blob = T.StructType([T.StructField("bucket", T.IntegerType())] + [T.StructField(c, T.BinaryType()) for c in BLOB[1:]])

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        return signature_rows(batches, plan, words, buckets)

    out = T.StructType([T.StructField("run", T.LongType()), T.StructField("head", T.BinaryType())])

    def gather(_key: tuple, rows: pa.Table) -> pa.Table:
        short, count, head = (np.concatenate([np.frombuffer(x, t) for x in rows.column(c).to_pylist()]) for c, t in (("sig", np.uint8), ("count", np.uint32), ("head", np.uint64)))
        sig = np.zeros((len(short) // SIGNATURE_BYTES, 8), np.uint8)
        sig[:, :SIGNATURE_BYTES] = short.reshape(-1, SIGNATURE_BYTES)
        sig = sig.view(np.uint64).reshape(-1)
        head, sets = np.unique(head, return_inverse=True)
        member = np.repeat(sets.astype(np.int32), count)
        del short, count, sets
        order = np.lexsort((member, sig))
        sig, member = sig[order], member[order]
        del order
        keep = np.concatenate([[True], (sig[1:] != sig[:-1]) | (member[1:] != member[:-1])])
        sig, member = sig[keep], member[keep]
        start = np.flatnonzero(np.concatenate([[True], sig[1:] != sig[:-1]]))
        size = np.diff(np.append(start, len(sig)))
        many = np.repeat(size > 1, size)
        member, size = member[many], size[size > 1]
        if not len(size):
            return pa.table([pa.array([], pa.int64()), pa.array([], pa.binary())], names=out.names)
        start = np.cumsum(size) - size
        name = mix64(np.add.reduceat(mix64(head[member] ^ np.uint64(0xA0761D6478BD642F)), start) + size.astype(np.uint64))
        _, one = np.unique(name, return_index=True)
        take = np.isin(np.repeat(np.arange(len(size)), size), one)
        return pa.table([pa.array(np.repeat(name, size)[take].view(np.int64)), _binary(head[member[take]], 8)], names=out.names)

    return docs.select(_text(text_col)).mapInArrow(emit, blob).groupBy("bucket").applyInArrow(gather, out).distinct()


def _sets(docs: DataFrame, id_col: str, text_col: str, classes: DataFrame, keys: DataFrame, words: int) -> DataFrame:
    """(key, items): the shingle sets of some classes, each from one of its rows."""
    rows = cut(classes.join(keys, "key", "left_semi").select("row"))
    rows = broadcast_if(rows, rows.count(), BROADCAST_ROWS)
    some = docs.select(_row_key(id_col, text_col).alias("row"), _text(text_col)).join(rows, "row", "left_semi").select("text")
    schema = T.StructType([T.StructField("key", T.BinaryType()), T.StructField("items", T.ArrayType(T.LongType()))])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, _, raw, off in blocks(batch, "text"):
                values, at = shingle_sets(raw, off, words)
                items = pa.ListArray.from_arrays(pa.array(at, pa.int32()), pa.array(values.view(np.int64)))
                yield pa.RecordBatch.from_arrays([_key_column(*set_keys(values, at)), items], names=schema.names)

    return some.mapInArrow(work, schema).dropDuplicates(["key"])


def _may_link(pairs: DataFrame, classes: DataFrame, percent: int) -> DataFrame:
    """Of the pairs (x, y) those whose parity maps don't rule a link out."""
    a = classes.select(F.col("key").alias("x"), F.col("n").alias("nx"), F.col("map").alias("a"))
    b = classes.select(F.col("key").alias("y"), F.col("n").alias("ny"), F.col("map").alias("b"))
    fits = 100 * F.least("nx", "ny") >= percent * F.greatest("nx", "ny")
    schema = T.StructType([T.StructField(c, T.BinaryType()) for c in ("x", "y")])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            most = _allowed(np.asarray(batch.column(2)), np.asarray(batch.column(3)), percent)
            keep = np.zeros(batch.num_rows, bool)
            for i, (p, q) in enumerate(zip(batch.column(4).to_pylist(), batch.column(5).to_pylist(), strict=True)):
                u, v = np.frombuffer(p, np.uint64), np.frombuffer(q, np.uint64)
                least = min(len(u), len(v))
                keep[i] = np.bitwise_count(_folded(u, least) ^ _folded(v, least)).sum() <= most[i]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=schema.names).filter(pa.array(keep))

    return pairs.join(a, "x").join(b, "y").where(fits).select("x", "y", "nx", "ny", "a", "b").mapInArrow(work, schema)


def _linked(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (x, y) whose sets are within the threshold."""
    a = sets.select(F.col("key").alias("x"), F.col("items").alias("a"))
    b = sets.select(F.col("key").alias("y"), F.col("items").alias("b"))
    joined = pairs.join(a, "x").join(b, "y").withColumn("i", F.size(F.array_intersect("a", "b")))
    return joined.where(100 * F.col("i") >= percent * (F.size("a") + F.size("b") - F.col("i"))).select("x", "y")


def _dealt(members: DataFrame, payload: DataFrame, what: str) -> DataFrame:
    """Members (x, y, component, n) with ``payload`` (y, ``what``), dealt so that any two of a group x meet in one (x, lo, hi).

    A group is cut by hash in blocks of about GROUP_BYTES or GROUP_ROWS, and a member goes to each pair of blocks that has its
    own: nearly all groups are one block, and a task never holds more than two.
    """
    full = members.join(payload, "y")
    weight = F.length(what) if what == "map" else 8 * F.size(what)
    size = full.groupBy("x").agg(F.sum(weight).alias("bytes"), F.count("*").alias("rows"))
    parts = F.ceil(F.greatest(F.col("bytes") / GROUP_BYTES, F.col("rows") / GROUP_ROWS)).cast("int").alias("parts")
    full = full.join(size.select("x", parts), "x").withColumn("block", F.pmod(F.xxhash64("y"), "parts").cast("int"))
    full = full.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    return full.select("x", F.least("block", "other").alias("lo"), F.greatest("block", "other").alias("hi"), "block", "y", "component", "n", what)


def _close_pairs(n: np.ndarray, part: np.ndarray, label: np.ndarray, maps: list[np.ndarray], percent: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(i, j, bits) of members of different components, and blocks where there are two, whose maps don't rule a link out.

    Members of the commonest component aren't held against each other.
    """
    common = np.bincount(label).argmax()
    two = part.min() != part.max()
    width = np.array([len(m) for m in maps])
    found = [np.empty((3, 0), np.int64)]
    for w in np.unique(width).tolist():
        short = np.flatnonzero(width == w)
        for v in (w, 2 * w):
            long = np.flatnonzero(width == v)
            if not len(long):
                continue
            right = _folded(np.stack([maps[j] for j in long.tolist()]), w)
            step = max(1, (1 << 20) // (len(long) * w))
            for rare in (True, False):
                left = short[(label[short] != common) == rare]
                pick = slice(None) if rare else np.flatnonzero(label[long] != common)
                to, rows = long[pick], right[pick]
                if not len(to):
                    continue
                for a in range(0, len(left), step):
                    i = left[a : a + step]
                    own = np.stack([maps[k] for k in i.tolist()])
                    bits = np.bitwise_count(own[:, None, :] ^ rows[None]).sum(axis=2, dtype=np.int64)
                    good = (bits <= _allowed(n[i][:, None], n[to][None], percent)) & (label[i][:, None] != label[to][None])
                    if two:
                        good &= part[i][:, None] != part[to][None]
                    p, q = np.nonzero(good)
                    found.append(np.stack([i[p], to[q], bits[p, q]]))
    i, j, bits = np.concatenate(found, axis=1)
    return i, j, bits


def _suspects(dealt: DataFrame, percent: int) -> DataFrame:
    """(x, y): members that may be linked with a member of another component of their group, by the maps."""
    schema = T.StructType([T.StructField(c, T.BinaryType()) for c in ("x", "y")])

    def work(_key: tuple, rows: pa.Table) -> pa.Table:
        rows = rows.combine_chunks()
        n, part = np.asarray(rows["n"]), np.asarray(rows["block"])
        label = np.asarray(rows["component"].combine_chunks().dictionary_encode().indices)
        maps = [np.frombuffer(m, np.uint64) for m in rows["map"].to_pylist()]
        i, j, _ = _close_pairs(n, part, label, maps, percent)
        return rows.select(["x", "y"]).take(pa.array(np.unique(np.concatenate([i, j]))))

    return dealt.groupBy("x", "lo", "hi").applyInArrow(work, schema).distinct()


def _links_within(dealt: DataFrame, percent: int) -> DataFrame:
    """(x, y): links between components, each checked on the sets; of links that join the same components one is enough."""
    schema = T.StructType([T.StructField(c, T.BinaryType()) for c in ("x", "y")])

    def work(_key: tuple, rows: pa.Table) -> pa.Table:
        rows = rows.combine_chunks()
        n, part = np.asarray(rows["n"]), np.asarray(rows["block"])
        label = np.asarray(rows["component"].combine_chunks().dictionary_encode().indices)
        items = rows["items"].combine_chunks()
        flat, at = np.asarray(items.values).view(np.uint64), np.asarray(items.offsets).astype(np.int64)
        flat, at = flat[at[0] : at[-1]], at - at[0]
        maps = [np.frombuffer(m, np.uint64) for m in parity_maps(flat, at, percent)]
        up = list(range(int(label.max()) + 1))

        def root(c: int) -> int:
            while up[c] != c:
                up[c] = c = up[up[c]]
            return c

        i, j, bits = _close_pairs(n, part, label, maps, percent)
        links = []
        for k in np.argsort(bits, kind="stable").tolist():
            a, b = int(i[k]), int(j[k])
            p, q = root(int(label[a])), root(int(label[b]))
            if p == q:
                continue
            both = len(np.intersect1d(flat[at[a] : at[a + 1]], flat[at[b] : at[b + 1]], assume_unique=True))
            if 100 * both >= percent * (n[a] + n[b] - both):
                up[p] = q
                links.append((a, b))
        keys = rows["y"]
        return pa.table([keys.take(pa.array([k[e] for k in links], pa.int64())) for e in (0, 1)], names=schema.names)

    return dealt.groupBy("x", "lo", "hi").applyInArrow(work, schema).distinct()


def _companions(runs: DataFrame, pivot: DataFrame, found: DataFrame) -> DataFrame:
    """(x, y, component, n): members y of the runs with pivot x that hold several components besides it."""
    node = found.withColumnRenamed("node", "key")
    at = runs.join(node, "key", "left").withColumn("component", F.coalesce("component", "key")).join(pivot, "run").where(F.col("key") != F.col("x"))
    several = at.groupBy("run").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where(F.col("lo") != F.col("hi"))
    return at.join(several.select("run"), "run", "left_semi").select("x", F.col("key").alias("y"), "component", "n").distinct()


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """(id, n_shingles, component_id) for every row of ``docs``; the component is named by its smallest id."""
    keys = cut(class_keys(docs, id_col, text_col, words, percent))
    out = _with_components(keys, docs, id_col, text_col, words, percent)
    return out.select(F.col("id").alias(id_col), F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.col("smallest")).otherwise(F.col("id")).alias("component_id"))


def _with_components(keys: DataFrame, docs: DataFrame, id_col: str, text_col: str, words: int, percent: int) -> DataFrame:
    """(id, row, n, component, smallest) of every row: the class that names its component, null without words, and the smallest id there."""
    classes = cut(keys.where(F.col("n") > 0).groupBy("n", "key").agg(F.min("id").alias("id"), F.min("row").alias("row"), F.any_value("map").alias("map")))
    largest = classes.agg(F.max("n")).first()[0] or 0
    named = classes.select("key", F.col("key").alias("component"), F.col("id").alias("smallest"))
    if largest:
        edges = [a for a, _ in bands(largest, percent)]
        band = sum(((F.col("n") >= a).cast("int") for a in edges[1:]), F.lit(0))
        counts = {r[0]: r[1] for r in classes.groupBy(band.alias("b")).count().collect()}
        plan = plan_bands(counts, largest, percent)
        for i, b in enumerate(plan):
            b.sets = counts.get(i, 0)
        found = _components(docs, classes, plan, id_col, text_col, words, percent)
        in_one = found.join(classes.select(F.col("key").alias("node"), "id"), "node")
        least = in_one.groupBy("component").agg(F.min("id").alias("least"))
        linked = found.join(least, "component").select(F.col("node").alias("key"), F.col("component").alias("joined"), "least")
        named = named.join(linked, "key", "left")
        whole = F.col("joined").isNotNull()
        named = named.select("key", F.coalesce("joined", "component").alias("component"), F.when(whole, F.col("least")).otherwise(F.col("smallest")).alias("smallest"))
    rows = keys.select("id", "row", "n", F.when(F.col("n") > 0, F.col("key")).alias("key"))
    return rows.join(named, "key", "left").select("id", "row", "n", "component", "smallest")


def _components(docs: DataFrame, classes: DataFrame, plan: list[Band], id_col: str, text_col: str, words: int, percent: int) -> DataFrame:
    """(node, component) of the classes that are linked with another."""
    named = classes.select(F.substring("key", 1, 8).alias("head"), "key", "n")
    runs = cut(_runs(docs, text_col, plan, words).join(named, "head").select("run", "key", "n"))
    company = runs.groupBy("run").agg(F.count("*").alias("members"))
    degree = runs.join(company, "run").groupBy("key").agg(F.sum("members").alias("degree"))
    top = F.max(F.struct("degree", "n", "key")).alias("p")
    pivot = cut(runs.join(degree, "key").groupBy("run").agg(top).select("run", F.col("p.key").alias("x")))
    first = runs.join(pivot, "run").where(F.col("key") != F.col("x")).select("x", F.col("key").alias("y")).distinct()
    first = cut(_may_link(first, classes, percent))
    wanted = first.select(F.col("x").alias("key")).union(first.select(F.col("y").alias("key"))).distinct()
    links = cut(_linked(first, _sets(docs, id_col, text_col, classes, wanted, words), percent))
    found = cut(components(links))
    members = cut(_companions(runs, pivot, found))
    suspects = cut(_suspects(_dealt(members, classes.select(F.col("key").alias("y"), "map"), "map"), percent))
    if suspects.isEmpty():
        return found
    sets = _sets(docs, id_col, text_col, classes, suspects.select(F.col("y").alias("key")).distinct(), words)
    more = _links_within(_dealt(members.join(suspects, ["x", "y"], "left_semi"), sets.withColumnRenamed("key", "y"), "items"), percent)
    more = cut(more)
    return found if more.isEmpty() else cut(components(links.union(more)))


def keep_first(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """``docs`` with one row of each component, that of the smallest id (one without an id comes last); texts without words all stay.

    Rows are told apart by id and text: ones that share an id, or have none, with other texts are judged by their own text,
    and of rows that agree in both one stays.
    """
    keys = cut(class_keys(docs, id_col, text_col, words, percent))
    same = cut(_with_components(keys, docs, id_col, text_col, words, percent).where(F.col("n") > 0).select("id", "row", "component"))
    first = same.groupBy("component").agg(F.min(F.struct(F.col("id").isNull().alias("none"), "id", "row")).alias("first"))
    gone = same.select("row").distinct().join(first.select(F.col("first.row").alias("row")), "row", "left_anti")
    again = cut(same.groupBy("row").count().where("count > 1").select("row"))
    gone = cut(gone)
    gone = broadcast_if(gone, gone.count(), BROADCAST_ROWS)
    row = free_name(docs, "_njj_row")
    left = docs.withColumn(row, _row_key(id_col, text_col)).join(gone.withColumnRenamed("row", row), row, "left_anti")
    repeated = again.count()
    if repeated:
        twice = broadcast_if(again.withColumnRenamed("row", row), repeated, BROADCAST_ROWS)
        left = left.join(twice, row, "left_anti").unionByName(left.join(twice, row, "left_semi").dropDuplicates([row]))
    return left.select(docs.columns)


def op5_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"))


_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
ORACLE = rf"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}'), '[^\x20\x09-\x0D]+') AS w FROM documents),
sh AS (SELECT DISTINCT doc_id, md5(array_to_string(w[i : i + {WORDS - 1}], ' ')) AS s
  FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - {WORDS - 1}, 1) + 1)) AS i FROM d WHERE len(w) > 0)),
n AS (SELECT d.doc_id, count(s)::BIGINT AS n FROM d LEFT JOIN sh USING (doc_id) GROUP BY d.doc_id),
inter AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS i FROM sh a JOIN sh b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2),
link AS (SELECT x, y FROM inter JOIN n p ON p.doc_id = x JOIN n q ON q.doc_id = y WHERE 100 * i >= {PERCENT} * (p.n + q.n - i)),
both_ways AS (SELECT x, y FROM link UNION SELECT y, x FROM link),
reach(doc_id, c) AS (SELECT doc_id, doc_id FROM n UNION SELECT e.y, r.c FROM reach r JOIN both_ways e ON r.doc_id = e.x)
SELECT n.doc_id, n.n AS n_shingles, min(reach.c) AS component_id FROM n JOIN reach USING (doc_id) GROUP BY n.doc_id, n.n
"""
QUERIES = {"op5_ngram_jaccard_join": op5_ngram_jaccard_join}
ORACLES = {"op5_ngram_jaccard_join": ORACLE}
