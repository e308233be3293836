"""Operator 4: exact Jaccard join of word shingles with signature trees.

Two texts link when their sets of distinct five-word shingles overlap by at least 75 % of the
union. Steps, all exact for that measure (shingles are named by 64-bit hashes, sets by 128 bits):

1. *Shared shingles.* A text that links must share at least 75 % of its shingles with other texts.
   Shingles travel to hash buckets as packed arrays, map-side distinct; a bucket answers which of
   them other texts have and how many have them. Texts below the share leave. The same step runs again on
   the distinct sets that are left, which drops texts that only have exact copies.
2. *Families.* Rarest shingles first, two sets that link must share one of the first |x| - ceil(0.75 |x|) + 1.
   Sets that share such a shingle belong to one family (connected components over those keys).
3. *Signature trees.* A family is one task (a larger one is dealt into blocks, and pairs of blocks are
   tasks). Sets become bitmaps over the family's shingles; leaves hold sets of like size, nodes the OR
   of their bitmaps and their range of sizes. A dual traversal from the roots drops node pairs whose
   sizes are too far apart or whose bitmaps share too few bits for any pair below; leaf pairs that stay
   are compared exactly.

Exact copies are one set throughout and never expanded into pairs.

Defined results: no words (null, empty, white space): empty set, linked with nothing, its own
component; fewer than five words: the whole sequence is the one shingle; repeated rows are copies;
a null doc_id takes part but names a component only if all ids in it are null.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gausplit.llm import bytekit as bk
from gausplit.llm.common import cut, drop, read, same, scope
from gausplit.llm.components import components

U = np.uint64
WORDS = 5
PERCENT = 75
FAMILY = 3_000
BLOCK = 10 << 20


def shingle_sets(b: np.ndarray, o: np.ndarray, k: int = WORDS) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each text, ascending, and for each text the number of its first (n+1)."""
    n = len(o) - 1
    low = bk.lower(b)
    s, e, first = bk.word_spans(low, o)
    h = bk.span_hash(low, s, e)
    own = bk.owner(first)
    count = np.diff(first)
    parts = []
    if len(h) >= k:
        g = bk.gram_hash(h, k)
        at = np.flatnonzero(own[: len(g)] == own[k - 1 :])
        parts.append((own[at], g[at]))
    for m in range(1, k):  # short texts: the whole sequence, told apart by its length
        rows = np.flatnonzero(count == m)
        if len(rows):
            x = np.full(len(rows), U(m))
            for j in range(m):
                x = bk.mix(x * U(0x9E3779B97F4A7C15) + h[first[rows] + j])
            parts.append((rows, x))
    if not parts:
        return np.zeros(0, U), np.zeros(n + 1, np.int64)
    of, x = (np.concatenate(p) for p in zip(*parts, strict=True))
    order = np.lexsort((x, of))
    of, x = of[order], x[order]
    new = np.ones(len(x), bool)
    new[1:] = (x[1:] != x[:-1]) | (of[1:] != of[:-1])
    of, x = of[new], x[new]
    return x, np.searchsorted(of, np.arange(n + 1))


def digests(x: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit names of each set, independent of order."""
    a, b = np.zeros((2, len(x) + 1), U)
    np.cumsum(bk.mix(x ^ U(0xA5A5A5A5)), out=a[1:])
    np.cumsum(bk.mix(bk.mix(x) + U(77)), out=b[1:])
    n = np.diff(first).astype(U)
    return bk.mix(a[first[1:]] - a[first[:-1]] + n), bk.mix(b[first[1:]] - b[first[:-1]])


_PACKED = pa.schema([("block", pa.int64()), ("bucket", pa.int32()), ("payload", pa.binary()), ("doc", pa.binary())])
_DDL = "block long, bucket int, payload binary, doc binary"


#: Owner of an entry that stands for several sets of its block.
_MANY = 0xFFFF


def _pack(x: np.ndarray, owner: np.ndarray, times: np.ndarray) -> bytes:
    """Entries of one bucket: hashes, owners, and for those of several owners how many."""
    return len(x).to_bytes(4, "little") + x.tobytes() + owner.astype(np.uint16).tobytes() + times[owner == _MANY].astype(np.uint16).tobytes()


def _unpack(blob: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    n = int.from_bytes(blob[:4], "little")
    x = np.frombuffer(blob, U, n, 4)
    owner = np.frombuffer(blob, np.uint16, n, 4 + 8 * n)
    times = np.ones(n, np.int64)
    times[owner == _MANY] = np.frombuffer(blob, np.uint16, -1, 4 + 10 * n)
    return x, owner, times


def _blocks(off: np.ndarray) -> Iterator[tuple[int, int]]:
    """Runs of at most 8,192 rows and ``BLOCK`` bytes (a longer row stands alone), given the rows' offsets."""
    at, n = 0, len(off) - 1
    while at < n:
        to = max(at + 1, int(np.searchsorted(off, off[at] + BLOCK, "right")) - 1)
        to = min(to, at + 8192)
        yield at, to
        at = to


def _spread(block: int, x: np.ndarray, owner: np.ndarray, bits: int, docs: bytes) -> Iterator[pa.RecordBatch]:
    """One block's shingles as one packed array a bucket, each shingle once; the block's own rows, and who has the
    shingles that several of its sets have, under a negative bucket."""
    order = np.argsort(x, kind="stable")
    x, owner = x[order], owner[order]
    first = np.flatnonzero(np.concatenate([[True], x[1:] != x[:-1]])) if len(x) else np.zeros(0, np.int64)
    times = np.diff(np.append(first, len(x)))
    several = np.repeat(times > 1, times)
    more = x[several].tobytes() + owner[several].astype(np.uint16).tobytes()
    x, owner = x[first], np.where(times > 1, _MANY, owner[first])
    bucket = (x >> U(64 - bits)).astype(np.int64)
    edge = np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1]])) if len(x) else np.zeros(0, np.int64)
    ids = bucket[edge].tolist()
    edge = np.append(edge, len(x)).tolist()
    rows = [_pack(x[a:z], owner[a:z], times[a:z]) for a, z in zip(edge[:-1], edge[1:], strict=True)]
    docs = int(several.sum()).to_bytes(8, "little") + more + docs
    out = [pa.array([block] * (len(rows) + 1), pa.int64()), pa.array([*ids, -1 - block % 4096], pa.int32()), pa.array([*rows, None], pa.binary()), pa.array([*[None] * len(rows), docs], pa.binary())]
    yield pa.RecordBatch.from_arrays(out, schema=_PACKED)


def _own(blob: bytes) -> tuple[np.ndarray, np.ndarray, bytes]:
    """A block's shingles of several owners, those owners, and its rows."""
    n = int.from_bytes(blob[:8], "little")
    return np.frombuffer(blob, U, n, 8), np.frombuffer(blob, np.uint16, n, 8 + 8 * n).astype(np.int64), blob[8 + 10 * n :]


def _groups(stream: Iterator[pa.RecordBatch], column: str) -> Iterator[list[dict]]:
    """Rows of equal ``column``; the stream is sorted by it."""
    held: list[dict] = []
    for batch in stream:
        for i in range(len(batch)):
            r = {c: batch.column(c)[i].as_py() for c in batch.schema.names}
            if held and held[-1][column] != r[column]:
                yield held
                held = []
            held.append(r)
    if held:
        yield held


def _answer(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of each bucket: for each block its shingles that more than one set has, and how many have them.

    A shingle of every text comes once a block of at most 8,192 texts.
    """
    for rows in _groups(stream, "bucket"):
        if rows[0]["bucket"] < 0:
            yield pa.RecordBatch.from_pylist(rows, schema=_PACKED)
            continue
        parts = [_unpack(r["payload"]) for r in rows]
        x, owner, times = (np.concatenate(c) for c in zip(*parts, strict=True))
        order = np.argsort(x, kind="stable")
        f = x[order]
        edge = np.flatnonzero(np.concatenate([[True], f[1:] != f[:-1]]))
        df = np.empty(len(x), np.int64)
        df[order] = np.repeat(np.add.reduceat(times[order], edge), np.diff(np.append(edge, len(f))))
        at = np.cumsum([0, *[len(p[0]) for p in parts]])
        out = []
        for r, a, z in zip(rows, at[:-1], at[1:], strict=True):
            many = df[a:z] > 1
            if many.any():
                blob = x[a:z][many].tobytes() + df[a:z][many].tobytes() + owner[a:z][many].tobytes()
                out.append({"block": r["block"], "bucket": r["bucket"], "payload": blob, "doc": None})
        if out:
            yield pa.RecordBatch.from_pylist(out, schema=_PACKED)


def _shared(emitted: DataFrame, name: str) -> DataFrame:
    """Rows of packed arrays -> written rows of answers and of blocks."""
    return cut(
        emitted.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(_answer, _DDL), name
    )


def _reassemble(rows: list[dict]) -> tuple[bytes, np.ndarray, np.ndarray, np.ndarray]:
    """Of one block: its own rows; and of its shared shingles owner, hash, number of sets; by owner."""
    several, who, docs = _own(next(r["doc"] for r in rows if r["bucket"] < 0))
    own, h, df = [np.zeros(0, np.int64)], [np.zeros(0, U)], [np.zeros(0, np.int64)]
    for r in rows:
        if r["bucket"] >= 0:
            n = len(r["payload"]) // 18
            h.append(np.frombuffer(r["payload"], U, n))
            df.append(np.frombuffer(r["payload"], np.int64, n, 8 * n))
            own.append(np.frombuffer(r["payload"], np.uint16, n, 16 * n).astype(np.int64))
    own, h, df = np.concatenate(own), np.concatenate(h), np.concatenate(df)
    one, many = own != _MANY, np.flatnonzero(own == _MANY)
    many = many[np.argsort(h[many])]
    at = many[np.searchsorted(h[many], several)] if len(several) else many[:0]
    own, h, df = np.concatenate([own[one], who]), np.concatenate([h[one], several]), np.concatenate([df[one], df[at]])
    order = np.lexsort((h, df, own))  # rarest first within a set
    return docs, own[order], h[order], df[order]


def _survivors(own: np.ndarray, sizes: np.ndarray, percent: int) -> np.ndarray:
    return (100 * np.bincount(own, minlength=len(sizes)) >= percent * sizes) & (sizes > 0)


_DOC = np.dtype([("row", "<i8"), ("n", "<i8"), ("d1", "<u8"), ("d2", "<u8"), ("rep", "<i4")])


def _bits(rows: int) -> int:
    """Buckets so that each holds the shingles of some 250 texts, at any size of the corpus."""
    return min(22, max(6, int(np.ceil(np.log2(max(1, rows / 250))))))


def texts_and_sets(docs: DataFrame, words: int, percent: int) -> tuple[DataFrame, DataFrame]:
    """(doc_id, n_shingles, d1, d2) of every row, and (d1, d2, n, shingles) of sets that share enough of theirs."""
    bits = _bits(docs.count())
    kind = docs.schema["doc_id"].dataType.simpleString()

    def emit(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        block = TaskContext.get().partitionId() << 24
        for batch in stream:
            buf, off = bk.texts(batch.column("text"))
            for at, to in _blocks(off):
                part = batch.slice(at, to - at)
                xs, ns, ones, twos = [], [], [], []
                for _, _, b, o in bk.chunks(buf[off[at] : off[to]], off[at : to + 1] - off[at]):
                    x, first = shingle_sets(b, o, words)
                    one, two = digests(x, first)
                    xs.append(x), ns.append(np.diff(first)), ones.append(one), twos.append(two)
                x, doc = np.concatenate(xs), np.zeros(len(part), _DOC)
                del xs
                doc["n"], doc["d1"], doc["d2"] = (np.concatenate(c) for c in (ns, ones, twos))
                _, rep, inv = np.unique(doc[["d1", "d2"]], return_index=True, return_inverse=True)
                doc["rep"] = rep[inv]  # copies within the block speak once
                owner = np.repeat(np.arange(len(doc), dtype=np.uint16), doc["n"])
                speak = np.repeat(doc["rep"] == np.arange(len(doc)), doc["n"])
                x, owner = x[speak], owner[speak]
                sink = pa.BufferOutputStream()
                with pa.ipc.new_stream(sink, pa.schema([("doc_id", part.schema.field("doc_id").type)])) as w:
                    w.write_batch(pa.RecordBatch.from_arrays([part.column("doc_id")], names=["doc_id"]))
                head = sink.getvalue().to_pybytes()
                docs_blob = len(head).to_bytes(8, "little") + head + doc.tobytes()
                yield from _spread(block, x, owner, bits, docs_blob)
                block += 1

    def split(blob: bytes) -> tuple[pa.Array, np.ndarray]:
        n = int.from_bytes(blob[:8], "little")
        return pa.ipc.open_stream(blob[8 : 8 + n]).read_all().column("doc_id").combine_chunks(), np.frombuffer(blob[8 + n :], _DOC)

    answers = _shared(docs.select("doc_id", "text").mapInArrow(emit, _DDL), "join-shared")

    def rows_of(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in stream:
            for blob in batch.column("doc"):
                ids, d = split(_own(blob.as_py())[2])
                out = [ids, pa.array(d["n"]), pa.array(d["d1"].view(np.int64)), pa.array(d["d2"].view(np.int64))]
                yield pa.RecordBatch.from_arrays(out, names=["doc_id", "n_shingles", "d1", "d2"])

    def sets_of(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _groups(stream, "block"):
            blob, own, h, _ = _reassemble(rows)
            _, d = split(blob)
            yield from _emit_sets(d, own, h, _survivors(own, d["n"], percent))

    every = answers.where("bucket < 0").select("doc").mapInArrow(rows_of, f"doc_id {kind}, n_shingles long, d1 long, d2 long")
    sets = answers.repartition("block").sortWithinPartitions("block").mapInArrow(sets_of, _SETS)
    return every, cut(sets.dropDuplicates(["d1", "d2"]), "join-sets")


_SETS = "d1 long, d2 long, n long, shingles binary, prefix int"


def _emit_sets(d: np.ndarray, own: np.ndarray, h: np.ndarray, ok: np.ndarray, percent: int = PERCENT) -> Iterator[pa.RecordBatch]:
    """Surviving sets; ``prefix``: how many of the shared shingles (rarest first) a linked set must meet."""
    first = np.searchsorted(own, np.arange(len(d) + 1))
    keep = np.flatnonzero(ok)
    n = d["n"][keep]
    held = first[keep + 1] - first[keep]
    prefix = n - -(-percent * n // 100) + 1 - (n - held)  # shingles of nobody else come first in the order
    out = [pa.array(d["d1"][keep].view(np.int64)), pa.array(d["d2"][keep].view(np.int64)), pa.array(n), pa.array([h[first[i] : first[i + 1]].tobytes() for i in keep], pa.binary()), pa.array(prefix.astype(np.int32))]
    yield pa.RecordBatch.from_arrays(out, names=["d1", "d2", "n", "shingles", "prefix"])


def thin(sets: DataFrame, percent: int) -> DataFrame:
    """The sets that share enough of their shingles with other sets of this table, numbered (sid)."""
    bits = _bits(sets.count())

    def emit(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        block = TaskContext.get().partitionId() << 24
        for batch in stream:
            size = pc.binary_length(batch.column("shingles")).to_numpy(zero_copy_only=False)
            for at, to in _blocks(np.concatenate([[0], np.cumsum(size, dtype=np.int64)])):
                part = batch.slice(at, to - at)
                d = np.zeros(len(part), _DOC)
                d["n"] = part.column("n").to_numpy()
                d["d1"], d["d2"] = (part.column(c).to_numpy().view(U) for c in ("d1", "d2"))
                arrays = [np.frombuffer(x.as_py(), U) for x in part.column("shingles")]
                x = np.concatenate(arrays) if arrays else np.zeros(0, U)
                yield from _spread(block, x, np.repeat(np.arange(len(d), dtype=np.uint16), [len(a) for a in arrays]), bits, d.tobytes())
                block += 1

    def sets_of(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _groups(stream, "block"):
            blob, own, h, _ = _reassemble(rows)
            d = np.frombuffer(blob, _DOC)
            yield from _emit_sets(d, own, h, _survivors(own, d["n"], percent), percent)

    answers = _shared(sets.mapInArrow(emit, _DDL), "join-thin")
    found = answers.repartition("block").sortWithinPartitions("block").mapInArrow(sets_of, _SETS)
    return cut(found.withColumn("sid", F.monotonically_increasing_id()), "join-thinned")


# ---------------------------------------------------------------- signature trees


class Tree:
    """Sets as bitmaps, sorted by size; each level up ORs ``fan`` nodes and widens their size ranges."""

    def __init__(self, bits: np.ndarray, sizes: np.ndarray, order: np.ndarray, leaf: int = 16, fan: int = 4):
        self.order, self.leaf, self.fan = order, leaf, fan
        self.bits, self.sizes = bits[order], sizes[order]
        self.levels = [self._up(self.bits, self.sizes, self.sizes, leaf)]
        while len(self.levels[-1][1]) > fan:
            self.levels.append(self._up(*self.levels[-1], fan))

    @staticmethod
    def _up(bits: np.ndarray, low: np.ndarray, high: np.ndarray, k: int):
        at = np.arange(0, len(low), k)
        return np.bitwise_or.reduceat(bits, at, axis=0), np.minimum.reduceat(low, at), np.maximum.reduceat(high, at)


def _enough(inter: np.ndarray, a: np.ndarray, b: np.ndarray, percent: int) -> np.ndarray:
    return 100 * inter >= percent * (a + b - inter)


def dual(s: Tree, t: Tree, percent: int, step: int = 1 << 14) -> tuple[np.ndarray, np.ndarray]:
    """Positions (in s.order, t.order) of all linking pairs; for s is t each pair once, no set with itself."""
    alone = s is t
    n_levels = min(len(s.levels), len(t.levels))
    i, j = np.divmod(np.arange(len(s.levels[n_levels - 1][1]) * len(t.levels[n_levels - 1][1])), len(t.levels[n_levels - 1][1]))
    found = []
    for level in range(n_levels - 1, -2, -1):
        if alone:
            i, j = i[i <= j], j[i <= j]
        kept = []
        below = level < 0
        sb, slo, shi = (s.bits, s.sizes, s.sizes) if below else s.levels[level]
        tb, tlo, thi = (t.bits, t.sizes, t.sizes) if below else t.levels[level]
        width = max(1, step * 64 // max(64, sb.shape[1]))
        for k in range(0, len(i), width):
            a, b = i[k : k + width], j[k : k + width]
            near = (100 * shi[a] >= percent * tlo[b]) & (100 * thi[b] >= percent * slo[a])
            a, b = a[near], b[near]
            inter = np.bitwise_count(sb[a] & tb[b]).sum(axis=1, dtype=np.int64)
            # The best case below a pair of nodes: all common bits in two sets of the smallest sizes.
            ok = _enough(inter, slo[a], tlo[b], percent)
            kept.append((a[ok], b[ok]))
        i, j = (np.concatenate(x) if kept else np.zeros(0, np.int64) for x in (zip(*kept, strict=True) if kept else ((), ())))
        if below:
            found = (i, j)
            break
        k = s.leaf if level == 0 else s.fan
        ns = len(s.sizes) if level == 0 else len(s.levels[level - 1][1])
        nt = len(t.sizes) if level == 0 else len(t.levels[level - 1][1])
        di, dj = np.divmod(np.arange(k * k), k)
        i, j = (i[:, None] * k + di).ravel(), (j[:, None] * k + dj).ravel()
        inside = (i < ns) & (j < nt)
        i, j = i[inside], j[inside]
        if alone and level == 0:
            i, j = i[i < j], j[i < j]
    return s.order[found[0]], t.order[found[1]]


def links(shingles: list[np.ndarray], sizes: np.ndarray, side: np.ndarray, percent: int = PERCENT) -> tuple[np.ndarray, np.ndarray]:
    """Linking pairs of one task: within side 0, or between side 0 and side 1 if there is one."""
    flat = np.concatenate(shingles)
    _, bit = np.unique(flat, return_inverse=True)
    n, words = len(shingles), (int(bit.max()) >> 6) + 1
    bits = np.zeros((n, words), U)
    row = np.repeat(np.arange(n), [len(x) for x in shingles])
    np.bitwise_or.at(bits, (row, bit >> 6), U(1) << (bit & 63).astype(U))
    least = np.array([x.min() for x in shingles])
    order = np.lexsort((least, sizes))
    a = order[side[order] == 0]
    b = order[side[order] == 1]
    s = Tree(bits, sizes, a)
    return dual(s, Tree(bits, sizes, b) if len(b) else s, percent)


def _roots(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Smallest position that links reach, by repeated minima and jumps."""
    r = np.arange(n)
    while True:
        old = r.copy()
        np.minimum.at(r, i, r[j])
        np.minimum.at(r, j, r[i])
        r = r[r]
        if (r == old).all():
            return r


def family_links(sets: DataFrame, percent: int, family: int) -> DataFrame:
    """(sid, root, n_links): for every set of every task the smallest set it reaches there, and its links there."""
    keys = sets.select("sid", "shingles", "prefix").mapInArrow(_prefixes, "sid long, key long")
    keys = cut(keys, "join-keys")
    # What is joined back is written first, so that Spark can split the other side where a key is hot.
    meet = cut(keys.groupBy("key").agg(F.min("sid").alias("hub"), F.count(F.lit(1)).alias("n")).where("n > 1").drop("n"), "join-hubs")
    edges = keys.join(meet, "key").where("sid != hub").select(F.col("sid").alias("a"), F.col("hub").alias("b")).distinct()
    label = components(edges)
    sized = label.join(cut(label.groupBy("label").agg(F.count(F.lit(1)).alias("size")), "join-sizes"), "label")
    # Larger families: blocks by hash, and one task for each pair of blocks.
    nb = F.ceil(F.col("size") / family).cast("int")
    blocks = (
        sized.withColumn("nb", nb).withColumn("blk", F.pmod(F.xxhash64("node"), F.col("nb")).cast("int"))
        .select("node", "label", "nb", "blk", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)).alias("other"))
        .select(
            F.col("node").alias("sid"), "label", F.least("blk", "other").alias("p"), F.greatest("blk", "other").alias("q"),
            F.when(F.col("blk") <= F.col("other"), 0).otherwise(1).alias("side"),
        )
    )
    tasks = blocks.join(sets.select("sid", "n", "shingles"), "sid").withColumn("task", F.xxhash64("label", "p", "q"))

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _groups(stream, "task"):
            sid = np.array([r["sid"] for r in rows])
            side = np.array([r["side"] for r in rows])
            if side.all():
                continue  # the other block is empty
            if rows[0]["p"] != rows[0]["q"] and not side.any():
                continue
            i, j = links([np.frombuffer(r["shingles"], U) for r in rows], np.array([r["n"] for r in rows]), side, percent)
            order = np.argsort(sid)
            rank = np.empty(len(sid), np.int64)
            rank[order] = np.arange(len(sid))
            root = sid[order][_roots(len(sid), rank[i], rank[j])][rank]
            n = np.bincount(np.concatenate([i, j]), minlength=len(sid))
            has = n > 0
            yield pa.RecordBatch.from_arrays([pa.array(sid[has]), pa.array(root[has]), pa.array(n[has])], names=["sid", "root", "n_links"])

    return cut(
        tasks.repartition("task").sortWithinPartitions("task").select("task", "sid", "side", "p", "q", "n", "shingles")
        .mapInArrow(run, "sid long, root long, n_links long"),
        "join-links",
    )


def _prefixes(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in stream:
        p = batch.column("prefix").to_numpy()
        arrays = [np.frombuffer(x.as_py(), np.int64)[: max(0, k)] for x, k in zip(batch.column("shingles"), p, strict=True)]
        if arrays:
            sid = np.repeat(batch.column("sid").to_numpy(), [len(a) for a in arrays])
            yield pa.RecordBatch.from_arrays([pa.array(sid), pa.array(np.concatenate(arrays))], names=["sid", "key"])


def jaccard_components(docs: DataFrame, words: int = WORDS, percent: int = PERCENT, family: int = FAMILY) -> DataFrame:
    """(doc_id, n_shingles, component_id, n_links) of every row of ``docs`` (doc_id, text).

    n_links counts the different sets a text's set links with; its exact copies are not counted.
    """
    with scope() as first:
        every, sets = texts_and_sets(docs, words, percent)
    with scope() as second:
        sets = thin(sets, percent)
    drop(docs.sparkSession, [first[1], second[0]])  # what thinning read, and its answers
    linked = family_links(sets, percent, family)
    label = components(linked.select(F.col("sid").alias("a"), F.col("root").alias("b")))
    degree = linked.groupBy("sid").agg(F.sum("n_links").alias("n_links"))
    known = label.withColumnRenamed("node", "sid").join(degree, "sid", "left").join(sets.select("sid", "d1", "d2"), "sid")
    known = cut(known.select("d1", "d2", "label", "n_links"), "join-labels")
    # A group is a component of linked sets, or the copies of a set that links with no other.
    linked_to = F.col("label").isNotNull()
    rows = cut(
        every.join(known, ["d1", "d2"], "left").select(
            "doc_id", "n_shingles", F.coalesce("n_links", F.lit(0)).alias("n_links"), linked_to.alias("linked"),
            F.when(F.col("n_shingles") > 0, F.coalesce("label", "d1")).alias("g1"), F.when(linked_to, F.lit(0)).otherwise(F.col("d2")).alias("g2"),
        ),
        "join-rows",
    )
    least = cut(rows.where("g1 IS NOT NULL").groupBy("linked", "g1", "g2").agg(F.min("doc_id").alias("least")), "join-least")
    return rows.join(least, ["linked", "g1", "g2"], "left").select(
        "doc_id", "n_shingles", F.coalesce("least", "doc_id").alias("component_id"), "n_links"
    )


def one_of_each(docs: DataFrame, **options) -> DataFrame:
    """One row of every component, all columns as they were: of those with the smallest doc_id the one with the
    smallest text hash. Texts without words stay. Rows that repeat an id and a text stay once."""
    th = F.xxhash64("text").alias("th")
    key = docs.select(F.struct(F.col("doc_id").isNull().alias("none"), F.col("doc_id").alias("i"), th).alias("doc_id"), "text")
    found = jaccard_components(key, **options).where("n_shingles = 0 OR doc_id = component_id")
    stay = cut(found.groupBy("doc_id.i", "doc_id.th").agg(F.count(F.lit(1)).alias("m")), "join-stay")
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns])
    t = docs.select(row.alias("row"), F.col("doc_id").alias("i"), th).alias("t")
    rows = lambda m: t.join(stay.where(m).alias("s"), same("t", "s", "i", "th"), "left_semi")
    # Only the few rows that come twice are dealt by their key.
    return rows("m = 1").unionByName(rows("m > 1").dropDuplicates(["i", "th"])).select("row.*")


def op4_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_components(read(spark, sf_dir, "documents").select("doc_id", "text"))
