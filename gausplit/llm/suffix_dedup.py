"""Operator 5: exact removal of repeated byte strings by two-stage suffix sorting.

A byte goes if it lies in a string of ``length`` bytes (400) that also starts somewhere else, in any
document. Three steps, each over all texts:

1. *Anchors.* Every start s owns the smallest 100-byte gram hash inside its string (leftmost at ties).
   The choice depends on the string's bytes only, so equal strings choose equal grams at equal
   distances. Consecutive starts with one anchor form a segment: the bytes of their strings.
2. Segments whose anchor no other segment has are dropped: none of their strings repeats. Segments equal to
   another as a whole are removed as a whole. They and all segments that only share an anchor are fetched
   once each.
3. Groups of those go to suffix arrays: suffixes smaller than their successor are sorted directly, all
   others follow by bucket scans, and adjacent common prefixes of at least ``length`` mark strings
   that start twice.

Before an array is made, segments that share no longer stretch around their anchor with another are left out
(see :func:`block_keys`). An anchor that very many different segments share (a short passage in very many
contexts) would make one array too large; beyond ``group_limit`` segments such a group is dealt anew by the
longer stretches. If one of those still has more segments, its strings are counted by 128-bit hash in
Spark instead, which gives the same starts.

The rolling hash of grams and stretches only chooses and groups; segments are equal by a BLAKE2b digest, their strings by their bytes.

Defined results: null text is empty; texts shorter than ``length`` stay; repeated rows repeat each
other; a null doc_id is an id; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from hashlib import blake2b
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gausplit.llm import bytekit as bk
from gausplit.llm.common import cut, read, same

U = np.uint64
LENGTH, GRAM = 400, 100
GROUP_LIMIT = 4_000
#: Bytes of segments that one suffix array takes.
ARRAY_BYTES = 1 << 20


def sliding_min(x: np.ndarray, w: int) -> np.ndarray:
    """Minimum of every w consecutive values: block-wise running minima from both sides."""
    n = len(x)
    if n < w:
        return x[:0]
    whole = -(-n // w) * w
    y = np.full(whole, np.iinfo(x.dtype).max, x.dtype)
    y[:n] = x
    y = y.reshape(-1, w)
    ahead = np.minimum.accumulate(y, axis=1).ravel()
    back = np.minimum.accumulate(y[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(back[: n - w + 1], ahead[w - 1 : n])


def segments(b: np.ndarray, o: np.ndarray, length: int = LENGTH, gram: int = GRAM) -> tuple[np.ndarray, ...]:
    """(text, first start, bytes, anchor's distance, anchor hash, digest) of every segment of texts ``o`` in ``b``."""
    none = (np.zeros(0, np.int64),) * 4 + (np.zeros(0, U),) * 2
    if len(b) < length:
        return none
    c = bk.rolling_sums(b)
    at = np.arange(len(b) - gram + 1)
    h = bk.rolling_hash(c, at, at + gram)
    least = sliding_min((h & ~U(0xFFFFFFFF)) | at.astype(U), length - gram + 1)
    anchor = (least & U(0xFFFFFFFF)).astype(np.int64)
    counts = np.maximum(np.diff(o) - length + 1, 0)  # starts of each text
    of = np.repeat(np.arange(len(counts)), counts)
    if not len(of):
        return none
    s = np.arange(len(of)) - np.repeat(np.cumsum(counts) - counts, counts) + o[of]
    a = anchor[s]
    new = np.flatnonzero(np.concatenate([[True], (a[1:] != a[:-1]) | (of[1:] != of[:-1])]))
    lo, hi = s[new], s[np.append(new[1:], len(s)) - 1]
    raw = b.tobytes()
    names = b"".join([blake2b(raw[x:y], digest_size=8).digest() for x, y in zip(lo.tolist(), (hi + length).tolist(), strict=True)])
    digest = bk.mix(np.frombuffer(names, "<u8") + (a[new] - lo).astype(U))
    return of[new], lo - o[of[new]], hi - lo + length, a[new] - lo, h[a[new]], digest


def two_stage_order(t: np.ndarray, depth: int) -> np.ndarray:
    """Suffix array of ``t``, exact in the first ``depth`` bytes of each suffix."""
    n = len(t)
    if n == 0:
        return np.zeros(0, np.int64)
    step = np.sign(np.diff(t.astype(np.int16)))
    step = np.append(step, -1)  # the end is smaller than any byte
    nxt = np.where(step != 0, np.arange(n), n - 1)
    nxt = np.minimum.accumulate(nxt[::-1])[::-1]
    small = step[nxt] > 0
    # Direct sort of the suffixes smaller than their successors, eight bytes a round.
    padded = np.zeros(n + depth + 16, np.uint8)
    padded[:n] = t
    word = np.zeros(n + depth + 8, U)
    for j in range(8):
        word = (word << U(8)) | padded[j : j + len(word)].astype(U)
    order = np.flatnonzero(small)
    order = order[np.argsort(word[order], kind="stable")]
    done = 8
    same_as = np.concatenate([[False], word[order[1:]] == word[order[:-1]]]) if len(order) else np.zeros(0, bool)
    while done < depth and same_as.any():
        tied = same_as.copy()
        tied[:-1] |= same_as[1:]
        where = np.flatnonzero(tied)
        group = np.cumsum(~same_as[where])
        key = word[order[where] + done]
        inner = np.lexsort((key, group))
        order[where] = order[where][inner]
        key, group = key[inner], group[inner]
        same_as[where] = np.concatenate([[False], (key[1:] == key[:-1]) & (group[1:] == group[:-1])])
        done += 8
    direct = np.split(order, np.searchsorted(t[order], np.arange(1, 256)))
    # Bucket scans: a larger suffix stands where its successor's order puts it.
    waiting: list[list[np.ndarray]] = [[] for _ in range(256)]
    waiting[t[n - 1]].append(np.array([n - 1]))
    out = []
    for c in range(256):
        bucket = []
        layer = np.concatenate(waiting[c]) if waiting[c] else np.zeros(0, np.int64)
        while len(layer):  # runs of the byte itself, one longer each time
            bucket.append(layer)
            layer = layer[layer > 0] - 1
            layer = layer[t[layer] == c]
        if len(direct[c]):
            bucket.append(direct[c])
        if not bucket:
            continue
        whole = np.concatenate(bucket)
        out.append(whole)
        before = whole[whole > 0] - 1
        e = t[before]
        before, e = before[e > c], e[e > c]
        by = np.argsort(e, kind="stable")
        before, e = before[by], e[by]
        for part in np.split(np.arange(len(e)), np.flatnonzero(np.diff(e)) + 1):
            if len(part):
                waiting[e[part[0]]].append(before[part])
    return np.concatenate(out)


def repeated_starts(blobs: list[bytes], length: int = LENGTH) -> list[np.ndarray]:
    """For each blob the starts whose ``length`` bytes start at another place of any blob, too."""
    t = np.frombuffer(b"".join(blobs), np.uint8)
    size = np.array([len(x) for x in blobs])
    first = np.concatenate([[0], np.cumsum(size)])
    full = np.zeros(len(t), bool)
    for a, z in zip(first[:-1], first[1:], strict=True):
        full[a : max(a, z - length + 1)] = True
    sa = two_stage_order(t, length)
    sa = sa[full[sa]]
    # Adjacent common prefixes, eight bytes at a time, while they last.
    alike = np.zeros(len(sa), bool)
    at = np.arange(1, len(sa))
    for j in range(0, length, 8):
        k = min(8, length - j)
        ok = np.ones(len(at), bool)
        for i in range(j, j + k):
            ok &= t[sa[at] + i] == t[sa[at - 1] + i]
        at = at[ok]
    alike[at] = True
    twice = alike.copy()
    twice[:-1] |= alike[1:]
    hit = np.zeros(len(t), bool)
    hit[sa[twice]] = True
    return [np.flatnonzero(hit[a:z]) for a, z in zip(first[:-1], first[1:], strict=True)]


def block_keys(blobs: list[bytes], rel: np.ndarray, group: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, np.ndarray]:
    """(segment, key): hashes of six stretches around each anchor, with the group's hash mixed in.

    A string of ``length`` bytes that holds the anchor's gram holds one of the stretches that stand at the
    same distance from it, so two segments that share a string share a key.
    """
    spare = length - gram
    step = -(-spare // 6)
    t = np.frombuffer(b"".join(blobs), np.uint8)
    size = np.array([len(x) for x in blobs])
    first = np.cumsum(size) - size
    c = bk.rolling_sums(t)
    rows, keys = [], []
    for j in range(-(-spare // step)):
        a = rel - step * j
        ok = np.flatnonzero((a >= 0) & (a + length - step <= size))
        at = first[ok] + a[ok]
        rows.append(ok)
        keys.append(bk.mix(bk.rolling_hash(c, at, at + length - step) ^ bk.mix(group[ok] + U(j + 1))))
    return np.concatenate(rows), np.concatenate(keys)


def _anchors(docs: DataFrame, length: int, gram: int) -> DataFrame:
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in stream:
            buf, off = bk.texts(batch.column("text"))
            for i, _, b, o in bk.chunks(buf, off):
                of, lo, size, rel, h, dg = segments(b, o, length, gram)
                row = pa.array(of + i)
                out = [batch.column("doc_id").take(row), batch.column("th").take(row), pa.array(lo.astype(np.int32)), pa.array(size.astype(np.int32)), pa.array(rel.astype(np.int32)), pa.array(bk.signed(h)), pa.array(bk.signed(dg))]
                whole = pa.RecordBatch.from_arrays(out, names=["doc_id", "th", "lo", "size", "rel", "h", "dg"])
                for k in range(0, len(whole), 50_000):
                    yield whole.slice(k, 50_000)

    return docs.select("doc_id", "th", "text").mapInArrow(run, f"doc_id {kind}, th int, lo int, size int, rel int, h long, dg long")


def _runs(starts: np.ndarray, length: int) -> list[tuple[int, int]]:
    if not len(starts):
        return []
    part = np.split(starts, np.flatnonzero(np.diff(starts) > length) + 1)
    return [(int(p[0]), int(p[-1]) + length) for p in part]


def _by_arrays(fetched: DataFrame, length: int, gram: int, array_bytes: int) -> DataFrame:
    """Ranges found by suffix arrays over whole groups (rows with the same group come together)."""
    kind = fetched.schema["doc_id"].dataType.simpleString()
    names = ["doc_id", "th", "a", "b"]

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        n, last, doc_type = 0, None, pa.int64()

        def solve():
            rows = []
            blobs = [r[5] for r in held]
            seg, keys = block_keys(blobs, np.array([r[4] for r in held]), np.array([r[0] for r in held]).view(U), length, gram)
            _, inv, times = np.unique(keys, return_inverse=True, return_counts=True)
            some = np.unique(seg[times[inv] > 1])  # no other segment can share a string
            starts = repeated_starts([blobs[i] for i in some], length) if len(some) else []
            for i, s in zip(some, starts, strict=True):
                r = held[i]
                if not r[6]:
                    # starts of one run overlap or touch, so the run's bytes are all covered
                    rows += [(r[1], r[2], r[3] + a, r[3] + b) for a, b in _runs(s, length)]
            t = list(zip(*rows, strict=True)) if rows else [[], [], [], []]
            types = [doc_type, pa.int32(), pa.int32(), pa.int32()]
            return pa.RecordBatch.from_arrays([pa.array(list(x), k) for x, k in zip(t, types, strict=True)], names=names)

        for batch in stream:
            doc_type = batch.schema.field("doc_id").type
            for at in range(0, len(batch), 1000):
                part = batch.slice(at, 1000)
                for r in zip(*[part.column(c).to_pylist() for c in ("group", "doc_id", "th", "lo", "rel", "seg", "whole")], strict=True):
                    if n > array_bytes and r[0] != last:
                        yield solve()
                        held, n = [], 0
                    held.append(r)
                    n += len(r[5])
                    last = r[0]
        if held:
            yield solve()

    return (
        fetched.select("group", "doc_id", "th", "lo", "rel", "seg", "whole").repartition("group").sortWithinPartitions("group")
        .mapInArrow(run, f"doc_id {kind}, th int, a int, b int")
    )


def _regroup(large: DataFrame, length: int, gram: int) -> DataFrame:
    """Segments of too large groups under the keys of their stretches: those that share a key, with the key's number of segments."""

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in stream:
            for at in range(0, len(batch), 1000):
                part = batch.slice(at, 1000)
                seg, keys = block_keys(part.column("seg").to_pylist(), part.column("rel").to_numpy().astype(np.int64), part.column("h").to_numpy().view(U), length, gram)
                out = [part.column("h").take(pa.array(seg)), part.column("dg").take(pa.array(seg)), pa.array(bk.signed(keys))]
                yield pa.RecordBatch.from_arrays(out, names=["h", "dg", "group"])

    keys = cut(large.select("h", "dg", "rel", "seg").mapInArrow(run, "h long, dg long, group long"), "suffix-keys")
    shared = keys.groupBy("group").agg(F.count(F.lit(1)).alias("members")).where("members > 1")
    return cut(keys.join(shared, "group").join(large, ["h", "dg"]), "suffix-regrouped")


def _by_hashes(fetched: DataFrame, length: int) -> DataFrame:
    """The same ranges for groups too large for an array: every string of the group by hash."""
    kind = fetched.schema["doc_id"].dataType.simpleString()

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in stream:
            for r in batch.to_pylist():
                b = np.frombuffer(r["seg"], np.uint8)
                s, (x, y) = np.arange(len(b) - length + 1), bk.field_hashes(b, length)
                out = [pa.array([r["doc_id"]] * len(s), batch.schema.field("doc_id").type), pa.array(np.full(len(s), r["th"], np.int32)), pa.array((r["lo"] + s).astype(np.int32)), pa.array(np.full(len(s), r["whole"])), pa.array(bk.signed(x)), pa.array(bk.signed(y))]
                yield pa.RecordBatch.from_arrays(out, names=["doc_id", "th", "a", "whole", "x", "y"])

    strings = cut(fetched.repartition(F.col("doc_id"), F.col("lo")).mapInArrow(run, f"doc_id {kind}, th int, a int, whole boolean, x long, y long"), "suffix-strings")
    twice = strings.groupBy("x", "y").agg(F.count(F.lit(1)).alias("n")).where("n > 1").drop("n")
    return strings.where("NOT whole").join(twice, ["x", "y"], "left_semi").select("doc_id", "th", "a", (F.col("a") + length).alias("b"))


def repeated_ranges(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, group_limit: int = GROUP_LIMIT, array_bytes: int = ARRAY_BYTES) -> DataFrame:
    """(doc_id, th, a, b): byte ranges to remove, overlapping ones included. ``docs``: doc_id, th (int hash of the text), text."""
    anchors = cut(_anchors(docs, length, gram), "suffix-anchors")
    alike = anchors.groupBy("h", "dg").agg(
        F.count(F.lit(1)).alias("m"), F.first("doc_id").alias("doc_id"), F.first("th").alias("th"), F.first("lo").alias("lo"), F.first("size").alias("size"), F.first("rel").alias("rel")
    )
    alike = cut(alike, "suffix-alike")
    groups = alike.groupBy("h").agg(F.count(F.lit(1)).alias("kinds"), F.sum("m").alias("rows")).where("rows > 1")
    groups = cut(groups, "suffix-groups")
    whole = alike.where("m > 1").select("h", "dg")
    removed = anchors.join(whole, ["h", "dg"], "left_semi").select("doc_id", "th", F.col("lo").alias("a"), (F.col("lo") + F.col("size")).alias("b"))
    wanted = alike.join(groups.where("kinds > 1"), "h").select("doc_id", "th", "h", "dg", "lo", "size", "rel", "kinds", (F.col("m") > 1).alias("whole"))
    # One fetch of texts: the segments of a document travel together to its text.
    wanted = wanted.groupBy("doc_id", "th").agg(F.collect_list(F.struct("h", "dg", "lo", "size", "rel", "kinds", "whole")).alias("w"))
    fetched = docs.alias("d").join(wanted.alias("w"), same("d", "w", "doc_id", "th")).select(
        "d.doc_id", "d.th", F.col("d.text").cast("binary").alias("t"), F.explode("w.w").alias("x")
    ).select("doc_id", "th", "x.*", F.substring(F.col("t"), F.col("x.lo") + 1, F.col("x.size")).alias("seg"))
    fetched = cut(fetched, "suffix-segments")
    once = fetched.dropDuplicates(["h", "dg"])
    ranges = _by_arrays(once.where(F.col("kinds") <= group_limit).withColumn("group", F.col("h")), length, gram, array_bytes)
    large = once.where(F.col("kinds") > group_limit)
    if not large.isEmpty():
        again = _regroup(large, length, gram)
        ranges = ranges.unionByName(_by_arrays(again.where(F.col("members") <= group_limit), length, gram, array_bytes))
        rest = again.where(F.col("members") > group_limit).dropDuplicates(["h", "dg"])
        if not rest.isEmpty():
            ranges = ranges.unionByName(_by_hashes(rest, length))
    return removed.unionByName(ranges)


def remove_repeats(docs: DataFrame, length: int = LENGTH, text_out: bool = True, **options) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256[, kept]) for every row of ``docs`` (doc_id, text); kept is binary."""
    key = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).withColumn("th", F.hash("text"))
    ranges = repeated_ranges(key, length, **options).groupBy("doc_id", "th").agg(F.collect_list(F.struct("a", "b")).alias("r"))
    both = key.alias("d").join(ranges.alias("r"), same("d", "r", "doc_id", "th"), "left").select("d.doc_id", "d.text", "r.r")
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in stream:
            cols: list[list] = [[], [], [], [], []]
            buf, off = bk.texts(batch.column("text"))
            r = batch.column("r")
            ra, rb = (r.flatten().field(i).to_numpy() for i in (0, 1))
            spans = np.concatenate([[0], np.cumsum(np.asarray(r.value_lengths().fill_null(0)))])
            raw = buf.tobytes() if len(buf) < (64 << 20) else None
            for i in range(len(batch)):
                n, lo, hi = int(off[i + 1] - off[i]), spans[i], spans[i + 1]
                data = raw[off[i] : off[i + 1]] if raw is not None else buf[off[i] : off[i + 1]].tobytes()
                merged: list[list[int]] = []
                for a, b in sorted(zip(ra[lo:hi].tolist(), rb[lo:hi].tolist(), strict=True)):
                    if merged and a <= merged[-1][1]:
                        merged[-1][1] = max(merged[-1][1], b)
                    else:
                        merged.append([a, b])
                if merged:
                    ends = [0, *[x for m in merged for x in m], n]
                    data = b"".join(data[ends[j] : ends[j + 1]] for j in range(0, len(ends), 2))
                for col, x in zip(cols, (n, n - len(data), len(merged), hashlib.sha256(data).hexdigest(), data), strict=True):
                    col.append(x)
            out = [batch.column("doc_id"), *[pa.array(c, pa.int64()) for c in cols[:3]], pa.array(cols[3], pa.string())]
            names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"]
            if text_out:
                out.append(pa.array(cols[4], pa.binary()))
                names.append("kept")
            yield pa.RecordBatch.from_arrays(out, names=names)

    ddl = f"doc_id {kind}, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept binary" * text_out
    return both.mapInArrow(run, ddl)


def op5_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(read(spark, sf_dir, "documents").select("doc_id", "text"), text_out=False)
