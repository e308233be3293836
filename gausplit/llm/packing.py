"""Operator 3: packing token sequences by cutting-stock column generation.

A document is its token ids and one end id. It is cut into whole pieces of ``size`` tokens and one
remainder. A piece's class is its length in grains of 8 tokens, rounded up, so the histogram has at most 128
rows and rounding wastes 3.5 tokens a piece on average. On that histogram the driver solves the cutting-stock linear program: a column is a pattern (how many
pieces of each length share a sequence), a knapsack dynamic program prices columns with the current
duals, and a bound on the optimum ends the search. Patterns are rounded down; what is left over is packed
greedily, largest first. The work is the same at any corpus size.

Pieces are then ranked within their class and the ranks dealt to the patterns' slots in closed form.
Ranks are made in cells (class, bucket of the document), joined by running sums over cells, so that a
class which a third of all pieces have is spread over many tasks. Offsets are running sums over the few
pieces of one sequence.

Defined results: null text is empty (one piece: the end id); repeated rows are packed each; text that spells
an added token of the vocabulary is that token, as its .json twin has it; an empty table gives no rows.
"""

from __future__ import annotations

import base64
import json
import math
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from gausplit.llm.common import cut, read

SIZE = 1024
GRAIN = 8
END_ID = 0
_encoder: dict[str, object] = {}


def vocabulary(name: str = "byte_bpe_50k.tiktoken") -> str:
    from gausplit import _tokenizer_assets

    return _tokenizer_assets.path(name)


def encoder(path: str):
    """The vocabulary's byte-level encoder, loaded once a worker. Its ids are those of the .json twin, added tokens included."""
    if path not in _encoder:
        from gausplit import _tokenizer_assets
        import tiktoken

        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        with open(path.removesuffix(".tiktoken") + ".json") as f:
            added = {t["content"]: t["id"] for t in json.load(f).get("added_tokens", [])}
        ranks = {k: v for k, v in ranks.items() if v not in set(added.values())}
        _encoder[path] = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=added)
    return _encoder[path]


def pieces(docs: DataFrame, path: str | None = None, size: int = SIZE, with_ids: bool = False) -> DataFrame:
    """(doc_id, start, length, ids_crc32, doc_tokens[, ids]) of every piece of every row of ``docs``."""
    path = path or vocabulary()
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path)
        for batch in stream:
            for at in range(0, len(batch), 500):
                part = batch.slice(at, 500)
                rows, start, length, crc, whole, ids = [], [], [], [], [], []
                for i, text in enumerate(part.column("text").to_pylist()):
                    tokens = np.array([*enc.encode(text or "", allowed_special="all"), END_ID], dtype="<u4")
                    for s in range(0, len(tokens), size):
                        piece = tokens[s : s + size]
                        rows.append(i)
                        start.append(s)
                        length.append(len(piece))
                        crc.append(zlib.crc32(piece.tobytes()))
                        whole.append(len(tokens))
                        if with_ids:
                            ids.append(piece.astype(np.int32))
                out = [part.column("doc_id").take(pa.array(rows, pa.int64()))]
                out += [pa.array(x, pa.int64()) for x in (start, length, crc, whole)]
                names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens"]
                if with_ids:
                    out.append(pa.array(ids, pa.list_(pa.int32())))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(out, names=names)

    ddl = f"doc_id {kind}, start long, length long, ids_crc32 long, doc_tokens long" + ", ids array<int>" * with_ids
    return docs.select("doc_id", "text").mapInArrow(run, ddl)


def price(value: np.ndarray, lengths: np.ndarray, size: int) -> tuple[float, np.ndarray]:
    """The pattern of largest value: unbounded knapsack over ``lengths`` (ascending)."""
    best = np.zeros(size + 1)
    pick = np.full(size + 1, -1)
    upto = np.searchsorted(lengths, np.arange(size + 1), "right")
    for c in range(1, size + 1):
        best[c] = best[c - 1]
        k = upto[c]
        if k:
            v = value[:k] + best[c - lengths[:k]]
            j = int(v.argmax())
            if v[j] > best[c] + 1e-12:
                best[c], pick[c] = v[j], j
    pattern = np.zeros(len(lengths))
    c = size
    while c > 0:
        if pick[c] < 0:
            c -= 1
        else:
            pattern[pick[c]] += 1
            c -= lengths[pick[c]]
    return float(best[size]), pattern


def inverted(m: np.ndarray) -> np.ndarray:
    """Inverse by elimination with row pivots, in plain array operations.

    The threaded LAPACK call waited forever in a driver process that had started a JVM.
    """
    n = len(m)
    a = np.hstack([m.astype(float), np.eye(n)])
    for k in range(n):
        r = k + int(np.abs(a[k:, k]).argmax())
        if r != k:
            a[[k, r]] = a[[r, k]]
        a[k] /= a[k, k]
        f = a[:, k].copy()
        f[k] = 0
        a -= f[:, None] * a[k]
    return a[:, n:]


def solve(lengths: np.ndarray, demand: np.ndarray, size: int = SIZE, gap: float = 1e-3, rounds: int = 4_000, pull: float = 0.7) -> list[tuple[int, dict[int, int]]]:
    """Patterns [(times, {length: copies})] that hold each length exactly as often as demanded."""
    order = np.argsort(lengths)
    lengths, demand = np.asarray(lengths)[order].astype(np.int64), np.asarray(demand)[order].astype(np.int64)
    m = len(lengths)
    if not m:
        return []
    basis = np.diag((size // lengths).astype(float))
    inverse = np.diag(1 / basis.diagonal())
    x = (inverse * demand).sum(axis=1)
    even, bound = lengths / size, 0.0
    for turn in range(rounds):
        duals = inverse.sum(axis=0)
        # Prices are drawn towards those of sequences without any gap, which saves most turns.
        for part in (pull, 0.0):
            aim = part * even + (1 - part) * duals
            worth, column = price(aim, lengths, size)
            # aim / worth is feasible for the dual program: it bounds the optimum from below.
            bound = max(bound, (aim * demand).sum() / worth)
            if (duals * column).sum() > 1 + 1e-9:
                break
        if (duals * column).sum() <= 1 + 1e-9 or x.sum() - bound <= gap * x.sum():
            break
        d = (inverse * column).sum(axis=1)
        up = d > 1e-10
        ratio = np.where(up, x / np.where(up, d, 1), np.inf)
        r = int(ratio.argmin())
        step = ratio[r]
        x -= step * d
        x[r] = step
        pivot = inverse[r] / d[r]
        inverse -= np.outer(d, pivot)
        inverse[r] = pivot
        basis[:, r] = column
        if turn % 400 == 399:  # against drift
            inverse = inverted(basis)
            x = np.maximum((inverse * demand).sum(axis=1), 0)
    times = np.floor(np.maximum(x, 0) + 1e-7).astype(np.int64)
    counts = np.rint(basis).astype(np.int64)
    left = demand - counts @ times
    for p in np.flatnonzero((counts * (left < 0)[:, None]).any(axis=0)):  # rounding noise only
        while times[p] and (left[counts[:, p] > 0] < 0).any():
            times[p] -= 1
            left += counts[:, p]
    out = [(int(t), {int(lengths[i]): int(counts[i, p]) for i in np.flatnonzero(counts[:, p])}) for p, t in enumerate(times) if t]
    while left.any():
        room, pattern = size, {}
        fit = np.full(m, np.iinfo(np.int64).max)
        for i in np.flatnonzero(left)[::-1]:
            k = min(int(left[i]), room // int(lengths[i]))
            if k:
                pattern[int(lengths[i])] = k
                fit[i] = left[i] // k
                room -= k * int(lengths[i])
        t = int(fit.min())
        for length, k in pattern.items():
            left[np.searchsorted(lengths, length)] -= t * k
        out.append((t, pattern))
    return out


def slots(patterns: list[tuple[int, dict[int, int]]]) -> dict[str, np.ndarray]:
    """For each (pattern, class): first rank it takes, copies a sequence, first sequence, first slot; by (class, rank)."""
    rows, taken, base = [], {}, 0
    for times, pattern in patterns:
        slot = 0
        for length, k in sorted(pattern.items(), reverse=True):
            rows.append((length, taken.get(length, 0), k, base, slot))
            taken[length] = taken.get(length, 0) + times * k
            slot += k
        base += times
    t = np.array(sorted(rows), dtype=np.int64).reshape(-1, 5)
    return dict(zip(("length", "rank", "copies", "sequence", "slot"), t.T, strict=True))


def assign(cut_pieces: DataFrame, size: int = SIZE, grain: int = GRAIN, cell_rows: int = 50_000) -> DataFrame:
    """``cut_pieces`` (a written table of pieces) with sequence_id and offset. ``grain`` divides ``size``."""
    spark, columns = cut_pieces.sparkSession, cut_pieces.columns
    classed = cut_pieces.withColumn("_class", F.ceil(F.col("length") / grain).cast("long"))
    hist = classed.groupBy("_class").count().toPandas()
    plan = slots(solve(hist["_class"].to_numpy(), hist["count"].to_numpy(), size // grain))
    cells = max(64, math.ceil(int(hist["count"].sum()) / cell_rows)) if len(hist) else 1
    ranked = classed.withColumn("_cell", F.pmod(F.xxhash64("doc_id", "start"), F.lit(cells)))
    before = W.partitionBy("_class").orderBy("_cell").rowsBetween(W.unboundedPreceding, -1)
    offsets = (
        ranked.groupBy("_class", "_cell").count()
        .select("_class", "_cell", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("_before"))
    )
    within = F.row_number().over(W.partitionBy("_class", "_cell").orderBy("doc_id", "start"))
    ranked = (
        ranked.withColumn("_r", within).join(offsets, ["_class", "_cell"])
        .withColumn("_rank", (F.col("_r") - 1 + F.col("_before")).cast("long"))
        .select(*columns, "_class", "_rank")
    )
    shared = spark.sparkContext.broadcast(plan)

    def place(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = shared.value
        key = p["length"] * (1 << 44) + p["rank"]
        for batch in stream:
            kind, rank = batch.column("_class").to_numpy(), batch.column("_rank").to_numpy()
            at = np.searchsorted(key, kind * (1 << 44) + rank, "right") - 1
            nth, slot = np.divmod(rank - p["rank"][at], p["copies"][at])
            out = [batch.column(c) for c in columns]
            out += [pa.array(p["sequence"][at] + nth), pa.array(p["slot"][at] + slot)]
            yield pa.RecordBatch.from_arrays(out, names=[*columns, "sequence_id", "_slot"])

    ddl = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in cut_pieces.schema) + ", sequence_id long, _slot long"
    ahead = W.partitionBy("sequence_id").orderBy("_slot").rowsBetween(W.unboundedPreceding, -1)
    return ranked.mapInArrow(place, ddl).select(*columns, "sequence_id", F.coalesce(F.sum("length").over(ahead), F.lit(0)).cast("long").alias("offset"))


def pack(docs: DataFrame, path: str | None = None, size: int = SIZE, with_ids: bool = False) -> DataFrame:
    """Every piece of every row of ``docs`` (doc_id, text) with its sequence and offset."""
    return assign(cut(pieces(docs, path, size, with_ids), "pack-pieces"), size)


def sequences(packed: DataFrame, size: int = SIZE, pad_id: int = END_ID) -> DataFrame:
    """(sequence_id, n_tokens, ids padded to ``size``) from pieces packed ``with_ids``; a group is one sequence."""
    held = F.array_sort(F.collect_list(F.struct("offset", "doc_id", "start", "ids")))
    ids = F.flatten(F.transform("held", lambda x: x["ids"]))
    return (
        packed.groupBy("sequence_id").agg(held.alias("held"))
        .select("sequence_id", ids.alias("ids"))
        .select(
            "sequence_id", F.size("ids").cast("long").alias("n_tokens"),
            F.concat("ids", F.array_repeat(F.lit(pad_id), F.lit(size) - F.size("ids"))).alias("ids"),
        )
    )


def op3_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(read(spark, sf_dir, "documents").select("doc_id", "text"))
