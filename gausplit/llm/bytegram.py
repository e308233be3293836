"""Byte-gram counts over a corpus and models made of them, as operators 2 and 9 need.

A *gram* is a byte with the ``depth`` bytes before it, packed newest first:
``x[t-1] .. x[t-depth] x[t]``. Before a text stand line feeds, after it one end mark (0xFF, no byte of
UTF-8). Every text is counted whole, map-side first.

A model's rows are grouped by the two newest bytes x[t-1], x[t-2] (a *unit*): all contexts of two bytes or more
of a position share them. What contexts of one byte and the empty one need is summed over units: at most 65,536 numbers
a kind. If a model's rows pass ``budget`` it is used in *shards* of whole units (a unit beyond the budget is
parted by its third byte): each pass over the texts broadcasts one shard, whose size has been counted, and scores the
positions that belong to it. The sum over shards is the whole score; one shard is the common case.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gausplit.llm import bytekit as bk
from gausplit.llm.common import cut

END = 0xFF
U = np.uint64
MODEL = "unit int, sub int, kind int, key long, value double"
_MODEL = pa.schema([("unit", pa.int32()), ("sub", pa.int32()), ("kind", pa.int32()), ("key", pa.int64()), ("value", pa.float64())])
#: Rows of one task that makes models (a unit is never parted).
TASK_ROWS = 100_000
_loaded: dict[str, object] = {}


def pad(buf: np.ndarray, off: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Texts with ``depth`` line feeds before and the end mark after each, and the new offsets."""
    n = len(off) - 1
    new = off + np.arange(n + 1) * (depth + 1)
    out = np.full(int(new[-1]), 10, np.uint8)
    out[new[1:] - 1] = END
    out[np.arange(len(buf)) + np.repeat(np.arange(n) * (depth + 1) + depth, np.diff(off))] = buf
    return out, new


def grams(buf: np.ndarray, off: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Grams of all positions (end marks included), and for each text the number of its first (n+1)."""
    x, new = pad(buf, off, depth)
    m = len(x) - depth
    key = np.zeros(max(m, 0), U)
    for j in range(1, depth + 1):
        key = (key << U(8)) | x[depth - j : depth - j + m].astype(U)
    key = (key << U(8)) | x[depth:].astype(U)
    ok = np.ones(m, bool)
    cut_at = (new[1:-1, None] + np.arange(depth) - depth).ravel()  # positions of the padding between texts
    ok[cut_at] = False
    first = off + np.arange(len(off))
    return key[ok], first


def gram_counter(depth: int, train_column: str | None, word_tokens: bool) -> Callable:
    """For mapInArrow over (text, [train flag]): rows kind (0 gram, 1 word), key, n."""
    schema = pa.schema([("kind", pa.int32()), ("key", pa.int64()), ("n", pa.int64())])

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept = [bk.Merger(), bk.Merger()]
        docs = 0
        for batch in stream:
            if train_column:
                batch = batch.filter(batch.column(train_column))
            docs += len(batch)
            buf, off = bk.texts(batch.column("text"))
            for _, _, b, o in bk.chunks(buf, off):
                kept[0].add(grams(b, o, depth)[0])
                if word_tokens:
                    low = bk.lower(b)
                    s, e, _ = bk.word_spans(low, o)
                    kept[1].add(bk.span_hash(low, s, e))
        for kind, m in enumerate(kept[: 1 + word_tokens]):
            keys, n = m.merge()
            if kind == 1 and docs:
                keys, n = np.append(keys, END_TOKEN), np.append(n, docs)
            yield from bk.batches({"kind": np.full(len(keys), kind, np.int32), "key": bk.signed(keys), "n": n}, schema)

    return run


#: Stands for the end of a text among word hashes.
END_TOKEN = U(0x5E0FE0FE0FE0FE0F)


def count(docs: DataFrame, depth: int, train_column: str | None = None, word_tokens: bool = False) -> DataFrame:
    """(kind, key, n) over all texts of ``docs``, written once."""
    keep = ["text", *([train_column] if train_column else [])]
    rows = docs.select(*keep).mapInArrow(gram_counter(depth, train_column, word_tokens), "kind int, key long, n long")
    return cut(rows.groupBy("kind", "key").agg(F.sum("n").alias("n")), "gram-counts")


def _whole(stream: Iterator[pa.RecordBatch]) -> tuple[np.ndarray, np.ndarray]:
    """Keys (ascending) and counts of a task's rows."""
    batches = list(stream)
    if not batches:
        return np.zeros(0, U), np.zeros(0, np.int64)
    t = pa.Table.from_batches(batches)
    key, n = t.column("key").to_numpy().view(U), t.column("n").to_numpy()
    order = np.argsort(key)
    return key[order], n[order]


def build(counts: DataFrame, depth: int, stats: Callable, model: Callable, task_rows: int = TASK_ROWS) -> tuple[DataFrame, pd.DataFrame]:
    """A model's rows (unit, sub, kind, key, value), and the sums that all units share.

    All grams with the same two last bytes (a *unit*) come to one task, some ``task_rows`` rows a task.
    ``stats(keys, n)`` gives rows (kind, key, value) to sum over all tasks: what shorter contexts need, bounded by the alphabet.
    ``model(shared, keys, n)`` gives the rows (length of context, kind, key, value, context) of a task's units.
    """
    if depth < 2:
        raise ValueError("models need contexts of two bytes at least")
    held = counts.where("kind = 0").select(F.shiftrightunsigned("key", 8 * depth - 8).alias("unit"), "key", "n")
    held = held.repartition(max(1, -(-held.count() // task_rows)), "unit").select("key", "n")

    def one(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, n = _whole(stream)
        if len(keys):
            yield pa.RecordBatch.from_pandas(stats(keys, n), preserve_index=False)

    shared = held.mapInArrow(one, "kind int, key long, value double").groupBy("kind", "key").agg(F.sum("value").alias("value")).toPandas()

    def two(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, n = _whole(stream)
        if len(keys):
            for size, kind, key, value, context in model(shared, keys, n):
                unit = context >> U(8 * (size - 2))
                sub = (context >> U(8 * (size - 3))) & U(0xFF) if size > 2 else np.full(len(key), -1)
                cols = {"unit": unit.astype(np.int32), "sub": sub.astype(np.int32), "kind": np.full(len(key), kind, np.int32), "key": bk.signed(key), "value": value}
                yield from bk.batches(cols, _MODEL)

    return cut(held.mapInArrow(two, MODEL), "gram-model"), shared


def shards(model: DataFrame, budget: int) -> list[dict[tuple[int, int], int]]:
    """Shards of at most ``budget`` rows: which (unit, third byte) each holds (-1: every third byte), with its rows.

    A unit beyond the budget is parted by its third byte; its rows of two-byte contexts go to every part.
    """
    items = []
    for r in model.groupBy("unit").count().collect():  # at most 65,536 rows
        if r["count"] <= budget:
            items.append((r["count"], r["unit"], -1))
            continue
        subs = {x["sub"]: x["count"] for x in model.where(F.col("unit") == r["unit"]).groupBy("sub").count().collect()}
        both = subs.pop(-1, 0)
        items += [(n + both, r["unit"], b) for b, n in subs.items()]
        if not subs or max(n + both for n in subs.values()) > budget:
            raise ValueError(f"more than {budget} rows share three last bytes: raise the budget or lower the depth")
    out: list[dict[tuple[int, int], int]] = []
    room: list[int] = []
    for n, unit, b in sorted(items, reverse=True):
        i = next((i for i, left in enumerate(room) if n <= left), len(room))
        if i == len(room):
            out.append({})
            room.append(budget)
        out[i][unit, b] = n
        room[i] -= n
    return out


def owners(groups: list[dict[tuple[int, int], int]]) -> Callable[[np.ndarray, int], np.ndarray]:
    """The shard of each gram; grams of units that were never seen belong to the first."""
    whole, parted = np.zeros(1 << 16, np.int16), {}
    for i, group in enumerate(groups):
        for unit, b in group:
            if b < 0:
                whole[unit] = i
            else:
                parted.setdefault(unit, np.full(256, i, np.int16))[b] = i  # third bytes never seen: any part has the rows above

    def of(keys: np.ndarray, depth: int) -> np.ndarray:
        unit = (keys >> U(8 * depth - 8)).astype(np.int64)
        out = whole[unit]
        for u, by in parted.items():
            rows = np.flatnonzero(unit == u)
            out[rows] = by[((keys[rows] >> U(8 * depth - 16)) & U(0xFF)).astype(np.int64)]
        return out

    return of


def collect(model: DataFrame, group: dict[tuple[int, int], int], kinds: Iterable[int]) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """One shard as sorted arrays by kind: keys and values. Its rows have been counted; they come a kind at a time."""
    spark = model.sparkSession
    mine = F.broadcast(spark.createDataFrame([(u, b) for u, b in group] or [(-1, -1)], "unit int, b int"))
    rows = model.join(mine, "unit").where("b < 0 OR sub < 0 OR sub = b")
    shared = len({u for u, _ in group}) < len(group)  # two parts of a unit share its rows of short contexts
    out = {}
    for k in kinds:
        t = rows.where(F.col("kind") == k).select("key", "value").toArrow()
        if not len(t):
            continue
        keys = t.column("key").to_numpy().view(U)
        order = np.unique(keys, return_index=True)[1] if shared else np.argsort(keys)
        out[k] = keys[order], t.column("value").to_numpy()[order]
    return out


def loaded(token: str, make: Callable):
    """What ``make`` returns, kept in this worker until another token comes."""
    if token not in _loaded:
        _loaded.clear()
        _loaded[token] = make()
    return _loaded[token]
