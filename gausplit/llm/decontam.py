"""Operator 6: benchmark decontamination by n-gram seeds and Smith-Waterman alignment.

Words are runs of letters, digits and non-ASCII bytes, lower-cased; everything else separates. All
four-word grams of an item are its seeds, however often the corpus has them: a much-copied excerpt is as
frequent as a gluey phrase. Seeds found in a document propose (document, item) on a diagonal. Where a
bound shows that no alignment there can reach the score (each word of the document gains a match
if the item has it and costs a gap if not), the proposal ends; elsewhere local alignment of the item with the
document around it (match 2, other word -1, gap -1) gives a score. A document is contaminated if the
score reaches half of the item's best possible one, or that of 30 words in a row.

One pass over the documents, no shuffle of texts. Items are sent to all tasks after their size has been summed;
beyond ``budget`` bytes they are worked off in blocks, one pass each.

Defined results: null and empty texts are clean; items with fewer than four words or null text take no part;
equal items report each id; repeated documents report each row; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gausplit.llm import bytekit as bk
from gausplit.llm.common import read

U = np.uint64
SEED = 4
RATIO, LONG = 0.5, 30
BUDGET = 32 << 20
ENTRIES = 4_000_000
MATCH, OTHER, GAP = 2, -1, -1

_other = np.ones(256, bool)
_other[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = False


def words(b: np.ndarray, o: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words and for each text the number of its first (n+1)."""
    s, e, first = bk.word_spans(np.where(_other[b], 32, b).astype(np.uint8), o)
    return bk.span_hash(bk.lower(b), s, e), first


class Items:
    """Word hashes of all items and an index of their seeds."""

    def __init__(self, ids: list, texts: list[str]):
        buf, off = bk.texts(pa.array(texts, pa.large_string()))
        self.h, self.first = words(buf, off)
        self.ids = ids
        own = bk.owner(self.first)
        g = bk.gram_hash(self.h, SEED)
        at = np.flatnonzero(own[: len(g)] == own[SEED - 1 :]) if len(g) else np.zeros(0, np.int64)
        order = np.argsort(g[at], kind="stable")
        self.gram, self.item, self.place = g[at][order], own[at][order], (at - self.first[own[at]])[order]
        self.keys, self.start = np.unique(self.gram, return_index=True)
        self.start = np.append(self.start, len(self.gram))


def bound(item: np.ndarray, windows: np.ndarray) -> np.ndarray:
    """At least the score of :func:`align`: the best stretch of each row where words of ``item`` gain and others cost."""
    c = np.cumsum(np.where(np.isin(windows, item), MATCH, max(OTHER, GAP)), axis=1)
    before = np.minimum.accumulate(np.hstack([np.zeros((len(c), 1), c.dtype), c[:, :-1]]), axis=1)
    return np.maximum(0, (c - before).max(axis=1))


def align(item: np.ndarray, windows: np.ndarray) -> np.ndarray:
    """Best local alignment score of ``item`` with each row of ``windows`` (0 pads)."""
    best = np.zeros(len(windows), np.int64)
    shift = np.arange(windows.shape[1]) * -GAP
    h = np.zeros(windows.shape, np.int64)
    for w in item:
        d = np.where(windows == w, MATCH, OTHER)
        d[:, 1:] += h[:, :-1]
        h = np.maximum(np.maximum(d, h + GAP), 0)
        # Gaps along the document: a running maximum stands for the left neighbour.
        h = np.maximum.accumulate(h + shift, axis=1) - shift
        best = np.maximum(best, h.max(axis=1))
    return best


def find(items: Items, table: bk.Table, h: np.ndarray, first: np.ndarray) -> list[tuple[int, int, float]]:
    """(text, item, score / best possible) of all contaminated pairs of a chunk."""
    g = bk.gram_hash(h, SEED)
    row = table.find(g)
    at = np.flatnonzero(row >= 0)
    own = bk.owner(first)
    at = at[own[at] == own[at + SEED - 1]]
    if not len(at):
        return []
    row = row[at]
    # Whole texts at a time, as many as a bounded number of index entries allows.
    upto = np.cumsum(np.diff(items.start)[row])
    edge = np.flatnonzero(np.diff(own[at], prepend=-1))
    part = np.append(0, upto)[edge] // ENTRIES
    cuts = [*edge[np.flatnonzero(np.diff(part, prepend=-1))].tolist(), len(at)]
    return [r for a, z in zip(cuts[:-1], cuts[1:], strict=True) for r in _find(items, h, first, own, at[a:z], row[a:z])]


def _find(items: Items, h: np.ndarray, first: np.ndarray, own: np.ndarray, at: np.ndarray, row: np.ndarray) -> list[tuple[int, int, float]]:
    """:func:`find` for the words ``at`` where the grams ``row`` start."""
    times = np.diff(items.start)[row]
    entry = np.repeat(items.start[row] - (np.cumsum(times) - times), times) + np.arange(times.sum())
    at = np.repeat(at, times)
    text, item, diagonal = own[at], items.item[entry], at - items.place[entry]
    # One window for each stretch of near diagonals of a (text, item).
    size = np.diff(items.first)
    order = np.lexsort((diagonal, item, text))
    text, item, diagonal = text[order], item[order], diagonal[order]
    slack = size[item] // 2 + 4
    new = np.ones(len(text), bool)
    new[1:] = (text[1:] != text[:-1]) | (item[1:] != item[:-1]) | (diagonal[1:] - diagonal[:-1] > slack[1:])
    head = np.flatnonzero(new)
    last = np.append(head[1:], len(text)) - 1
    best: dict[tuple[int, int], int] = {}
    by_item = np.argsort(item[head], kind="stable")
    kinds, begin = np.unique(item[head][by_item], return_index=True)
    for k, these in zip(kinds, np.split(by_item, begin[1:]), strict=True):
        mine = head[these]
        words_of = items.h[items.first[k] : items.first[k + 1]]
        lo = diagonal[mine] - slack[mine]
        hi = diagonal[last[these]] + len(words_of) + slack[mine]
        lo, hi = np.maximum(lo, first[text[mine]]), np.minimum(hi, first[text[mine] + 1])
        step = max(1, 200_000 // max(1, int((hi - lo).max())))
        by = np.argsort(hi - lo)
        for p in range(0, len(by), step):
            q = by[p : p + step]
            width = int((hi - lo)[q].max())
            cell = lo[q, None] + np.arange(width)
            w = np.where(cell < hi[q, None], h[np.minimum(cell, len(h) - 1)], 0)
            able = np.flatnonzero(bound(words_of, w) >= min(RATIO * MATCH * len(words_of), MATCH * LONG))
            if not len(able):
                continue
            for t, score in zip(text[mine[q[able]]].tolist(), align(words_of, w[able]).tolist(), strict=True):
                best[t, int(k)] = max(best.get((t, int(k)), 0), score)
    out = []
    for (t, k), score in sorted(best.items()):
        full = MATCH * int(size[k])
        if score >= RATIO * full or score >= MATCH * LONG:
            out.append((t, k, score / full))
    return out


def _blocks(bench: DataFrame, budget: int) -> list[Items]:
    fine = bench.where("text IS NOT NULL").select("item_id", "text")
    total = fine.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    n = max(1, -(-int(total) // budget))
    out = []
    for k in range(n):
        part = fine if n == 1 else fine.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == k)
        rows = sorted(part.collect(), key=lambda r: (r["item_id"] is None, r["item_id"]))
        out.append(Items([r["item_id"] for r in rows], [r["text"] for r in rows]))
    return [items for items in out if len(items.keys)]


def leaks(docs: DataFrame, bench: DataFrame, budget: int = BUDGET) -> DataFrame:
    """(doc_id, item_id, score) of every contaminated pair; score 1 is a whole exact copy."""
    kind, item_kind = docs.schema["doc_id"].dataType.simpleString(), bench.schema["item_id"].dataType.simpleString()
    ddl = f"doc_id {kind}, item_id {item_kind}, score double"
    out = docs.sparkSession.createDataFrame([], ddl)
    for items in _blocks(bench, budget):
        shared = docs.sparkSession.sparkContext.broadcast(items)

        def run(stream: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            it = shared.value
            table = bk.Table(it.keys)
            for batch in stream:
                buf, off = bk.texts(batch.column("text"))
                for i, _, b, o in bk.chunks(buf, off):
                    rows = find(it, table, *words(b, o))
                    if rows:
                        t, k, s = zip(*rows, strict=True)
                        ids = batch.column("doc_id").take(pa.array(np.array(t) + i))
                        yield pa.RecordBatch.from_arrays([ids, pa.array([it.ids[x] for x in k], pa.int64()), pa.array(s)], names=["doc_id", "item_id", "score"])

        out = out.unionByName(docs.select("doc_id", "text").mapInArrow(run, ddl))
    return out


def clean(docs: DataFrame, bench: DataFrame, budget: int = BUDGET) -> DataFrame:
    """The rows of ``docs`` that no item contaminates, all columns as they were."""
    out = docs
    for items in _blocks(bench, budget):
        shared = docs.sparkSession.sparkContext.broadcast(items)

        def run(stream: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            it = shared.value
            table = bk.Table(it.keys)
            for batch in stream:
                buf, off = bk.texts(batch.column("text"))
                good = np.ones(len(batch), bool)
                for i, _, b, o in bk.chunks(buf, off):
                    good[[t + i for t, _, _ in find(it, table, *words(b, o))]] = False
                yield batch.filter(pa.array(good))

        out = out.mapInArrow(run, docs.schema)
    return out


def op6_decontam(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    bench = read(spark, sf_dir, "benchmark").select(F.col("item_id").cast("long"), "text")
    return leaks(docs, bench)
