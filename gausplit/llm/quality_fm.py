"""Operator 7: quality classifier, a factorisation machine.

Inputs of a text: hashed lower-case words (square-rooted counts, unit length), structure statistics
(shares of upper-case letters, digits, symbols, punctuation, non-ASCII; word and line lengths;
repeated words, lines and windows), each as a value and as one of eight bins, and its length as
metadata. Language, source, id and labels are never inputs. Every pair of inputs interacts through
low-rank factors; the sum over pairs is taken in linear time as half of (square of sums - sum of squares).

The machine is fitted on the driver with AdaGrad on at most ``fit_rows`` labelled rows (documented bound: the
smallest by hash among rows whose remainder is not 2); bins are quantiles of those rows. Scoring is one
map-only pass over whole texts.

Defined results: null text is empty and is scored; rows without labels to fit give score 0.5;
conflicting labels of one id count as their mean, rounded; null ids count as remainder 0.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gausplit.llm import bytekit as bk
from gausplit.llm.common import crc_mod, read
from gausplit.llm.quality_rules import base_counts

U = np.uint64
SLOTS = 1 << 13
BINS = 8
FIT_ROWS = 10_000
RANK = 8

_class = np.zeros((6, 256), bool)
_class[0, 65:91] = True
_class[1, 48:58] = True
_class[2, [ord(c) for c in "#*$%&|<>{}=~^_@\\"]] = True
_class[3, [ord(c) for c in ".,;:!?'\"()-"]] = True
_class[4, 128:] = True
_class[5, [ord(c) for c in "!|"]] = True
STATS = 6 + 9


def statistics(b: np.ndarray, o: np.ndarray) -> tuple[np.ndarray, tuple]:
    """Structure of each text (n x STATS), and its words: hashes and first of each text."""
    n = len(o) - 1
    size = np.maximum(np.diff(o), 1)
    shares = [np.diff(np.concatenate([[0], np.cumsum(c[b])])[o]) / size for c in _class]
    base = base_counts(b, o)
    w = np.maximum(base["n_words"], 1)
    lines = np.diff(np.concatenate([[0], np.cumsum(b == 10)])[o]) + 1
    low = bk.lower(b)
    s, e, first = bk.word_spans(low, o)
    h = bk.span_hash(low, s, e)
    own = bk.owner(first)
    salt = bk.mix(np.arange(1, n + 1, dtype=U))
    _, one = np.unique(h ^ salt[own], return_index=True)
    kinds = np.bincount(own[one], minlength=n)
    again = np.bincount(own[1:][(h[1:] == h[:-1]) & (own[1:] == own[:-1])], minlength=n) if len(h) else np.zeros(n)
    first_up = np.bincount(own[_class[0][b[s]]], minlength=n) if len(s) else np.zeros(n)
    more = [
        np.log1p(base["n_words"]), base["word_chars"] / w, np.log1p(w / lines), base["n_dup_lines"] / lines, base["n_repeat_words"] / w,
        kinds / w, again / w, first_up / w, np.log1p(np.diff(o)),
    ]
    return np.stack([*shares, *more], axis=1), (h, first)


def inputs(b: np.ndarray, o: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Structure, and hashed words as (slot, value, first of each text)."""
    x, (h, first) = statistics(b, o)
    n = len(o) - 1
    slot = (h >> U(64 - 13)).astype(np.int64)
    key, count = np.unique(bk.owner(first) * SLOTS + slot, return_counts=True)
    of, slot = np.divmod(key, SLOTS)
    value = np.sqrt(count)
    norm = np.sqrt(np.bincount(of, value * value, n))
    return x, slot, value / norm[of], np.searchsorted(of, np.arange(n + 1))


class Machine:
    """Factorisation machine over [words | one-hot bins | standardised statistics]."""

    def __init__(self, x: np.ndarray, seed: int = 7):
        rng = np.random.default_rng(seed)
        self.mean, self.dev = (x.mean(axis=0), x.std(axis=0) + 1e-6) if len(x) else (np.zeros(STATS), np.ones(STATS))
        self.edges = np.quantile(x, np.arange(1, BINS) / BINS, axis=0).T if len(x) else np.zeros((STATS, BINS - 1))
        self.size = SLOTS + STATS * BINS + STATS
        self.bias, self.w, self.v = 0.0, np.zeros(self.size), rng.normal(0, 0.02, (self.size, RANK))

    def rows(self, x: np.ndarray, slot: np.ndarray, value: np.ndarray, first: np.ndarray):
        """All inputs as (index, value, first of each row)."""
        n = len(x)
        z = np.clip((x - self.mean) / self.dev, -4, 4) / 4
        bins = np.stack([np.searchsorted(e, x[:, j], "right") for j, e in enumerate(self.edges)], axis=1)
        fixed = np.concatenate([SLOTS + np.arange(STATS) * BINS + bins, np.broadcast_to(SLOTS + STATS * BINS + np.arange(STATS), (n, STATS))], axis=1)
        held = np.concatenate([np.full((n, STATS), 0.5), z], axis=1)
        new = first + np.arange(n + 1) * 2 * STATS
        index, val = np.empty(new[-1], np.int64), np.empty(new[-1])
        at = np.arange(len(slot)) + np.repeat(np.arange(n) * 2 * STATS, np.diff(first))
        tail = (new[1:, None] - 2 * STATS + np.arange(2 * STATS)).ravel()
        index[at], val[at], index[tail], val[tail] = slot, value, fixed.ravel(), held.ravel()
        return index, val, new

    def raw(self, index: np.ndarray, val: np.ndarray, first: np.ndarray):
        vx = self.v[index] * val[:, None]
        s = np.add.reduceat(vx, first[:-1], axis=0)
        q = np.add.reduceat(vx * vx, first[:-1], axis=0)
        return self.bias + np.add.reduceat(self.w[index] * val, first[:-1]) + 0.5 * (s * s - q).sum(axis=1), s

    def score(self, *given) -> np.ndarray:
        if not len(given[0]):
            return np.zeros(0)
        return 1 / (1 + np.exp(-np.clip(self.raw(*self.rows(*given))[0], -30, 30)))

    def fit(self, x, slot, value, first, y, epochs: int = 12, batch: int = 256, rate: float = 0.1, decay: float = 1e-5, seed: int = 11):
        index, val, at = self.rows(x, slot, value, first)
        rng = np.random.default_rng(seed)
        gw, gv, gb = np.full(self.size, 1e-6), np.full((self.size, RANK), 1e-6), 1e-6
        # Both classes weigh the same, then the bias is set back to the given shares.
        share = y.mean()
        weight = np.where(y == 1, 0.5 / max(share, 1e-6), 0.5 / max(1 - share, 1e-6)) if 0 < share < 1 else np.ones(len(y))
        for _ in range(epochs):
            order = rng.permutation(len(y))
            for k in range(0, len(y), batch):
                rows = order[k : k + batch]
                size = at[rows + 1] - at[rows]
                local = np.concatenate([[0], np.cumsum(size)])
                pick = np.repeat(at[rows] - local[:-1], size) + np.arange(local[-1])
                i, v = index[pick], val[pick]
                out, s = self.raw(i, v, local)
                err = (1 / (1 + np.exp(-np.clip(out, -30, 30))) - y[rows]) * weight[rows] / len(rows)
                own = np.repeat(np.arange(len(rows)), size)
                e = err[own] * v
                u, inv = np.unique(i, return_inverse=True)
                dw = np.bincount(inv, e, len(u)) + decay * self.w[u]
                dv = np.zeros((len(u), RANK))
                np.add.at(dv, inv, e[:, None] * (s[own] - self.v[i] * v[:, None]))
                dv += decay * self.v[u]
                gw[u] += dw * dw
                gv[u] += dv * dv
                gb += err.sum() ** 2
                self.w[u] -= rate * dw / np.sqrt(gw[u])
                self.v[u] -= rate * dv / np.sqrt(gv[u])
                self.bias -= rate * err.sum() / np.sqrt(gb)
        return self


def _sample(docs: DataFrame, labels: DataFrame, fit_rows: int):
    """Inputs and labels of at most ``fit_rows`` labelled rows; the ids are few enough to send."""
    chosen = (
        labels.where("quality IS NOT NULL AND doc_id IS NOT NULL").where(crc_mod(F.col("doc_id"), 4) != 2)
        .groupBy("doc_id").agg(F.round(F.avg("quality")).cast("int").alias("y"))
        .orderBy(F.xxhash64("doc_id"), "doc_id").limit(fit_rows)
    )
    picked = docs.join(F.broadcast(chosen), "doc_id").select("text", "y")

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in stream:
            buf, off = bk.texts(batch.column("text"))
            for i, j, b, o in bk.chunks(buf, off):
                x, slot, value, first = inputs(b, o)
                ends = pa.array(first.astype(np.int32))
                out = [pa.FixedSizeListArray.from_arrays(pa.array(x.ravel()), STATS).cast(pa.list_(pa.float64())), pa.ListArray.from_arrays(ends, pa.array(slot.astype(np.int32))), pa.ListArray.from_arrays(ends, pa.array(value.astype(np.float32))), batch.column("y").slice(i, j - i)]
                yield pa.RecordBatch.from_arrays(out, names=["x", "slot", "value", "y"])

    t = picked.mapInArrow(run, "x array<double>, slot array<int>, value array<float>, y int").toArrow().combine_chunks()
    if not len(t):
        return None
    # Partitions may come in any order: sort rows by content so that the fit does not depend on it.
    x = t.column("x").combine_chunks().flatten().to_numpy().reshape(-1, STATS)
    t = t.take(pa.array(np.lexsort(x.T)))
    x = t.column("x").combine_chunks().flatten().to_numpy().reshape(-1, STATS)
    slots = t.column("slot").combine_chunks()
    first = np.concatenate([[0], np.cumsum(slots.value_lengths().to_numpy())])
    return x, slots.flatten().to_numpy().astype(np.int64), t.column("value").combine_chunks().flatten().to_numpy().astype(float), first, t.column("y").to_numpy().astype(float)


def train(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS) -> Machine | None:
    """A machine fitted on labelled rows whose remainder is not 2; None without any."""
    sample = _sample(docs, labels, fit_rows)
    return Machine(sample[0]).fit(*sample) if sample else None


def score(docs: DataFrame, machine: Machine | None, threshold: float = 0.7) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every row of ``docs`` (doc_id, text)."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    shared = docs.sparkSession.sparkContext.broadcast(machine)

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in stream:
            buf, off = bk.texts(batch.column("text"))
            out = [m.score(*inputs(b, o)) if m else np.full(len(o) - 1, 0.5) for _, _, b, o in bk.chunks(buf, off)]
            s = np.concatenate([np.zeros(0), *out])
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("held_out"), pa.array(s), pa.array((s >= threshold).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    rows = docs.select("doc_id", (crc_mod(F.col("doc_id"), 4) == 2).alias("held_out"), "text")
    return rows.mapInArrow(run, f"doc_id {kind}, held_out boolean, score double, predicted int")


def op7_quality_fm(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    return score(docs, train(docs, read(spark, sf_dir, "labels").select("doc_id", "quality")))
