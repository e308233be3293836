"""Operator 9: quality rules with an n-gram perplexity band per language.

An interpolated modified Kneser-Ney model over byte grams (five bytes by default) is counted by
Spark over all texts: raw counts at the highest order, numbers of distinct left extensions below it,
three discounts per order from counts of counts. It is kept in arrays sorted by key and used through
exact hash lookup. A text's cross-entropy (nats per byte, its end included) is compared with its
language's band around the median of the texts that pass the base rules, in robust deviations
(1.4826 times the median absolute deviation, at least ``floor``). Texts outside are rejected.

The limits of a band are learned from labels (doc_id, quality) where there are any: on each side they
lie where the share ``tail`` of the language's texts of quality 1 is beyond, provided that more of
those of quality 0 are; else the side stays at ``below`` or ``above``. Languages with
fewer than ``least`` texts of quality 1 take the limits of all languages together.

Defined results: null text has no words (so the base rules fail); null language is a class of its
own; repeated rows get the same verdict; an empty table gives no rows; other columns pass through
``keep_good`` untouched.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gausplit.llm import bytegram as bg
from gausplit.llm import bytekit as bk
from gausplit.llm.common import cut, read, same

U = np.uint64
DEPTH = 4
BUDGET = 4_000_000
BELOW, ABOVE, FLOOR = 12.0, 8.0, 0.02
TAIL, LEAST = 0.005, 100

_symbol = np.zeros(256, bool)
_symbol[[ord(c) for c in "#*$%&|<>"]] = True


def orders(keys: np.ndarray, n: np.ndarray, depth: int) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Orders depth+1 .. 3 of whole units: keys, counts (continuation counts below the top), index of each key's suffix below;
    and last the keys of order 2 with the number of their extensions here."""
    out, k, c = [], keys, n
    for _ in range(depth - 1):
        low, up = np.unique(((k >> U(16)) << U(8)) | (k & U(0xFF)), return_inverse=True)
        out.append((k, c, up))
        k, c = low, np.bincount(up, minlength=len(low))
    return [*out, (k, c, None)]


def stats(depth: int):
    def run(keys: np.ndarray, n: np.ndarray) -> pd.DataFrame:
        *levels, (k, c, _) = orders(keys, n, depth)
        out = [pd.DataFrame({"kind": 2, "key": k.view(np.int64), "value": c.astype(float)})]
        rows = [(10 + order, j, float(np.count_nonzero(c == j))) for order, (_, c, _) in zip(range(depth + 1, 2, -1), levels, strict=True) for j in (1, 2, 3, 4)]
        out.append(pd.DataFrame(rows, columns=["kind", "key", "value"]))
        return pd.concat(out).astype({"kind": "int32", "key": "int64"})

    return run


def discounts(by_count) -> np.ndarray:
    """D1, D2, D3+ of an order (index by min(count, 3)) from its counts of counts; safe where one is zero."""
    n1, n2, n3, n4 = (float(by_count.get(j, 0.0)) for j in (1, 2, 3, 4))
    y = n1 / (n1 + 2 * n2) if n1 else 0.5
    raw = [0.0] + [j - (j + 1) * y * (b / a if a else 1.0) for j, a, b in ((1, n1, n2), (2, n2, n3), (3, n3, n4))]
    return np.clip(raw, [0, 0.05, 0.05, 0.05], [0, 0.95, 1.9, 2.85])


def shallow(shared: pd.DataFrame) -> dict[str, np.ndarray]:
    """Orders 1 and 2: probability of each byte, of each (last byte << 8 | byte) where seen, weight left after each last byte."""
    c = np.zeros(1 << 16)
    rows = shared[shared["kind"] == 2]
    c[rows["key"].to_numpy()] = rows["value"].to_numpy()
    before = np.count_nonzero(c.reshape(256, 256), axis=0).astype(float)  # distinct left neighbours, with a share for bytes never seen
    p1 = (np.maximum(before - 0.75, 0) + 0.75 * np.count_nonzero(before) / 256) / before.sum() if before.sum() else np.full(256, 1 / 256)
    d = discounts({j: np.count_nonzero(c == j) for j in (1, 2, 3, 4)})
    less = d[np.minimum(c, 3).astype(np.int64)].reshape(256, 256)
    total = c.reshape(256, 256).sum(axis=1)
    gamma = np.where(total > 0, less.sum(axis=1) / np.maximum(total, 1), 1.0)
    p2 = (c.reshape(256, 256) - less) / np.maximum(total, 1)[:, None] + gamma[:, None] * p1
    return {"p1": p1, "p2": p2.ravel(), "seen": c > 0, "gamma": gamma}


def model(depth: int):
    def run(shared: pd.DataFrame, keys: np.ndarray, n: np.ndarray):
        levels, given = orders(keys, n, depth)[:-1], shallow(shared)
        p = None
        for order, (k, c, _) in zip(range(3, depth + 2), levels[::-1], strict=True):
            d = discounts(shared[shared["kind"] == 10 + order].set_index("key")["value"])
            ctx, at = np.unique(k >> U(8), return_inverse=True)
            less = d[np.minimum(c, 3).astype(np.int64)]
            total = np.bincount(at, c, len(ctx))
            gamma = np.bincount(at, less, len(ctx)) / total
            lower = given["p2"][(((k >> U(16)) << U(8)) | (k & U(0xFF))).astype(np.int64)] if p is None else p[levels[depth + 1 - order][2]]
            p = (c - less) / total[at] + gamma[at] * lower
            yield order - 1, order, k, np.log(p), k >> U(8)
            yield order - 1, 20 + order, ctx, np.log(gamma), ctx

    return run


class Scorer:
    """Log probability of grams from one shard: sorted arrays behind exact hash lookup."""

    def __init__(self, depth: int, arrays: dict, given: dict[str, np.ndarray]):
        self.depth = depth
        # Order 2, and what is left below it: one array by (last byte << 8 | byte).
        left = np.log(given["gamma"])[:, None] + np.log(given["p1"])
        self.two = np.where(given["seen"], np.log(np.maximum(given["p2"], 1e-300)), left.ravel())
        self.at = {k: (bk.Table(keys), values) for k, (keys, values) in arrays.items()}

    def _get(self, kind: int, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if kind not in self.at:
            return np.zeros(len(keys), bool), np.zeros(len(keys))
        table, values = self.at[kind]
        row = table.find(keys)
        return row >= 0, values[row]

    def __call__(self, keys: np.ndarray) -> np.ndarray:
        hit, out = self._get(self.depth + 1, keys)
        new = np.flatnonzero(~hit)
        if len(new):
            u, inv = np.unique(keys[new], return_inverse=True)
            out[new] = self.back_off(u)[inv]
        return out

    def back_off(self, keys: np.ndarray) -> np.ndarray:
        out, todo = np.zeros(len(keys)), np.arange(len(keys))
        for order in range(self.depth + 1, 2, -1):
            k = keys[todo]
            low = ((k >> U(8 * (self.depth - order + 1) + 8)) << U(8)) | (k & U(0xFF))
            hit, logp = self._get(order, low)
            out[todo[hit]] += logp[hit]
            todo, low = todo[~hit], low[~hit]
            seen, gamma = self._get(20 + order, low >> U(8))
            out[todo] += np.where(seen, gamma, 0)
        k = keys[todo]
        out[todo] += self.two[(((k >> U(8 * self.depth)) << U(8)) | (k & U(0xFF))).astype(np.int64)]
        return out


def base_counts(b: np.ndarray, o: np.ndarray, window: int = 8) -> dict[str, np.ndarray]:
    """Per text: n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words."""
    n = len(o) - 1
    s, e, first = bk.word_spans(b, o)
    whole = np.concatenate([[0], np.cumsum((b & 0xC0) != 0x80)])
    in_words = np.concatenate([[0], np.cumsum(whole[e] - whole[s])])
    symbols = np.concatenate([[0], np.cumsum(_symbol[b])])
    salt = bk.mix(np.arange(1, n + 1, dtype=U))
    # Lines that hold a word; the same key twice in a text is a repeat.
    inner = np.flatnonzero(b == 10)
    starts = np.unique(np.concatenate([o[:-1], inner + 1]))
    starts = starts[starts < len(b)]
    ends = np.append(starts[1:], len(b))[: len(starts)]
    of = np.searchsorted(o, starts, "right") - 1
    ends = np.where(b[ends - 1] == 10, ends - 1, ends) if len(ends) else ends
    held = np.searchsorted(s, ends) > np.searchsorted(s, starts)
    starts, ends, of = starts[held], ends[held], of[held]
    _, one = np.unique(bk.span_hash(b, starts, ends) ^ salt[of], return_index=True)
    dup = np.bincount(of, minlength=n) - np.bincount(of[one], minlength=n)
    # Windows of words.
    own = bk.owner(first)
    repeat = np.zeros(n, np.int64)
    if len(s) >= window:
        h = bk.gram_hash(bk.span_hash(b, s, e), window)
        at = np.flatnonzero(own[: len(h)] == own[window - 1 :])
        _, inv, times = np.unique(h[at] ^ salt[own[at]], return_inverse=True, return_counts=True)
        twice = at[times[inv] > 1]
        edge = np.zeros(len(s) + 1, np.int64)
        np.add.at(edge, twice, 1)
        np.add.at(edge, twice + window, -1)
        repeat = np.bincount(own[np.cumsum(edge[:-1]) > 0], minlength=n)
    return {
        "n_words": np.diff(first), "word_chars": np.diff(in_words[first]), "n_symbols": np.diff(symbols[o]),
        "n_dup_lines": dup, "n_repeat_words": repeat,
    }


COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def measure(docs: DataFrame, rows: DataFrame, shared: pd.DataFrame, depth: int = DEPTH, budget: int = BUDGET) -> DataFrame:
    """(doc_id, th, lang, counts of the base rules, entropy) for every row of ``docs`` (doc_id, th, lang, text)."""
    spark = docs.sparkSession
    groups = bg.shards(rows, budget) or [{}]
    owner, given = bg.owners(groups), shallow(shared)
    kept = ["doc_id", "th", "lang"]
    ddl = ", ".join(f"{c} {docs.schema[c].dataType.simpleString()}" for c in kept)
    parts = []
    for i, group in enumerate(groups):
        arrays = spark.sparkContext.broadcast(bg.collect(rows, group, [*range(3, depth + 2), *range(23, depth + 22)]))
        token = uuid.uuid4().hex

        def run(stream: Iterator[pa.RecordBatch], i=i, arrays=arrays, token=token):
            scorer = bg.loaded(token, lambda: Scorer(depth, arrays.value, given))
            for batch in stream:
                if not len(batch):
                    continue
                buf, off = bk.texts(batch.column("text"))
                col: dict[str, list] = {c: [] for c in ("logp", *COUNTS)}
                for _, _, b, o in bk.chunks(buf, off):
                    keys, first = bg.grams(b, o, depth)
                    logp = np.zeros(len(keys))
                    sel = owner(keys, depth) == i if len(groups) > 1 else slice(None)
                    logp[sel] = scorer(keys[sel])
                    col["logp"].append(np.add.reduceat(logp, first[:-1]))
                    if i == 0:
                        for c, x in base_counts(b, o).items():
                            col[c].append(x)
                names = ["n_bytes", "logp", *(COUNTS if i == 0 else ())]
                out = [batch.column(c) for c in kept] + [pa.array(np.diff(off))] + [pa.array(np.concatenate(col[c])) for c in names[1:]]
                yield pa.RecordBatch.from_arrays(out, names=[*kept, *names])

        more = "".join(f", {c} long" for c in COUNTS) if i == 0 else ""
        parts.append(cut(docs.select(*kept, "text").mapInArrow(run, f"{ddl}, n_bytes long, logp double{more}"), f"rules-shard{i}"))
        arrays.destroy()  # its scores are written
    out = parts[0]
    for p in parts[1:]:
        add = p.groupBy("doc_id", "th").agg(F.max("logp").alias("more"))
        out = out.alias("o").join(add.alias("m"), same("o", "m", "doc_id", "th")).select(
            *[(F.col("o.logp") + F.col("m.more")).alias("logp") if c == "logp" else F.col(f"o.{c}") for c in out.columns]
        )
    return out.withColumn("entropy", -F.col("logp") / (F.col("n_bytes") + 1)).drop("logp", "n_bytes")


def limits(labelled: DataFrame, below: float, above: float, tail: float, least: int) -> DataFrame:
    """(lg, low, high) of every group of ``labelled`` (lg, z, quality) with enough texts of quality 1."""
    good = F.when(F.col("quality") == 1, F.col("z"))
    at = labelled.groupBy("lg").agg(F.count(good).alias("n"), F.percentile(good, F.lit(tail)).alias("lo"), F.percentile(good, F.lit(1 - tail)).alias("hi"))
    at = cut(at.where(F.col("n") >= least), "rules-tails")
    share = lambda side, q: F.coalesce(F.avg(F.when(F.col("quality") == q, side.cast("double"))), F.lit(0.0))
    low, high = F.col("z") < F.col("lo"), F.col("z") > F.col("hi")
    apart = labelled.join(F.broadcast(at), "lg").groupBy("lg", "lo", "hi").agg(
        (share(low, 0) > share(low, 1)).alias("l"), (share(high, 0) > share(high, 1)).alias("h")
    )
    return apart.select("lg", F.when(F.col("l"), F.col("lo")).otherwise(-below).alias("low"), F.when(F.col("h"), F.col("hi")).otherwise(above).alias("high"))


def judge(
    measured: DataFrame, labels: DataFrame | None = None, below: float = BELOW, above: float = ABOVE, floor: float = FLOOR,
    tail: float = TAIL, least: int = LEAST,
) -> DataFrame:
    """``measured`` with base_failed and kept."""
    failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    rows = measured.withColumn("base_failed", failed)
    fine = rows.where("NOT base_failed").select(F.coalesce("lang", F.lit("")).alias("lg"), F.round("entropy", 3).alias("v"))
    middle = cut(fine.groupBy("lg").agg(F.expr("percentile(v, 0.5)").alias("mid")), "rules-middle")
    spread = fine.join(middle, "lg").groupBy("lg", "mid").agg(F.expr("percentile(abs(v - mid), 0.5)").alias("mad"))
    band = cut(spread.select("lg", "mid", F.greatest(F.lit(floor), 1.4826 * F.col("mad")).alias("dev")), "rules-bands")
    few = band.count() <= 10_000  # a few numbers a language
    rows = rows.withColumn("lg", F.coalesce("lang", F.lit("")))
    z = (F.col("entropy") - F.col("mid")) / F.col("dev")
    low, high = F.lit(-below), F.lit(above)
    if labels is not None:
        told = labels.where("quality IN (0, 1)").select("doc_id", F.col("quality").cast("int").alias("quality"))
        known = rows.where("NOT base_failed").select("doc_id", "lg", "entropy").join(told, "doc_id")
        known = cut(known.join(F.broadcast(band) if few else band, "lg").select("lg", F.round(z, 2).alias("z"), "quality"), "rules-labelled")
        every = limits(known.withColumn("lg", F.lit("")), below, above, tail, least).first()
        band = cut(band.join(limits(known, below, above, tail, least), "lg", "left"), "rules-limits")
        low, high = (F.coalesce(F.col(c), F.lit(every[c]) if every else d) for c, d in (("low", low), ("high", high)))
    rows = rows.join(F.broadcast(band) if few else band, "lg", "left")
    return rows.withColumn("kept", F.coalesce(~F.col("base_failed") & z.between(low, high), F.lit(False))).select(*measured.columns, "base_failed", "kept")


def rules(docs: DataFrame, labels: DataFrame | None = None, depth: int = DEPTH, budget: int = BUDGET, **band) -> DataFrame:
    """Verdicts for every row of ``docs`` (doc_id, lang, text): doc_id, th, lang, counts, entropy, base_failed, kept.

    ``labels`` (doc_id, quality 0/1, of some documents) set the limits of the bands.
    """
    key = docs.select("doc_id", "lang", F.coalesce("text", F.lit("")).alias("text")).withColumn("th", F.xxhash64("text"))
    counts = bg.count(key, depth)
    rows, shared = bg.build(counts, depth, stats(depth), model(depth))
    return judge(measure(key, rows, shared, depth, budget), labels, **band)


def keep_good(docs: DataFrame, labels: DataFrame | None = None, **options) -> DataFrame:
    """The rows of ``docs`` that the rules keep, all columns as they were."""
    good = rules(docs.select("doc_id", "lang", "text"), labels, **options).where("kept").select(F.col("doc_id").alias("i"), "th", F.coalesce("lang", F.lit("")).alias("lg")).distinct()
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns])
    t = docs.select(row.alias("row"), F.col("doc_id").alias("i"), F.xxhash64(F.coalesce("text", F.lit(""))).alias("th"), F.coalesce("lang", F.lit("")).alias("lg"))
    return t.alias("t").join(good.alias("g"), same("t", "g", "i", "th", "lg"), "left_semi").select("row.*")


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rules(read(spark, sf_dir, "documents").select("doc_id", "lang", "text"), read(spark, sf_dir, "labels")).select(
        "doc_id", *[F.col(c).cast("long") for c in COUNTS], "base_failed", "kept", F.round("entropy", 9).alias("entropy")
    )
