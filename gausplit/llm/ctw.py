"""Operator 2: context-tree weighting over bytes.

Each byte is eight binary decisions, each with its own context tree over the bytes before it. A node
(context, decision) holds counts of zeros and ones; its Krichevsky-Trofimov estimate Pe and the product
of its children's weighted probabilities mix half and half, at every depth, so every context length
takes part with the weight that the training texts give it:

    log Pw = log(1/2 exp(log Pe) + 1/2 exp(sum of children's log Pw)),  at full depth  log Pw = log Pe

Counting is one pass with map-side merges. The trees are made in tasks of whole units (grams with the same two
last bytes), which yields for each node the mixed probability of a one given that the path ends there. A
decision that training never saw at some depth is coded by the deepest node that was seen. A text's
score is the log10 probability of its bytes and of its end, so scores of all texts are one
distribution.

Defined results: null text is empty; null doc_id counts as remainder 0 (training); repeated rows are
scored alike; an empty table gives no rows; other columns are ignored.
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
from gausplit.llm.common import crc_mod, cut, read

U = np.uint64
DEPTH = 5
#: Rows of a model that one pass may broadcast (12 bytes each in a worker, more while it is sent).
BUDGET = 2_000_000
#: Words that make up more than one part in so many of all training tokens are looked up in the
#: scoring pass: at most that many words, by counting. All other words are joined.
HOT_PARTS = 1_000_000


def log_gamma(x: np.ndarray) -> np.ndarray:
    """ln Gamma for x > 0: Stirling's series after shifting x up by 8."""
    shift = np.zeros_like(x)
    for j in range(8):
        shift += np.log(x + j)
    y = x + 8
    r = 1 / (y * y)
    return (y - 0.5) * np.log(y) - y + 0.9189385332046727 + (1 / 12 - r * (1 / 360 - r * (1 / 1260 - r / 1680))) / y - shift


def log_kt(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Log probability of a zeros and b ones under the KT estimator."""
    return log_gamma(a + 0.5) + log_gamma(b + 0.5) - 1.1447298858494002 - log_gamma(a + b + 1.0)


def decisions(x: np.ndarray):
    """(node, bit) of the eight decisions of each byte."""
    for i in range(8):
        yield (U(1) << U(i)) | (x >> U(8 - i)), (x >> U(7 - i)) & U(1)


def weighted(log_pe: np.ndarray, children: np.ndarray) -> np.ndarray:
    return np.logaddexp(log_pe, children) - 0.6931471805599453


def tree(keys: np.ndarray, n: np.ndarray, depth: int) -> list[dict]:
    """Levels depth..2 of whole units: code (context, node), counts, log Pe, log Pw, children sums, parent index."""
    ctx, x = keys >> U(8), keys & U(0xFF)
    code = np.concatenate([(ctx << U(8)) | node for node, _ in decisions(x)])
    ones = np.concatenate([n * bit.astype(np.int64) for _, bit in decisions(x)]).astype(float)
    every = np.tile(n, 8).astype(float)
    codes, up = np.unique(code, return_inverse=True)
    b = np.bincount(up, ones, len(codes))
    a = np.bincount(up, every, len(codes)) - b
    pe = log_kt(a, b)
    levels = [{"code": codes, "a": a, "b": b, "pe": pe, "pw": pe, "kids": None, "leaf": up}]
    for _ in range(depth - 2):
        below = levels[-1]
        codes, up = np.unique(((below["code"] >> U(16)) << U(8)) | (below["code"] & U(0xFF)), return_inverse=True)
        below["up"] = up
        a, b, kids = (np.bincount(up, below[c], len(codes)) for c in ("a", "b", "pw"))
        pe = log_kt(a, b)
        levels.append({"code": codes, "a": a, "b": b, "pe": pe, "pw": weighted(pe, kids), "kids": kids})
    return levels


def _share(pe: np.ndarray, kids: np.ndarray) -> np.ndarray:
    """Weight of a node's own estimate against its children's: beta / (1 + beta)."""
    return 1 / (1 + np.exp(np.clip(kids - pe, -700, 700)))


def _one(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return (b + 0.5) / (a + b + 1.0)


def stats(depth: int):
    def run(keys: np.ndarray, n: np.ndarray) -> pd.DataFrame:
        """Of every (last byte, decision): sums over its two-byte contexts of log Pw, zeros and ones."""
        top = tree(keys, n, depth)[-1]
        code, up = np.unique(((top["code"] >> U(16)) << U(8)) | (top["code"] & U(0xFF)), return_inverse=True)
        parts = [pd.DataFrame({"kind": k, "key": code.view(np.int64), "value": np.bincount(up, top[c], len(code))}) for k, c in ((1, "pw"), (2, "a"), (3, "b"))]
        return pd.concat(parts).astype({"kind": "int32"})

    return run


def shallow(shared: pd.DataFrame) -> dict[str, np.ndarray]:
    """The empty context and those of one byte, by (byte << 8 | decision): what paths carry on (mixed, rest), probability of a one."""
    table = np.zeros((3, 1 << 16))
    for k in (1, 2, 3):
        rows = shared[shared["kind"] == k]
        table[k - 1, rows["key"].to_numpy()] = rows["value"].to_numpy()
    kids, a, b = table
    seen = a + b > 0
    pe = np.where(seen, log_kt(a, b), 0.0)
    pw = np.where(seen, weighted(pe, kids), 0.0)
    by_node = lambda v: v.reshape(256, 256).sum(axis=0)
    a0, b0 = by_node(a), by_node(b)
    share0, one0 = _share(log_kt(a0, b0), by_node(pw)), _one(a0, b0)
    rest, mixed = np.tile(1 - share0, 256), np.tile(share0 * one0, 256)
    own, share = _one(a, b), _share(pe, kids)
    return {"root": one0, "seen": seen, "p": mixed + rest * own, "mixed": mixed + rest * share * own, "rest": rest * (1 - share)}


def model(depth: int):
    def run(shared: pd.DataFrame, keys: np.ndarray, n: np.ndarray):
        levels = tree(keys, n, depth)
        top, given = levels[-1]["code"], shallow(shared)
        one_byte = (((top >> U(16)) << U(8)) | (top & U(0xFF))).astype(np.int64)
        rest, mixed = given["rest"][one_byte], given["mixed"][one_byte]
        for d, level in zip(range(2, depth + 1), levels[::-1], strict=True):
            own = _one(level["a"], level["b"])
            p1 = mixed + rest * own
            yield d, 1, (U(d) << U(8 * depth + 8)) | level["code"], p1, level["code"] >> U(8)
            if d < depth:
                s = _share(level["pe"], level["kids"])
                up = levels[depth - d - 1]["up"]
                mixed, rest = (mixed + rest * s * own)[up], (rest * (1 - s))[up]
        leaf = levels[0]["leaf"].reshape(8, -1)
        logp = np.zeros(len(keys))
        for i, (_, bit) in enumerate(decisions(keys & U(0xFF))):
            q = p1[leaf[i]]
            logp += np.log(np.where(bit == 1, q, 1 - q))
        yield depth, 0, keys, logp, keys >> U(8)

    return run


class Scorer:
    """Log probability of grams from one shard of a model."""

    def __init__(self, depth: int, arrays: dict, given: dict[str, np.ndarray]):
        none = (np.zeros(0, U), np.zeros(0))
        (g, self.logp), (nodes, self.p) = arrays.get(0, none), arrays.get(1, none)
        self.depth, self.grams, self.nodes = depth, bk.Table(g), nodes
        self.first = np.where(given["seen"], given["p"], np.tile(given["root"], 256))

    def __call__(self, keys: np.ndarray) -> np.ndarray:
        row = self.grams.find(keys)
        out = self.logp[row] if len(self.logp) else np.zeros(len(keys))
        new = np.flatnonzero(row < 0)
        if len(new):
            u, inv = np.unique(keys[new], return_inverse=True)
            out[new] = self.by_path(u)[inv]
        return out

    def by_path(self, keys: np.ndarray) -> np.ndarray:
        """Decision by decision, each by its deepest seen node."""
        total = np.zeros(len(keys))
        for node, bit in decisions(keys & U(0xFF)):
            p = self.first[((keys >> U(8 * self.depth)) << U(8) | node).astype(np.int64)]
            todo = np.arange(len(keys))
            for d in range(self.depth, 1, -1):
                code = (U(d) << U(8 * self.depth + 8)) | ((keys[todo] >> U(8 * (self.depth - d) + 8)) << U(8)) | node[todo]
                if not len(self.nodes):
                    continue
                row = np.minimum(np.searchsorted(self.nodes, code), len(self.nodes) - 1)
                hit = self.nodes[row] == code
                p[todo[hit]] = self.p[row[hit]]
                todo = todo[~hit]
            total += np.log(np.where(bit == 1, p, 1 - p))
        return total


def train(docs: DataFrame, depth: int = DEPTH, train_column: str | None = None, word_tokens: bool = False):
    """(counts, model rows, shared numbers) of the texts of ``docs``."""
    counts = bg.count(docs, depth, train_column, word_tokens)
    rows, shared = bg.build(counts, depth, stats(depth), model(depth))
    return counts, rows, shared


def score_texts(
    docs: DataFrame, rows: DataFrame, shared: pd.DataFrame, depth: int = DEPTH, budget: int = BUDGET,
    hot: tuple[np.ndarray, np.ndarray] | None = None,
) -> DataFrame:
    """(uid, doc_id, th, held_out, score, n_bytes[, n_tokens, hot_known, hot_base, rest]) for every row of ``docs``.

    ``docs``: doc_id, th, held_out, text. ``hot`` adds the word columns: sums over the words of ``hot``, the hashes of all others.
    """
    spark = docs.sparkSession
    groups = bg.shards(rows, budget) or [{}]
    owner, given = bg.owners(groups), shallow(shared)
    fields = [("uid", pa.int64()), ("doc_id", None), ("th", pa.int64()), ("held_out", pa.bool_()), ("score", pa.float64()), ("n_bytes", pa.int64())]
    words = [("n_tokens", pa.int64()), ("hot_known", pa.int64()), ("hot_base", pa.float64()), ("rest", pa.list_(pa.int64()))]
    sql = f"uid long, doc_id {docs.schema['doc_id'].dataType.simpleString()}, th long, held_out boolean, score double, n_bytes long"
    parts = []
    for i, group in enumerate(groups):
        shared_arrays = spark.sparkContext.broadcast((bg.collect(rows, group, range(2)), hot if i == 0 else None))
        token = uuid.uuid4().hex
        with_words = hot is not None and i == 0

        def run(stream: Iterator[pa.RecordBatch], i=i, shared_arrays=shared_arrays, token=token, with_words=with_words):
            from pyspark import TaskContext

            def make():
                arrays, words = shared_arrays.value
                return Scorer(depth, arrays, given), words and (bk.Table(words[0]), words[1])

            scorer, hot_words = bg.loaded(token, make)
            uid = TaskContext.get().partitionId() << 40
            for batch in stream:
                n = len(batch)
                buf, off = bk.texts(batch.column("text"))
                col = {c: [] for c in ("score", "n_tokens", "hot_known", "hot_base", "rest_n", "rest")}
                for a, z, b, o in bk.chunks(buf, off):
                    keys, first = bg.grams(b, o, depth)
                    if len(groups) > 1:
                        sel = owner(keys, depth) == i
                        logp = np.zeros(len(keys))
                        logp[sel] = scorer(keys[sel])
                    else:
                        logp = scorer(keys)
                    col["score"].append(np.add.reduceat(logp, first[:-1]) / 2.302585092994046)
                    if with_words:
                        low = bk.lower(b)
                        s, e, w1 = bk.word_spans(low, o)
                        h = bk.span_hash(low, s, e)
                        row, own = hot_words[0].find(h), bk.owner(w1)
                        hit = row >= 0
                        col["n_tokens"].append(np.diff(w1) + 1)
                        col["hot_known"].append(np.bincount(own[hit], minlength=z - a))
                        col["hot_base"].append(np.bincount(own[hit], hot_words[1][row[hit]], z - a))
                        col["rest"].append(h[~hit])
                        col["rest_n"].append(np.bincount(own[~hit], minlength=z - a))
                if not n:
                    continue
                out = [np.arange(uid, uid + n), batch.column("doc_id"), batch.column("th"), batch.column("held_out"), np.concatenate(col["score"]), np.diff(off)]
                if with_words:
                    ends = np.concatenate([[0], np.cumsum(np.concatenate(col["rest_n"]))]).astype(np.int32)
                    rest = pa.ListArray.from_arrays(pa.array(ends), pa.array(bk.signed(np.concatenate(col["rest"]))))
                    out += [np.concatenate(col["n_tokens"]), np.concatenate(col["hot_known"]), np.concatenate(col["hot_base"]), rest]
                uid += n
                names = [c for c, _ in fields + words * with_words]
                yield pa.RecordBatch.from_arrays([x if isinstance(x, pa.Array) else pa.array(x) for x in out], names=names)

        ddl = sql + ", n_tokens long, hot_known long, hot_base double, rest array<long>" * with_words
        parts.append(cut(docs.select("doc_id", "th", "held_out", "text").mapInArrow(run, ddl), f"lm-shard{i}"))
        shared_arrays.destroy()  # its scores are written
    out = parts[0]
    for p in parts[1:]:  # rows equal in id and text have equal scores
        more = p.groupBy("doc_id", "th").agg(F.max("score").alias("more"))
        k = F.col("o.doc_id").eqNullSafe(F.col("m.doc_id")) & F.col("o.th").eqNullSafe(F.col("m.th"))
        out = out.alias("o").join(more.alias("m"), k).select(
            *[(F.col("o.score") + F.col("m.more")).alias("score") if c == "score" else F.col(f"o.{c}") for c in out.columns]
        )
    return out


def op2_ctw(spark: SparkSession, sf_dir: str, depth: int = DEPTH, budget: int = BUDGET, hot_parts: int = HOT_PARTS) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select(
        "doc_id", F.coalesce("text", F.lit("")).alias("text"), (crc_mod(F.col("doc_id"), 7) == 2).alias("held_out")
    )
    docs = docs.withColumn("train", ~F.col("held_out")).withColumn("th", F.xxhash64("text"))
    counts, rows, shared = train(docs, depth, "train", word_tokens=True)
    tokens = counts.where("kind = 1")
    total = tokens.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count(F.lit(1))).first()
    n, v = int(total[0]), int(total[1])
    is_hot = F.col("n") > n // hot_parts
    hot = tokens.where(is_hot).select("key", "n").toArrow()
    known = hot.column("key").to_numpy().view(np.uint64), np.log10(hot.column("n").to_numpy() + 1.0)
    scored = score_texts(docs, rows, shared, depth, budget, known)
    end = tokens.where(F.col("key") == F.lit(int(bg.END_TOKEN.astype(np.int64)))).first()
    end_n = int(end["n"]) if end else 0
    rare = tokens.where(~is_hot).select("key", "n").hint("shuffle_hash")
    rest = (
        scored.select("uid", F.explode("rest").alias("key"))
        .join(rare, "key")
        .groupBy("uid")
        .agg(F.count(F.lit(1)).alias("rest_known"), F.sum(F.log10(F.col("n") + 1.0)).alias("rest_base"))
    )
    return scored.join(rest, "uid", "left").select(
        "doc_id", "held_out", "n_tokens",
        (F.col("hot_known") + F.coalesce("rest_known", F.lit(0)) + F.lit(int(end_n > 0))).cast("long").alias("n_known"),
        F.lit(n).cast("long").alias("train_tokens"),
        (
            F.col("hot_base") + F.coalesce("rest_base", F.lit(0.0)) + F.log10(F.lit(end_n + 1.0))
            - F.col("n_tokens") * F.log10(F.lit(float(n + v + 1)))
        ).alias("base_score"),
        "score",
    )
