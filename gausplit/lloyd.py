"""Nearest-center engines, Lloyd passes and the fused refine-and-propose pass."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gausplit import kernels as kn
from gausplit.cost import Ledger

OFFSET = 1 << 62


def encode_key(cid: int) -> int:
    """A center's key in the offset form; ids run from 1 to 2^62 - 1."""
    if not 1 <= cid < OFFSET:
        raise ValueError("center ids must lie between 1 and 2^62 - 1")
    return cid + OFFSET


def decode_key(key: int) -> tuple[int, bool]:
    """(center id, whether the key proposes)."""
    return (key - OFFSET, True) if key >= OFFSET else (key, False)


@dataclass
class Centers:
    """Center ids (ascending) and positions: driver-resident, O(k x dims)."""

    cids: np.ndarray
    pos: np.ndarray
    n: np.ndarray | None = None
    picks: list = field(default_factory=list)
    moved: int = 0  # partial rows that were shuffled to make these
    rest: int = 0  # points of centers that were not wanted

    @staticmethod
    def of(rows: dict[int, np.ndarray]) -> Centers:
        ids = sorted(rows)
        return Centers(np.array(ids, np.int64), np.array([rows[i] for i in ids], float).reshape(len(ids), -1))


def dims_of(points: DataFrame) -> int:
    row = points.where("features IS NOT NULL").select(F.size("features").alias("d")).first()
    return row["d"] if row else 0


# ------------------------------------------------------------------ engines


def _native(points: DataFrame, c: Centers) -> DataFrame:
    one = points.sparkSession.createDataFrame([([(int(i), p.tolist()) for i, p in zip(c.cids, c.pos, strict=True)],)], "cs array<struct<cid:long,pos:array<double>>>")
    d2 = lambda s: F.aggregate(F.zip_with("features", s["pos"], lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda x, y: x + y)
    best = F.when(finite(c.pos.shape[1]), F.array_min(F.transform("cs", lambda s: F.struct(d2(s).alias("d2"), s["cid"].alias("cid")))))
    return points.crossJoin(F.broadcast(one)).withColumn("_b", best).select(*points.columns, F.col("_b.cid").alias("cid"), F.col("_b.d2").alias("d2"))


def _codegen(points: DataFrame, c: Centers) -> DataFrame:
    """Generated code over scalar columns; meant for k x dims up to a few hundred."""
    terms = []
    for i, p in zip(c.cids, c.pos, strict=True):
        d2 = sum((F.col("features")[j] - float(v)) * (F.col("features")[j] - float(v)) for j, v in enumerate(p))
        terms.append(F.struct(d2.alias("d2"), F.lit(int(i)).cast("long").alias("cid")))
    best = F.when(finite(c.pos.shape[1]), F.least(*terms) if len(terms) > 1 else terms[0])
    return points.withColumn("_b", best).select(*points.columns, F.col("_b.cid").alias("cid"), F.col("_b.d2").alias("d2"))


def _join(points: DataFrame, c: Centers) -> DataFrame:
    """The slow reference: every pair, smallest distance."""
    spark = points.sparkSession
    cs = spark.createDataFrame([(int(i), p.tolist()) for i, p in zip(c.cids, c.pos, strict=True)], "cid long, pos array<double>")
    d2 = F.aggregate(F.zip_with("features", "pos", lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda x, y: x + y)
    best = points.where(finite(c.pos.shape[1])).select("id", "features").crossJoin(F.broadcast(cs)).groupBy("id").agg(F.min(F.struct(d2.alias("d2"), F.col("cid"))).alias("_b"))
    return points.join(best, "id", "left").select(*points.columns, F.col("_b.cid").alias("cid"), F.col("_b.d2").alias("d2"))


class KdTree:
    """Exact nearest center by a tree over centers; good for few dimensions."""

    def __init__(self, pos: np.ndarray, leaf: int = 8):
        self.pos, self.leaf = pos, leaf
        self.root = self._make(np.arange(len(pos)))

    def _make(self, idx: np.ndarray):
        box = self.pos[idx].min(axis=0), self.pos[idx].max(axis=0)
        if len(idx) <= self.leaf:
            return box, np.sort(idx), None
        axis = int((box[1] - box[0]).argmax())
        idx = idx[np.argsort(self.pos[idx, axis], kind="stable")]
        m = len(idx) // 2
        return box, None, (self._make(idx[:m]), self._make(idx[m:]))

    def query(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        best, at = np.full(len(x), np.inf), np.full(len(x), -1)
        stack = [(self.root, np.arange(len(x)))]
        while stack:
            (box, idx, kids), rows = stack.pop()
            gap = np.maximum(0, np.maximum(box[0] - x[rows], x[rows] - box[1]))
            rows = rows[(gap * gap).sum(axis=1) <= best[rows]]
            if not len(rows):
                continue
            if kids is None:
                for k in idx:
                    d = ((x[rows] - self.pos[k]) ** 2).sum(axis=1)
                    better = (d < best[rows]) | ((d == best[rows]) & (k < at[rows]))
                    best[rows[better]], at[rows[better]] = d[better], k
            else:
                stack += [(kids[0], rows), (kids[1], rows)]
        return at, best


def window_query(pos: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Exact nearest center by widening a window on the axis of largest spread."""
    axis = int(np.ptp(pos, axis=0).argmax())
    order = np.argsort(pos[:, axis], kind="stable")
    key = pos[order, axis]
    mid = np.searchsorted(key, x[:, axis])
    best, at = np.full(len(x), np.inf), np.full(len(x), -1)
    for step in range(len(key)):
        live = False
        for k, inside in ((mid + step, mid + step < len(key)), (mid - 1 - step, mid - 1 - step >= 0)):
            rows = np.flatnonzero(inside)
            rows = rows[(key[k[rows]] - x[rows, axis]) ** 2 <= best[rows]]
            if len(rows):
                live = True
                c = order[k[rows]]
                d = ((x[rows] - pos[c]) ** 2).sum(axis=1)
                better = (d < best[rows]) | ((d == best[rows]) & (c < at[rows]))
                best[rows[better]], at[rows[better]] = d[better], c[better]
        if not live:
            break
    return at, best


def pruned_query(pos: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Exact; a center is skipped where the triangle inequality rules it out."""
    gaps = ((pos[:, None] - pos[None]) ** 2).sum(axis=2)
    at, best = np.zeros(len(x), np.int64), ((x - pos[0]) ** 2).sum(axis=1)
    for k in range(1, len(pos)):
        rows = np.flatnonzero(gaps[at, k] <= 4 * best * (1 + 1e-12))
        d = ((x[rows] - pos[k]) ** 2).sum(axis=1)
        better = d < best[rows]
        best[rows[better]], at[rows[better]] = d[better], k
    return at, best


def lsh_query(pos: np.ndarray, x: np.ndarray, tables: int = 12, width: float = 20.0, seed: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Approximate: centers that share a random-projection cell; all centers where none does."""
    rng = np.random.default_rng(seed)
    at, best = np.full(len(x), -1), np.full(len(x), np.inf)
    for _ in range(tables):
        a, b = rng.normal(size=pos.shape[1]), rng.uniform(0, width)
        pc, xc = np.floor((pos @ a + b) / width), np.floor((x @ a + b) / width)
        for cell in np.unique(pc):
            rows, ks = np.flatnonzero(xc == cell), np.flatnonzero(pc == cell)
            if len(rows):
                i, d = kn.nearest(x[rows], pos[ks])
                better = d < best[rows]
                best[rows[better]], at[rows[better]] = d[better], ks[i[better]]
    rows = np.flatnonzero(at < 0)
    if len(rows):
        at[rows], best[rows] = kn.nearest(x[rows], pos)
    return at, best


_QUERIES = {
    "arrow": lambda pos: lambda x: kn.nearest_of_many(x, pos),
    "kdtree": lambda pos: KdTree(pos).query,
    "window": lambda pos: lambda x: window_query(pos, x),
    "pruned": lambda pos: lambda x: pruned_query(pos, x),
    "lsh": lambda pos: lambda x: lsh_query(pos, x),
}


def assign(points: DataFrame, c: Centers, engine: str = "arrow") -> DataFrame:
    """``points`` with cid and d2. Ties go to the smallest cid in every exact engine; lsh is approximate.

    Columns of ``points`` that are called cid or d2 give way. Rows without a finite array of the centers' length get null.
    """
    points = points.drop("cid", "d2")
    if engine in ("native", "codegen", "join"):
        return {"native": _native, "codegen": _codegen, "join": _join}[engine](points, c)
    shared = points.sparkSession.sparkContext.broadcast((c.cids, c.pos))
    make = _QUERIES[engine]
    names = points.columns

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cids, pos = shared.value
        query = make(pos)
        for batch in stream:
            x, rows = kn.matrix(batch.drop_columns([n for n in batch.schema.names if n == "id"]), pos.shape[1])
            i, d2 = query(x) if len(x) else (np.zeros(0, np.int64), np.zeros(0))
            cid, d2 = pa.array(cids[i]), pa.array(d2)
            if rows is not None:
                back = np.full(len(batch), -1)
                back[rows] = np.arange(len(rows))
                at = pa.array(back, mask=back < 0)
                cid, d2 = cid.take(at), d2.take(at)
            yield pa.RecordBatch.from_arrays([*batch.columns, cid, d2], names=[*names, "cid", "d2"])

    ddl = T.StructType([*points.schema.fields, T.StructField("cid", T.LongType()), T.StructField("d2", T.DoubleType())])
    return points.mapInArrow(run, ddl)


def finite(dims: int) -> Column:
    """Whether a row holds ``dims`` finite values."""
    bad = F.exists("features", lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == float("inf")))
    return F.coalesce((F.size("features") == dims) & ~bad, F.lit(False))


# ------------------------------------------------------------------ passes


def pack(points: DataFrame, boxes: bool = True) -> DataFrame:
    """Points as rows of many, for :func:`lloyd_pass`, :func:`refine_and_propose` and the tests: their partitions stay, a read costs a copy of bytes."""
    return points.select("id", "features").mapInArrow(lambda stream: kn.pack_kernel(stream, boxes), kn.PACKED)


def packed(points: DataFrame) -> bool:
    return "xs" in points.columns


def _totals(points: DataFrame, c: Centers, picks: bool, seed: int, fan: int = 0, wanted: np.ndarray | None = None) -> DataFrame:
    """Per center: sums over all tasks, from one row per task and center. ``fan`` > 0 merges in two levels."""
    dims = c.pos.shape[1]
    cols = [n for n in points.columns if picks or n != "ids"] if packed(points) else ["id", "features", *(["weight"] if "weight" in points.columns else [])]
    shared = points.sparkSession.sparkContext.broadcast((c.cids, c.pos, wanted))
    part = points.select(*cols).mapInArrow(kn.sum_kernel(shared, picks, seed), kn.sums_schema(dims, picks))
    if fan:
        part = part.groupBy("cid", (F.spark_partition_id() % fan).alias("_f")).agg(*merged(dims, picks)).drop("_f", "parts")
    return part.groupBy("cid").agg(*merged(dims, picks))


def mean_distance(points: DataFrame, c: Centers) -> float | None:
    """Mean distance of packed points to their nearest centers, from the sums of a pass."""
    return _totals(points, c, False, 0).agg(F.sum("d") / F.nullif(F.sum("n"), F.lit(0))).first()[0]


def merged(dims: int, picks: bool) -> list[Column]:
    """Aggregates that join the partial sums (and picks) of tasks; parts: how many there were."""
    sums = [F.sum(x).alias(x) for x in ("n", "d2", "d", *[f"s{j}" for j in range(dims)])]
    best = [g for h in (0, 1) for g in (F.min(f"h{h}").alias(f"h{h}"), F.min_by(f"p{h}", f"h{h}").alias(f"p{h}"))] if picks else []
    return [*sums, *best, F.count(F.lit(1)).alias("parts")]


def _collect(rows: list, c: Centers, picks: bool) -> Centers:
    dims = c.pos.shape[1]
    pos, n, got = c.pos.copy(), np.zeros(len(c.cids), np.int64), [(None, None)] * len(c.cids) if picks else []
    moved = rest = 0
    if rows:
        col = dict(zip(rows[0].__fields__, zip(*rows, strict=True), strict=True))
        moved = sum(col["parts"]) if "parts" in col else 0
        rest = next((m for i, m in zip(col["cid"], col["n"], strict=True) if i is None), 0)
        live = np.array([i is not None for i in col["cid"]])
        cid = np.array([i for i in col["cid"] if i is not None], np.int64)
        at = np.minimum(np.searchsorted(c.cids, cid), len(c.cids) - 1)
        known = c.cids[at] == cid
        live, at = np.flatnonzero(live)[known], at[known]
        size = np.array([m or 0 for m in col["n"]], np.int64)[live]
        some = size > 0
        n[at[some]] = size[some]
        for j in range(dims):
            pos[at[some], j] = np.array(col[f"s{j}"], float)[live[some]] / size[some]
        if picks:
            for k, i in zip(at.tolist(), live.tolist(), strict=True):
                got[k] = tuple(None if p[i] is None else np.array(p[i]) for p in (col["p0"], col["p1"]))
    return Centers(c.cids, pos, n, got, moved, rest)


def lloyd_pass(points: DataFrame, c: Centers, ledger: Ledger | None = None, combiner: bool = True, wanted: np.ndarray | None = None) -> Centers:
    """One pass: nearest center, then means; an empty center keeps its position.

    ``wanted``: only these centers get sums; the others compete for points and keep their positions.
    ``combiner=False`` shuffles every point by its center before the mean, to measure what partial sums save.
    """
    if combiner:
        rows = _totals(points, c, False, 0, wanted=wanted).collect()
    else:
        dims = c.pos.shape[1]
        each = assign(points.select("id", "features"), c).repartition("cid")
        rows = each.groupBy("cid").agg(F.count(F.lit(1)).alias("n"), *[F.sum(F.col("features")[j]).alias(f"s{j}") for j in range(dims)]).collect()
    out = _collect(rows, c, False)
    if ledger:
        ledger.scan("lloyd", int(out.n.sum()) + out.rest, len(c.cids), shuffled=out.moved if combiner else int(out.n.sum()))
    return out


def refine_and_propose(points: DataFrame, c: Centers, seed: int = 0, encoding: str = "fused", ledger: Ledger | None = None, wanted: np.ndarray | None = None) -> Centers:
    """A Lloyd pass that also picks two members of each cluster as its next pair; all encodings give the same result.

    fused: one aggregate holds sums and picks. offset: every point is emitted twice, the second key shifted by
    2^62. text: the same with a prefix. separate: a second job for the picks. The last three exist to be costed.
    """
    if encoding == "fused":
        out = _collect(_totals(points, c, True, seed, wanted=wanted).collect(), c, True)
        if ledger:
            ledger.scan("refine_propose", int(out.n.sum()) + out.rest, len(c.cids), shuffled=out.moved)
        return out
    if encoding == "separate":
        out = lloyd_pass(points, c, ledger)
        again = _collect(_totals(points, c, True, seed).select("cid", "n", *[f"s{j}" for j in range(c.pos.shape[1])], "p0", "p1", "parts").collect(), c, True)
        if ledger:
            ledger.scan("propose", int(out.n.sum()), len(c.cids), shuffled=again.moved)
        return Centers(c.cids, out.pos, out.n, again.picks)
    dims = c.pos.shape[1]
    base = Centers(c.cids + 1, c.pos)  # ids from 1, so that no proposing key equals the offset
    each = with_hash(assign(points.select("id", "features"), base), seed)
    if encoding == "offset":
        keys, is_new, plain = F.array(F.col("cid"), F.col("cid") + F.lit(OFFSET)), F.col("key") >= F.lit(OFFSET), F.col("key")
        cid = F.when(is_new, F.col("key") - F.lit(OFFSET)).otherwise(plain)
    else:
        keys = F.array(F.concat_ws("_", F.lit("c"), F.col("cid").cast("string")), F.concat_ws("_", F.lit("p"), F.col("cid").cast("string")))
        is_new, cid = F.col("key").startswith("p_"), F.split("key", "_")[1].cast("long")
    two = each.select("features", "h", F.explode(keys).alias("key")).withColumn("new", is_new)
    agg = two.groupBy("key", "new").agg(
        F.count(F.lit(1)).alias("n"),
        *[F.sum(F.when(~F.col("new"), F.col("features")[j])).alias(f"s{j}") for j in range(dims)],
        *[F.min_by(F.when(F.col("new"), F.col("features")), F.when(F.col("new") & (F.col("h") % 2 == h), F.col("h"))).alias(f"p{h}") for h in (0, 1)],
    )
    rows = agg.select((cid - 1).alias("cid"), "new", "n", *[f"s{j}" for j in range(dims)], "p0", "p1").collect()
    means = _collect([r for r in rows if not r["new"]], c, False)
    proposed = {r["cid"]: r for r in rows if r["new"]}
    picks = []
    for i in c.cids.tolist():
        r = proposed.get(i)
        picks.append(tuple(None if r is None or r[f"p{h}"] is None else np.array(r[f"p{h}"]) for h in (0, 1)))
    if ledger:
        ledger.scan("refine_propose", int(means.n.sum()), len(c.cids), shuffled=2 * int(means.n.sum()))
    return Centers(c.cids, means.pos, means.n, picks)


def with_hash(points: DataFrame, seed: int) -> DataFrame:
    """Adds h, the kernels' hash of id."""
    names = points.columns

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in stream:
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(kn.hash_ids(b.column("id").to_numpy(), seed))], names=[*names, "h"])

    ddl = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in points.schema)
    return points.mapInArrow(run, f"{ddl}, h long")
