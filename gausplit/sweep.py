"""Baselines: k-means at one k, a search over k one at a time, and the sweep that trains every k in one read a pass."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gausplit import kernels as kn
from gausplit.cost import Ledger
from gausplit.lloyd import Centers, assign, dims_of, lloyd_pass, pack
from gausplit.seeding import seed_centers


def kmeans(points: DataFrame, k: int, passes: int = 10, tol: float = 0.0, init: str | np.ndarray = "random", seed: int = 0, ledger: Ledger | None = None, restarts: int = 1, swaps: int = 0, **o) -> Centers:
    """Fixed passes, or until no center moves by more than ``tol``. Of several restarts the one with the smallest sum of squares.

    ``swaps`` tries that many times to move one center to a far point and keeps what lowers the sum of squares.
    """
    if passes > 2 and "weight" not in points.columns:
        rows = pack(points)
        if rows.rdd.getNumPartitions() < (slots := points.sparkSession.sparkContext.defaultParallelism):
            rows = rows.repartition(slots)
        rows = rows.persist(StorageLevel.MEMORY_AND_DISK)  # every pass reads these
        try:
            return _kmeans(points, rows, k, passes, tol, init, seed, ledger, restarts, swaps, **o)
        finally:
            rows.unpersist()
    return _kmeans(points, points, k, passes, tol, init, seed, ledger, restarts, swaps, **o)


def _kmeans(points: DataFrame, rows: DataFrame, k: int, passes: int, tol: float, init: str | np.ndarray, seed: int, ledger: Ledger | None, restarts: int, swaps: int, **o) -> Centers:
    best, best_w = None, np.inf
    for run in range(max(1, restarts)):
        start = init if isinstance(init, np.ndarray) else seed_centers(points, k, init, seed + run, **o)
        c = Centers(np.arange(1, len(start) + 1), np.array(start, float))
        for _ in range(passes):
            new = lloyd_pass(rows, c, ledger)
            moved = float(np.abs(new.pos - c.pos).max())
            c = new
            if tol and moved <= tol:
                break
        if restarts == 1 and not swaps:
            return c
        w = total_squares(points, c)
        for s in range(swaps):
            far = assign(points.select("id", "features"), c).agg(F.max_by("features", F.col("d2"))).first()[0]
            at = np.argsort(c.n, kind="stable")[s % len(c.cids)]
            trial = Centers(c.cids, c.pos.copy())
            trial.pos[at] = far
            for _ in range(2):
                trial = lloyd_pass(rows, trial, ledger)
            if (t := total_squares(points, trial)) < w:
                c, w = trial, t
        if w < best_w:
            best, best_w = c, w
    return best


def total_squares(points: DataFrame, c: Centers) -> float:
    return assign(points.select("id", "features"), c).agg(F.sum("d2")).first()[0] or 0.0


def k_search(points: DataFrame, ks: list[int], passes: int = 10, **o) -> dict[int, Centers]:
    """The classic way: one k after another."""
    return {k: kmeans(points, k, passes, **o) for k in ks}


def _sweep_kernel(shared):
    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets = shared.value
        dims = next(iter(sets.values())).shape[1]
        totals = {k: kn.Sums(len(c), c.shape[1], False) for k, c in sets.items()}
        for b in stream:
            x, _ = kn.matrix(b, dims)
            if len(x):
                for k, c in sets.items():
                    i, d2 = kn.nearest(x, c)
                    totals[k].add(x, i, d2, None)
        for k, c in sets.items():
            part = totals[k].batch(np.arange(1, len(c) + 1))
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(part), k, np.int32)), *part.columns], names=["k", *part.schema.names])

    return run


def sweep_pass(points: DataFrame, sets: dict[int, np.ndarray], key: str = "struct", state_bytes: int = 64 << 20) -> DataFrame:
    """(k, cid, n, d2, d, s0..) of one pass over all k; ``key="text"`` shuffles by a composite text key.

    Each task holds sums of all k; where those pass ``state_bytes``, the values of k are dealt into several reads.
    """
    dims = next(iter(sets.values())).shape[1]
    groups: list[dict] = [{}]
    size = 0
    for k, c in sorted(sets.items()):
        if groups[-1] and size + c.nbytes * 2 > state_bytes:
            groups.append({})
            size = 0
        groups[-1][k] = c
        size += c.nbytes * 2
    sums = [F.sum(x).alias(x) for x in ("n", "d2", "d", *[f"s{j}" for j in range(dims)])]
    out = None
    for g in groups:
        shared = points.sparkSession.sparkContext.broadcast(g)
        part = points.select("id", "features").mapInArrow(_sweep_kernel(shared), "k int, " + kn.sums_schema(dims, False))
        if key == "text":
            part = part.withColumn("key", F.concat_ws("_", "k", "cid")).groupBy("key").agg(*sums)
            part = part.select(F.split("key", "_")[0].cast("int").alias("k"), F.split("key", "_")[1].cast("long").alias("cid"), "n", "d2", "d", *[f"s{j}" for j in range(dims)])
        else:
            part = part.groupBy("k", "cid").agg(*sums)
        out = part if out is None else out.unionByName(part)
    return out


def k_sweep(points: DataFrame, k_min: int, k_max: int, k_step: int = 1, passes: int = 10, init: str = "random", seed: int = 0, ledger: Ledger | None = None, restarts: int = 1, key: str = "struct", **o) -> dict[int, Centers]:
    """Centers for every k of the range, all trained together."""
    ks = list(range(k_min, k_max + 1, k_step))
    best: dict[int, tuple[float, Centers]] = {}
    for run in range(restarts):
        pool = seed_centers(points, ks[-1], init, seed + run, **o)
        sets = {k: np.array(pool[:k], float) for k in ks if k <= len(pool)}
        last: dict[int, Centers] = {}
        squares = dict.fromkeys(sets, 0.0)
        for _ in range(passes):
            rows = sweep_pass(points, sets, key).collect()
            dims = pool.shape[1]
            squares = dict.fromkeys(sets, 0.0)
            sizes = {k: np.zeros(len(c), np.int64) for k, c in sets.items()}
            new = {k: c.copy() for k, c in sets.items()}
            n = 0
            for r in rows:
                new[r["k"]][r["cid"] - 1] = np.array([r[f"s{j}"] for j in range(dims)]) / r["n"]
                sizes[r["k"]][r["cid"] - 1] = r["n"]
                squares[r["k"]] += r["d2"]
                n = max(n, sum(sizes[r["k"]]))
            sets = new
            last = {k: Centers(np.arange(1, len(c) + 1), c, sizes[k]) for k, c in sets.items()}
            if ledger:
                ledger.scan("sweep", int(n), sum(map(len, sets.values())), shuffled=len(rows))
        for k, c in last.items():
            if k not in best or squares[k] < best[k][0]:
                best[k] = (squares[k], c)
    return {k: c for k, (_, c) in best.items()}


# ------------------------------------------------------------------ criteria


def sweep_statistics(points: DataFrame, sets: dict[int, np.ndarray]) -> DataFrame:
    """(k, cid, n, d, d2, sil): one read; sil sums (second - nearest) / second over a cluster's points."""
    shared = points.sparkSession.sparkContext.broadcast(sets)

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = {k: np.zeros((5, len(c))) for k, c in shared.value.items()}
        for b in stream:
            x, _ = kn.matrix(b, next(iter(shared.value.values())).shape[1])
            for k, c in shared.value.items() if len(x) else ():
                i, d2 = kn.nearest(x, c)
                d = np.sqrt(d2)
                sil = np.zeros(len(x))
                if len(c) > 1:
                    for a in range(0, len(x), kn.BLOCK):
                        p = x[a : a + kn.BLOCK]
                        e = ((c * c).sum(axis=1) - 2 * p @ c.T) + (p * p).sum(axis=1)[:, None]
                        e[np.arange(len(p)), i[a : a + kn.BLOCK]] = np.inf
                        second = np.sqrt(np.maximum(e.min(axis=1), 0))
                        sil[a : a + kn.BLOCK] = np.where(second > 0, (second - d[a : a + kn.BLOCK]) / np.maximum(second, 1e-300), 0)
                for row, w in enumerate((None, d, d2, sil)):
                    held[k][row] += np.bincount(i, w, len(c))
                np.maximum.at(held[k][4], i, d)
        for k, h in held.items():
            yield pa.RecordBatch.from_arrays([pa.array(np.full(h.shape[1], k, np.int32)), pa.array(np.arange(1, h.shape[1] + 1)), pa.array(h[0].astype(np.int64)), *[pa.array(v) for v in h[1:]]], names=["k", "cid", "n", "d", "d2", "sil", "radius"])

    part = points.select("id", "features").mapInArrow(run, "k int, cid long, n long, d double, d2 double, sil double, radius double")
    return part.groupBy("k", "cid").agg(*[F.sum(c).alias(c) for c in ("n", "d", "d2", "sil")], F.max("radius").alias("radius"))


CRITERIA = ("elbow", "drop", "calinski_harabasz", "davies_bouldin", "silhouette", "dunn", "jump", "gap", "bic", "aic")


def select_k(sweep: dict[int, Centers], points: DataFrame, criterion: str = "elbow", drop: float = 0.05, references: int = 10, seed: int = 0, passes: int = 10, init: str = "random") -> tuple[int, dict[int, float]]:
    """(chosen k, score by k). One read for all criteria; ``gap`` reads uniform reference sets, too, trained with ``passes`` and ``init`` as the data were."""
    sets = {k: c.pos for k, c in sweep.items()}
    rows = sweep_statistics(points, sets).collect()
    return choose(sets, rows, criterion, drop, lambda: _reference_logs(sweep, points, references, seed, passes, init))


def choose(sets: dict[int, np.ndarray], rows: list, criterion: str, drop: float = 0.05, reference_logs=None) -> tuple[int, dict[int, float]]:
    ks = sorted(sets)
    stat = {k: {r["cid"]: r for r in rows if r["k"] == k} for k in ks}
    w = {k: sum(r["d2"] for r in stat[k].values()) for k in ks}
    n = sum(r["n"] for r in stat[ks[0]].values())
    dims = sets[ks[0]].shape[1]
    live = {k: [(r["cid"], r) for r in stat[k].values() if r["n"]] for k in ks}
    score: dict[int, float] = {}
    if criterion == "elbow":
        (x0, y0), (x1, y1) = (ks[0], w[ks[0]]), (ks[-1], w[ks[-1]])
        norm = np.hypot(1.0, 1.0)
        for k in ks:
            fx, fy = (k - x0) / max(1, x1 - x0), (w[k] - y1) / max(1e-300, y0 - y1)
            score[k] = (1 - fx - fy) / norm
        return max(ks, key=lambda k: (score[k], -k)), score
    if criterion == "drop":
        score = {b: (w[a] - w[b]) / w[a] if w[a] else 0.0 for a, b in zip(ks, ks[1:], strict=False)}
        return next((a for a, b in zip(ks, ks[1:], strict=False) if score[b] < drop), ks[-1]), score
    if criterion == "calinski_harabasz":
        mean = sum(np.array(sets[ks[-1]][i - 1]) * r["n"] for i, r in live[ks[-1]]) / n
        for k in ks:
            if 1 < k < n and w[k] > 0:
                b = sum(r["n"] * ((sets[k][i - 1] - mean) ** 2).sum() for i, r in live[k])
                score[k] = (b / (k - 1)) / (w[k] / (n - k))
    elif criterion == "davies_bouldin":
        for k in ks:
            if len(live[k]) > 1:
                c, s = np.array([sets[k][i - 1] for i, _ in live[k]]), np.array([r["d"] / r["n"] for _, r in live[k]])
                gap = np.sqrt(((c[:, None] - c[None]) ** 2).sum(axis=2)) + np.diag(np.full(len(c), np.inf))
                score[k] = -float(((s[:, None] + s[None]) / np.maximum(gap, 1e-300)).max(axis=1).mean())
    elif criterion == "silhouette":
        score = {k: sum(r["sil"] for r in stat[k].values()) / n for k in ks if k > 1}
    elif criterion == "dunn":
        for k in ks:
            if len(live[k]) > 1:
                c = np.array([sets[k][i - 1] for i, _ in live[k]])
                gap = np.sqrt(((c[:, None] - c[None]) ** 2).sum(axis=2)) + np.diag(np.full(len(c), np.inf))
                score[k] = float(gap.min() / max(1e-300, max(r["radius"] for _, r in live[k])))
    elif criterion == "jump":
        y = {k: (w[k] / (n * dims)) ** (-dims / 2) if w[k] else 0.0 for k in ks}
        score = {b: y[b] - y[a] for a, b in zip(ks, ks[1:], strict=False)}
    elif criterion in ("bic", "aic"):
        for k in ks:
            if n > k and w[k] > 0:
                var = w[k] / (dims * (n - k))
                ll = sum(r["n"] * np.log(r["n"] / n) for _, r in live[k]) - n * dims / 2 * np.log(2 * np.pi * var) - dims * (n - k) / 2
                p = k * dims + k
                score[k] = float(ll - (p / 2 * np.log(n) if criterion == "bic" else p))
    elif criterion == "gap":
        logs = reference_logs()
        gap = {k: np.mean(logs[k]) - np.log(w[k]) for k in ks}
        dev = {k: np.std(logs[k]) * np.sqrt(1 + 1 / len(logs[k])) for k in ks}
        score = {k: float(g) for k, g in gap.items()}
        return next((a for a, b in zip(ks, ks[1:], strict=False) if gap[a] >= gap[b] - dev[b]), ks[-1]), score
    else:
        raise ValueError(criterion)
    return max(score, key=lambda k: (score[k], -k)), score


def _reference_logs(sweep: dict[int, Centers], points: DataFrame, references: int, seed: int, passes: int, init: str) -> dict[int, list[float]]:
    """ln W of uniform points in the bounding box, one per id, trained like the sweep."""
    if references < 2:
        raise ValueError("the one-deviation rule needs two reference sets at least")
    dims = dims_of(points)
    row = points.agg(*[g(F.col("features")[j]).alias(f"{g.__name__}{j}") for j in range(dims) for g in (F.min, F.max)]).first()
    ks = sorted(sweep)
    out: dict[int, list[float]] = {k: [] for k in ks}
    for b in range(references):
        u = [F.conv(F.substring(F.md5(F.concat_ws("|", F.col("id").cast("string"), F.lit(f"gap{seed}.{b}.{j}"))), 1, 8), 16, 10).cast("double") / 4294967296.0 for j in range(dims)]
        ref = points.select("id", F.array(*[F.lit(row[f"min{j}"]) + u[j] * F.lit(row[f"max{j}"] - row[f"min{j}"]) for j in range(dims)]).alias("features"))
        trained = k_sweep(ref, ks[0], ks[-1], ks[1] - ks[0] if len(ks) > 1 else 1, passes, init, seed + b)
        w = {r["k"]: r["w"] for r in sweep_statistics(ref, {k: trained[k].pos for k in ks}).groupBy("k").agg(F.sum("d2").alias("w")).collect()}
        for k in ks:
            out[k].append(float(np.log(w[k])))
    return out
