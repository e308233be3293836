"""Seeders. Every random choice is a hash of the id, so partitioning never changes it."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gausplit import kernels as kn
from gausplit.lloyd import Centers, assign, dims_of


def _u(seed: int, step: int, kind: str = "xx"):
    """Uniform in (0, 1) from the id."""
    if kind == "md5":
        h = F.conv(F.substring(F.md5(F.concat_ws("|", F.col("id").cast("string"), F.lit(str(step)), F.lit(f"seed{seed}"))), 1, 12), 16, 10).cast("double")
        return (h + 1) / (2.0**48 + 2)
    return (F.shiftrightunsigned(F.xxhash64("id", F.lit(seed), F.lit(step)), 12).cast("double") + 1) / (2.0**52 + 2)


def pick(points: DataFrame, m: int, seed: int = 0, rank_hash: str = "xx") -> np.ndarray:
    """m points with the smallest hashes: a top-m, not a sort."""
    rows = points.orderBy(_u(seed, 0, rank_hash), "id").limit(m).select("features").collect()
    return np.array([r["features"] for r in rows])


def dsq(points: DataFrame, m: int, seed: int = 0, power: float = 2.0) -> np.ndarray:
    """Centers drawn with probability proportional to distance^power to those drawn before: a race of weighted clocks, one read a center."""
    out = pick(points, 1, seed)
    for step in range(1, m):
        near = assign(points.select("id", "features"), Centers(np.arange(len(out)), out))
        clock = F.when(F.col("d2") > 0, -F.log(_u(seed, step)) / F.pow("d2", F.lit(power / 2)))
        row = near.where("d2 > 0").agg(F.min_by("features", clock).alias("f")).first()
        if row is None or row["f"] is None:
            break
        out = np.vstack([out, row["f"]])
    return out


def weighted_kmeans(x: np.ndarray, w: np.ndarray, k: int, passes: int = 20) -> np.ndarray:
    """Small k-means on the driver: greedy far points, then weighted means."""
    c = [x[int(w.argmax())]]
    for _ in range(1, min(k, len(x))):
        _, d = kn.nearest(x, np.array(c))
        if not (d * w).max() > 0:
            break
        c.append(x[int((d * w).argmax())])
    c = np.array(c)
    for _ in range(passes):
        i, _ = kn.nearest(x, c)
        for k_ in range(len(c)):
            if (i == k_).any():
                c[k_] = np.average(x[i == k_], axis=0, weights=w[i == k_])
    return c


def parallel_dsq(points: DataFrame, m: int, seed: int = 0, oversample: float | None = None, steps: int = 5) -> np.ndarray:
    """Oversampled draw: each step keeps a point with probability l d^2 / sum of d^2, then the candidates are clustered with their weights."""
    ell = oversample or 2.0 * m
    c = pick(points, 1, seed)
    for step in range(1, steps + 1):
        near = assign(points.select("id", "features"), Centers(np.arange(len(c)), c))
        total = near.agg(F.sum("d2")).first()[0]
        if not total:
            break
        rows = near.where(_u(seed, step) < ell * F.col("d2") / F.lit(total)).select("features").collect()
        if rows:
            c = np.unique(np.vstack([c, [r["features"] for r in rows]]), axis=0)
    near = assign(points.select("id", "features"), Centers(np.arange(len(c)), c))
    w = np.ones(len(c))
    for r in near.groupBy("cid").count().collect():
        w[r["cid"]] = r["count"]
    return weighted_kmeans(c, w, m)


def canopies(points: DataFrame, t1: float, t2: float, fan: int = 16, max_centers: int = 100_000) -> np.ndarray:
    """Canopy centers no two of which are closer than t2 (tight); covers of tasks are merged ``fan`` at a time.

    More than ``max_centers`` of them raise an error: the tight radius is too small to seed from.
    """
    if not t2 <= t1:
        raise ValueError("the loose radius t1 must not be smaller than the tight radius t2")

    def cover(x: np.ndarray, held: list) -> list:
        """``held`` with the first point of ``x`` that is far from all, again and again."""
        if held and len(x):
            x = x[kn.nearest(x, np.array(held))[1] > t2 * t2]
        while len(x):
            held.append(x[0])
            x = x[((x - x[0]) ** 2).sum(axis=1) > t2 * t2]
        return held

    def run(stream):
        import pyarrow as pa

        held: list = []
        for b in stream:
            held = cover(kn.matrix(b, len(held[0]) if held else None)[0], held)
        for a in range(0, len(held), 10_000):
            yield pa.RecordBatch.from_arrays([pa.array([h.tolist() for h in held[a : a + 10_000]], pa.list_(pa.float64()))], names=["features"])

    rows = points.select("features").mapInArrow(run, "features array<double>")
    parts = points.rdd.getNumPartitions() if points.isStreaming is False else 1
    while parts > fan:
        parts = -(-parts // fan)
        rows = rows.coalesce(parts).mapInArrow(run, "features array<double>")
    got = rows.limit(max_centers * fan + 1).collect()
    x = np.array([r["features"] for r in got])
    held = cover(x[np.lexsort(x.T[::-1])], []) if len(x) else []
    if len(got) > max_centers * fan or len(held) > max_centers:
        raise ValueError(f"more than {max_centers} canopies: the tight radius {t2} is too small")
    return np.array(held)


def canopy_members(points: DataFrame, centers: np.ndarray, t1: float) -> DataFrame:
    """(id, canopy): every canopy within the loose radius; subsets overlap."""
    one = points.sparkSession.createDataFrame([([(i, c.tolist()) for i, c in enumerate(centers)],)], "cs array<struct<canopy:int,pos:array<double>>>")
    d2 = lambda s: F.aggregate(F.zip_with("features", s["pos"], lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda x, y: x + y)
    inside = F.filter("cs", lambda s: d2(s) <= t1 * t1)
    return points.crossJoin(F.broadcast(one)).select("id", F.explode(F.transform(inside, lambda s: s["canopy"])).alias("canopy"))


def moments(points: DataFrame, dims: int) -> tuple[int, np.ndarray, np.ndarray]:
    """Count, mean and covariance in one read."""
    f = [F.col("features")[j] for j in range(dims)]
    row = points.agg(F.count(F.lit(1)).alias("n"), *[F.avg(x).alias(f"m{j}") for j, x in enumerate(f)], *[F.covar_samp(f[i], f[j]).alias(f"c{i}_{j}") for i in range(dims) for j in range(i, dims)]).first()
    cov = np.zeros((dims, dims))
    for i in range(dims):
        for j in range(i, dims):
            cov[i, j] = cov[j, i] = row[f"c{i}_{j}"] or 0.0
    return row["n"], np.array([row[f"m{j}"] for j in range(dims)], float), cov


def principal_pair(points: DataFrame, dims: int) -> np.ndarray:
    """Mean plus and minus sqrt(2 lambda / pi) along the first principal axis."""
    _, mean, cov = moments(points, dims)
    lam, vec = np.linalg.eigh(cov)
    v = vec[:, -1] * np.sign(vec[np.abs(vec[:, -1]).argmax(), -1] or 1.0)
    step = v * np.sqrt(2 * max(lam[-1], 0) / np.pi)
    return np.vstack([mean + step, mean - step])


def seed_centers(points: DataFrame, m: int, method: str = "random", seed: int = 0, **o) -> np.ndarray:
    """m starting centers (fewer if the points do not allow for as many)."""
    if method in ("random", "md5"):  # md5: the same order in other engines
        return pick(points, m, seed, "md5" if method == "md5" else "xx")
    if method in ("dsq", "dist"):
        return dsq(points, m, seed, 2.0 if method == "dsq" else 1.0)
    if method == "parallel_dsq":
        return parallel_dsq(points, m, seed, **o)
    if method == "canopy":
        return canopies(points, **o)[:m]
    if method == "pca":
        return principal_pair(points, dims_of(points))
    raise ValueError(method)


def reduce_dims(points: DataFrame, d: int, method: str = "random", seed: int = 0) -> DataFrame:
    """Points in fewer dimensions: random projection, principal axes, or the axes of largest variance."""
    dims = dims_of(points)
    if method == "random":
        a = np.random.default_rng(seed).normal(size=(dims, d)) / np.sqrt(d)
        mean = np.zeros(dims)
    else:
        _, mean, cov = moments(points, dims)
        a = np.linalg.eigh(cov)[1][:, ::-1][:, :d] if method == "pca" else np.eye(dims)[:, np.sort(np.argsort(-np.diag(cov), kind="stable")[:d])]
    rows = [sum((F.col("features")[i] - float(mean[i])) * float(a[i, j]) for i in range(dims) if a[i, j]) for j in range(d)]
    return points.select(*[c for c in points.columns if c != "features"], F.array(*rows).alias("features"))


def coreset(points: DataFrame, cell: float) -> DataFrame:
    """One weighted point (the mean) for each grid cell: (id, features, weight)."""
    dims = dims_of(points)
    key = [F.floor(F.col("features")[j] / cell).alias(f"g{j}") for j in range(dims)]
    agg = points.groupBy(*key).agg(F.min("id").alias("id"), F.array(*[F.avg(F.col("features")[j]) for j in range(dims)]).alias("features"), F.count(F.lit(1)).cast("double").alias("weight"))
    return agg.select("id", "features", "weight")
