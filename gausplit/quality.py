"""Measures of a clustering, each one aggregate over assigned points."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gausplit.lloyd import Centers, assign, dims_of, mean_distance, packed


def wcss(points: DataFrame, c: Centers, about: str = "mean") -> float:
    """Within-cluster sum of squares about cluster means, or about the given centers (equal at a fixed point)."""
    each = assign(points.select("id", "features"), c)
    if about == "center":
        return each.agg(F.sum("d2")).first()[0] or 0.0
    dims = dims_of(points)
    per = each.groupBy("cid").agg(*[(F.var_pop(F.col("features")[j]) * F.count(F.lit(1))).alias(f"v{j}") for j in range(dims)])
    return per.agg(F.sum(sum(F.col(f"v{j}") for j in range(dims)))).first()[0] or 0.0


def avg_distance(points: DataFrame, c: Centers) -> float:
    if packed(points):
        return mean_distance(points, c)
    return assign(points.select("id", "features"), c).agg(F.avg(F.sqrt("d2"))).first()[0]


def improvement(baseline: float, method: float) -> float:
    return (baseline - method) / baseline


def center_cover(truth_centers: np.ndarray, found: np.ndarray) -> dict[str, int]:
    """How found centers share the true clusters: missed (no center), doubled (more than one)."""
    near = ((found[:, None] - truth_centers[None]) ** 2).sum(axis=2).argmin(axis=1)
    held = np.bincount(near, minlength=len(truth_centers))
    return {"true": len(truth_centers), "found": len(found), "missed": int((held == 0).sum()), "doubled": int((held > 1).sum())}


def truth_centers(points: DataFrame) -> np.ndarray:
    dims = dims_of(points)
    rows = points.groupBy("truth").agg(*[F.avg(F.col("features")[j]).alias(f"x{j}") for j in range(dims)]).orderBy("truth").collect()
    return np.array([[r[f"x{j}"] for j in range(dims)] for r in rows])


def contingency(assigned: DataFrame, label: str = "truth") -> DataFrame:
    return assigned.groupBy("cid", label).agg(F.count(F.lit(1)).alias("n"))


def agreement(assigned: DataFrame, label: str = "truth") -> DataFrame:
    """One row: purity, adjusted Rand index, normalised mutual information; JVM aggregates of the contingency table."""
    t = contingency(assigned, label)
    a = t.groupBy("cid").agg(F.sum("n").alias("a"), F.max("n").alias("top"))
    b = t.groupBy(label).agg(F.sum("n").alias("b"))
    total = t.agg(F.sum("n").alias("m"))
    pair = lambda x: x * (x - 1) / 2.0
    cells = t.join(a, "cid").join(b, label).crossJoin(F.broadcast(total))
    s = cells.agg(F.sum(pair(F.col("n"))).alias("ij"), F.sum(F.col("n") / F.col("m") * F.log(F.col("n") * F.col("m") / (F.col("a") * F.col("b")))).alias("mi"), F.first("m").alias("m"))
    sa = a.agg(F.sum(pair(F.col("a"))).alias("si"), F.sum("top").alias("top"), F.sum("a").alias("sum_a"), F.collect_list("a").alias("la"))
    sb = b.agg(F.sum(pair(F.col("b"))).alias("sj"), F.collect_list("b").alias("lb"))
    h = lambda c: F.aggregate(c, F.lit(0.0), lambda acc, x: acc - x / F.col("m") * F.log(x / F.col("m")))
    one = s.crossJoin(sa).crossJoin(sb)
    expect = F.coalesce(F.try_divide(F.col("si") * F.col("sj"), pair(F.col("m"))), F.lit(0.0))
    return one.select(
        (F.col("top") / F.col("m")).alias("purity"),
        F.try_divide(F.col("ij") - expect, (F.col("si") + F.col("sj")) / 2 - expect).alias("ari"),  # null: nothing to agree on
        F.try_divide("mi", F.sqrt(h(F.col("la")) * h(F.col("lb")))).alias("nmi"),
    )


def skew(assigned: DataFrame) -> DataFrame:
    """Largest cluster over the mean one: the load of the busiest reducer."""
    sizes = assigned.groupBy("cid").count()
    return sizes.agg(F.count(F.lit(1)).alias("k"), F.max("count").alias("largest"), (F.max("count") / F.avg("count")).alias("skew"))
