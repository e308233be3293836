"""Tests of projected clusters: by cluster, by partition, by distributed rank, by histogram; and the strategy rule."""

from __future__ import annotations

from collections.abc import Iterable

import numpy as np
import pandas as pd
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from gausplit import kernels as kn
from gausplit.functions import normal as nm
from gausplit.lloyd import Centers, packed

MIN_SAMPLES = 20


def directions(parents: Centers, pairs: dict[int, tuple[np.ndarray, np.ndarray]]) -> tuple:
    """Parents, which are open, and each open parent's direction."""
    direction = np.zeros_like(parents.pos)
    is_open = np.zeros(len(parents.cids), bool)
    for i, cid in enumerate(parents.cids.tolist()):
        if cid in pairs:
            direction[i] = pairs[cid][0] - pairs[cid][1]
            is_open[i] = bool(np.any(direction[i] != 0))
    return parents.cids, parents.pos, is_open, direction


def _share(points: DataFrame, parents: Centers, pairs: dict):
    return points.sparkSession.sparkContext.broadcast(directions(parents, pairs))


def _values(points: DataFrame) -> DataFrame:
    return points.drop("ids") if packed(points) else points.select("features")


def project(points: DataFrame, parents: Centers, pairs: dict) -> DataFrame:
    """(parent_cid, t): dot product of each point of an open parent with its pair's difference."""
    return _values(points).mapInArrow(kn.projection_kernel(_share(points, parents, pairs)), "parent_cid long, t double")


def sampled(proj: DataFrame, max_n: int | None) -> DataFrame:
    """At most about ``max_n`` projections a cluster, by hash: keeps the power of the test constant. Off by default."""
    if not max_n:
        return proj
    sizes = proj.groupBy("parent_cid").agg(F.count(F.lit(1)).alias("_n"))
    h = F.pmod(F.xxhash64("t"), F.lit(1 << 20)) / float(1 << 20)
    return proj.join(F.broadcast(sizes), "parent_cid").where(h * F.col("_n") < max_n).drop("_n")


def by_cluster(proj: DataFrame, correction: str = "stephens4_25", form: str = "window") -> DataFrame:
    """(parent_cid, n, a2_star). ``window`` sorts with spill; ``pandas`` holds a cluster in one task, as reducers do."""
    if form == "window":
        return nm.ad_by_group(proj, "parent_cid", "t", correction).select("parent_cid", "n", "a2_star")

    def one(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        a = nm.anderson_darling(pdf["t"].to_numpy(), correction)
        return pd.DataFrame({"parent_cid": [key[0]], "n": [len(pdf)], "a2_star": [None if np.isnan(a) else a]})

    return proj.groupBy("parent_cid").applyInPandas(one, "parent_cid long, n long, a2_star double")


CELL = 250_000  # projections that one task sorts at once


def in_cells(points: DataFrame, parents: Centers, pairs: dict, sizes: dict[int, int], correction: str = "stephens4_25", cell_rows: int | None = None) -> list[tuple]:
    """(parent_cid, n, a2_star, rows shuffled) of each open cluster: the statistic by cluster, with no task that holds a large cluster.

    A task sends its projections on as one row of bytes for each cluster. Clusters of more than ``cell_rows`` points (by ``sizes``,
    which may be estimates) are dealt by ranges of standardised values; a cell's summands are shifted by the counts of those below.
    """
    spark, cell_rows = points.sparkSession, cell_rows or CELL
    shared = directions(parents, pairs)
    cells = np.array([max(1, -(-sizes.get(c, 0) // cell_rows)) for c in parents.cids.tolist()])
    share = spark.sparkContext.broadcast
    grid = whole = None
    flat: dict[int, int] = {}
    if cells.max(initial=1) > 1:
        sums = _values(points).mapInArrow(kn.moments_kernel(share(shared)), "parent_cid long, n long, s double, ss double, low double, high double")
        rows = sums.groupBy("parent_cid").agg(*[F.sum(c).alias(c) for c in ("n", "s", "ss")], F.min("low").alias("low"), F.max("high").alias("high")).collect()
        flat = {r["parent_cid"]: r["n"] for r in rows if r["low"] == r["high"]}
        at = {c: i for i, c in enumerate(shared[0].tolist())}
        mean, dev, n = np.zeros(len(at)), np.ones(len(at)), np.zeros(len(at), np.int64)
        for r in rows:
            i = at[r["parent_cid"]]
            n[i], mean[i] = r["n"], r["s"] / r["n"]
            if r["parent_cid"] not in flat:
                dev[i] = np.sqrt(max(r["ss"] - r["s"] * mean[i], np.finfo(float).tiny) / (r["n"] - 1))
        grid, whole = (mean, dev, cells), share((shared[0], n))
    pieces = _values(points).mapInArrow(kn.pieces_kernel(share((shared, grid))), "parent_cid long, cell long, ts binary")
    kind = "parent_cid long, cell long, n long, s double, gap double, parts long"
    rows = pieces.groupBy("parent_cid", "cell").agg(F.collect_list("ts").alias("pieces")).mapInArrow(kn.cell_sums_kernel(whole), kind).collect()
    out: dict[int, list] = {}
    for r in sorted(rows, key=lambda r: (r["parent_cid"], r["cell"])):
        o = out.setdefault(r["parent_cid"], [0, 0.0, 0])
        o[1] = None if r["s"] is None or o[1] is None else o[1] + r["s"] + 2 * o[0] * r["gap"]
        o[0] += r["n"]
        o[2] += r["parts"]
    return [(c, n, None if s is None or c in flat or n < 2 else float(nm.corrected(-n - s / n, n, correction)), m) for c, (n, s, m) in out.items()]


def by_partition(points: DataFrame, parents: Centers, pairs: dict, min_samples: int = MIN_SAMPLES, correction: str = "stephens4_25") -> DataFrame:
    """(parent_cid, n, a2_star) of every task's slice of every open cluster; null: too few to decide. No point is shuffled."""
    return _values(points).mapInArrow(
        kn.slice_test_kernel(_share(points, parents, pairs), min_samples, correction), "parent_cid long, n long, a2_star double"
    )


COMBINE = ("majority", "any", "all", "max_stat", "mean_stat")


def slice_sums(critical: float) -> list:
    """Aggregates over the slices of a cluster (columns n and a2_star) that every merge rule can be told from."""
    a, n = F.col("a2_star"), F.col("n")
    return [
        F.coalesce(F.sum(F.when(a.isNotNull(), n)), F.lit(0)).alias("decided"), F.coalesce(F.sum(F.when(a > critical, n)), F.lit(0)).alias("rejects"),
        F.max(a).alias("top"), F.sum(n * a).alias("weighted"),
    ]


def merge_rule(critical: float, how: str = "majority") -> list:
    """n_decided, a2_star and reject from :func:`slice_sums`."""
    decided, rejects, mean = F.col("decided"), F.col("rejects"), F.col("weighted") / F.nullif(F.col("decided"), F.lit(0))
    verdict = {"majority": 2 * rejects > decided, "any": rejects > 0, "all": rejects == decided, "max_stat": F.col("top") > critical, "mean_stat": mean > critical}[how]
    return [decided.alias("n_decided"), (F.col("top") if how == "max_stat" else mean).alias("a2_star"), F.when(decided > 0, verdict).alias("reject")]


def combine(slices: DataFrame, critical: float, how: str = "majority") -> DataFrame:
    """(parent_cid, n, n_decided, a2_star, reject, slices): one verdict of each cluster; null where all abstained."""
    sums = slices.groupBy("parent_cid").agg(F.sum("n").alias("n"), *slice_sums(critical), F.count(F.lit(1)).alias("slices"))
    return sums.select("parent_cid", "n", *merge_rule(critical, how), "slices")


def by_rank(proj: DataFrame, correction: str = "stephens4_25", cells: int | None = None, cell_rows: int = 200_000) -> DataFrame:
    """Exact statistic without a task that holds a cluster. ``proj`` is read three times: persist it.

    Equal values are one row with their number, so a value that a third of the points share is one row. Distinct values are
    dealt to ``cells`` ranges (None: one for every ``cell_rows`` rows, eight at least) that Spark samples from (cluster, value),
    wherever those lie; a range's rows are ranked on their own and shifted by the counts of the ranges below.
    """
    cells = cells or max(8, -(-proj.count() // cell_rows))
    m = proj.groupBy("parent_cid").agg(F.count(F.lit(1)).alias("n"), F.avg("t").alias("mean"), F.stddev_samp("t").alias("sd"))
    ties = proj.groupBy("parent_cid", "t").agg(F.count(F.lit(1)).alias("c"))
    dealt = ties.repartitionByRange(cells, "parent_cid", "t").withColumn("cell", F.spark_partition_id()).persist(StorageLevel.MEMORY_AND_DISK)
    try:
        counts = dealt.groupBy("parent_cid", "cell").agg(F.sum("c").alias("c")).orderBy("parent_cid", "cell").collect()
        total: dict[int, int] = {}
        below = []
        for r in counts:  # at most cells + clusters rows
            below.append((r["parent_cid"], r["cell"], total.get(r["parent_cid"], 0)))
            total[r["parent_cid"]] = below[-1][2] + r["c"]
        spark = proj.sparkSession
        kind = proj.schema["parent_cid"].dataType.simpleString()
        under = F.broadcast(spark.createDataFrame(below, f"parent_cid {kind}, cell int, below long"))
        upto = W.partitionBy("parent_cid", "cell").orderBy("t").rowsBetween(W.unboundedPreceding, W.currentRow)
        z = (F.col("t") - F.col("mean")) / F.nullif(F.col("sd"), F.lit(0.0))
        rows = dealt.join(under, ["parent_cid", "cell"]).join(F.broadcast(m), "parent_cid")
        # Ranks i0+1 .. i0+c of equal values: their weights sum up in closed form.
        rows = rows.withColumn("i0", F.sum("c").over(upto) - F.col("c") + F.col("below")).withColumn("z", z)
        i_sum = F.col("c") * F.col("i0") + F.col("c") * (F.col("c") + 1) / 2
        rows = nm.with_log_tails(rows.withColumn("i_sum", i_sum), "z")
        term = (2 * F.col("i_sum") - F.col("c")) * F.col("ln_lower") + ((2 * F.col("n") + 1) * F.col("c") - 2 * F.col("i_sum")) * F.col("ln_upper")
        out = rows.groupBy("parent_cid").agg(F.first("n").alias("n"), F.sum(term).alias("s")).select("parent_cid", "n", nm.corrected(-F.col("n") - F.col("s") / F.col("n"), F.col("n"), correction).alias("a2_star"))
        return spark.createDataFrame(out.collect(), out.schema)  # a row a cluster
    finally:
        dealt.unpersist()


def by_histogram(proj: DataFrame, bins: int = 4096, correction: str = "stephens4_25") -> DataFrame:
    """Approximate statistic from a fixed grid of standardised values: one small row a bin crosses the network."""
    m = proj.groupBy("parent_cid").agg(F.count(F.lit(1)).alias("n"), F.avg("t").alias("mean"), F.stddev_samp("t").alias("sd"))
    z = (F.col("t") - F.col("mean")) / F.nullif(F.col("sd"), F.lit(0.0))
    cell = F.least(F.greatest(F.floor((z + 8) * (bins / 16)), F.lit(0)), F.lit(bins - 1))
    grid = proj.join(F.broadcast(m), "parent_cid").groupBy("parent_cid", "n", cell.alias("cell")).agg(F.count(F.lit(1)).alias("c"))
    w = W.partitionBy("parent_cid").orderBy("cell").rowsBetween(W.unboundedPreceding, W.currentRow)
    rows = grid.withColumn("z", (F.col("cell") + 0.5) * (16 / bins) - 8).withColumn("top", F.sum("c").over(w))
    rows = nm.with_log_tails(rows.withColumn("mid", F.col("top") - (F.col("c") - 1) / 2.0), "z")
    term = F.col("c") * ((2 * F.col("mid") - 1) * F.col("ln_lower") + (2 * (F.col("n") - F.col("mid")) + 1) * F.col("ln_upper"))
    out = rows.groupBy("parent_cid").agg(F.first("n").alias("n"), F.sum(term).alias("s"))
    return out.select("parent_cid", "n", nm.corrected(-F.col("n") - F.col("s") / F.col("n"), F.col("n"), correction).alias("a2_star"))


# ------------------------------------------------------------------ strategy


def estimate_test_heap(counts: Iterable[int], bytes_per_point: int = 64) -> int:
    return max(counts, default=0) * bytes_per_point


def choose_strategy(clusters_to_test: int, largest_cluster: int, reduce_slots: int, heap_bytes: int, bytes_per_point: int = 64, max_heap_fraction: float = 0.66) -> str:
    """By cluster only if both hold, strictly: more clusters than reduce slots, and the largest one's heap under the limit."""
    fits = estimate_test_heap([largest_cluster], bytes_per_point) < max_heap_fraction * heap_bytes
    return "by_cluster" if clusters_to_test > reduce_slots and fits else "by_partition"


def cluster_limits(spark) -> tuple[int, int]:
    """(reduce slots, bytes of heap one task may use) of the session as given."""
    sc = spark.sparkContext
    slots = min(int(spark.conf.get("spark.sql.shuffle.partitions")), max(1, sc.defaultParallelism))
    cores = int(sc.getConf().get("spark.executor.cores", "0")) or max(1, sc.defaultParallelism)
    heap = sc._jvm.java.lang.Runtime.getRuntime().maxMemory() if sc.master.startswith("local[") else sc._jvm.org.apache.spark.util.Utils.memoryStringToMb(sc.getConf().get("spark.executor.memory", "1g")) << 20
    return slots, int(heap) // cores
