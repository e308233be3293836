"""Streaming forms: score against a fitted model, windows of drift, late rows, repeats, mini-batch centers."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gausplit import kernels as kn
from gausplit.lloyd import Centers, assign

POINT_SCHEMA = "id long, ts timestamp, features array<double>"


def read_points(spark: SparkSession, path: str, schema: str = POINT_SCHEMA, files_per_trigger: int = 1) -> DataFrame:
    """Parquet files as they arrive."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def score(stream: DataFrame, centers: Centers) -> DataFrame:
    """Each point with its cluster and squared distance; stateless, any output mode that appends."""
    return assign(stream, centers)


def drift(scored: DataFrame, window: str = "1 day", slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """Points and mean distance per window of event time; rows later than ``delay`` are dropped by the watermark."""
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    agg = scored.withWatermark("ts", delay).groupBy(w.alias("w")).agg(F.count(F.lit(1)).alias("n"), F.avg(F.sqrt("d2")).alias("avg_distance"))
    return agg.select(F.col("w.start").alias("start"), "n", "avg_distance")


def sessions(scored: DataFrame, key: str, gap: str = "30 minutes", delay: str = "1 hour") -> DataFrame:
    agg = scored.withWatermark("ts", delay).groupBy(key, F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return agg.select(key, F.col("w.start").alias("start"), "n")


def distinct_points(stream: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Repeats of an id within the watermark are dropped; state is bounded by it."""
    return stream.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["id"])


def minibatch_centers(scored: DataFrame) -> DataFrame:
    """Running mean and count of each cluster's points, kept as state by cluster: (cid, n, pos) after each batch."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n, pos = state.get if state.exists else (0, None)
        pos = None if pos is None else np.array(pos)
        for f in frames:
            x = np.array(f["features"].tolist(), float)
            if len(x):
                total = x.sum(axis=0) + (0 if pos is None else n * pos)
                n += len(x)
                pos = total / n
        state.update((n, pos.tolist()))
        yield pd.DataFrame({"cid": [key[0]], "n": [n], "pos": [pos.tolist()]})

    out = "cid long, n long, pos array<double>"
    return scored.select("cid", "features").groupBy("cid").applyInPandasWithState(update, out, "n long, pos array<double>", "update", "NoTimeout")


class Refresher:
    """foreachBatch sink: moves centers by each micro-batch's means, weighted by counts so far. A batch id is applied once."""

    def __init__(self, centers: Centers):
        self.centers = Centers(centers.cids, centers.pos.copy(), np.zeros(len(centers.cids), np.int64))
        self.seen = -1

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        if batch_id <= self.seen:
            return
        dims = self.centers.pos.shape[1]
        rows = assign(batch.select("id", "features"), self.centers).groupBy("cid").agg(F.count(F.lit(1)).alias("n"), *[F.sum(F.col("features")[j]).alias(f"s{j}") for j in range(dims)]).collect()
        for r in rows:
            k = int(np.searchsorted(self.centers.cids, r["cid"]))
            n = self.centers.n[k]
            s = np.array([r[f"s{j}"] for j in range(dims)])
            self.centers.pos[k] = (s + n * self.centers.pos[k]) / (n + r["n"])
            self.centers.n[k] = n + r["n"]
        self.seen = batch_id


def nearest_of(centers: Centers, x: np.ndarray) -> np.ndarray:
    return centers.cids[kn.nearest(x, centers.pos)[0]]
