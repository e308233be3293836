"""Streams against their batch forms."""

import datetime as dt

import numpy as np
from pyspark.sql import functions as F

from gausplit.lloyd import Centers, assign
from gausplit.ml import GaussianSplit
from gausplit.streaming import scoring as sc

CENTERS = Centers(np.array([1, 2]), np.array([[0.0, 0.0], [10.0, 10.0]]))


def source(spark, tmp_path, late=False):
    t0 = dt.datetime(2024, 1, 1)
    rows = [(i, t0 + dt.timedelta(minutes=37 * i), [float(i % 12), float(i % 7)]) for i in range(120)]
    for k in range(3):
        part = rows[40 * k : 40 * k + 40]
        if late and k == 2:
            part = part + [(999, t0, [0.0, 0.0])]
        spark.createDataFrame(part, sc.POINT_SCHEMA).coalesce(1).write.parquet(f"{tmp_path}/in/{k}")
    return sc.read_points(spark, f"{tmp_path}/in/*"), rows


def run(stream, name, mode="append"):
    q = stream.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True).start()
    q.awaitTermination()
    return q


def test_score_equals_batch(spark, tmp_path):
    stream, rows = source(spark, tmp_path)
    run(sc.score(stream, CENTERS), "scored")
    want = {r["id"]: r["cid"] for r in assign(spark.createDataFrame(rows, sc.POINT_SCHEMA), CENTERS).collect()}
    assert {r["id"]: r["cid"] for r in spark.table("scored").collect()} == want


def test_windows_and_late_rows(spark, tmp_path):
    stream, rows = source(spark, tmp_path, late=True)
    run(sc.drift(sc.score(stream, CENTERS), "6 hours"), "drifted")
    got = {r["start"]: r["n"] for r in spark.table("drifted").collect()}
    batch = spark.createDataFrame(rows, sc.POINT_SCHEMA).groupBy(F.window("ts", "6 hours").alias("w")).count()
    want = {r["w"]["start"]: r["count"] for r in batch.collect()}
    assert got and all(want[k] == n for k, n in got.items())  # the late row is in no closed window
    stream = sc.read_points(spark, f"{tmp_path}/in/*")
    run(sc.drift(sc.score(stream, CENTERS), "6 hours"), "complete", "complete")
    assert sum(r["n"] for r in spark.table("complete").collect()) >= 120


def test_repeats(spark, tmp_path):
    t0 = dt.datetime(2024, 1, 1)
    for k in range(2):
        spark.createDataFrame([(i, t0 + dt.timedelta(minutes=i), [0.0, 0.0]) for i in range(20)], sc.POINT_SCHEMA).coalesce(1).write.parquet(f"{tmp_path}/in/{k}")
    run(sc.distinct_points(sc.read_points(spark, f"{tmp_path}/in/*")), "once")
    assert spark.table("once").count() == 20


def test_running_centers(spark, tmp_path):
    stream, rows = source(spark, tmp_path)
    run(sc.minibatch_centers(sc.score(stream, CENTERS)), "centers", "update")
    last = {}
    for r in spark.table("centers").collect():
        if r["n"] > last.get(r["cid"], (0,))[0]:
            last[r["cid"]] = (r["n"], r["pos"])
    x = np.array([r[2] for r in rows])
    own = sc.nearest_of(CENTERS, x)
    for cid in (1, 2):
        assert last[cid][0] == (own == cid).sum() and np.allclose(last[cid][1], x[own == cid].mean(axis=0))


def test_foreach_batch(spark, tmp_path):
    stream, rows = source(spark, tmp_path)
    sink = sc.Refresher(CENTERS)
    q = stream.writeStream.foreachBatch(sink).trigger(availableNow=True).start()
    q.awaitTermination()
    assert sink.centers.n.sum() == 120


def test_estimator(spark):
    rng = np.random.default_rng(0)
    x = np.vstack([rng.normal(size=(80, 2)), 50 + rng.normal(size=(80, 2))])
    df = spark.createDataFrame([(i, p.tolist()) for i, p in enumerate(x)], "key long, vec array<double>")
    m = GaussianSplit(featuresCol="vec", idCol="key", predictionCol="c").fit(df)
    out = m.transform(df)
    assert m.k == 2 and set(out.columns) == {"key", "vec", "c"} and out.select("c").distinct().count() == 2
