"""User functions of every kind, text sources and sinks, the SQL function and the ML estimator, as queries."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gausplit import kernels as kn
from gausplit.functions import normal as nm
from gausplit.lloyd import Centers, assign
from gausplit.plans import methods as me
from gausplit.plans.scratch import root
from gausplit.sources import points as pt
from gausplit.split import SplitModel, gaussian_split

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[f"op_{name}"] = f
        if sql:
            SQL[f"op_{name}"] = sql
        return f

    return keep


def _scratch(spark: SparkSession, name: str) -> str:
    return f"{root(spark)}/{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex}"


def nearest_udf(c: Centers):
    """Arrow scalar function: features -> cid."""

    @F.pandas_udf("long")
    def nearest(features: pd.Series) -> pd.Series:
        x = np.array(features.tolist(), float)
        return pd.Series(c.cids[kn.nearest(x, c.pos)[0]] if len(x) else np.zeros(0, np.int64))

    return nearest


def register(spark: SparkSession, c: Centers, name: str = "split_assign") -> None:
    """Makes ``name(features)`` a function of SQL strings."""
    spark.udf.register(name, nearest_udf(c))


_TEN = me._A10 + "SELECT id, cid FROM a"


@query("udf_nearest", _TEN)
def udf_nearest(spark, sf_dir):
    x = pt.mix2(spark, sf_dir)
    return x.select("id", nearest_udf(me.seeded(x, 10))("features").alias("cid"))


@query("sql_assign", _TEN)
def sql_assign(spark, sf_dir):
    x = pt.mix2(spark, sf_dir)
    register(spark, me.seeded(x, 10))
    return spark.sql("SELECT id, split_assign(features) AS cid FROM {x}", x=x)


@query("udaf_ad", me._AD)
def udaf_ad(spark, sf_dir):
    @F.pandas_udf("double")
    def ad(t: pd.Series) -> float:
        return nm.anderson_darling(t.to_numpy())

    @F.pandas_udf("long")
    def size(t: pd.Series) -> int:
        return len(t)

    rows = pt.wide(pt.mix2(spark, sf_dir), 2)
    return rows.groupBy("truth").agg(size("x0").alias("n"), ad("x0").alias("a")).select("truth", "n", F.round("a", 6).alias("a2_star"))


@query("udtf_report")
def udtf_report(spark, sf_dir):
    """A table function that turns a cluster's row into report rows."""

    @F.udtf(returnType="cid long, measure string, value double")
    class Report:
        def eval(self, cid: int, n: int, d2: float):
            yield cid, "size", float(n)
            yield cid, "mean_square", d2 / n

    spark.udtf.register("cluster_report", Report)
    a = me._assigned(spark, sf_dir).groupBy("cid").agg(F.count(F.lit(1)).alias("n"), F.sum("d2").alias("d2"))
    return spark.sql("SELECT r.* FROM {a} AS a, LATERAL cluster_report(a.cid, a.n, a.d2) AS r", a=a)


@query("map_in_arrow", me._A10 + "SELECT a.id, round(a.x0 * (u.x0 - v.x0) + a.x1 * (u.x1 - v.x1), 6) AS t FROM a, c u, c v WHERE u.cid = 1 AND v.cid = 2")
def map_in_arrow(spark, sf_dir):
    """Every point projected on the line between the first two centers."""
    x = pt.mix2(spark, sf_dir)
    c = me.seeded(x, 2)
    line = c.pos[0] - c.pos[1]

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in stream:
            m, rows = kn.matrix(b, len(line))
            yield pa.RecordBatch.from_arrays([pa.array(kn.taken(b, "id", rows)), pa.array(np.round(m @ line, 6))], names=["id", "t"])

    return x.select("id", "features").mapInArrow(run, "id long, t double")


@query("apply_in_pandas", me._A10 + "SELECT cid, count(*) AS n, round(sqrt(max(d2)), 6) AS radius FROM a GROUP BY 1")
def apply_in_pandas(spark, sf_dir):
    """Size and radius of each cluster."""

    def one(key, pdf):
        return pd.DataFrame({"cid": [key[0]], "n": [len(pdf)], "radius": [round(float(np.sqrt(pdf["d2"].max())), 6)]})

    return me._assigned(spark, sf_dir).select("cid", "d2").groupBy("cid").applyInPandas(one, "cid long, n long, radius double")


@query("cogroup")
def cogroup(spark, sf_dir):
    """Two clusterings compared label by label."""
    x = pt.mix2(spark, sf_dir)
    c = me.seeded(x, 10)
    a = assign(x.select("id", "features", "truth"), c).select("truth", "id", "cid")
    b = assign(x.select("id", "features", "truth"), Centers(c.cids[:5], c.pos[:5])).select("truth", "id", "cid")

    def one(key, left, right):
        m = left.merge(right, on="id")
        return pd.DataFrame({"truth": [key[0]], "n": [len(m)], "same": [int((m["cid_x"] == m["cid_y"]).sum())]})

    return a.groupBy("truth").cogroup(b.groupBy("truth")).applyInPandas(one, "truth int, n long, same long")


_POINTS = f"SELECT id, round(x0, 6) AS x0, round(x1, 6) AS x1 FROM ({me.MIX2})"


@query("text_points", _POINTS)
def text_points(spark, sf_dir):
    path = _scratch(spark, "text")
    pt.write_text(pt.mix2(spark, sf_dir), path)
    return me.rounded(pt.read_text(spark, path), 2)


@query("csv_points", _POINTS)
def csv_points(spark, sf_dir):
    path = _scratch(spark, "csv")
    pt.wide(pt.mix2(spark, sf_dir), 2).select("id", "x0", "x1").write.csv(path)
    return me.rounded(pt.read_csv(spark, path, 2), 2)


@query("json_points", _POINTS)
def json_points(spark, sf_dir):
    path = _scratch(spark, "json")
    pt.mix2(spark, sf_dir).select("id", "features").write.json(path)
    return me.rounded(pt.read_json(spark, path), 2)


@query("orc_points", _POINTS)
def orc_points(spark, sf_dir):
    path = _scratch(spark, "orc")
    pt.mix2(spark, sf_dir).select("id", "features").write.orc(path)
    return me.rounded(spark.read.orc(path), 2)


@query("model_roundtrip")
def model_roundtrip(spark, sf_dir):
    """Save, load, predict: sizes of clusters from the loaded model."""
    x = pt.mix2(spark, sf_dir)
    path = _scratch(spark, "model")
    gaussian_split(x, partitions=4).save(spark, path)
    return SplitModel.load(spark, path).predict(x).groupBy("cid").agg(F.count(F.lit(1)).alias("n"))


@query("partitioned_labels", me._A10 + "SELECT id FROM a WHERE cid = 3")
def partitioned_labels(spark, sf_dir):
    """Labels written by cluster, one cluster read back: only its folder is scanned."""
    path = _scratch(spark, "labels")
    me._assigned(spark, sf_dir).select("id", "cid").write.partitionBy("cid").parquet(path)
    return spark.read.parquet(path).where("cid = 3").select("id")


@query("bucketed_join", "SELECT o_orderstatus, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def bucketed_join(spark, sf_dir):
    """Both sides written in buckets of the key: the join needs no exchange."""
    tag = uuid.uuid4().hex[:12]
    for t, k in (("orders", "o_orderkey"), ("lineitem", "l_orderkey")):
        pt.table(spark, sf_dir, t).write.bucketBy(8, k).sortBy(k).mode("overwrite").saveAsTable(f"gausplit_{t}_{tag}")
    return (
        spark.table(f"gausplit_orders_{tag}").join(spark.table(f"gausplit_lineitem_{tag}"), F.col("o_orderkey") == F.col("l_orderkey"))
        .groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("n"))
    )
