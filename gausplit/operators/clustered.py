"""Relational operators on clusterings: points with their centers, centers of two models, true labels, time. Each with its SQL twin.

Twins see p (points), c (ten seeds), a (points with cid and d2), b (the same with the first six seeds), e (a with ts and user_id).
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from gausplit.lloyd import Centers, assign
from gausplit.plans import methods as me
from gausplit.plans.scratch import root
from gausplit.sources import points as pt
from gausplit.streaming import scoring as sc

QUERIES: dict = {}
SQL: dict[str, str] = {}
C = F.col
R = lambda c, n=6: F.round(c, n)
_VIEWS = me._A10 + f""", b AS MATERIALIZED ({me.assign_sql(2, 'p', '(SELECT * FROM c WHERE cid <= 6)')}),
e AS MATERIALIZED (SELECT a.*, v.ts, v.user_id, v.event_type FROM a JOIN events v ON v.event_id = a.id), t AS MATERIALIZED (SELECT truth, avg(x0) AS x0, avg(x1) AS x1 FROM p GROUP BY 1) """


@dataclass
class Views:
    spark: SparkSession
    sf_dir: str

    def __post_init__(self):
        self.points = pt.mix2(self.spark, self.sf_dir)
        self.centers = me.seeded(self.points, 10)

    def c(self) -> DataFrame:
        rows = [(int(i), float(u), float(v)) for i, (u, v) in zip(self.centers.cids, self.centers.pos, strict=True)]
        return self.spark.createDataFrame(rows, "cid long, x0 double, x1 double")

    def a(self, k: int = 10) -> DataFrame:
        return pt.wide(assign(self.points, Centers(self.centers.cids[:k], self.centers.pos[:k])), 2)

    def e(self) -> DataFrame:
        """Points meet their events by id, so both sides are dealt by it once."""
        v = pt.table(self.spark, self.sf_dir, "events").select(C("event_id").alias("id"), "ts", "user_id", "event_type")
        return self.a().join(v, "id")

    def t(self) -> DataFrame:
        return pt.wide(self.points, 2).groupBy("truth").agg(F.avg("x0").alias("x0"), F.avg("x1").alias("x1"))


def op(name: str, sql: str):
    def keep(f):
        QUERIES[f"op_{name}"] = lambda s, d: f(Views(s, d))
        SQL[f"op_{name}"] = _VIEWS + sql
        return f

    return keep


def _d2(u: str, v: str):
    return sum((C(f"{u}.x{j}") - C(f"{v}.x{j}")) * (C(f"{u}.x{j}") - C(f"{v}.x{j}")) for j in (0, 1))


# ---- joins
op("theta_neighbors", f"SELECT u.cid AS a, v.cid AS b FROM c u JOIN c v ON u.cid < v.cid AND {me.d2_sql(2, 'u', 'v')} < 900")(
    lambda w: w.c().alias("u").join(F.broadcast(w.c().alias("v")), (C("u.cid") < C("v.cid")) & (_d2("u", "v") < 900)).select(C("u.cid").alias("a"), C("v.cid").alias("b")))
op("cross_center_row", "SELECT a.id, round(sqrt((a.x0 - m.x0) * (a.x0 - m.x0) + (a.x1 - m.x1) * (a.x1 - m.x1)), 6) AS r FROM a CROSS JOIN (SELECT avg(x0) AS x0, avg(x1) AS x1 FROM p) m")(
    lambda w: w.a().alias("a").crossJoin(F.broadcast(w.a().agg(F.avg("x0").alias("x0"), F.avg("x1").alias("x1"))).alias("m")).select("a.id", R(F.sqrt(_d2("a", "m"))).alias("r")))


@op("asof_model", """, v AS (SELECT CAST(ts AS DATE) AS day, avg(x0) AS m0, avg(x1) AS m1 FROM e GROUP BY 1)
SELECT e.id, max(v.day) AS version, round(arg_max(sqrt((e.x0 - v.m0) * (e.x0 - v.m0) + (e.x1 - v.m1) * (e.x1 - v.m1)), v.day), 6) AS r FROM e JOIN v ON v.day < CAST(e.ts AS DATE) GROUP BY e.id""")
def _asof(w: Views) -> DataFrame:
    """Distance to the latest daily model that was complete when the point came. Versions are few (one a day): one array beside every point."""
    e = w.e()
    v = e.groupBy(F.to_date("ts").alias("day")).agg(F.avg("x0").alias("m0"), F.avg("x1").alias("m1"))
    every = v.agg(F.collect_list(F.struct("day", "m0", "m1")).alias("vs"))
    at = e.crossJoin(F.broadcast(every)).select("id", "x0", "x1", F.array_max(F.filter("vs", lambda s: s["day"] < F.to_date(C("ts")))).alias("v")).where("v IS NOT NULL")
    r = F.sqrt((C("x0") - C("v.m0")) * (C("x0") - C("v.m0")) + (C("x1") - C("v.m1")) * (C("x1") - C("v.m1")))
    return at.select("id", C("v.day").alias("version"), R(r).alias("r"))


@op("semi_open", "SELECT id FROM a WHERE cid IN (SELECT cid FROM a GROUP BY cid HAVING avg(d2) > (SELECT avg(d2) FROM a))")
def _semi(w: Views) -> DataFrame:
    """Points of the clusters that are wider than the mean."""
    a = w.a()
    wide = a.groupBy("cid").agg(F.avg("d2").alias("m")).crossJoin(F.broadcast(a.agg(F.avg("d2").alias("all")))).where("m > all").select("cid")
    return a.join(wide, "cid", "left_semi").select("id")


@op("anti_missed", f"""SELECT t.truth FROM t WHERE NOT EXISTS (SELECT 1 FROM (SELECT c.cid, arg_min(t.truth, {me.d2_sql(2, 'c', 't')}) AS truth FROM c, t GROUP BY c.cid) n WHERE n.truth = t.truth)""")
def _missed(w: Views) -> DataFrame:
    """True clusters that are nearest to no center."""
    t = w.t()
    n = w.c().alias("c").crossJoin(F.broadcast(t.alias("t"))).groupBy("c.cid").agg(F.min_by("t.truth", _d2("c", "t")).alias("truth"))
    return t.join(n, "truth", "left_anti").select("truth")


op("full_outer_models", "SELECT coalesce(u.cid, v.cid) AS cid, u.n AS n10, v.n AS n6 FROM (SELECT cid, count(*) AS n FROM a WHERE cid > 2 GROUP BY 1) u FULL JOIN (SELECT cid, count(*) AS n FROM b GROUP BY 1) v ON u.cid = v.cid")(
    lambda w: w.a().where("cid > 2").groupBy("cid").agg(F.count(F.lit(1)).alias("n10")).join(w.a(6).groupBy("cid").agg(F.count(F.lit(1)).alias("n6")), "cid", "full").select("cid", "n10", "n6"))

# ---- aggregates
op("percentiles", "SELECT cid, round(quantile_cont(sqrt(d2), 0.25), 6) AS q1, round(quantile_cont(sqrt(d2), 0.5), 6) AS q2, round(quantile_cont(sqrt(d2), 0.9), 6) AS q9 FROM a GROUP BY 1")(
    lambda w: w.a().groupBy("cid").agg(*[R(F.percentile(F.sqrt("d2"), F.lit(q))).alias(n) for n, q in (("q1", 0.25), ("q2", 0.5), ("q9", 0.9))]))
op("rollup", "SELECT truth, cid, count(*) AS n, round(avg(sqrt(d2)), 6) AS dist FROM a GROUP BY ROLLUP (truth, cid)")(
    lambda w: w.a().rollup("truth", "cid").agg(F.count(F.lit(1)).alias("n"), R(F.avg(F.sqrt("d2"))).alias("dist")))
op("pivot_contingency", "SELECT cid, " + ", ".join(f"count(*) FILTER (WHERE truth = {k}) AS t{k}" for k in range(10)) + " FROM a GROUP BY 1")(
    lambda w: w.a().withColumn("truth", F.concat(F.lit("t"), C("truth").cast("string"))).groupBy("cid").pivot("truth", [f"t{k}" for k in range(10)]).agg(F.count(F.lit(1))).na.fill(0))
op("map_histogram", "SELECT cid, CAST(floor(sqrt(d2) / 5) AS BIGINT) AS bin, count(*) AS n FROM a GROUP BY 1, 2")(
    lambda w: w.a().groupBy("cid", F.floor(F.sqrt("d2") / 5).alias("bin")).agg(F.count(F.lit(1)).alias("n")).groupBy("cid").agg(F.map_from_entries(F.collect_list(F.struct("bin", "n"))).alias("m")).select("cid", F.explode("m").alias("bin", "n")))

# ---- windows, top-k, sets
_DAY = "SELECT cid, CAST(ts AS DATE) AS day, avg(x0) AS m FROM e GROUP BY 1, 2"


@op("center_drift", f"SELECT cid, day, round(m - lag(m) OVER w + 3.7e-10, 6) AS back, round(lead(m) OVER w - m + 3.7e-10, 6) AS ahead FROM ({_DAY}) WINDOW w AS (PARTITION BY cid ORDER BY day)")
def _drift(w: Views) -> DataFrame:
    """How a cluster's daily mean moves (3.7e-10: means of few rounded values are often exact halves)."""
    day = w.e().groupBy("cid", F.to_date("ts").alias("day")).agg(F.avg("x0").alias("m"))
    by = W.partitionBy("cid").orderBy("day")
    return day.select("cid", "day", R(C("m") - F.lag("m").over(by) + 3.7e-10).alias("back"), R(F.lead("m").over(by) - C("m") + 3.7e-10).alias("ahead"))


op("topk_nearest", "SELECT cid, id FROM a QUALIFY row_number() OVER (PARTITION BY cid ORDER BY d2, id) <= 3")(
    lambda w: w.a().withColumn("r", F.row_number().over(W.partitionBy("cid").orderBy("d2", "id"))).where("r <= 3").select("cid", "id"))
op("outliers", "SELECT id, cid, round(sqrt(d2), 6) AS dist FROM a ORDER BY d2 DESC, id LIMIT 10")(
    lambda w: w.a().orderBy(F.desc("d2"), "id").limit(10).select("id", "cid", R(F.sqrt("d2")).alias("dist")))
op("union_centers", "SELECT cid, round(x0, 6) AS x0 FROM c WHERE cid <= 6 UNION SELECT cid, round(x0, 6) FROM c WHERE cid > 4")(
    lambda w: w.c().where("cid <= 6").union(w.c().where("cid > 4")).select("cid", R("x0").alias("x0")).distinct())
op("intersect_ids", "SELECT id FROM a WHERE cid = 1 INTERSECT SELECT id FROM b WHERE cid = 1")(
    lambda w: w.a().where("cid = 1").select("id").intersect(w.a(6).where("cid = 1").select("id")))
op("except_ids", "SELECT id FROM b WHERE cid = 1 EXCEPT SELECT id FROM a WHERE cid = 1")(
    lambda w: w.a(6).where("cid = 1").select("id").subtract(w.a().where("cid = 1").select("id")))

# ---- conditions and subqueries
op("case_when", "SELECT id, CASE WHEN d2 < 25 THEN 'core' WHEN d2 < 400 THEN 'border' ELSE 'far' END AS zone FROM a")(
    lambda w: w.a().select("id", F.when(C("d2") < 25, "core").when(C("d2") < 400, "border").otherwise("far").alias("zone")))
op("scalar_subquery", "SELECT id FROM a WHERE d2 > (SELECT 2 * avg(d2) FROM a)")(
    lambda w: w.spark.sql("SELECT id FROM {a} WHERE d2 > (SELECT 2 * avg(d2) FROM {a})", a=w.a()))

# ---- time: batch form of the streaming operators
op("tumbling_drift", "SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, count(*) AS n, round(avg(sqrt(d2)), 6) AS dist FROM e GROUP BY 1")(
    lambda w: w.e().groupBy(F.window("ts", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n"), R(F.avg(F.sqrt("d2"))).alias("dist")).select(C("w.start").alias("start"), "n", "dist"))
op("sliding_drift", "SELECT start, count(*) AS n, round(avg(sqrt(d2)), 6) AS dist FROM (SELECT d2, unnest([time_bucket(INTERVAL 12 HOUR, ts), time_bucket(INTERVAL 12 HOUR, ts) - INTERVAL 12 HOUR]) AS start FROM e) GROUP BY 1")(
    lambda w: w.e().groupBy(F.window("ts", "1 day", "12 hours").alias("w")).agg(F.count(F.lit(1)).alias("n"), R(F.avg(F.sqrt("d2"))).alias("dist")).select(C("w.start").alias("start"), "n", "dist"))
op("session_drift", """SELECT user_id, min(ts) AS start, count(*) AS n, round(avg(sqrt(d2)), 6) AS dist FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, id) AS sess FROM (
SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM e)) GROUP BY user_id, sess""")(
    lambda w: w.e().groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n"), R(F.avg(F.sqrt("d2"))).alias("dist")).select("user_id", C("w.start").alias("start"), "n", "dist"))

# ---- streams: the events table as a stream of points, worked off until it is exhausted


def _stream(w: Views) -> DataFrame:
    """Points with ts, read as a file stream."""
    path = f"{w.sf_dir}/events.parquet"
    events = w.spark.readStream.schema(w.spark.read.parquet(path).schema).parquet(f"{path}*")  # a pattern: the path may be one file
    events = events.withColumn("ts", C("ts").cast("timestamp"))
    return pt.mixture(events, "event_id", 10, 2, 3.0, carry=("ts",))


def _append(w: Views, stream: DataFrame, name: str) -> DataFrame:
    """What an appending stream wrote: Parquet in the shared folder, with its checkpoint beside it."""
    at = f"{root(w.spark)}/{w.spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex}"
    stream.writeStream.format("parquet").option("path", f"{at}/out").option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start().awaitTermination()
    return w.spark.read.schema(stream.schema).parquet(f"{at}/out")


def _table(w: Views, stream: DataFrame, name: str, mode: str) -> DataFrame:
    """What a stream of a few rows (windows, centers) gave, as a table in memory."""
    name = f"{name}_{uuid.uuid4().hex}"
    at = f"{root(w.spark)}/{w.spark.sparkContext.applicationId}/{name}"
    stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", at).trigger(availableNow=True).start().awaitTermination()
    return w.spark.table(name)


op("stream_score", "SELECT id, cid, round(d2, 6) AS d2 FROM a")(
    lambda w: _append(w, sc.score(_stream(w), w.centers).select("id", "cid", R("d2").alias("d2")), "stream-score"))
op("stream_drift", "SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, count(*) AS n, round(avg(sqrt(d2)), 6) AS dist FROM e GROUP BY 1")(
    lambda w: _table(w, sc.drift(sc.score(_stream(w), w.centers)), "drift", "complete").select(C("start").cast("timestamp_ntz").alias("start"), "n", R("avg_distance").alias("dist")))
op("stream_distinct", "SELECT id FROM p")(
    lambda w: _append(w, sc.distinct_points(_stream(w).select("id", "ts").unionByName(_stream(w).select("id", "ts")), "400 days").select("id"), "stream-distinct"))
op("stream_centers", "SELECT cid, count(*) AS n, round(avg(x0), 6) AS x0, round(avg(x1), 6) AS x1 FROM a GROUP BY 1")(
    lambda w: _table(w, sc.minibatch_centers(sc.score(_stream(w), w.centers)), "centers", "update").groupBy("cid").agg(F.max("n").alias("n"), F.max_by("pos", "n").alias("p")).select("cid", "n", R(C("p")[0]).alias("x0"), R(C("p")[1]).alias("x1")))
