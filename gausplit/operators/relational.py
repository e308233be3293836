"""Operators around the methods, each with its SQL twin: name -> (spark, sf_dir) -> DataFrame."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from gausplit.functions.normal import tail_sql, with_log_tails
from gausplit.sources.points import table

QUERIES: dict = {}
SQL: dict[str, str] = {}


def op(name: str, sql: str | None, *tables: str):
    """Register f(*tables); tables are read from sf_dir."""

    def keep(f):
        QUERIES[f"op_{name}"] = lambda s, d: f(*[table(s, d, t) for t in tables])
        if sql:
            SQL[f"op_{name}"] = sql
        return f

    return keep


def by_sql(name: str, sql: str, *tables: str, spark_sql: str | None = None) -> None:
    """Operators that are one SQL text for both engines."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        text = spark_sql or sql
        return spark.sql(text, **{t: table(spark, sf_dir, t) for t in tables}) if "{" in text else spark.sql(text)

    QUERIES[f"op_{name}"] = run
    SQL[f"op_{name}"] = sql.replace("{", "").replace("}", "")


C = F.col
R = lambda c, n=6: F.round(c, n)

# ---- scan, projection, filter
op("scan_parquet", "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_quantity < 5 AND l_discount >= 0.05", "lineitem")(
    lambda t: t.where("l_quantity < 5 AND l_discount >= 0.05").select("l_orderkey", "l_linenumber", "l_quantity"))
op("assemble", "SELECT p_partkey AS id, 2 AS dims, p_retailprice AS x0, CAST(p_size AS DOUBLE) AS x1 FROM part", "part")(
    lambda t: t.select(C("p_partkey").alias("id"), F.array("p_retailprice", C("p_size").cast("double")).alias("f")).select("id", F.size("f").alias("dims"), C("f")[0].alias("x0"), C("f")[1].alias("x1")))
op("wide_to_array", "SELECT event_id AS id, round(value * value, 6) AS norm2 FROM events", "events")(
    lambda t: t.select(C("event_id").alias("id"), F.array("value").alias("f")).select("id", R(F.aggregate("f", F.lit(0.0), lambda a, x: a + x * x)).alias("norm2")))


@op("standardize", "SELECT l_orderkey, l_linenumber, round((l_quantity - (SELECT avg(l_quantity) FROM lineitem)) / (SELECT stddev_samp(l_quantity) FROM lineitem), 6) AS z FROM lineitem", "lineitem")
def _standardize(t):
    one = t.agg(F.avg("l_quantity").alias("m"), F.stddev_samp("l_quantity").alias("s"))
    return t.crossJoin(F.broadcast(one)).select("l_orderkey", "l_linenumber", R((C("l_quantity") - C("m")) / C("s")).alias("z"))


@op("minmax", "SELECT o_orderkey, round((o_totalprice - (SELECT min(o_totalprice) FROM orders)) / (SELECT max(o_totalprice) - min(o_totalprice) FROM orders), 6) AS x FROM orders", "orders")
def _minmax(t):
    one = t.agg(F.min("o_totalprice").alias("a"), F.max("o_totalprice").alias("b"))
    return t.crossJoin(F.broadcast(one)).select("o_orderkey", R((C("o_totalprice") - C("a")) / (C("b") - C("a"))).alias("x"))


op("filter_valid", "SELECT vec_id, label FROM embeddings WHERE len(embedding) = 64", "embeddings")(
    lambda t: t.where((F.size("embedding") == 64) & ~F.exists("embedding", lambda v: v.isNull() | F.isnan(v))).select("vec_id", "label"))
op("box_filter", "SELECT o_orderkey FROM orders WHERE o_totalprice BETWEEN 100000 AND 200000 AND o_orderstatus = 'O'", "orders")(
    lambda t: t.where(C("o_totalprice").between(100000, 200000) & (C("o_orderstatus") == "O")).select("o_orderkey"))
op("in_like", "SELECT p_partkey, p_type FROM part WHERE p_size IN (1, 5, 9) AND p_name LIKE '%1%'", "part")(
    lambda t: t.where(C("p_size").isin(1, 5, 9) & C("p_name").like("%1%")).select("p_partkey", "p_type"))
op("hash_sample", "SELECT o_orderkey FROM orders WHERE CAST('0x' || substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 8) AS BIGINT) % 10 = 3", "orders")(
    lambda t: t.where(F.conv(F.substring(F.md5(C("o_orderkey").cast("string")), 1, 8), 16, 10).cast("long") % 10 == 3).select("o_orderkey"))

# ---- joins
op("join_broadcast", "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey", "customer", "nation")(
    lambda c, n: c.join(F.broadcast(n), C("c_nationkey") == C("n_nationkey")).select("c_custkey", "n_name"))
op("join_sortmerge", "SELECT o_orderkey, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1", "orders", "lineitem")(
    lambda o, li: o.join(li.hint("merge"), C("o_orderkey") == C("l_orderkey")).groupBy("o_orderkey").agg(F.count(F.lit(1)).alias("n")))
op("join_shuffle_hash", "SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey", "orders", "customer")(
    lambda o, c: o.join(c.hint("shuffle_hash"), C("o_custkey") == C("c_custkey")).select("o_orderkey", "c_mktsegment"))
@op("range_bins", "SELECT event_id, b FROM events JOIN (SELECT CAST(i AS INTEGER) AS b, i * 10.0e0 AS lo, (i + 1) * 10.0e0 AS hi FROM (SELECT unnest(range(100)) AS i)) ON value >= lo AND value < hi", "events")
def _range_bins(t):
    """A range join on a regular grid: the bin is computed, so it becomes an equality join; the exact bounds are checked after."""
    bins = t.sparkSession.range(100).select(C("id").cast("int").alias("b"), (C("id") * 10.0).alias("lo"), ((C("id") + 1) * 10.0).alias("hi"))
    return t.withColumn("b", F.floor(C("value") / 10).cast("int")).join(F.broadcast(bins), "b").where("value >= lo AND value < hi").select("event_id", "b")


@op("interval_events", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE", "events")
def _interval(t):
    """Events of a user within ten minutes after each event: time is cut into ten-minute cells, a row meets its own and the next cell."""
    e = t.select("event_id", "user_id", "ts", F.floor(F.unix_micros(C("ts").cast("timestamp")) / 600_000_000).alias("cell"))
    left = e.select(C("event_id").alias("a"), "user_id", C("ts").alias("ta"), F.explode(F.array(C("cell"), C("cell") + 1)).alias("cell"))
    return left.join(e, ["user_id", "cell"]).where((C("ts") > C("ta")) & (C("ts") <= C("ta") + F.expr("INTERVAL 10 MINUTES"))).select("a", C("event_id").alias("b"))


op("left_labels", "SELECT d.doc_id, l.quality FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id", "documents", "labels")(
    lambda d, label: d.select("doc_id").join(label, "doc_id", "left").select("doc_id", "quality"))
op("star_join", "SELECT r_name, n_name, count(*) AS n, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2", "lineitem", "orders", "customer", "nation", "region")(
    lambda li, o, c, n, r: li.join(o, C("l_orderkey") == C("o_orderkey")).join(c, C("o_custkey") == C("c_custkey")).join(F.broadcast(n), C("c_nationkey") == C("n_nationkey")).join(F.broadcast(r), C("n_regionkey") == C("r_regionkey"))
    .groupBy("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"), R(F.sum(C("l_extendedprice") * (1 - C("l_discount"))), 2).alias("revenue")))

# ---- aggregates
op("moments", "SELECT event_type, count(*) AS n, round(avg(value), 6) AS mean, round(stddev_samp(value), 6) AS sd, round(var_pop(value), 4) AS var, round(skewness(value) * (count(*) - 2) / sqrt(CAST(count(*) * (count(*) - 1) AS DOUBLE)), 6) AS skew FROM events GROUP BY 1", "events")(
    lambda t: t.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), R(F.avg("value")).alias("mean"), R(F.stddev_samp("value")).alias("sd"), R(F.var_pop("value"), 4).alias("var"), R(F.skewness("value")).alias("skew")))
op("combiner_sums", "SELECT l_suppkey, CAST(sum(l_quantity) AS DOUBLE) AS s, count(*) AS n FROM lineitem GROUP BY 1", "lineitem")(
    lambda t: t.groupBy("l_suppkey").agg(F.sum("l_quantity").alias("s"), F.count(F.lit(1)).alias("n")))
op("min_by_pick", "SELECT o_custkey, arg_min(o_orderkey, o_totalprice) AS cheap, arg_max(o_orderkey, o_totalprice) AS dear FROM orders GROUP BY 1", "orders")(
    lambda t: t.groupBy("o_custkey").agg(F.min_by("o_orderkey", "o_totalprice").alias("cheap"), F.max_by("o_orderkey", "o_totalprice").alias("dear")))
op("distinct_counts", "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY 1", "events")(
    lambda t: t.groupBy("event_type").agg(F.count_distinct("user_id").alias("users")))
op("approx_distinct", None, "events")(lambda t: t.groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("users")))
op("approx_percentiles", None, "events")(lambda t: t.groupBy("event_type").agg(F.percentile_approx("value", [0.25, 0.5, 0.9], 1000).alias("q")))
by_sql("filter_clause", "SELECT o_orderstatus, count(*) AS n, count(*) FILTER (WHERE o_totalprice > 200000) AS dear FROM {orders} GROUP BY o_orderstatus", "orders")
op("cube", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)", "orders")(
    lambda t: t.cube("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n")))
by_sql("grouping_sets", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM {lineitem} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())", "lineitem")
op("covariance", "SELECT round(covar_samp(l_quantity, l_extendedprice), 4) AS cov, round(corr(l_discount, l_tax), 6) AS cor, round(covar_pop(l_quantity, l_tax), 6) AS cp FROM lineitem", "lineitem")(
    lambda t: t.agg(R(F.covar_samp("l_quantity", "l_extendedprice"), 4).alias("cov"), R(F.corr("l_discount", "l_tax")).alias("cor"), R(F.covar_pop("l_quantity", "l_tax")).alias("cp")))
op("regr", "SELECT round(regr_slope(l_extendedprice, l_quantity), 4) AS slope, round(regr_intercept(l_extendedprice, l_quantity), 2) AS icept, round(regr_r2(l_extendedprice, l_quantity), 6) AS r2 FROM lineitem", "lineitem")(
    lambda t: t.agg(R(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("slope"), R(F.regr_intercept("l_extendedprice", "l_quantity"), 2).alias("icept"), R(F.regr_r2("l_extendedprice", "l_quantity")).alias("r2")))
op("collect_bounded", "SELECT o_custkey, array_to_string(list(o_orderkey ORDER BY o_orderkey)[1:3], ',') AS first3 FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS r FROM orders QUALIFY r <= 3) GROUP BY 1", "orders")(
    lambda t: t.withColumn("r", F.row_number().over(W.partitionBy("o_custkey").orderBy("o_orderkey"))).where("r <= 3").groupBy("o_custkey").agg(F.array_join(F.sort_array(F.collect_list("o_orderkey")).cast("array<string>"), ",").alias("first3")))

# ---- windows


def _by_user():
    return W.partitionBy("user_id").orderBy("ts", "event_id")


op("window_ranks", """SELECT event_id, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, round(percent_rank() OVER v, 6) AS pr, round(cume_dist() OVER v, 6) AS cd, ntile(4) OVER w AS nt
FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id), v AS (PARTITION BY user_id ORDER BY event_type)""", "events")(
    lambda t: t.select("event_id", F.row_number().over(_by_user()).cast("long").alias("rn"), *[f.over(W.partitionBy("user_id").orderBy("event_type")).cast("long").alias(n) for f, n in ((F.rank(), "rk"), (F.dense_rank(), "dr"))],
        *[R(f.over(W.partitionBy("user_id").orderBy("event_type"))).alias(n) for f, n in ((F.percent_rank(), "pr"), (F.cume_dist(), "cd"))], F.ntile(4).over(_by_user()).cast("long").alias("nt")))
op("window_rows", "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS s3, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING), 6) AS run FROM events", "events")(
    lambda t: t.select("event_id", R(F.sum("value").over(_by_user().rowsBetween(-2, 0))).alias("s3"), R(F.sum("value").over(_by_user().rowsBetween(W.unboundedPreceding, 0))).alias("run")))
op("window_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY value RANGE BETWEEN 5 PRECEDING AND 5 FOLLOWING) AS near FROM events", "events")(
    lambda t: t.select("event_id", F.count(F.lit(1)).over(W.partitionBy("user_id").orderBy("value").rangeBetween(-5, 5)).alias("near")))
op("first_last", "SELECT user_id, arg_min(event_type, (ts, event_id)) AS first_type, arg_max(event_type, (ts, event_id)) AS last_type FROM events GROUP BY 1", "events")(
    lambda t: t.select("user_id", F.first("event_type").over(_by_user()).alias("first_type"), F.last("event_type").over(_by_user().rowsBetween(0, W.unboundedFollowing)).alias("last_type")).distinct())

# ---- order, top-k, sets
op("global_sort", "SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice, p_partkey", "part")(lambda t: t.select("p_partkey", "p_retailprice").orderBy("p_retailprice", "p_partkey"))
op("sort_within", None, "part")(lambda t: t.select("p_partkey", "p_retailprice").repartition(4, "p_partkey").sortWithinPartitions("p_retailprice"))
op("repartition_range", None, "orders")(lambda t: t.repartitionByRange(8, "o_totalprice").groupBy(F.spark_partition_id().alias("part")).agg(F.count(F.lit(1)).alias("n"), F.min("o_totalprice").alias("lo"), F.max("o_totalprice").alias("hi")))
op("limit_offset", "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 20 OFFSET 40", "orders")(lambda t: t.select("o_orderkey").orderBy("o_orderkey").offset(40).limit(20))
op("union_by_name", "SELECT o_orderkey AS id, o_totalprice AS x FROM orders WHERE o_totalprice > 400000 UNION ALL BY NAME SELECT p_retailprice AS x, p_partkey AS id FROM part WHERE p_size = 1", "orders", "part")(
    lambda o, p: o.where("o_totalprice > 400000").select(C("o_orderkey").alias("id"), C("o_totalprice").alias("x")).unionByName(p.where("p_size = 1").select(C("p_retailprice").alias("x"), C("p_partkey").alias("id"))))
op("except_all", "SELECT l_linenumber AS k FROM lineitem WHERE l_quantity > 40 EXCEPT ALL SELECT l_linenumber FROM lineitem WHERE l_quantity > 45", "lineitem", "lineitem")(
    lambda a, b: a.where("l_quantity > 40").select(C("l_linenumber").alias("k")).exceptAll(b.where("l_quantity > 45").select("l_linenumber")))

# ---- functions
op("math", "SELECT event_id, round(sqrt(value), 6) AS r, round(ln(value + 1), 6) AS l, round(exp(-value / 100), 6) AS e, round(cos(value) * pi(), 6) AS c, round(pow(value, 1.5e0), 4) AS p, CAST(floor(value / 7) AS BIGINT) AS b, greatest(value, 10.0e0) AS g FROM events", "events")(
    lambda t: t.select("event_id", R(F.sqrt("value")).alias("r"), R(F.log(C("value") + 1)).alias("l"), R(F.exp(-C("value") / 100)).alias("e"), R(F.cos("value") * F.pi()).alias("c"), R(F.pow("value", F.lit(1.5)), 4).alias("p"), F.floor(C("value") / 7).alias("b"), F.greatest("value", F.lit(10.0)).alias("g")))
_q, _lq = tail_sql("a")
op("norm_cdf", f"SELECT event_id, round(CASE WHEN z < 0 THEN lq ELSE ln(1 - q) END, 6) AS ln_lower FROM (SELECT *, {_q} AS q, {_lq} AS lq FROM (SELECT event_id, (value - 50) / 25 AS z, abs((value - 50) / 25) AS a FROM events))", "events")(
    lambda t: with_log_tails(t.withColumn("z", (C("value") - 50) / 25), "z").select("event_id", R("ln_lower").alias("ln_lower")))
op("string_features", "SELECT doc_id, length(text) AS n, lower(substr(trim(text, ' '), 1, 5)) AS head, md5(text) AS h, len(string_split(text, chr(10))) AS lines FROM documents", "documents")(
    lambda t: t.select("doc_id", F.char_length("text").cast("long").alias("n"), F.lower(F.substring(F.trim("text"), 1, 5)).alias("head"), F.md5("text").alias("h"), F.size(F.split("text", "\n", -1)).cast("long").alias("lines")))
op("html_features", "SELECT page_id, len(regexp_extract_all(html, '<a ')) AS links, len(regexp_extract_all(html, '<p[ >]')) AS paragraphs FROM pages", "pages")(
    lambda t: t.select("page_id", F.regexp_count("html", F.lit("<a ")).cast("long").alias("links"), F.regexp_count("html", F.lit("<p[ >]")).cast("long").alias("paragraphs")))
op("date_features", "SELECT event_id, hour(ts) AS h, dayofweek(ts) + 1 AS dow, CAST(date_trunc('day', ts) AS DATE) AS d, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS days FROM events", "events")(
    lambda t: t.select("event_id", F.hour("ts").cast("long").alias("h"), F.dayofweek("ts").cast("long").alias("dow"), F.to_date("ts").alias("d"), F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date")).cast("long").alias("days")))
op("array_distance", "SELECT vec_id, round(list_sum([CAST(x AS DOUBLE) * CAST(x AS DOUBLE) FOR x IN embedding]), 6) AS norm2 FROM embeddings", "embeddings")(
    lambda t: t.select("vec_id", R(F.aggregate(C("embedding").cast("array<double>"), F.lit(0.0), lambda a, x: a + x * x)).alias("norm2")))
op("explode_dims", "SELECT pos, round(avg(x), 6) AS mean FROM (SELECT unnest(range(64)) AS pos, CAST(unnest(embedding) AS DOUBLE) AS x FROM embeddings) GROUP BY 1", "embeddings")(
    lambda t: t.select(F.posexplode(C("embedding").cast("array<double>")).alias("pos", "x")).groupBy(C("pos").cast("long").alias("pos")).agg(R(F.avg("x")).alias("mean")))
op("struct_fields", "SELECT n_nationkey AS k, r_name AS region FROM nation JOIN region ON n_regionkey = r_regionkey", "nation", "region")(
    lambda n, r: n.join(F.broadcast(r), C("n_regionkey") == C("r_regionkey")).select(F.struct(C("n_nationkey").alias("k"), F.struct("r_name").alias("r")).alias("s")).select("s.k", C("s.r.r_name").alias("region")))
op("json_feature", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events", "events")(
    lambda t: t.select("event_id", F.from_json("props", "k long")["k"].alias("k")))
op("coalesce_nulls", "SELECT d.doc_id, coalesce(l.quality, -1) AS q, nullif(l.toxic, 0) AS t FROM documents d LEFT JOIN labels l USING (doc_id)", "documents", "labels")(
    lambda d, label: d.select("doc_id").join(label, "doc_id", "left").select("doc_id", F.coalesce("quality", F.lit(-1)).alias("q"), F.nullif("toxic", F.lit(0)).alias("t")))
by_sql("exists", "SELECT c_custkey FROM {customer} c WHERE EXISTS (SELECT 1 FROM {orders} o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 350000)", "customer", "orders")
