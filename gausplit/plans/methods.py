"""Queries of the methods, baselines, measures and workloads, with SQL twins where SQL can express them."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from gausplit import cost, quality
from gausplit import normality as no
from gausplit.functions import normal as nm
from gausplit.lloyd import Centers, assign, lloyd_pass, refine_and_propose
from gausplit.merge import merge_close
from gausplit.plans import twins
from gausplit.plans.scratch import together
from gausplit.seeding import canopies, coreset, parallel_dsq, pick, principal_pair, reduce_dims, seed_centers
from gausplit.sequential import split_groups
from gausplit.sources import points as pt
from gausplit.split import Held, gaussian_split
from gausplit.sweep import CRITERIA, choose, k_sweep, kmeans, select_k, sweep_pass, sweep_statistics

QUERIES: dict = {}
SQL: dict[str, str] = {}
MIX2 = pt.mixture_sql("events", "event_id", 10, 2, 3.0)
MIX10 = pt.mixture_sql("orders", "o_orderkey", 10, 10, 1.0)


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


def rounded(df: DataFrame, dims: int) -> DataFrame:
    w = pt.wide(df, dims)
    return w.select(*[F.round(c, 6).alias(c) if t == "double" else F.col(c) for c, t in w.dtypes])


def frame(spark: SparkSession, c: Centers, *more: str) -> DataFrame:
    """Centers as rows: cid, x0.., n."""
    dims = c.pos.shape[1]
    n = c.n if c.n is not None else np.zeros(len(c.cids), np.int64)
    rows = [(int(i), *[float(v) for v in p], int(m)) for i, p, m in zip(c.cids, c.pos, n, strict=True)]
    df = spark.createDataFrame(rows, "cid long, " + ", ".join(f"x{j} double" for j in range(dims)) + ", n long")
    return df.select("cid", *[F.round(f"x{j}", 6).alias(f"x{j}") for j in range(dims)], "n")


# ------------------------------------------------------------------ points

query("mix2_points", f"SELECT id, round(x0, 6) AS x0, round(x1, 6) AS x1, truth FROM ({MIX2})")(lambda s, d: rounded(pt.mix2(s, d), 2))
query("mix10_points", MIX10)(lambda s, d: rounded(pt.mix10(s, d), 10))
query("embedding_points", "SELECT vec_id AS id, round(CAST(embedding[1] AS DOUBLE), 6) AS x0, round(CAST(embedding[64] AS DOUBLE), 6) AS x63, label AS truth FROM embeddings")(
    lambda s, d: pt.embeddings(s, d).select("id", F.round(F.col("features")[0], 6).alias("x0"), F.round(F.col("features")[63], 6).alias("x63"), "truth")
)
query("doc_features", """SELECT doc_id AS id, round(ln(1 + length(t)), 6) AS x0, round(ln(1 + len(string_split(trim(t, ' '), ' '))), 6) AS x1,
  round(CAST(length(regexp_replace(t, '[^0-9]', '', 'g')) AS DOUBLE) / greatest(length(t), 1), 6) AS x2,
  round(CAST(length(t) AS DOUBLE) / len(string_split(trim(t, ' '), ' ')), 6) AS x3 FROM (SELECT doc_id, coalesce(text, '') AS t FROM documents)""")(
    lambda s, d: pt.doc_features(s, d).select("id", *[F.round(f"x{j}", 6).alias(f"x{j}") for j in range(4)])
)
query("supplier_profile", "SELECT l_suppkey AS id, round(avg(l_quantity), 6) AS x0, round(avg(l_extendedprice), 4) AS x1, round(avg(l_discount), 6) AS x2, round(avg(l_tax), 6) AS x3 FROM lineitem GROUP BY 1")(
    lambda s, d: pt.table(s, d, "lineitem").groupBy(F.col("l_suppkey").alias("id")).agg(F.round(F.avg("l_quantity"), 6).alias("x0"), F.round(F.avg("l_extendedprice"), 4).alias("x1"), F.round(F.avg("l_discount"), 6).alias("x2"), F.round(F.avg("l_tax"), 6).alias("x3"))
)
query("user_profile", "SELECT user_id AS id, round(avg(value), 6) AS x0, count(*) AS n FROM events GROUP BY 1")(
    lambda s, d: pt.table(s, d, "events").groupBy(F.col("user_id").alias("id")).agg(F.round(F.avg("value"), 6).alias("x0"), F.count(F.lit(1)).alias("n"))
)

_PAGES = """SELECT page_id AS id, round(ln(1 + length(html)), 6) AS x0, round(ln(1 + len(string_split(html, '<'))), 6) AS x1, round(CAST(length(url) AS DOUBLE), 6) AS x2, round(ln(1 + len(string_split(html, '<a '))), 6) AS x3 FROM pages"""
query("page_features", _PAGES)(lambda s, d: pt.page_features(s, d).select("id", *[F.round(f"x{j}", 6).alias(f"x{j}") for j in range(4)]))
query("conversation_features", """SELECT conv_id AS id, CAST(count(*) AS DOUBLE) AS x0, round(avg(ln(1 + length(coalesce(text, '')))), 6) AS x1, round(CAST(count(*) FILTER (WHERE role = 'user') AS DOUBLE) / count(*), 6) AS x2 FROM conversations GROUP BY 1""")(
    lambda s, d: pt.conversation_features(s, d).select("id", *[F.round(f"x{j}", 6).alias(f"x{j}") for j in range(3)])
)
query("lineitem_points", """SELECT l_orderkey, l_linenumber, round((l_quantity - m0) / s0, 6) AS x0, round((l_extendedprice - m1) / s1, 6) AS x1, round((l_discount - m2) / s2, 6) AS x2, round((l_tax - m3) / s3, 6) AS x3 FROM lineitem,
(SELECT avg(l_quantity) AS m0, stddev_samp(l_quantity) AS s0, avg(l_extendedprice) AS m1, stddev_samp(l_extendedprice) AS s1, avg(l_discount) AS m2, stddev_samp(l_discount) AS s2, avg(l_tax) AS m3, stddev_samp(l_tax) AS s3 FROM lineitem)""")(
    lambda s, d: pt.lineitem_points(s, d).select("l_orderkey", "l_linenumber", *[F.round(f"x{j}", 6).alias(f"x{j}") for j in range(4)])
)

# ------------------------------------------------------------------ seeds, assignment, passes


def _h(seed: int = 0) -> str:
    return f"CAST('0x' || substr(md5(concat_ws('|', CAST(id AS VARCHAR), '0', 'seed{seed}')), 1, 12) AS BIGINT)"


def seeds_sql(m: int, dims: int, source: str = "p") -> str:
    cols = ", ".join(f"x{j}" for j in range(dims))
    return f"SELECT row_number() OVER (ORDER BY {_h()}, id) AS cid, {cols} FROM {source} QUALIFY row_number() OVER (ORDER BY {_h()}, id) <= {m}"


def d2_sql(dims: int, a: str = "p", b: str = "c") -> str:
    return " + ".join(f"({a}.x{j} - {b}.x{j}) * ({a}.x{j} - {b}.x{j})" for j in range(dims))


def assign_sql(dims: int, points: str = "p", centers: str = "c") -> str:
    return f"SELECT p.*, c.cid, {d2_sql(dims)} AS d2 FROM {points} p CROSS JOIN {centers} c QUALIFY row_number() OVER (PARTITION BY p.id ORDER BY {d2_sql(dims)}, c.cid) = 1"


def seeded(points: DataFrame, m: int) -> Centers:
    got = pick(points, m, 0, "md5")
    return Centers(np.arange(1, len(got) + 1), got)


query("seed_pairs_hash", f"WITH p AS MATERIALIZED ({MIX2}) SELECT *, CAST(0 AS BIGINT) AS n FROM ({seeds_sql(6, 2)})")(lambda s, d: frame(s, seeded(pt.mix2(s, d), 6)))
_ASSIGN2 = f"WITH p AS MATERIALIZED ({MIX2}), c AS MATERIALIZED ({seeds_sql(10, 2)}), a AS ({assign_sql(2)}) SELECT id, cid, round(d2, 6) AS d2 FROM a"
for _engine in ("native", "arrow", "join", "codegen", "kdtree", "window", "pruned"):
    query(f"assign_{_engine}", _ASSIGN2)(
        lambda s, d, e=_engine: assign(pt.mix2(s, d).select("id", "features"), seeded(pt.mix2(s, d), 10), e).select("id", "cid", F.round("d2", 6).alias("d2"))
    )


@query("assign_lsh")
def assign_lsh(spark, sf_dir):
    """Approximate engine against the exact one: share of points with the same center."""
    x = pt.mix2(spark, sf_dir).select("id", "features")
    c = seeded(x, 10)
    got = assign(x, c, "lsh").select("id", F.col("cid").alias("got")).join(assign(x, c).select("id", "cid"), "id")
    return got.agg(F.count(F.lit(1)).alias("n"), F.avg((F.col("got") == F.col("cid")).cast("double")).alias("recall"))


def lloyd_sql(source: str, k: int, dims: int, passes: int) -> str:
    parts = [f"p AS MATERIALIZED ({source})", f"c0 AS MATERIALIZED (SELECT *, CAST(0 AS BIGINT) AS n FROM ({seeds_sql(k, dims)}))"]
    for i in range(passes):
        means = ", ".join(f"coalesce(m.x{j}, c.x{j}) AS x{j}" for j in range(dims))
        avgs = ", ".join(f"avg(x{j}) AS x{j}" for j in range(dims))
        parts.append(f"a{i} AS MATERIALIZED ({assign_sql(dims, 'p', f'c{i}')})")
        parts.append(f"c{i + 1} AS MATERIALIZED (SELECT c.cid, {means}, coalesce(m.n, 0) AS n FROM c{i} c LEFT JOIN (SELECT cid, {avgs}, count(*) AS n FROM a{i} GROUP BY cid) m ON c.cid = m.cid)")
    cols = ", ".join(f"round(x{j}, 6) AS x{j}" for j in range(dims))
    return f"WITH {', '.join(parts)} SELECT cid, {cols}, n FROM c{passes}"


query("lloyd_pass1", lloyd_sql(MIX2, 10, 2, 1))(lambda s, d: frame(s, lloyd_pass(pt.mix2(s, d), seeded(pt.mix2(s, d), 10))))
query("lloyd_pass1_no_combiner", lloyd_sql(MIX2, 10, 2, 1))(lambda s, d: frame(s, lloyd_pass(pt.mix2(s, d), seeded(pt.mix2(s, d), 10), combiner=False)))


@query("kmeans_10_passes", lloyd_sql(MIX2, 10, 2, 10))
def kmeans_10_passes(spark, sf_dir):
    x = pt.mix2(spark, sf_dir)
    return frame(spark, kmeans(x, 10, 10, init=pick(x, 10, 0, "md5")))


for _form in ("fused", "offset", "text", "separate"):

    @query(f"refine_propose_{_form}", lloyd_sql(MIX10, 5, 10, 1))
    def refine_propose(spark, sf_dir, form=_form):
        """Refined centers by each key encoding (their picks are compared in the tests)."""
        x = pt.mix10(spark, sf_dir)
        return frame(spark, refine_and_propose(x, seeded(x, 5), 0, form))


_PROJ = f"""WITH p AS MATERIALIZED ({MIX2}), s AS MATERIALIZED ({seeds_sql(9, 2)}), c AS (SELECT * FROM s WHERE cid <= 3),
a AS ({assign_sql(2)}), v AS (SELECT (f.cid - 2) // 2 AS cid, f.x0 - g.x0 AS v0, f.x1 - g.x1 AS v1 FROM s f JOIN s g ON g.cid = f.cid + 1 WHERE f.cid IN (4, 6, 8))
SELECT a.cid AS parent_cid, round(a.x0 * v0 + a.x1 * v1, 6) AS t FROM a JOIN v ON a.cid = v.cid"""


def _three(x: DataFrame):
    """Three parents and a pair for each, from nine seeds."""
    s = seeded(x, 9)
    return Centers(s.cids[:3], s.pos[:3]), {i + 1: (s.pos[3 + 2 * i], s.pos[4 + 2 * i]) for i in range(3)}


def _projected(spark, sf_dir):
    x = pt.mix2(spark, sf_dir)
    return no.project(x, *_three(x))


query("projections", _PROJ)(lambda s, d: _projected(s, d).select("parent_cid", F.round("t", 6).alias("t")))

# ------------------------------------------------------------------ normality


def ad_sql(source: str, group: str, value: str) -> str:
    """Corrected statistic of each group."""
    q, lnq = nm.tail_sql("a")
    return f"""SELECT {group}, n, -n - s / n AS a2, (-n - s / n) * (1 + 4.0e0 / n - 25.0e0 / (n * n)) AS a2_star FROM (
SELECT {group}, max(n) AS n, sum((2 * i - 1) * CASE WHEN z < 0 THEN lq ELSE ln(1 - q) END + (2 * (n - i) + 1) * CASE WHEN z < 0 THEN ln(1 - q) ELSE lq END) AS s FROM (
SELECT *, {q} AS q, {lnq} AS lq FROM (SELECT {group}, ({value} - avg({value}) OVER w) / stddev_samp({value}) OVER w AS z, abs(({value} - avg({value}) OVER w) / stddev_samp({value}) OVER w) AS a,
count(*) OVER w AS n, row_number() OVER (PARTITION BY {group} ORDER BY {value}) AS i FROM ({source}) WINDOW w AS (PARTITION BY {group}))) GROUP BY {group})"""


_GROUPS = f"SELECT truth, x0 AS t FROM ({MIX2})"
_AD = f"SELECT truth, n, round(a2_star, 6) AS a2_star FROM ({ad_sql(_GROUPS, 'truth', 't')})"


def _groups(spark, sf_dir):
    return pt.wide(pt.mix2(spark, sf_dir), 2).select(F.col("truth").cast("long").alias("parent_cid"), F.col("x0").alias("t"))


def _as_truth(df: DataFrame) -> DataFrame:
    return df.select(F.col("parent_cid").cast("int").alias("truth"), "n", F.round("a2_star", 6).alias("a2_star"))


query("ad_by_cluster", _AD)(lambda s, d: _as_truth(no.by_cluster(_groups(s, d))))
query("ad_by_cluster_pandas", _AD)(lambda s, d: _as_truth(no.by_cluster(_groups(s, d), form="pandas")))
query("ad_by_rank", _AD)(lambda s, d: _as_truth(no.by_rank(_groups(s, d))))
def histogram_sql(source: str, bins: int = 4096) -> str:
    q, lnq = nm.tail_sql("a")
    return f"""SELECT truth, n, round((-n - s / n) * (1 + 4.0e0 / n - 25.0e0 / (n * n)), 6) AS a2_star FROM (SELECT truth, max(n) AS n,
sum(c * ((2 * mid - 1) * CASE WHEN z < 0 THEN lq ELSE ln(1 - q) END + (2 * (n - mid) + 1) * CASE WHEN z < 0 THEN ln(1 - q) ELSE lq END)) AS s FROM (SELECT *, {q} AS q, {lnq} AS lq FROM (
SELECT *, abs(z) AS a, top - (c - 1) / 2.0e0 AS mid FROM (SELECT truth, n, c, (cell + 0.5e0) * {16 / bins!r}e0 - 8 AS z, sum(c) OVER (PARTITION BY truth ORDER BY cell) AS top FROM (
SELECT truth, n, least(greatest(floor(((t - m) / sd + 8) * {bins / 16!r}e0), 0), {bins - 1}) AS cell, count(*) AS c FROM ({source}) JOIN (SELECT truth, count(*) AS n, avg(t) AS m, stddev_samp(t) AS sd FROM ({source}) GROUP BY 1) USING (truth) GROUP BY ALL)))) GROUP BY truth)"""


query("ad_histogram", histogram_sql(_GROUPS))(lambda s, d: _as_truth(no.by_histogram(_groups(s, d))))
_SLICES = _PROJ.replace("SELECT a.cid AS parent_cid, round(a.x0 * v0 + a.x1 * v1, 6) AS t", "SELECT CAST(a.cid * 4 + a.id % 4 AS BIGINT) AS slice, a.x0 * v0 + a.x1 * v1 AS t")
_SLICE_AD = f"SELECT CAST(slice // 4 AS BIGINT) AS parent_cid, n, CASE WHEN n >= 20 THEN a2_star END AS a2_star FROM ({ad_sql(_SLICES, 'slice', 't')})"


def one_task_each(points: DataFrame, bucket, m: int) -> DataFrame:
    """``points`` in m partitions, the rows of a bucket (0..m-1) alone in one: keys are chosen that the exchange deals so."""
    spark = points.sparkSession
    keys: dict[int, int] = {}
    for r in spark.range(64 * m).select("id", F.pmod(F.hash("id"), F.lit(m)).alias("p")).collect():
        keys.setdefault(r["p"], r["id"])
    key = F.element_at(F.array(*[F.lit(keys[b]).cast("long") for b in range(m)]), (bucket + 1).cast("int"))
    return points.withColumn("_key", key).repartition(m, "_key").drop("_key")


def _sliced(spark, sf_dir):
    """The kernel's slices, with one bucket of ids a task, so that other engines can repeat them."""
    x = pt.mix2(spark, sf_dir)
    parents, pairs = _three(x)
    return no.by_partition(one_task_each(x, F.col("id") % 4, 4), parents, pairs)


query("ad_by_partition", f"SELECT parent_cid, n, round(a2_star, 6) AS a2_star FROM ({_SLICE_AD})")(lambda s, d: _sliced(s, d).select("parent_cid", "n", F.round("a2_star", 6).alias("a2_star")))
_CRIT = 0.656
_VERDICT = {"majority": "2 * rej > dec", "any": "rej > 0", "all": "rej = dec", "max_stat": f"top > {_CRIT}", "mean_stat": f"mean > {_CRIT}"}
for _how in no.COMBINE:
    query(
        f"combine_{_how}",
        f"""SELECT parent_cid, n, dec AS n_decided, round({'top' if _how == 'max_stat' else 'mean'}, 6) AS a2_star, CASE WHEN dec > 0 THEN {_VERDICT[_how]} END AS reject FROM (
SELECT parent_cid, CAST(sum(n) AS BIGINT) AS n, CAST(coalesce(sum(n) FILTER (WHERE a2_star IS NOT NULL), 0) AS BIGINT) AS dec, coalesce(sum(n) FILTER (WHERE a2_star > {_CRIT}), 0) AS rej, max(a2_star) AS top,
sum(n * a2_star) / sum(n) FILTER (WHERE a2_star IS NOT NULL) AS mean FROM ({_SLICE_AD}) GROUP BY parent_cid)""",
    )(lambda s, d, h=_how: no.combine(_sliced(s, d), _CRIT, h).withColumn("a2_star", F.round("a2_star", 6)).drop("slices"))

_CONTROL = {
    "events.value": ("events", "value"), "orders.o_totalprice": ("orders", "o_totalprice"), "lineitem.l_quantity": ("lineitem", "l_quantity"), "customer.c_acctbal": ("customer", "c_acctbal"),
    "part.p_retailprice": ("part", "p_retailprice"), "part.p_size": ("part", "p_size"), "lineitem.l_discount": ("lineitem", "l_discount"), "documents.n_chars": ("documents", "n_chars"),
}


@query("ad_controls", " UNION ALL ".join(
    f"SELECT '{n}' AS control, n, round(a2_star, 4) AS a2_star FROM ({ad_sql(f'SELECT 1 AS g, {c} AS t FROM {t}', 'g', 't')})" for n, (t, c) in _CONTROL.items()
) + f" UNION ALL SELECT 'user.avg_value' AS control, n, round(a2_star, 4) AS a2_star FROM ({ad_sql('SELECT 1 AS g, avg(value) AS t FROM events GROUP BY user_id', 'g', 't')})")
def ad_controls(spark, sf_dir):
    """Columns that must be rejected, and one mean that must not."""
    out = None
    frames = [pt.table(spark, sf_dir, t).select(F.lit(n).alias("control"), F.col(c).alias("t")) for n, (t, c) in _CONTROL.items()]
    frames.append(pt.table(spark, sf_dir, "events").groupBy("user_id").agg(F.avg("value").alias("t")).select(F.lit("user.avg_value").alias("control"), "t"))
    for f in frames:
        out = f if out is None else out.unionByName(f)
    return nm.ad_by_group(out, "control", "t").select("control", "n", F.round("a2_star", 4).alias("a2_star"))


_KEYS = ("l_returnflag", "l_linestatus", "l_linenumber", "l_quantity", "l_discount", "l_tax", "l_suppkey", "l_partkey")
_CLUSTERINGS = " UNION ALL ".join(f"SELECT '{c}' AS clustering, count(*) AS clusters, max(n) AS largest FROM (SELECT count(*) AS n FROM lineitem GROUP BY {c})" for c in _KEYS)


@query("strategy_table", f"""SELECT clustering, clusters, CAST(largest AS BIGINT) AS largest, CAST(slots AS BIGINT) AS slots,
CASE WHEN clusters > slots AND largest * 64 < 0.66 * 1048576 THEN 'by_cluster' ELSE 'by_partition' END AS strategy FROM ({_CLUSTERINGS}), (SELECT unnest([8, 64]) AS slots)""")
def strategy_table(spark, sf_dir):
    """The rule on clusterings of the lines by one column each: how many clusters there are and how large the largest is."""
    t, sizes = pt.table(spark, sf_dir, "lineitem"), None
    for c in _KEYS:
        one = t.groupBy(c).agg(F.count(F.lit(1)).alias("n")).agg(F.lit(c).alias("clustering"), F.count(F.lit(1)).alias("clusters"), F.max("n").alias("largest"))
        sizes = one if sizes is None else sizes.unionByName(one)
    rows = [(*r, s, no.choose_strategy(r["clusters"], r["largest"] or 0, s, 1 << 20)) for r in sizes.collect() for s in (8, 64)]
    return spark.createDataFrame(rows, "clustering string, clusters long, largest long, slots long, strategy string")


# ------------------------------------------------------------------ the method on workloads


def _model_row(spark, model, k_real: int, name: str) -> DataFrame:
    led = model.ledger
    row = (name, k_real, model.k, model.rounds, model.k / max(1, k_real), led.total("reads"), led.total("reads", "check", "seed", "report"), led.total("distances"), led.total("tests"), led.total("shuffled"))
    return spark.createDataFrame([row], "workload string, k_real int, k_found int, rounds int, ratio double, reads long, other_reads long, distances long, tests long, shuffled long")


def _trace(spark, model, dims: int) -> DataFrame:
    """The history with one column a dimension, rounded."""
    h = model.history_df(spark)
    return h.select("round", "cid", "parent_cid", "role", *[F.round(F.col("pos")[j], 6).alias(f"x{j}") for j in range(dims)], "n", F.round("a2_star", 6).alias("a2_star"), "decision")


#: The printed method in the form that SQL can repeat: seeds by md5, test by cluster.
PLAIN = {"strategy": "by_cluster", "seeding": "md5"}
_TWO2, _TWO10 = seeds_sql(2, 2), seeds_sql(2, 10)
MIX10_5 = pt.mixture_sql("orders", "o_orderkey", 5, 10, 1.0)
query("split_round1", twins.history_sql(MIX2, 2, 1, _TWO2))(lambda s, d: _trace(s, gaussian_split(pt.mix2(s, d), max_rounds=1, **PLAIN), 2))
query("split_mix2_history", twins.history_sql(MIX2, 2, 9, _TWO2))(lambda s, d: _trace(s, gaussian_split(pt.mix2(s, d), max_rounds=9, **PLAIN), 2))
query("split_mix10_k5", twins.centers_sql(MIX10_5, 10, 7, _TWO10))(lambda s, d: frame(s, gaussian_split(pt.mix10(s, d, 5), max_rounds=7, **PLAIN).centers).drop("n"))
query("split_membership_bound", twins.history_sql(MIX2, 2, 7, _TWO2, bound=True))(lambda s, d: _trace(s, gaussian_split(pt.mix2(s, d), max_rounds=7, membership="bound", **PLAIN), 2))
query("split_k_init3")(lambda s, d: _model_row(s, gaussian_split(pt.mix10(s, d), partitions=4, k_init=3), 10, "k_init=3"))
for _k in (10, 20, 40, 80):
    query(f"split_mix10_k{_k}")(lambda s, d, k=_k: _model_row(s, gaussian_split(pt.mix10(s, d, k), partitions=8), k, f"mix10 k={k}"))
query("split_lineitem_k20")(lambda s, d: _model_row(s, gaussian_split(pt.mix10_large(s, d, 20), partitions=8), 20, "mix10 on lineitem, k=20"))
for _s in ("by_partition", "by_cluster", "by_rank", "histogram"):
    query(f"split_{_s}")(lambda s, d, st=_s: _model_row(s, gaussian_split(pt.mix10(s, d), partitions=4, strategy=st), 10, st))
query("split_moved")(lambda s, d: _model_row(s, gaussian_split(pt.mix10(s, d), partitions=4, settled="refine"), 10, "found centers move on"))
query("split_reopened")(lambda s, d: _model_row(s, gaussian_split(pt.mix10(s, d), partitions=4, reopen=0.25), 10, "grown clusters opened again"))
query("split_warmup")(lambda s, d: _model_row(s, gaussian_split(pt.mix10(s, d), partitions=4, warmup_fraction=0.3), 10, "warm-up on a sample"))
query("split_fused_rounds")(lambda s, d: _model_row(s, gaussian_split(pt.mix10(s, d), partitions=4, strategy="by_partition", fuse_rounds=True), 10, "refine, propose and test in one read"))
query("split_embeddings")(lambda s, d: gaussian_split(pt.embeddings(s, d), partitions=4).to_df(s).select("cid", "n", "reason"))
query("split_lineitem_capped")(lambda s, d: gaussian_split(pt.lineitem_box(s, d), partitions=4, max_k=24).to_df(s).select("cid", "n", "reason"))
query("split_documents")(lambda s, d: gaussian_split(pt.narrow(pt.doc_features(s, d), 4), partitions=4, max_k=64).to_df(s).select("cid", "n", "reason"))
query("split_pages")(lambda s, d: gaussian_split(pt.narrow(pt.page_features(s, d), 4), partitions=4, max_k=64).to_df(s).select("cid", "n", "reason"))
query("split_conversations")(lambda s, d: gaussian_split(pt.narrow(pt.conversation_features(s, d), 3), partitions=4, max_k=64).to_df(s).select("cid", "n", "reason"))


@query("split_documents_purity")
def split_documents_purity(spark, sf_dir):
    """How clusters of document features agree with the quality labels, where there are any."""
    x = pt.narrow(pt.doc_features(spark, sf_dir), 4)
    m = gaussian_split(x, partitions=4, max_k=64)
    told = pt.table(spark, sf_dir, "labels").where("quality IS NOT NULL").select(F.col("doc_id").alias("id"), F.col("quality").alias("truth"))
    return quality.agreement(m.predict(x).join(told, "id")).select(F.lit(m.k).alias("k"), *[F.round(c, 6).alias(c) for c in ("purity", "ari", "nmi")])


query("split_mix2_unequal")(lambda s, d: _model_row(s, gaussian_split(pt.mix2(s, d, weighted=True, spread=(4.0, 1.0)), partitions=4), 10, "unequal, stretched"))


@query("split_found_and_missed")
def split_found_and_missed(spark, sf_dir):
    """True clusters missed or doubled by each form of the method, for several mixtures."""
    rows = []
    forms = {"printed": {}, "moved": {"settled": "refine"}, "reopened": {"reopen": 0.25}, "bound": {"membership": "bound", "strategy": "by_cluster"}}
    for salt in ("m", "n"):
        x = pt.mix10(spark, sf_dir, 10, salt).repartition(8, "id").persist()
        try:
            truth = quality.truth_centers(x)
            held = Held.of(x)  # packed once for all forms
            try:
                for name, o in forms.items():
                    m = gaussian_split(held, **o)
                    got = quality.center_cover(truth, m.centers.pos)
                    rows.append((salt, name, m.k, m.rounds, got["missed"], got["doubled"], float(quality.avg_distance(held.rows, m.centers))))
            finally:
                held.release()
        finally:
            x.unpersist()
    return spark.createDataFrame(rows, "salt string, form string, k int, rounds int, missed int, doubled int, avg_distance double")


@query("split_by_event_type")
def split_by_event_type(spark, sf_dir):
    kinds = pt.table(spark, sf_dir, "events").select(F.col("event_id").alias("id"), "event_type")
    return split_groups(pt.mix2(spark, sf_dir).join(kinds, "id"), "event_type").select("event_type", "cid", "n")


@query("merge_close_centers")
def merge_close_centers(spark, sf_dir):
    x = pt.mix2(spark, sf_dir).persist()
    try:
        m = gaussian_split(x, partitions=4, alpha=0.05)
        rows = [("found", m.k), ("merged by distance", len(merge_close(m.centers, tau=6.0).cids)), ("merged by pair test", len(merge_close(m.centers, x, "gaussian_pair", 12.0).cids))]
    finally:
        x.unpersist()
    return spark.createDataFrame(rows, "step string, k int")


_SIZED = f"p AS MATERIALIZED ({MIX2}), c AS MATERIALIZED ({seeds_sql(16, 2)}), a AS MATERIALIZED ({assign_sql(2)}), z AS MATERIALIZED (SELECT c.cid, c.x0, c.x1, coalesce(g.n, 0) AS n FROM c LEFT JOIN (SELECT cid, count(*) AS n FROM a GROUP BY 1) g ON c.cid = g.cid)"


@query("merge_by_distance", f"""WITH RECURSIVE {_SIZED}, near AS (SELECT u.cid AS i, v.cid AS j FROM z u, z v WHERE {d2_sql(2, 'u', 'v')} <= 144), reach(i, j) AS (SELECT i, j FROM near UNION SELECT r.i, n.j FROM reach r JOIN near n ON r.j = n.i),
root AS (SELECT i, min(j) AS cid FROM reach GROUP BY i)
SELECT r.cid, round(sum(greatest(z.n, 1e-12) * z.x0) / sum(greatest(z.n, 1e-12)), 6) AS x0, round(sum(greatest(z.n, 1e-12) * z.x1) / sum(greatest(z.n, 1e-12)), 6) AS x1, CAST(sum(z.n) AS BIGINT) AS n FROM root r JOIN z ON z.cid = r.i GROUP BY r.cid""")
def merge_by_distance(spark, sf_dir):
    """Sixteen seeds with their sizes; those within 12 of one another become one."""
    x = pt.mix2(spark, sf_dir)
    c = seeded(x, 16)
    c.n = lloyd_pass(x, c).n
    return frame(spark, merge_close(c, tau=12.0))


@query("center_cover", f"""WITH p AS MATERIALIZED ({MIX2}), c AS MATERIALIZED ({seeds_sql(12, 2)}), t AS (SELECT truth, avg(x0) AS x0, avg(x1) AS x1 FROM p GROUP BY 1),
h AS (SELECT t.truth, count(n.cid) AS held FROM t LEFT JOIN (SELECT c.cid, t.truth FROM c, t QUALIFY row_number() OVER (PARTITION BY c.cid ORDER BY {d2_sql(2, 'c', 't')}, t.truth) = 1) n ON n.truth = t.truth GROUP BY 1)
SELECT CAST(count(*) AS INTEGER) AS k_true, 12 AS found, CAST(count(*) FILTER (WHERE held = 0) AS INTEGER) AS missed, CAST(count(*) FILTER (WHERE held > 1) AS INTEGER) AS doubled FROM h""")
def center_cover(spark, sf_dir):
    """Twelve seeds against the true centers."""
    x = pt.mix2(spark, sf_dir)
    got = quality.center_cover(quality.truth_centers(x), seeded(x, 12).pos)
    return spark.createDataFrame([(got["true"], got["found"], got["missed"], got["doubled"])], "k_true int, found int, missed int, doubled int")


@query("seeders")
def seeders(spark, sf_dir):
    """Average distance after one pass from each seeder's ten centers."""
    x = pt.mix2(spark, sf_dir)
    rows = []
    for name, c in (
        ("random", seed_centers(x, 10)), ("dsq", seed_centers(x, 10, "dsq")), ("dist", seed_centers(x, 10, "dist")), ("parallel_dsq", parallel_dsq(x, 10)),
        ("canopy", canopies(x, 30.0, 15.0)), ("pca", principal_pair(x, 2)),
    ):
        rows.append((name, len(c), float(quality.avg_distance(x, Centers(np.arange(1, len(c) + 1), c)))))
    return spark.createDataFrame(rows, "seeder string, k int, avg_distance double")


@query("seed_pairs_pca", f"""SELECT CAST(count(*) AS BIGINT) AS n, round(avg(x0) + v0 * st, 5) AS p0, round(avg(x1) + v1 * st, 5) AS p1, round(avg(x0) - v0 * st, 5) AS q0, round(avg(x1) - v1 * st, 5) AS q1 FROM ({MIX2}), (
SELECT u0 / len AS v0, u1 / len AS v1, sqrt(2 * lam / pi()) AS st FROM (SELECT *, CASE WHEN abs(b) >= abs(lam - a) THEN sign(b) ELSE sign(lam - a) END * b AS u0, CASE WHEN abs(b) >= abs(lam - a) THEN sign(b) ELSE sign(lam - a) END * (lam - a) AS u1, sqrt(b * b + (lam - a) * (lam - a)) AS len FROM (
SELECT a, b, (a + d) / 2 + sqrt((a - d) * (a - d) / 4 + b * b) AS lam FROM (SELECT var_samp(x0) AS a, covar_samp(x0, x1) AS b, var_samp(x1) AS d FROM ({MIX2}))))) GROUP BY v0, v1, st""")
def seed_pairs_pca(spark, sf_dir):
    """The pair on the principal axis of all points."""
    x = pt.mix2(spark, sf_dir)
    (p, q), n = principal_pair(x, 2), x.count()
    return spark.createDataFrame([(n, *[round(float(v), 5) for v in (*p, *q)])], "n long, p0 double, p1 double, q0 double, q1 double")


@query("seed_dsq")
def seed_dsq(spark, sf_dir):
    """Ten distance-weighted seeds, in the order drawn."""
    got = seed_centers(pt.mix2(spark, sf_dir), 10, "dsq")
    return spark.createDataFrame([(i + 1, *map(float, p)) for i, p in enumerate(got)], "nth int, x0 double, x1 double")


@query("reductions")
def reductions(spark, sf_dir):
    """k found after each reduction of dimensions, and k-means on a coreset against all points."""
    x = pt.mix10(spark, sf_dir, 5)
    rows = [(f"reduce_{m}", gaussian_split(reduce_dims(x, 3, m), partitions=4).k, None) for m in ("random", "pca", "variance")]
    y = pt.mix2(spark, sf_dir)
    start = pick(y, 10)
    rows.append(("kmeans all", 10, float(quality.avg_distance(y, kmeans(y, 10, 5, init=start)))))
    rows.append(("kmeans coreset", 10, float(quality.avg_distance(y, kmeans(coreset(y, 2.0), 10, 5, init=start)))))
    return spark.createDataFrame(rows, "method string, k int, avg_distance double")


# ------------------------------------------------------------------ sweep and criteria


def sweep_sql(source: str, k_max: int, dims: int) -> str:
    avgs = ", ".join(f"round(avg(x{j}), 6) AS x{j}" for j in range(dims))
    parts = [f"SELECT CAST({k} AS INTEGER) AS k, cid, count(*) AS n, {avgs} FROM ({assign_sql(dims, 'p', f'(SELECT * FROM s WHERE cid <= {k})')}) GROUP BY cid" for k in range(1, k_max + 1)]
    return f"WITH p AS MATERIALIZED ({source}), s AS MATERIALIZED ({seeds_sql(k_max, dims)}) " + " UNION ALL ".join(parts)


for _key in ("struct", "text"):

    @query(f"sweep_mix10_pass1_{_key}" if _key == "text" else "sweep_mix10_pass1", sweep_sql(MIX10, 5, 10))
    def sweep_pass1(spark, sf_dir, key=_key):
        x = pt.mix10(spark, sf_dir)
        pool = pick(x, 5, 0, "md5")
        rows = sweep_pass(x, {k: pool[:k] for k in range(1, 6)}, key)
        return rows.select("k", "cid", "n", *[F.round(F.col(f"s{j}") / F.col("n"), 6).alias(f"x{j}") for j in range(10)])


def swept_sql(source: str, ks: list[int], dims: int, passes: int) -> str:
    """Average distance of every k after ``passes`` passes of the sweep."""
    parts = [f"p AS MATERIALIZED ({source})", f"s AS MATERIALIZED ({seeds_sql(ks[-1], dims)})"]
    for k in ks:
        parts.append(f"c{k}_0 AS MATERIALIZED (SELECT * FROM s WHERE cid <= {k})")
        for i in range(passes):
            means = ", ".join(f"coalesce(m.x{j}, c.x{j}) AS x{j}" for j in range(dims))
            avgs = ", ".join(f"avg(x{j}) AS x{j}" for j in range(dims))
            near = twins.nearest(dims, f"c{k}_{i}")
            parts.append(f"c{k}_{i + 1} AS MATERIALIZED (SELECT c.cid, {means} FROM c{k}_{i} c LEFT JOIN (SELECT cid, {avgs} FROM ({near}) GROUP BY cid) m ON c.cid = m.cid)")
    rows = " UNION ALL ".join(f"SELECT {k} AS k, round(avg(sqrt(d)), 6) AS avg_distance FROM (SELECT min({d2_sql(dims)}) AS d FROM p CROSS JOIN c{k}_{passes} c GROUP BY p.id)" for k in ks)
    return f"WITH {', '.join(parts)} {rows}"


@query("sweep_passes10", swept_sql(MIX2, list(range(2, 15)), 2, 10))
def sweep_passes10(spark, sf_dir):
    """Every k from 2 to 14, ten passes, one read a pass for all."""
    x = pt.mix2(spark, sf_dir).persist()
    try:
        swept = k_sweep(x, 2, 14, 1, init="md5")
        rows = sweep_statistics(x, {k: c.pos for k, c in swept.items()}).groupBy("k").agg(F.round(F.sum("d") / F.sum("n"), 6).alias("avg_distance")).collect()
    finally:
        x.unpersist()
    return spark.createDataFrame(rows, "k int, avg_distance double")


for _top in (10, 14, 20, 40):

    @query(f"sweep_mix10_to{_top}")
    def sweep_to(spark, sf_dir, top=_top):
        """One pass over every k up to the top: distances a point, and average distance at the top."""
        x = pt.mix10(spark, sf_dir)
        led = cost.Ledger()
        got = k_sweep(x, 1, top, 1, 1, ledger=led)
        n = int(got[top].n.sum())
        return spark.createDataFrame([(top, n, led.total("reads"), led.total("distances") // n, led.total("shuffled"))], "k_max int, n long, reads long, distances_per_point long, shuffled long")


@query("criteria_scores", twins.criteria_sql(MIX2, list(range(2, 8)), 2, seeds_sql(7, 2)))
def criteria_scores(spark, sf_dir):
    """Score of each criterion at each k, for centers that are the first k seeds."""
    x = pt.mix2(spark, sf_dir)
    pool = seeded(x, 7).pos
    sets = {k: pool[:k] for k in range(2, 8)}
    stats = sweep_statistics(x, sets).collect()
    rows = [(c, k, float(v)) for c in CRITERIA if c != "gap" for k, v in choose(sets, stats, c)[1].items()]
    return spark.createDataFrame(rows, "criterion string, k int, score double").withColumn("score", F.round("score", 6))


@query("select_k")
def select_k_all(spark, sf_dir):
    """The k that each criterion picks after a sweep over ten clusters; ten reference sets for the gap."""
    x = pt.mix2(spark, sf_dir).persist()
    try:
        swept = k_sweep(x, 2, 14, 1, 6, init="dsq")
        sets = {k: c.pos for k, c in swept.items()}
        stats = sweep_statistics(x, sets).collect()
        rows = [(c, choose(sets, stats, c)[0]) for c in CRITERIA if c != "gap"]
        plain = k_sweep(x, 2, 14, 2, 6)
        rows.append(("gap", select_k(plain, x, "gap", references=10, passes=6)[0]))
    finally:
        x.unpersist()
    return spark.createDataFrame(rows, "criterion string, k int")


# ------------------------------------------------------------------ measures

_A10 = f"WITH p AS MATERIALIZED ({MIX2}), c AS MATERIALIZED ({seeds_sql(10, 2)}), a AS MATERIALIZED ({assign_sql(2)}) "


def _assigned(spark, sf_dir):
    x = pt.mix2(spark, sf_dir)
    return assign(x, seeded(x, 10))


@query("wcss", _A10 + "SELECT round((SELECT sum(d2) FROM a), 3) AS about_center, round(sum(v), 3) AS about_mean FROM (SELECT (var_pop(x0) + var_pop(x1)) * count(*) AS v FROM a GROUP BY cid)")
def wcss(spark, sf_dir):
    a = pt.wide(_assigned(spark, sf_dir), 2)
    per = a.groupBy("cid").agg(F.sum("d2").alias("d2"), ((F.var_pop("x0") + F.var_pop("x1")) * F.count(F.lit(1))).alias("v"))
    return per.agg(F.round(F.sum("d2"), 3).alias("about_center"), F.round(F.sum("v"), 3).alias("about_mean"))


query("avg_distance", _A10 + "SELECT round(avg(sqrt(d2)), 6) AS avg_distance FROM a")(lambda s, d: _assigned(s, d).agg(F.round(F.avg(F.sqrt("d2")), 6).alias("avg_distance")))
query("cluster_sizes", _A10 + "SELECT cid, count(*) AS n FROM a GROUP BY cid")(lambda s, d: _assigned(s, d).groupBy("cid").agg(F.count(F.lit(1)).alias("n")))
query("skew", _A10 + "SELECT count(*) AS k, max(n) AS largest, round(max(n) / avg(n), 6) AS skew FROM (SELECT count(*) AS n FROM a GROUP BY cid)")(
    lambda s, d: quality.skew(_assigned(s, d)).withColumn("skew", F.round("skew", 6))
)
query("agreement", _A10 + """, t AS (SELECT cid, truth, count(*) AS n FROM a GROUP BY 1, 2), r AS (SELECT cid, sum(n) AS a, max(n) AS top FROM t GROUP BY 1), q AS (SELECT truth, sum(n) AS b FROM t GROUP BY 1),
g AS (SELECT sum(n) AS m FROM t), s AS (SELECT (SELECT m FROM g) AS m, (SELECT sum(top) FROM r) AS top, (SELECT sum(a * (a - 1) / 2.0e0) FROM r) AS si, (SELECT sum(b * (b - 1) / 2.0e0) FROM q) AS sj,
(SELECT sum(n * (n - 1) / 2.0e0) FROM t) AS ij, (SELECT sum(CAST(n AS DOUBLE) / m * ln(CAST(n AS DOUBLE) * m / (CAST(a AS DOUBLE) * b))) FROM t JOIN r USING (cid) JOIN q USING (truth), g) AS mi,
(SELECT -sum(CAST(a AS DOUBLE) / m * ln(CAST(a AS DOUBLE) / m)) FROM r, g) AS ha, (SELECT -sum(CAST(b AS DOUBLE) / m * ln(CAST(b AS DOUBLE) / m)) FROM q, g) AS hb)
SELECT round(CAST(top AS DOUBLE) / m, 6) AS purity, round((ij - si * sj / (m * (m - 1) / 2.0e0)) / ((si + sj) / 2 - si * sj / (m * (m - 1) / 2.0e0)), 6) AS ari, round(mi / sqrt(ha * hb), 6) AS nmi FROM s""")(
    lambda s, d: quality.agreement(_assigned(s, d)).select(*[F.round(c, 6).alias(c) for c in ("purity", "ari", "nmi")])
)


@query("quality_split_vs_sweep")
def quality_split_vs_sweep(spark, sf_dir):
    """Average distance of the split and of ten-pass k-means at the same k (mean of three seeds), for three numbers of clusters."""
    rows = []
    for k in (10, 20, 40):
        x = pt.mix10(spark, sf_dir, k).repartition(8, "id").persist()
        try:
            m = gaussian_split(x, partitions=0)
            ours = quality.avg_distance(x, m.centers)
            base = float(np.mean([quality.avg_distance(x, kmeans(x, m.k, 10, seed=seed)) for seed in range(3)]))
            rows.append((k, m.k, float(ours), base, float(quality.improvement(base, ours))))
        finally:
            x.unpersist()
    return spark.createDataFrame(rows, "k_real int, k_found int, split double, kmeans double, improvement double")


@query("local_minimum_mix2")
def local_minimum_mix2(spark, sf_dir):
    """True clusters missed or doubled by ten-pass k-means at the true k and by the split, for several mixtures."""

    def run(salt: str) -> list[tuple]:
        x = pt.mix2(spark, sf_dir, salt=salt).repartition(4, "id").persist()
        try:
            truth = quality.truth_centers(x)
            got = [(name, quality.center_cover(truth, c)) for name, c in (("kmeans", kmeans(x, 10, 10).pos), ("split", gaussian_split(x).centers.pos))]
            return [(salt, name, g["found"], g["missed"], g["doubled"]) for name, g in got]
        finally:
            x.unpersist()

    rows = [r for one in together(spark, run, ("m", "n", "o")) for r in one]
    return spark.createDataFrame(rows, "salt string, method string, found int, missed int, doubled int")


@query("heap_probe")
def heap_probe(spark, sf_dir):
    """Peak bytes a point that the by-cluster test holds, measured in the task of each group, and the line through them."""
    v = pt.wide(pt.mix10(spark, sf_dir, 1), 10).select("id", F.col("x0").alias("t"))
    parts = v.withColumn("part", F.explode(F.array(*[F.lit(p) for p in (8, 4, 2, 1)]))).where(F.col("id") % F.col("part") == 0)

    def probe(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        import tracemalloc

        x = pdf["t"].to_numpy()
        tracemalloc.start()
        nm.anderson_darling(x)
        peak = tracemalloc.get_traced_memory()[1]
        tracemalloc.stop()
        return pd.DataFrame({"n": [len(x)], "peak": [float(peak)]})

    df = parts.groupBy("part").applyInPandas(probe, "n long, peak double")
    return df.agg(F.count(F.lit(1)).alias("sizes"), F.regr_slope("peak", "n").alias("bytes_per_point"), F.regr_r2("peak", "n").alias("r2"))


@query("cost_model_table", """SELECT l_suppkey, n, k, r AS rounds, 4 * r AS reads, 8 * n * k AS distances, 2 * k AS tests, n * k * k AS sweep_pass_distances
FROM (SELECT *, CAST(greatest(1, ceil(log2(k))) AS BIGINT) AS r FROM (SELECT l_suppkey, count(*) AS n, count(DISTINCT l_partkey) AS k FROM lineitem WHERE l_partkey IS NOT NULL GROUP BY 1))""")
def cost_model_table(spark, sf_dir):
    """What a run and a sweep pass would cost for each supplier's lines, were its parts the clusters."""
    lines = pt.table(spark, sf_dir, "lineitem").where("l_partkey IS NOT NULL")
    size = lines.groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("l_partkey").alias("k"))
    m, w = cost.cost_columns("split", F.col("n"), F.col("k")), cost.cost_columns("sweep_pass", F.col("n"), F.col("k"))
    return size.select("l_suppkey", "n", "k", *[m[c].alias(c) for c in ("rounds", "reads", "distances", "tests")], w["distances"].alias("sweep_pass_distances"))


@query("memory_model_table", """SELECT source, k, round(s / 150.0e0, 3) AS points, round(8 * s / 150.0e0, 3) AS one_cluster, round(8 * s / 150.0e0 / k, 3) AS equal_clusters, round(8 * 67108864 / 150.0e0, 3) AS split
FROM (SELECT source, CAST(sum(strlen(coalesce(text, ''))) AS BIGINT) AS s, count(DISTINCT coalesce(lang, '')) AS k FROM documents GROUP BY 1)""")
def memory_model_table(spark, sf_dir):
    """The model for each source's bytes of text, with a cluster for each of its languages."""
    text = pt.table(spark, sf_dir, "documents").groupBy("source").agg(F.sum(F.octet_length(F.coalesce("text", F.lit(""))).cast("long")).alias("s"), F.count_distinct(F.coalesce("lang", F.lit(""))).alias("k"))
    model = cost.memory_model(F.col("s"), 10, F.col("k"))
    return text.select("source", "k", *[F.round(v if isinstance(v, Column) else F.lit(v), 3).alias(c) for c, v in model.items()])


@query("published_fits", """SELECT l_returnflag, round(regr_intercept(v, k), 2) AS intercept, round(regr_slope(v, k), 4) AS slope, round(regr_r2(v, k), 6) AS r2, round(regr_slope(ln(v), ln(k)), 6) AS exponent
FROM (SELECT l_returnflag, l_quantity AS k, l_extendedprice AS v FROM lineitem WHERE l_quantity > 0 AND l_extendedprice > 0) GROUP BY 1""")
def published_fits(spark, sf_dir):
    """The line and the exponent of growth that the published seconds are described by, for price against quantity by return flag."""
    df = pt.table(spark, sf_dir, "lineitem").where("l_quantity > 0 AND l_extendedprice > 0").select("l_returnflag", F.col("l_quantity").cast("double").alias("k"), F.col("l_extendedprice").cast("double").alias("v"))
    return df.groupBy("l_returnflag").agg(
        F.round(F.regr_intercept("v", "k"), 2).alias("intercept"), F.round(F.regr_slope("v", "k"), 4).alias("slope"), F.round(F.regr_r2("v", "k"), 6).alias("r2"),
        F.round(F.regr_slope(F.log("v"), F.log("k")), 6).alias("exponent"),
    )
