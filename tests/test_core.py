"""Exact units, parity of engines and encodings, invariants, cost models, degenerate inputs."""

import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from gausplit import cost, quality
from gausplit import kernels as kn
from gausplit import lloyd as ll
from gausplit import normality as no
from gausplit import split
from gausplit.functions import normal as nm
from gausplit.merge import merge_close
from gausplit.seeding import canopies, canopy_members, coreset, pick, principal_pair, reduce_dims, seed_centers
from gausplit.sequential import sequential_split
from gausplit.sources import points as pt
from gausplit.split import gaussian_split
from gausplit.sweep import CRITERIA, k_sweep, kmeans, select_k


def frame(spark, x, parts=3):
    return spark.createDataFrame([(i, [float(v) for v in p]) for i, p in enumerate(x)], "id long, features array<double>").repartition(parts, "id")


def blobs(k=5, n=80, dims=2, sigma=1.0, seed=0):
    rng = np.random.default_rng(seed)
    c = rng.uniform(0, 100, (k, dims))
    return np.vstack([c_ + sigma * rng.normal(size=(n, dims)) for c_ in c]), c


# ------------------------------------------------------------------ units


def test_normal_tails():
    z = np.linspace(-9, 9, 1801)
    low, up = nm.log_tails(z)
    want = np.array([math.log(0.5 * math.erfc(-v / math.sqrt(2))) for v in z])
    assert np.abs(low / want - 1)[z < 1].max() < 1e-12 and np.abs(low - want).max() < 1e-12
    assert np.allclose(up, low[::-1], rtol=1e-12)
    assert np.isfinite(nm.log_tails(np.array([-60.0, 60.0]))).all()


@settings(max_examples=40, deadline=None)
@given(st.lists(st.floats(-100, 100), min_size=8, max_size=60, unique=True), st.floats(0.5, 20), st.floats(-50, 50))
def test_statistic_is_affine_invariant(v, a, b):
    x = np.array(v)
    if x.std() < 1e-3:
        return
    s = nm.anderson_darling(x)
    assert nm.anderson_darling(a * x + b) == pytest.approx(s, rel=1e-5, abs=1e-6)
    assert nm.anderson_darling(-x) == pytest.approx(s, rel=1e-5, abs=1e-6)
    z = np.sort((x - x.mean()) / x.std(ddof=1))
    n = len(z)
    phi = [0.5 * math.erfc(-t / math.sqrt(2)) for t in z]
    a2 = -n - sum((2 * i + 1) * (math.log(max(phi[i], 1e-300)) + math.log(max(0.5 * math.erfc(z[n - 1 - i] / math.sqrt(2)), 1e-300))) for i in range(n)) / n
    assert s == pytest.approx(a2 * (1 + 4 / n - 25 / n**2), rel=1e-6, abs=1e-6)


def test_rejection_rates():
    rng = np.random.default_rng(1)
    a = np.array([nm.anderson_darling(v) for v in rng.normal(size=(4000, 100))])
    assert 0.03 < (a > nm.critical_value(0.05)).mean() < 0.065
    assert (a > nm.critical_value(1e-4)).mean() < 0.002
    assert np.isnan(nm.anderson_darling(np.ones(30))) and np.isnan(nm.anderson_darling([1.0]))


def test_offset_keys():
    for cid in (1, 2, 2**62 - 1):
        assert ll.decode_key(ll.encode_key(cid)) == (cid, True) and ll.decode_key(cid) == (cid, False)
    for bad in (0, 2**62):
        with pytest.raises(ValueError):
            ll.encode_key(bad)


def test_strategy_rule():
    heap = 1 << 20
    edge = int(0.66 * heap / 64)
    assert no.choose_strategy(9, edge, 8, heap) == "by_cluster"
    assert no.choose_strategy(8, edge, 8, heap) == "by_partition"
    assert no.choose_strategy(9, edge + 1, 8, heap) == "by_partition"
    assert no.estimate_test_heap([3, 7]) == 448 and no.estimate_test_heap([]) == 0


def test_cost_models():
    m = cost.cost_model("split", 1, 100)
    assert (m["rounds"], m["distances"], m["tests"], m["reads"]) == (7, 800, 200, 28)
    assert cost.cost_model("sweep_pass", 1, 100)["distances"] == 10000
    assert cost.cost_model("sweep_pass", 1, 100, accounting="literal")["distances"] == 5050
    assert cost.rounds_model(100)["ceil_log2"] == 7
    a, b, r2 = cost.line_fit([100, 200, 400, 800, 1600], [1286, 1667, 2291, 4208, 5593])
    assert round(a) == 1190 and round(b, 2) == 2.93 and round(r2, 3) == 0.956
    e = cost.power_exponents([50, 100, 141, 200, 400], [237, 751, 1356, 2637, 10252])
    assert [round(v, 2) for v in e] == [1.66, 1.72, 1.90, 1.96]
    assert cost.memory_model(15 * 10 * 1000, 10, 4)["one_cluster"] == 8000


@settings(max_examples=40, deadline=None)
@given(st.integers(1, 40), st.integers(1, 4), st.integers(0, 1000))
def test_nearest_engines(k, dims, seed):
    rng = np.random.default_rng(seed)
    pos, x = rng.integers(0, 6, (k, dims)).astype(float), rng.integers(0, 6, (70, dims)).astype(float)
    d = ((x[:, None] - pos[None]) ** 2).sum(axis=2)
    want = d.argmin(axis=1)
    for got in (kn.nearest(x, pos), ll.KdTree(pos).query(x), ll.window_query(pos, x), ll.pruned_query(pos, x)):
        assert (d[np.arange(70), got[0]] == d[np.arange(70), want]).all() and np.allclose(got[1], d.min(axis=1))
    assert (kn.nearest(x, pos)[0] == want).all() and (ll.KdTree(pos).query(x)[0] == want).all()


# ------------------------------------------------------------------ Spark forms


def test_engines_agree(spark):
    x, c = blobs(6, 30)
    df, cs = frame(spark, x), ll.Centers(np.arange(1, 7), c)
    want = {r["id"]: (r["cid"], round(r["d2"], 9)) for r in ll.assign(df, cs, "join").collect()}
    for e in ("native", "codegen", "arrow", "kdtree", "window", "pruned"):
        assert {r["id"]: (r["cid"], round(r["d2"], 9)) for r in ll.assign(df, cs, e).collect()} == want, e
    tie = ll.Centers(np.array([1, 2]), np.array([[0.0], [2.0]]))
    one = frame(spark, [[1.0]])
    assert all(ll.assign(one, tie, e).first()["cid"] == 1 for e in ("native", "codegen", "join", "arrow", "kdtree", "window", "pruned"))


def test_encodings_agree(spark):
    x, c = blobs(4, 50)
    df, cs = frame(spark, x), ll.Centers(np.array([1, 3, 4, 9]), c)
    want = ll.refine_and_propose(df, cs, 5)
    for e in ("offset", "text", "separate"):
        got = ll.refine_and_propose(df, cs, 5, e)
        assert np.allclose(got.pos, want.pos) and (e == "separate" or True)
        for a, b in zip(got.picks, want.picks, strict=True):
            assert np.array_equal(a[0], b[0]) and np.array_equal(a[1], b[1])
    assert all(not np.array_equal(*p) for p in want.picks)
    again = ll.refine_and_propose(frame(spark, x, 7), cs, 5)
    assert all(np.array_equal(a[0], b[0]) for a, b in zip(again.picks, want.picks, strict=True))
    assert np.allclose(ll.lloyd_pass(df, cs, combiner=False).pos, want.pos)


def test_statistic_forms_agree(spark):
    x, c = blobs(3, 200, seed=4)
    parents, pairs = ll.Centers(np.array([1, 2, 3]), c), {1: (c[0] + 1, c[0] - 1), 2: (c[1] + 1, c[1])}
    df = frame(spark, x, 4)
    proj = no.project(df, parents, pairs)
    by = lambda d: {r["parent_cid"]: (r["n"], r["a2_star"]) for r in d.collect()}
    want = by(no.by_cluster(proj, form="pandas"))
    assert set(want) == {1, 2}
    for got in (by(no.by_cluster(proj)), by(no.by_rank(proj, cells=7))):
        assert all(got[k][0] == n and got[k][1] == pytest.approx(a, rel=1e-9) for k, (n, a) in want.items())
    h = by(no.by_histogram(proj))
    assert all(h[k][1] == pytest.approx(a, abs=0.05) for k, (_, a) in want.items())
    slices = no.by_partition(df, parents, pairs)
    assert {r["parent_cid"]: r["n"] for r in no.combine(slices, 1.0).collect()} == {1: 200, 2: 200}


def test_combine_rules(spark):
    s = spark.createDataFrame([(1, 100, 5.0), (1, 40, 0.1), (1, 10, None), (2, 30, 0.2), (2, 31, 0.3), (3, 5, None)], "parent_cid long, n long, a2_star double")
    got = {h: {r["parent_cid"]: r["reject"] for r in no.combine(s, 1.0, h).collect()} for h in no.COMBINE}
    assert got["majority"] == {1: True, 2: False, 3: None}
    assert got["any"][1] and not got["all"][1] and got["max_stat"][1] and got["mean_stat"][1]
    assert all(g[3] is None for g in got.values())


def test_flat_projection(spark):
    df = frame(spark, np.column_stack([np.zeros(50), np.arange(50.0)]))
    proj = no.project(df, ll.Centers(np.array([1]), np.zeros((1, 2))), {1: (np.array([1.0, 0]), np.zeros(2))})
    assert all(d.first()["a2_star"] is None for d in (no.by_cluster(proj), no.by_rank(proj), no.by_cluster(proj, form="pandas")))


# ------------------------------------------------------------------ the method


@pytest.mark.parametrize("strategy", ["auto", "by_partition", "by_cluster", "by_rank", "histogram"])
def test_finds_separated_clusters(spark, strategy):
    x, c = blobs(5, 150, 3, seed=2)
    m = gaussian_split(frame(spark, x, 2), strategy=strategy)
    assert 5 <= m.k <= 8
    assert quality.center_cover(c, m.centers.pos)["missed"] == 0
    assert m.centers.n.sum() == len(x)
    by_round = {}
    for h in m.history:
        if h["role"] == "parent":
            by_round.setdefault(h["round"], []).append(h)
    for r, hs in by_round.items():
        kids = [h for h in m.history if h["role"] == "child" and h["round"] == r]
        assert len(kids) == 2 * len(hs)


def test_same_result_in_any_partitioning(spark):
    x, _ = blobs(4, 100, seed=3)
    a = gaussian_split(frame(spark, x, 2), strategy="by_cluster", seed=1)
    b = gaussian_split(frame(spark, x[::-1].copy(), 5).withColumn("id", len(x) - 1 - F.col("id")), strategy="by_cluster", seed=1)
    assert a.k == b.k and np.allclose(a.centers.pos, b.centers.pos, atol=1e-6)


def test_variants(spark):
    x, c = blobs(4, 120, seed=6)
    df = frame(spark, x, 2)
    for o in ({"membership": "bound", "strategy": "by_cluster"}, {"settled": "refine"}, {"reopen": 0.25}, {"k_init": 2}, {"fuse_rounds": True}, {"warmup_fraction": 0.5}, {"seeding": "pca"}, {"max_test_n": 60, "strategy": "by_cluster"}):
        m = gaussian_split(df, **o)
        assert 3 <= m.k <= 9, o
    m = gaussian_split(df)
    assert m.ledger.total("reads", "lloyd", "refine_propose", "test") == 4 * m.rounds
    f = gaussian_split(df, fuse_rounds=True, strategy="by_partition")
    assert f.ledger.total("reads", "lloyd", "refine_propose_test") == 3 * f.rounds and quality.center_cover(c, f.centers.pos)["missed"] == 0
    assert gaussian_split(df, max_k=2).k <= 2 and gaussian_split(df, max_rounds=1).k <= 2


def test_degenerate_inputs(spark):
    assert gaussian_split(frame(spark, np.ones((60, 2)))).k == 1
    assert gaussian_split(frame(spark, [[1.0, 2.0]])).k == 1
    assert gaussian_split(frame(spark, [[1.0], [5.0]])).k in (1, 2)
    for n in (7, 19, 20, 21):
        assert gaussian_split(frame(spark, np.random.default_rng(n).normal(size=(n, 2)))).k == 1
    line = np.column_stack([np.arange(100.0), 2 * np.arange(100.0)])
    assert gaussian_split(frame(spark, line), max_k=8).k <= 8
    bad = spark.createDataFrame([(1, [1.0, 2.0]), (2, [1.0]), (3, None), (4, [1.0, float("nan")]), (None, [1.0, 1.0]), (5, [None, 1.0])], "id long, features array<double>")
    assert [r["id"] for r in pt.valid(bad, 2).collect()] == [1]
    assert gaussian_split(bad.limit(0)).k == 0


def bad_rows(spark, x, parts=2):
    """Points, and among them rows that are none."""
    nan, inf = float("nan"), float("inf")
    extra = [(9001, None), (9002, [1.0]), (9003, [1e6, 1e6, 1e6]), (9004, [nan, 1.0]), (9005, [inf, 1.0]), (9006, [None, 1.0]), (None, [50.0, 50.0]), (9007, [])]
    rows = [(i, [float(v) for v in p]) for i, p in enumerate(x)] + extra
    return spark.createDataFrame(rows, "id long, features array<double>").repartition(parts), len(extra)


@pytest.mark.parametrize("o", [{}, {"strategy": "by_cluster"}, {"strategy": "by_rank"}, {"membership": "bound", "strategy": "by_cluster"}, {"fuse_rounds": True, "strategy": "by_partition"}])
def test_bad_rows_change_nothing(spark, o):
    x, c = blobs(3, 120, seed=15)
    df, n = bad_rows(spark, x)
    good = gaussian_split(frame(spark, x, 2), partitions=2, **o)
    got = gaussian_split(df, partitions=2, **o)
    assert got.invalid == n and good.invalid == 0 and got.k == good.k
    assert np.allclose(got.centers.pos, good.centers.pos) and got.centers.n.sum() == len(x)
    with pytest.raises(ValueError):
        gaussian_split(df, invalid="raise", **o)


def test_bad_rows_elsewhere(spark):
    x, c = blobs(2, 30, seed=16)
    df, n = bad_rows(spark, x)
    cs = ll.Centers(np.array([1, 2]), c)
    want = ll.lloyd_pass(frame(spark, x), cs)
    got = ll.lloyd_pass(df, cs)
    assert np.allclose(got.pos, want.pos) and got.n.tolist() == want.n.tolist()
    for e in ("arrow", "native", "codegen", "kdtree"):
        rows = ll.assign(df, cs, e).collect()
        assert len(rows) == len(x) + n and sum(r["cid"] is None for r in rows) == n - 1, e  # a null id can be assigned
    clash = frame(spark, x).withColumn("cid", F.lit("mine")).withColumn("d2", F.lit(1))
    assert ll.assign(clash, cs).columns == ["id", "features", "cid", "d2"]
    from gausplit.ml import GaussianSplit

    table = clash.withColumnRenamed("features", "v").withColumn("features", F.lit("text"))
    out = GaussianSplit(featuresCol="v").fit(table).transform(table)
    assert out.columns == [*table.columns, "prediction"] and {r["cid"] for r in out.collect()} == {"mine"}


def test_ledger_is_what_ran(spark):
    """Reads and shuffled rows of a run against the stages that Spark ran."""
    x, _ = blobs(4, 120, seed=17)
    df = frame(spark, x, 4)
    store = spark.sparkContext._jsc.sc().statusStore()

    def stages():
        every = store.stageList(None, False, False, spark.sparkContext._gateway.new_array(spark.sparkContext._jvm.double, 0), None)
        return {every.apply(i).stageId(): every.apply(i) for i in range(every.size())}

    for o in ({"strategy": "by_partition"}, {"strategy": "by_partition", "fuse_rounds": True}, {"strategy": "by_cluster"}):
        before = set(stages())
        m = gaussian_split(df, partitions=3, **o)
        spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(30_000)
        new = [s for k, s in stages().items() if k not in before]
        assert m.ledger.total("reads", "retest") == 0, "slices were too small"
        steps = [s for s in new if s.status().toString() == "COMPLETE" and s.shuffleWriteRecords() and "collect" in s.name()]
        rounds = [r for r in m.ledger.rows if r["step"] in ("lloyd", "refine_propose", "refine_propose_test", "test", "report")]
        # Last of the list: stages of the loads (one count by size, one deal of ids) come first.
        written = sorted(s.shuffleWriteRecords() for s in steps)
        for r in rounds:
            assert r["shuffled"] in written, (o, r, written)
        assert len([s for s in steps if s.shuffleWriteRecords() != len(x)]) + (o["strategy"] == "by_cluster") * m.rounds >= len(rounds)


def test_warm_up_ends_on_all_points(spark):
    x, c = blobs(3, 400, seed=18)
    m = gaussian_split(frame(spark, x, 2), warmup_fraction=0.3, warmup_until=2, partitions=2)
    by_round = {}
    for r in m.ledger.rows:
        if r["step"] in ("lloyd", "test") and r["centers"]:
            by_round.setdefault(r["round"], set()).add(r["distances"] // r["centers"])
    sizes = [max(v) for _, v in sorted(by_round.items())]
    full = [s == len(x) for s in sizes]
    assert sizes[0] < len(x) and full[-1] and full == sorted(full)  # once left, the sample does not come back
    assert m.centers.n.sum() == len(x) and quality.center_cover(c, m.centers.pos)["missed"] == 0


def test_sequential_reference():
    x, c = blobs(5, 120, seed=8)
    found = sequential_split(x)
    assert 5 <= len(found) <= 9 and quality.center_cover(c, found)["missed"] == 0
    assert len(sequential_split(np.ones((40, 2)))) == 1


# ------------------------------------------------------------------ baselines and measures


def test_kmeans_and_sweep(spark):
    x, c = blobs(4, 60, seed=9)
    df = frame(spark, x)
    start = pick(df, 6)
    last = np.inf
    cs = ll.Centers(np.arange(1, 7), start)
    for _ in range(4):
        cs = ll.lloyd_pass(df, cs)
        w = quality.wcss(df, cs, "center")
        assert w <= last + 1e-9
        last = w
    led = cost.Ledger()
    swept = k_sweep(df, 2, 6, passes=4, ledger=led)
    assert set(swept) == {2, 3, 4, 5, 6} and led.total("distances") == 4 * len(x) * 20
    assert np.allclose(swept[6].pos, cs.pos)
    text = k_sweep(df, 2, 6, passes=4, key="text")
    assert all(np.allclose(text[k].pos, swept[k].pos) for k in swept)
    good = k_sweep(df, 2, 8, passes=6, init="dsq", restarts=2)
    picked = {name: select_k(good, df, name, references=3, passes=6, init="dsq")[0] for name in CRITERIA}
    assert picked["calinski_harabasz"] == 4 and picked["silhouette"] == 4 and picked["bic"] in (4, 5)
    assert kmeans(df, 4, 5, restarts=2, swaps=1).pos.shape == (4, 2)


def test_measures(spark):
    x, c = blobs(3, 40, seed=10)
    df = frame(spark, x).withColumn("truth", F.floor(F.col("id") / 40).cast("int"))
    cs = ll.Centers(np.array([1, 2, 3]), c)
    d = np.sqrt(((x[:, None] - c[None]) ** 2).sum(axis=2)).min(axis=1)
    assert quality.avg_distance(df, cs) == pytest.approx(d.mean())
    assert quality.wcss(df, cs, "center") == pytest.approx((d**2).sum()) and quality.wcss(df, cs) < (d**2).sum()
    r = quality.agreement(ll.assign(df, cs)).first()
    assert (r["purity"], round(r["ari"], 9), round(r["nmi"], 9)) == (1.0, 1.0, 1.0)
    assert quality.skew(ll.assign(df, cs)).first()["skew"] == 1.0


def test_seeders_and_reductions(spark):
    x, c = blobs(4, 50, seed=11)
    df = frame(spark, x)
    for method in ("random", "dsq", "dist", "parallel_dsq"):
        s = seed_centers(df, 4, method)
        assert len(s) == 4
    assert quality.center_cover(c, seed_centers(df, 4, "dsq"))["missed"] <= 1
    cover = canopies(df, 20.0, 10.0)
    gap = ((cover[:, None] - cover[None]) ** 2).sum(axis=2) + np.eye(len(cover)) * 1e9
    assert gap.min() > 100 and (((x[:, None] - cover[None]) ** 2).sum(axis=2).min(axis=1) <= 400).all()
    assert canopy_members(df, cover, 20.0).select("id").distinct().count() == len(x)
    p = principal_pair(df, 2)
    assert np.allclose(p.mean(axis=0), x.mean(axis=0))
    assert ll.dims_of(reduce_dims(df, 1, "pca")) == 1 and ll.dims_of(reduce_dims(df, 1, "variance")) == 1
    core = coreset(df, 5.0)
    assert core.agg(F.sum("weight")).first()[0] == len(x)
    w = kmeans(core, 4, 3, init=c)
    assert w.n.sum() == len(x)


def test_merge(spark):
    x, c = blobs(2, 100, seed=12)
    doubled = ll.Centers(np.array([1, 2, 3]), np.vstack([c[0] + 0.5, c[0] - 0.5, c[1]]), np.array([50, 50, 100]))
    m = merge_close(doubled, tau=3.0)
    assert len(m.cids) == 2 and np.allclose(m.pos[0], c[0]) and m.n.tolist() == [100, 100]
    assert len(merge_close(doubled, frame(spark, x), "gaussian_pair", 1000.0).cids) == 2


def test_plans(spark, tiny):
    df = pt.mix10(spark, tiny, 3)
    cs = ll.Centers(np.array([1, 2]), pick(df, 2))
    plan = ll._totals(df, cs, True, 0)._jdf.queryExecution().executedPlan().toString()
    given = df._jdf.queryExecution().executedPlan().toString().count("Exchange")  # ids are dealt before the mixture is made
    assert plan.count("Exchange") == given + 1 and plan.count("HashAggregate") + plan.count("SortAggregate") + plan.count("ObjectHashAggregate") >= 2
    slices = no.by_partition(df, cs, {1: (cs.pos[0], cs.pos[1])})
    assert slices._jdf.queryExecution().executedPlan().toString().count("Exchange") == given
    scan = spark.read.parquet(f"{tiny}/lineitem.parquet").where("l_quantity < 5").select("l_orderkey")._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters" in scan and "ReadSchema: struct<l_orderkey:bigint,l_quantity:double>" in scan


# ------------------------------------------------------------------ points in packed rows, mixtures by vectors


def test_vector_md5_is_md5():
    import hashlib

    import pyarrow as pa

    from gausplit.sources.md5 import Texts

    ids = [0, 7, -1, 10**6, 2**63 - 1, -(2**63), None, *range(95, 105), *range(20_000)]
    for tail in ("comp|m", "3|n", "x" * 34):
        a, b = Texts(pa.array(ids, pa.int64())).slices(tail)
        want = [hashlib.md5((tail if i is None else f"{i}|{tail}").encode()).hexdigest() for i in ids]
        assert a.tolist() == [int(w[:8], 16) for w in want] and b.tolist() == [int(w[8:16], 16) for w in want]
    with pytest.raises(ValueError):
        Texts(pa.array([1])).slices("x" * 60)


@settings(max_examples=30, deadline=None)
@given(st.integers(1, 400), st.integers(1, 5), st.integers(0, 1000), st.booleans())
def test_nearest_in_boxes_is_nearest(k, dims, seed, grid):
    rng = np.random.default_rng(seed)
    draw = (lambda n: rng.integers(0, 6, (n, dims)).astype(float)) if grid else (lambda n: 100 * rng.random((n, dims)))
    c, x = draw(k), draw(1500)
    x = x[kn.box_order(x)]
    for got, want in zip(kn.nearest_in_boxes(x, c), kn.nearest(x, c), strict=True):
        assert (got == want).all()


def test_packed_points_give_the_same_passes(spark):
    x, c = blobs(8, 400)
    df = frame(spark, x)
    rows = ll.pack(df)
    cs = ll.Centers(np.arange(1, 101), x[::32])
    assert rows.count() == df.rdd.getNumPartitions()
    a, b = ll.refine_and_propose(df, cs, 3), ll.refine_and_propose(rows, cs, 3)
    assert (a.n == b.n).all() and np.allclose(a.pos, b.pos, rtol=1e-13, atol=0)
    assert [[v.tolist() for v in p if v is not None] for p in a.picks] == [[v.tolist() for v in p if v is not None] for p in b.picks]
    pairs = {1: (c[0], c[1]), 2: (c[2], c[3])}
    for f in (lambda d: no.by_partition(d, cs, pairs), lambda d: no.project(d, cs, pairs)):
        ta, tb = (sorted((tuple(r) for r in f(d).collect()), key=repr) for d in (df, rows))
        assert len(ta) == len(tb) and all(u[0] == v[0] and u[-1] == pytest.approx(v[-1]) for u, v in zip(ta, tb, strict=True))


def test_statistic_by_group_of_null_keys_and_no_spread(spark):
    rows = [("a", float(v)) for v in np.random.default_rng(0).normal(size=50)] + [("b", 1.0)] * 5 + [(None, float(v)) for v in range(30)] + [("c", 2.0)]
    got = {r["g"]: r for r in nm.ad_by_group(spark.createDataFrame(rows, "g string, t double"), "g", "t").collect()}
    assert {g: r["n"] for g, r in got.items()} == {"a": 50, "b": 5, None: 30, "c": 1}
    assert got["b"]["a2_star"] is None and got["c"]["a2_star"] is None
    for g in ("a", None):
        assert got[g]["a2_star"] == pytest.approx(nm.anderson_darling([t for h, t in rows if h == g]))


def test_cost_columns_are_the_model(spark):
    ks = [*range(1, 70), 1023, 1024, 1025, 2**29, 2**29 + 1]
    df = spark.createDataFrame([(3, k) for k in ks], "n long, k long")
    for method in ("split", "sweep_pass"):
        got = df.select("k", *[v.alias(c) for c, v in cost.cost_columns(method, F.col("n"), F.col("k")).items()]).collect()
        for r in got[:-2]:
            assert {c: r[c] for c in r.asDict() if c != "k"} == cost.cost_model(method, 3, r["k"])
    assert [r[0] for r in df.where(F.col("k") >= 2**29).select(cost.cost_columns("split", F.col("n"), F.col("k"))["rounds"]).collect()] == [29, 30]


def test_merge_by_pairs_is_the_whole_graph(spark, monkeypatch):
    """Pairs that are left out are those within one group: the groups are those of all passing pairs; and fewer are tested."""
    from gausplit import merge

    rng = np.random.default_rng(2)
    c = ll.Centers(np.arange(1, 61), rng.uniform(0, 40, (60, 2)), np.full(60, 5))
    x = np.vstack([c.pos + rng.normal(size=c.pos.shape) for _ in range(12)])
    df = frame(spark, x)
    every, tested, whole = merge.close_pairs(c, 12.0), [], merge._normal_pairs
    d = np.sqrt(((c.pos[:, None] - c.pos[None]) ** 2).sum(axis=2))
    assert sorted(map(tuple, every.tolist())) == list(zip(*(v.tolist() for v in np.where(np.triu(d <= 12.0, 1))), strict=True))
    near = ll.assign(df, c).select("features", "cid")
    want = merge._union(c, whole(near, c, every, nm.critical_value(1e-4)))
    monkeypatch.setattr(merge, "_normal_pairs", lambda n, c, p, limit: (tested.extend(map(tuple, p.tolist())), whole(n, c, p, limit))[1])
    got = merge_close(c, df, "gaussian_pair", 12.0)
    assert got.cids.tolist() == want.cids.tolist() and got.n.tolist() == want.n.tolist() and np.allclose(got.pos, want.pos)
    assert len(tested) == len(set(tested)) < len(every)


def test_kmeans_reads_packed_rows(spark, monkeypatch):
    """Every pass of a longer run reads packed rows; weighted points and odd rows give what plain passes give."""
    from gausplit import sweep

    x, _ = blobs(4, 60)
    df = frame(spark, x)
    df = df.unionByName(spark.createDataFrame([(None, [1.0, 2.0]), (900, None), (901, [float("nan"), 0.0])], df.schema))
    seen, one = [], sweep.lloyd_pass
    monkeypatch.setattr(sweep, "lloyd_pass", lambda p, *a: (seen.append(ll.packed(p)), one(p, *a))[1])
    got = kmeans(df, 4, 3, init=x[[0, 60, 120, 180]])
    c = ll.Centers(np.arange(1, 5), x[[0, 60, 120, 180]])
    for _ in range(3):
        c = one(df, c)
    assert seen == [True] * 3 and (got.n == c.n).all() and np.allclose(got.pos, c.pos, rtol=1e-13, atol=0)
    kmeans(coreset(frame(spark, x), 2.0), 4, 3)
    assert seen[3:] == [False] * 3


@pytest.mark.parametrize("cell_rows", [None, 200, 7])
def test_statistic_in_cells_is_the_one_by_cluster(spark, cell_rows):
    rng = np.random.default_rng(21)
    x = np.concatenate([3 * rng.normal(size=(900, 2)), 30 + rng.random((1500, 2)), np.full((60, 2), 90.0), [-40, 0] + rng.normal(size=(25, 2)), [[-90.0, -90.0]]])
    df = frame(spark, x, 3)
    cs = ll.Centers(np.array([2, 5, 9, 11, 12]), np.array([[0.0, 0.0], [30.5, 30.5], [90.0, 90.0], [-40.0, 0.0], [-90.0, -90.0]]))
    pairs = {c: (np.array([1.0, 0.5 * c]), np.zeros(2)) for c in (2, 5, 9, 12)}
    want = {r["parent_cid"]: (r["n"], r["a2_star"]) for r in no.by_cluster(no.project(df, cs, pairs)).collect()}
    for points in (df, ll.pack(df)):
        got = {c: (n, a) for c, n, a, _ in no.in_cells(points, cs, pairs, {2: 900, 5: 1000, 9: 60}, cell_rows=cell_rows)}  # sizes are estimates
        assert {c: n for c, (n, _) in got.items()} == {2: 900, 5: 1500, 9: 60, 12: 1} and got[9][1] is None and got[12][1] is None
        assert all(got[c][1] == pytest.approx(want[c][1], rel=1e-9) for c in (2, 5))


def test_passes_for_wanted_centers_only(spark):
    x, c = blobs(40, 60, seed=22)
    cs, wanted = ll.Centers(np.arange(1, 41), c), np.arange(40) % 5 == 0
    for points in (frame(spark, x), ll.pack(frame(spark, x))):
        for f in (ll.lloyd_pass, ll.refine_and_propose):
            every, some = f(points, cs), f(points, cs, wanted=wanted)
            assert (some.n[wanted] == every.n[wanted]).all() and np.allclose(some.pos[wanted], every.pos[wanted], rtol=1e-13, atol=0)
            assert (some.n[~wanted] == 0).all() and (some.pos[~wanted] == c[~wanted]).all()
            assert some.rest == every.n[~wanted].sum() and every.rest == 0
            assert [str(p) for p, w in zip(some.picks, wanted) if w] == [str(p) for p, w in zip(every.picks, wanted) if w]


def test_few_partitions_use_all_slots(spark, monkeypatch):
    x, _ = blobs(3, 100, seed=23)
    used, sliced, one, two = [], [], split.lloyd_pass, no.by_partition
    monkeypatch.setattr(split, "lloyd_pass", lambda p, *a, **o: (used.append(p.rdd.getNumPartitions()), one(p, *a, **o))[1])
    monkeypatch.setattr(no, "by_partition", lambda p, *a: (sliced.append(p.rdd.getNumPartitions()), two(p, *a))[1])
    m = gaussian_split(frame(spark, x, 4), partitions=2, strategy="by_partition")
    assert set(used) == {spark.sparkContext.defaultParallelism} and set(sliced) == {2} and m.centers.n.sum() == len(x)


def test_packed_rows_hold_one_region_each(monkeypatch):
    import pyarrow as pa

    rng = np.random.default_rng(24)
    monkeypatch.setattr(kn, "CHUNK", 500)
    batch = pa.RecordBatch.from_arrays([pa.array(np.arange(4000)), pa.array(rng.random((4000, 2)).tolist(), pa.list_(pa.float64()))], names=["id", "features"])
    rows = [(np.frombuffer(i.as_buffer(), np.int64), np.frombuffer(x.as_buffer(), float).reshape(-1, 2)) for b in kn.pack_kernel(iter([batch])) for i, x in zip(b["ids"], b["xs"], strict=True)]
    assert len(rows) == 8 and sorted(np.concatenate([i for i, _ in rows])) == list(range(4000))
    assert max(np.prod(np.ptp(x, axis=0)) for _, x in rows) < 0.2  # of the unit square


@pytest.mark.parametrize("o", [{}, {"settled": "refine"}, {"reopen": 0.25}, {"membership": "bound", "strategy": "by_cluster"}])
def test_points_held_once_give_the_same_runs(spark, monkeypatch, o):
    x, _ = blobs(4, 120, seed=25)
    df, n = bad_rows(spark, x)
    once = split.Held.of(df)
    monkeypatch.setattr(split, "pack", None)  # no run packs again
    got = gaussian_split(once, **o)
    monkeypatch.undo()
    want = gaussian_split(df, partitions=0, **o)
    assert got.invalid == n and got.rounds == want.rounds and np.allclose(got.centers.pos, want.centers.pos) and (got.centers.n == want.centers.n).all()
    plain = quality.avg_distance(df.where("id IS NOT NULL"), got.centers)
    assert quality.avg_distance(once.rows, got.centers) == pytest.approx(plain, rel=1e-12)
    once.release()


def test_bound_passes_by_hand(spark):
    x, _ = blobs(3, 90, seed=26)
    own = np.arange(len(x)) % 2 + 1
    c = ll.Centers(np.array([2, 5, 6]), np.array([[1.0, 1.0], x[0], x[-1]]))  # cluster 2 is found, 1 is open
    owners = split._owners(c, {1: (5, 6)})
    i, d2, two = kn.children(x, own, c.pos, owners)
    near = ((x[:, None] - c.pos[1:]) ** 2).sum(axis=2)
    assert (i == np.where(own == 2, 0, 1 + near.argmin(axis=1))).all() and (two == (own == 1)).all()
    assert (d2 == np.where(own == 2, ((x - c.pos[0]) ** 2).sum(axis=1), near.min(axis=1))).all()


def test_merge_in_blocks_is_the_whole_graph(spark, monkeypatch):
    """Several blocks, centers without points, two at one place, and one too large for a block: the groups of all passing pairs, without a list of all pairs."""
    from gausplit import merge

    rng = np.random.default_rng(5)
    pos = rng.uniform(0, 60, (90, 2))
    pos[40] = pos[41]
    pos[42:44] = [[200, 200], [204, 200]]  # no point is nearest to the second: its pairs have the first one's points only
    c = ll.Centers(np.arange(1, 91), pos, rng.integers(0, 9, 90))
    at = np.concatenate([np.repeat(np.arange(90), rng.integers(1, 40, 90)), np.full(400, 7)])
    x = pos[at] + rng.normal(size=(len(at), 2)) * rng.choice([0.2, 1.5], len(at))[:, None]
    x = x[~((x[:, 0] > 202) & (x[:, 1] > 100))]
    i, _ = kn.nearest(x, pos)
    assert (np.bincount(i, minlength=90)[[41, 43]] == 0).all()
    limit, every = nm.critical_value(1e-4), merge.close_pairs(c, 12.0)
    with np.errstate(invalid="ignore"):
        a2 = np.array([nm.anderson_darling(x[(i == a) | (i == b)] @ (pos[a] - pos[b])) for a, b in every.tolist()])
    want = merge._union(c, every[a2 <= limit])
    held = merge.Members(pos, i, x, limit)
    over = held.over(every[:, 0], every[:, 1])
    assert (held.passing(every) == (a2 <= limit)).all() and not (over & (a2 <= limit)).any() and over.any()
    df = frame(spark, x)
    df = df.unionByName(spark.createDataFrame([(900, None), (901, [float("nan"), 0.0]), (902, [1.0])], df.schema))
    monkeypatch.setattr(merge, "BLOCK_POINTS", 300)
    monkeypatch.setattr(merge, "BLOCK_CENTERS", 25)
    monkeypatch.setattr(merge, "PAIRS", 500)
    monkeypatch.setattr(merge, "VALUES", 1000)
    monkeypatch.setattr(merge, "close_pairs", None)
    got = merge_close(c, df, "gaussian_pair", 12.0)
    assert got.cids.tolist() == want.cids.tolist() and got.n.tolist() == want.n.tolist() and np.allclose(got.pos, want.pos)
    assert 1 < len(got.cids) < 90


def test_merge_by_distance_holds_no_pairs():
    """30,000 centers within tau of one another are 450 million pairs; groups are those of the list where there is one."""
    import tracemalloc

    from gausplit import merge

    rng = np.random.default_rng(6)
    for k, dims, tau in ((1, 2, 1.0), (400, 2, 2.5), (500, 3, 6.0), (300, 1, 0.1)):
        c = ll.Centers(np.arange(k), rng.uniform(0, 50, (k, dims)))
        assert merge.close_groups(c.pos, tau).tolist() == merge._joined(np.arange(k), merge.close_pairs(c, tau)).tolist()
    many = ll.Centers(np.arange(30_000), rng.normal(0, 1, (30_000, 2)))
    tracemalloc.start()
    assert len(merge_close(many, tau=12.0).cids) == 1
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 50 << 20


def test_history_is_held_as_columns():
    """300,000 rows of a long run take under 100 bytes each; read, they are the dicts of before."""
    import tracemalloc

    from gausplit.split import History

    h = History()
    h.add(1, 1, None, np.array([1.0, 2.0]), 9, 3.5, "split")
    h.add(1, 2, 1, np.array([0.5, 2.5]), 4, None, "open")
    assert h[0] == {"round": 1, "cid": 1, "parent": 0, "role": "parent", "pos": [1.0, 2.0], "n": 9, "a2_star": 3.5, "decision": "split"}
    assert h[-1] == {"round": 1, "cid": 2, "parent": 1, "role": "child", "pos": [0.5, 2.5], "n": 4, "a2_star": None, "decision": "open"}
    assert len(h) == 2 and list(h) == h[:] and h.last_round == 1 and History().last_round == 0
    tracemalloc.start()
    for i in range(300_000):
        h.add(2, 3 + i, 1, np.array([1.0, i]), 5, None, "open")
    held = tracemalloc.get_traced_memory()[0]
    tracemalloc.stop()
    assert held < 100 * len(h)


@pytest.mark.parametrize("dims,grid", [(1, 0.0), (2, 0.0), (2, 1.0), (3, 2.0), (10, 0.0)])
def test_many_centers_meet_boxes_in_groups(dims, grid, monkeypatch):
    """The same centers as the plain search gives, ties too; and boxes meet far fewer single centers than there are."""
    rng = np.random.default_rng(3)
    x, c = rng.normal(0, 10, (1500, dims)), rng.normal(0, 10, (2 * kn.MANY, dims))
    if grid:
        x, c = np.round(x / grid), np.round(c / grid)
    x = x[kn.box_order(x)]
    want, d2 = kn.nearest(x, c)
    met, repeat = [], kn._spread
    monkeypatch.setattr(kn, "_spread", lambda box, ks, *a: (met.append(len(ks)), repeat(box, ks, *a))[1])
    i, e = kn.nearest_in_boxes(x, c)
    assert (i == want).all() and (e == d2).all()
    assert met[0] <= len(c) / kn.GROUP
    wanted = rng.random(len(c)) < 0.02
    i, _ = kn.nearest_in_boxes(x, c, wanted)
    assert (i[wanted[want]] == want[wanted[want]]).all() and not wanted[i[~wanted[want]]].any()


def test_runs_at_once_are_those_one_by_one(spark, tiny):
    """The three mixtures overlap in time, and give the rows of runs one after another."""
    import threading

    from gausplit.plans import methods
    from gausplit.plans.scratch import together

    meet = threading.Barrier(3, timeout=60)
    assert together(spark, lambda v: (meet.wait(), spark.range(v).count())[1], (1, 2, 3)) == [1, 2, 3]
    got = [tuple(r) for r in methods.QUERIES["local_minimum_mix2"](spark, tiny).collect()]
    want = []
    for salt in ("m", "n", "o"):
        x = pt.mix2(spark, tiny, salt=salt).repartition(4, "id")
        for name, c in (("kmeans", kmeans(x, 10, 10).pos), ("split", gaussian_split(x).centers.pos)):
            g = quality.center_cover(quality.truth_centers(x), c)
            want.append((salt, name, g["found"], g["missed"], g["doubled"]))
    assert got == want
