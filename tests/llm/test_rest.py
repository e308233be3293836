"""Operators 6 and 7, and the pipeline stage by stage."""

import numpy as np
import pandas as pd
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

import corpus_pipeline as cp
from gausplit.llm import decontam as dc
from gausplit.llm import quality_fm as fm
from gausplit.llm.jaccard_join import jaccard_components
from gausplit.llm.line_dedup import dedup_lines

SF = "/root/testdata/sf0.01"


def slow_alignment(a, b):
    h = np.zeros((len(a) + 1, len(b) + 1), int)
    for i, x in enumerate(a, 1):
        for j, y in enumerate(b, 1):
            h[i, j] = max(0, h[i - 1, j - 1] + (2 if x == y else -1), h[i - 1, j] - 1, h[i, j - 1] - 1)
    return h.max()


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 4), min_size=1, max_size=12), st.lists(st.lists(st.integers(1, 4), min_size=15, max_size=15), min_size=1, max_size=3))
def test_alignment(item, rows):
    got = dc.align(np.array(item, np.uint64), np.array(rows, np.uint64))
    assert got.tolist() == [slow_alignment(item, r) for r in rows]


@pytest.mark.parametrize("budget", [1 << 20, 600])
def test_leaks(spark, budget):
    rng = np.random.default_rng(2)
    vocab = [f"w{i}" for i in range(400)]
    glue = ["the", "of", "and", "in"]
    text = lambda n: " ".join(rng.choice(vocab + glue * 60, n))
    bench = [(i, text(40)) for i in range(8)] + [(100, None), (101, "too short"), (102, "")]
    bench.append((103, bench[0][1]))
    edited = bench[1][1].split()
    for k in range(2, 40, 7):
        edited[k] = "changed"
    del edited[20]
    docs = [(i, text(300)) for i in range(30)]
    docs += [(200, text(50) + "\n" + bench[0][1].upper() + ". " + text(30)), (201, text(20) + " " + " ".join(edited) + " " + text(9)), (202, None), (203, ""), (204, "of the and in " * 200)]
    docs += [(300 + i, bench[2][1] + " " + text(20)) for i in range(40)] + [(300, bench[2][1])]
    d = spark.createDataFrame(docs, "doc_id long, text string").repartition(3)
    b = spark.createDataFrame(bench, "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]): r["score"] for r in dc.leaks(d, b, budget).collect()}
    assert set(got) == {(200, 0), (200, 103), (201, 1), *((300 + i, 2) for i in range(40))}
    assert got[200, 0] == 1.0 and 0.5 < got[201, 1] < 1
    kept = dc.clean(d.selectExpr("*", "doc_id AS score"), b, budget)
    assert sorted(r["doc_id"] for r in kept.collect()) == [*range(30), 202, 203, 204] and kept.columns == ["doc_id", "text", "score"]
    assert dc.leaks(d.limit(0), b).count() == 0 and dc.leaks(d, b.limit(0)).count() == 0


@pytest.mark.parametrize(("size", "excerpt"), [(100, 40), (59, 30)])
def test_much_copied_excerpt(spark, size, excerpt):
    item = [f"w{i}" for i in range(size)]
    docs = [(i, f"x{i} y{i} " + " ".join(item[10 : 10 + excerpt]) + f" z{i}") for i in range(60)] + [(100, " ".join(item[10:30]))]
    d = spark.createDataFrame(docs, "doc_id long, text string")
    b = spark.createDataFrame([(7, " ".join(item))], "item_id long, text string")
    got = {r["doc_id"]: r["score"] for r in dc.leaks(d, b).collect()}
    assert set(got) == set(range(60)) and all(v == pytest.approx(excerpt / size) for v in got.values())
    assert [r["doc_id"] for r in dc.clean(d, b).collect()] == [100]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 4), min_size=1, max_size=12), st.lists(st.lists(st.integers(1, 9), min_size=15, max_size=15), min_size=1, max_size=3))
def test_bound_is_safe(item, rows):
    item, rows = np.array(item, np.uint64), np.array(rows, np.uint64)
    assert (dc.bound(item, rows) >= dc.align(item, rows)).all()


def test_many_entries_in_parts(monkeypatch):
    items = dc.Items([0, 1], ["a b c d e f g h", "c d e f g h i j"])
    from gausplit.llm import bytekit as bk

    h, first = dc.words(*bk.texts(pa.array(["a b c d e f g h", None, "x a b c d e", "c d e f g h i j k"])))
    want = dc.find(items, bk.Table(items.keys), h, first)
    monkeypatch.setattr(dc, "ENTRIES", 1)
    assert want and dc.find(items, bk.Table(items.keys), h, first) == want


def test_machine_identity():
    rng = np.random.default_rng(0)
    m = fm.Machine(rng.normal(size=(50, fm.STATS)))
    m.v = rng.normal(size=m.v.shape)
    index, val = rng.choice(m.size, 12, replace=False), rng.normal(size=12)
    out, _ = m.raw(index, val, np.array([0, 5, 12]))
    for row, (a, z) in enumerate(((0, 5), (5, 12))):
        want = sum(m.v[index[i]] @ m.v[index[j]] * val[i] * val[j] for i in range(a, z) for j in range(i + 1, z))
        assert out[row] == pytest.approx(want)


def test_quality_is_learned(spark):
    got = fm.op7_quality_fm(spark, SF).toPandas().merge(pd.read_parquet(f"{SF}/labels.parquet"))
    held = got[got.held_out]
    assert (held.predicted == held.quality).mean() > 0.93
    again = fm.op7_quality_fm(spark, SF).toPandas()
    assert np.allclose(again.sort_values("doc_id").score, fm.op7_quality_fm(spark, SF).toPandas().sort_values("doc_id").score)


def test_quality_edges(spark):
    d = spark.createDataFrame([(1, None), (2, ""), (None, "a b"), (3, "x" * 100000), (3, "x" * 100000)], "doc_id long, text string")
    none = spark.createDataFrame([], "doc_id long, quality int")
    rows = fm.score(d, fm.train(d, none)).collect()
    assert len(rows) == 5 and all(r["score"] == 0.5 and r["predicted"] == 0 for r in rows)
    some = spark.createDataFrame([(1, 1), (2, 0), (2, 1), (3, 0), (4, None)], "doc_id long, quality int")
    rows = fm.score(d, fm.train(d, some)).collect()
    assert len(rows) == 5 and all(0 <= r["score"] <= 1 for r in rows)
    assert fm.score(d.limit(0), None).count() == 0


def test_statistics_shape():
    texts = pa.array(["", "One two\nTHREE!! 4", None])
    from gausplit.llm import bytekit as bk

    x, (h, first) = fm.statistics(*bk.texts(texts))
    assert x.shape == (3, fm.STATS) and first.tolist() == [0, 0, 4, 4] and np.isfinite(x).all()


def test_pipeline_stages(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, ids = docs.columns, {}
    for k, (name, stage) in enumerate(cp.STAGES):
        before = docs
        stage(spark, docs, SF).write.parquet(f"{tmp_path}/{k}")
        docs = spark.read.parquet(f"{tmp_path}/{k}")
        if k < len(cp.STAGES) - 1:
            assert docs.columns == columns
        ids[name] = [r["doc_id"] for r in docs.select("doc_id").collect()]
        if name == "line_dedup":
            want = {r["doc_id"]: r["text"] for r in dedup_lines(before.select("doc_id", "text")).collect()}
            assert {r["doc_id"]: (r["text"], r["n_chars"]) for r in docs.collect()} == {i: (t, len(t)) for i, t in want.items()}
        if name == "ngram_jaccard":
            groups = jaccard_components(before.select("doc_id", "text")).collect()
            assert sorted(ids[name]) == sorted({r["component_id"] for r in groups})
        if name == "decontamination":
            leaked = {r["doc_id"] for r in dc.leaks(before, spark.read.parquet(f"{SF}/benchmark.parquet")).collect()}
            assert leaked and set(ids[name]) == {r["doc_id"] for r in before.select("doc_id").collect()} - leaked
    assert len(ids["quality_rules"]) > 850 and sorted(ids["line_dedup"]) == sorted(ids["quality_rules"])
    assert set(ids["packing"]) == set(ids["decontamination"])
    assert cp.run(spark, SF).count() == docs.count()
