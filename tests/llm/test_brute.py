"""Queries that SQL cannot express, whole, against plain versions on small tables; odd rows in every pipeline stage."""

import math
import re
import zlib

import duckdb
import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

import corpus_pipeline as cp
from gausplit.llm import bytekit as bk
from gausplit.llm import decontam as dc
from gausplit.llm import quality_fm as fm
from gausplit.llm.common import WORD
from gausplit.llm.line_dedup import OP1_SQL
from tests.llm.test_jaccard import brute as jaccard_brute
from tests.llm.test_models import brute_base, brute_kn

SF = "/root/testdata/sf0.001"
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def words(text):
    return re.findall(r"[0-9A-Za-z\x80-\U0010ffff]+", text or "")


def low(w):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in w)


def best_alignment(item, doc):
    """Smith-Waterman over the whole document, a row at a time."""
    h, best = np.zeros(len(doc) + 1, int), 0
    steps = np.arange(len(doc) + 1)
    for w in item:
        d = np.where(doc == w, 2, -1) + h[:-1]
        up = np.maximum(np.concatenate([[0], d]), h - 1)
        h = np.maximum(np.maximum.accumulate(np.maximum(up, 0) + steps) - steps, 0)
        best = max(best, int(h.max()))
    return best


def leaks_brute(docs, items):
    names: dict[str, int] = {}
    code = lambda t: np.array([names.setdefault(low(w), len(names) + 1) for w in words(t)])
    coded = [(i, code(t)) for i, t in docs]
    out = {}
    for k, t in items:
        it = code(t)
        if len(it) < 4:
            continue
        for i, d in coded:
            s = best_alignment(it, d) if len(d) else 0
            if s >= len(it) or s >= 60:
                out[i, k] = s / (2 * len(it))
    return out


def test_decontam_brute(spark):
    docs = [(r["doc_id"], r["text"]) for r in pq.read_table(f"{SF}/documents.parquet").to_pylist()]
    items = [(r["item_id"], r["text"]) for r in pq.read_table(f"{SF}/benchmark.parquet").to_pylist()][:40]
    odd = [(9001, None), (9002, ""), (9003, items[0][1]), (9003, items[0][1]), (9004, ("of the " * 3000) + items[1][1])]
    d = spark.createDataFrame(docs + odd, "doc_id long, text string").repartition(3)
    got = {(r["doc_id"], r["item_id"]): r["score"] for r in dc.leaks(d, spark.createDataFrame(items, "item_id long, text string")).collect()}
    assert got == pytest.approx(leaks_brute(docs + odd[:3] + odd[4:], items))
    assert len(got) > 4 and (9004, items[1][0]) in got


def test_machine_brute(spark):
    """Scores of the query's path: inputs word by word, pairs one by one."""
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text")
    m = fm.train(docs, spark.read.parquet(f"{SF}/labels.parquet").select("doc_id", "quality"))
    rows = {r["doc_id"]: r for r in fm.score(docs, m).collect()}
    for r in [r for r in docs.collect() if 20 < len(r["text"]) < 900][:6]:
        text = r["text"]
        w = [low(x).encode() for x in re.findall(WORD, text)]
        slots: dict[int, float] = {}
        for x in w:
            h = int(bk.span_hash(np.frombuffer(x, np.uint8), np.array([0]), np.array([len(x)]))[0])
            slots[h >> 51] = slots.get(h >> 51, 0) + 1
        norm = math.sqrt(sum(slots.values()))
        x = {k: math.sqrt(v) / norm for k, v in slots.items()}
        stat = fm.statistics(*bk.texts(pa.array([text])))[0][0]
        for j, v in enumerate(stat):
            x[fm.SLOTS + j * fm.BINS + int(np.searchsorted(m.edges[j], v, "right"))] = 0.5
            x[fm.SLOTS + fm.STATS * fm.BINS + j] = float(np.clip((v - m.mean[j]) / m.dev[j], -4, 4) / 4)
        z = m.bias + sum(m.w[i] * v for i, v in x.items())
        keys = list(x)
        z += sum(float(m.v[a] @ m.v[b]) * x[a] * x[b] for i, a in enumerate(keys) for b in keys[i + 1 :])
        got = rows[r["doc_id"]]
        assert got["score"] == pytest.approx(1 / (1 + math.exp(-max(-30.0, min(30.0, z)))), rel=1e-6)
        assert got["predicted"] == int(got["score"] >= 0.7) and got["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2)


def percentile(v, q):
    v = sorted(v)
    at = q * (len(v) - 1)
    lo = int(at)
    return v[lo] + (v[min(lo + 1, len(v) - 1)] - v[lo]) * (at - lo)


def kept_brute(rows, labels, below=12.0, above=8.0, floor=0.02, tail=0.005, least=100):
    """Ids that the base rules and the bands keep: model, medians, deviations and limits from their definitions."""
    score = brute_kn([(t or "").encode() for _, t, _ in rows], 4)
    fine, by = {}, {}
    for i, t, lang in rows:
        n, _, _, _, again = brute_base(t)
        if n >= 20 and 100 * again <= 30 * n:
            fine[i] = (lang or "", score((t or "").encode()))
            by.setdefault(lang or "", []).append(round(fine[i][1], 3))
    band = {}
    for lang, v in by.items():
        mid = percentile(v, 0.5)
        band[lang] = mid, max(floor, 1.4826 * percentile([abs(x - mid) for x in v], 0.5))
    z = {i: (e - band[lang][0]) / band[lang][1] for i, (lang, e) in fine.items()}

    def limits(ids):
        good = [round(z[i], 2) for i in ids if labels.get(i) == 1]
        bad = [round(z[i], 2) for i in ids if labels.get(i) == 0]
        if len(good) < least:
            return None
        lo, hi = percentile(good, tail), percentile(good, 1 - tail)
        share = lambda side, v: sum(map(side, v)) / len(v) if v else 0.0
        lower, higher = (lambda x: x < lo), (lambda x: x > hi)
        return (lo if share(lower, bad) > share(lower, good) else -below, hi if share(higher, bad) > share(higher, good) else above)

    every = limits(list(z)) or (-below, above)
    per = {lang: limits([i for i in z if fine[i][0] == lang]) or every for lang in by}
    return {i for i in z if per[fine[i][0]][0] <= z[i] <= per[fine[i][0]][1]}


@pytest.fixture(scope="module")
def small(tmp_path_factory):
    """A folder of tables small enough for plain versions."""
    path = tmp_path_factory.mktemp("small")
    t = pq.read_table("/root/testdata/sf0.01/documents.parquet").slice(0, 260)
    rows = [r for r in t.to_pylist() if len(r["text"]) < 2500]
    pq.write_table(pa.Table.from_pylist(rows, schema=t.schema), f"{path}/documents.parquet")
    ids = {r["doc_id"] for r in rows}
    # More labels than the table has: enough for limits.
    labels = [{"doc_id": i, "quality": int(i % 7 != 0), "toxic": 0} for i in sorted(ids)]
    pq.write_table(pa.Table.from_pylist(labels), f"{path}/labels.parquet")
    items = pq.read_table("/root/testdata/sf0.01/benchmark.parquet").slice(0, 40)
    pq.write_table(items, f"{path}/benchmark.parquet")
    return str(path)


def test_pipeline_brute(spark, small, tmp_path):
    """Every stage of the pipeline against a plain version of it on what its predecessor kept."""
    from gausplit import _tokenizer_assets
    from tokenizers import Tokenizer

    docs = spark.read.parquet(f"{small}/documents.parquet")
    labels = {r["doc_id"]: r["quality"] for r in pq.read_table(f"{small}/labels.parquet").to_pylist()}
    items = [(r["item_id"], r["text"]) for r in pq.read_table(f"{small}/benchmark.parquet").to_pylist()]
    rows_of = lambda d: sorted((r["doc_id"], r["text"], r["lang"]) for r in d.collect())
    con = duckdb.connect()
    for k, (name, stage) in enumerate(cp.STAGES):
        before = rows_of(docs)
        stage(spark, docs, small).write.parquet(f"{tmp_path}/{k}")
        docs = spark.read.parquet(f"{tmp_path}/{k}")
        after = rows_of(docs) if name != "packing" else None
        ids = {r[0] for r in after} if after else set()
        if name == "quality_rules":
            assert ids == kept_brute(before, labels) and len(before) > len(ids) > 100
        elif name == "line_dedup":
            con.register("documents", pa.table({"doc_id": [r[0] for r in before], "text": [r[1] for r in before]}))
            want = dict(con.sql(f"SELECT doc_id, kept_sha256 FROM ({OP1_SQL})").fetchall())
            import hashlib

            assert {r[0]: hashlib.sha256(r[1].encode()).hexdigest() for r in after} == want
        elif name == "ngram_jaccard":
            groups = jaccard_brute([(r[0], r[1]) for r in before])
            assert ids == {int(d) if c is None else c for d, _, c, _ in groups} and len(after) == len(ids) < len(before)
        elif name == "decontamination":
            assert ids == {r[0] for r in before} - {i for i, _ in leaks_brute([(r[0], r[1]) for r in before], items)}
        else:
            tok = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
            want = {r[0]: [*tok.encode(r[1], add_special_tokens=False).ids, 0] for r in before}
            got = docs.collect()
            for r in got:
                piece = want[r["doc_id"]][r["start"] : r["start"] + r["length"]]
                assert r["ids_crc32"] == zlib.crc32(np.array(piece, "<u4").tobytes()) and r["doc_tokens"] == len(want[r["doc_id"]])
            assert sum(r["length"] for r in got) == sum(map(len, want.values()))
    assert sorted(map(tuple, cp.run(spark, small).select("doc_id", "start", "length").collect())) == sorted((r["doc_id"], r["start"], r["length"]) for r in got)


ODD = [
    (None, "word " * 30, "en", None, None), (1, None, None, None, None), (2, "", "en", "s", 0), (2, "", "en", "s", 0), (3, "same line\n" * 40, None, "s", 1),
    (4, "a b c d e f g", "xx", "s", 1), (4, "a b c d e f g", "xx", "s", 1), (5, "q" * 70_000, "en", "s", 70_000), (6, "\x00 \U0001f600 <|endoftext|>", "en", "s", 5),
]


@pytest.mark.parametrize("k", range(len(cp.STAGES)))
def test_stages_take_odd_rows(spark, small, k):
    """Nulls in any column, empty and long texts, ties and repeats, an empty table, and columns with the operators' own names."""
    name, stage = cp.STAGES[k]
    odd = spark.createDataFrame(ODD, SCHEMA)
    clash = odd.select("*", *[F.lit(j).alias(c) for j, c in enumerate(("_th", "th", "_lg", "lg", "_id", "_i", "row", "rid", "_text", "g1", "label", "covered", "kept"))])
    for d in (odd, clash, odd.limit(0)):
        out = stage(spark, d, small)
        rows = out.collect()
        if name != "packing":
            assert out.columns == d.columns
            assert all(r["_th"] == 0 and r["kept"] == 12 for r in rows if "_th" in d.columns)
        if not d.count():
            assert rows == []
        elif name == "packing":
            assert len({(r["sequence_id"], r["offset"]) for r in rows}) == len(rows) == sum(-(-r["doc_tokens"] // 1024) / -(-r["doc_tokens"] // 1024) for r in rows)
        elif name == "ngram_jaccard":
            assert sorted((r["doc_id"] is None, r["doc_id"] or 0) for r in rows) == [(False, i) for i in range(1, 7)] + [(True, 0)]
        elif name in ("line_dedup", "decontamination"):
            assert len(rows) == len(ODD)
