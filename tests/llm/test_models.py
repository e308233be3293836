"""Operators 2 and 9 against plain recursive definitions on small tables."""

import math
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow.parquet as pq
import pytest

from gausplit.llm import bytekit as bk
from gausplit.llm import ctw
from gausplit.llm import quality_rules as qr
from gausplit.llm.common import WORD
from gausplit.llm.ctw import op2_ctw

SF = "/root/testdata/sf0.001"
LOW = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})


def docs_of(sf):
    return pq.read_table(f"{sf}/documents.parquet", columns=["doc_id", "text", "lang"]).to_pylist()


def test_kernels():
    rng = np.random.default_rng(1)
    keys = np.unique(rng.integers(0, 1 << 62, 5000, dtype=np.uint64))
    t = bk.Table(keys)
    assert (t.find(keys) == np.arange(len(keys))).all()
    assert (t.find(keys + np.uint64(1))[~np.isin(keys + np.uint64(1), keys)] == -1).all()
    assert (bk.Table(keys[:0]).find(keys) == -1).all()
    x = np.array([0.5, 1.0, 3.5, 20.5, 1e6])
    assert np.allclose(ctw.log_gamma(x), [math.lgamma(v) for v in x], rtol=1e-13, atol=1e-11)


def brute_ctw(train, texts, depth):
    """The textbook recursion, decision by decision, on full context strings."""
    seen = defaultdict(lambda: [0, 0])
    kids = defaultdict(set)
    for text in train:
        x = b"\n" * depth + text + b"\xff"
        for t in range(depth, len(x)):
            ctx = x[t - depth : t][::-1]
            for i in range(8):
                node, bit = (1 << i) | (x[t] >> (8 - i)), (x[t] >> (7 - i)) & 1
                for d in range(depth + 1):
                    seen[ctx[:d], node][bit] += 1
                    if d:
                        kids[ctx[: d - 1], node].add(ctx[:d])
    kt = lambda a, b: math.lgamma(a + 0.5) + math.lgamma(b + 0.5) - math.log(math.pi) - math.lgamma(a + b + 1)
    memo = {}

    def pw(s, node):
        if (s, node) not in memo:
            pe = kt(*seen[s, node])
            if len(s) < depth:
                c = sum(pw(k, node) for k in kids[s, node])
                pe, c = max(pe, c), min(pe, c)
                pe += math.log1p(math.exp(c - pe)) - math.log(2)
            memo[s, node] = pe
        return memo[s, node]

    def one(ctx, node, d=0):
        a, b = seen[ctx[:d], node] if (ctx[:d], node) in seen else (0, 0)
        p = (b + 0.5) / (a + b + 1)
        if d == depth or (ctx[: d + 1], node) not in seen:
            return p
        beta = math.exp(min(700, kt(a, b) - sum(pw(k, node) for k in kids[ctx[:d], node])))
        return (beta * p + one(ctx, node, d + 1)) / (beta + 1)

    out = []
    for text in texts:
        x, total = b"\n" * depth + text + b"\xff", 0.0
        for t in range(depth, len(x)):
            for i in range(8):
                node, bit = (1 << i) | (x[t] >> (8 - i)), (x[t] >> (7 - i)) & 1
                p = one(x[t - depth : t][::-1], node)
                total += math.log10(p if bit else 1 - p)
        out.append(total)
    return out


ODD = [(90001, None), (90002, ""), (90003, "Zq\x00ÿ😀 zz"), (90004, "The\nthe  THE"), (90004, "The\nthe  THE"), (None, "and of")]


@pytest.mark.parametrize("budget", [10**7, 300])
def test_ctw_against_recursion(spark, tmp_path, budget):
    rows = [(r["doc_id"], r["text"][:400]) for r in docs_of(SF)[:30]] + ODD
    spark.createDataFrame(rows, "doc_id long, text string").repartition(3).write.parquet(f"{tmp_path}/documents.parquet")
    rem = lambda i: zlib.crc32(str(i).encode()) % 7 if i is not None else 0
    train = [(t or "").encode() for i, t in rows if rem(i) != 2]
    got = op2_ctw(spark, str(tmp_path), depth=2, budget=budget, hot_parts=50).collect()
    assert len(got) == len(rows)
    want = dict(zip(rows, brute_ctw(train, [(t or "").encode() for _, t in rows], 2), strict=True))
    words = lambda t: re.findall(WORD, (t or "").translate(LOW)) + [None]
    c = Counter(w for i, t in rows if rem(i) != 2 for w in words(t))
    n, v = sum(c.values()), len(c)
    by_id = defaultdict(list)
    for (i, t), s in want.items():
        by_id[i].append((t, s))
    for r in got:
        t, s = by_id[r["doc_id"]][0]
        assert r["score"] == pytest.approx(s, rel=1e-9)
        assert r["held_out"] == (rem(r["doc_id"]) == 2) and r["train_tokens"] == n
        assert r["n_tokens"] == len(words(t)) and r["n_known"] == sum(c[w] > 0 for w in words(t))
        assert r["base_score"] == pytest.approx(sum(math.log10((c[w] + 1) / (n + v + 1)) for w in words(t)), rel=1e-9)


def test_parted_units(spark):
    """A unit beyond the budget is parted by its third byte; scores stay the same, no shard passes the budget."""
    from gausplit.llm import bytegram as bg

    docs = spark.createDataFrame([(r["doc_id"], r["text"][:300]) for r in docs_of(SF)[:25]], "doc_id long, text string")
    docs = docs.selectExpr("doc_id", "text", "doc_id AS th", "'x' AS lang", "false AS held_out").persist()
    for module, depth in ((ctw, 4), (qr, 4)):
        counts = bg.count(docs, depth)
        rows, shared = bg.build(counts, depth, module.stats(depth), module.model(depth), task_rows=1500)
        most = max(r["count"] for r in rows.groupBy("unit").count().collect())
        groups = bg.shards(rows, most - 1)
        assert any(b >= 0 for g in groups for _, b in g) and all(sum(g.values()) < most for g in groups)
        with pytest.raises(ValueError):
            bg.shards(rows, 3)
        score = (lambda b: ctw.score_texts(docs, rows, shared, depth, b)) if module is ctw else (lambda b: qr.measure(docs, rows, shared, depth, b))  # noqa: B023
        column = "score" if module is ctw else "entropy"
        budget = max(most - 1, rows.count() // 4)
        few = bg.shards(rows, budget)
        rows_of = lambda b: {r["doc_id"]: r[column] for r in score(b).collect()}  # noqa: E731, B023
        a, b = rows_of(10**8), rows_of(budget)
        assert len(few) > 1 and a == pytest.approx(b, rel=1e-9)
        # The parted shards themselves, gram by gram.
        owner, given = bg.owners(groups), module.shallow(shared)
        keys = np.array([r["key"] for r in counts.where("kind = 0").collect()]).view(np.uint64)
        keys = np.concatenate([keys, keys ^ np.uint64(0x10), keys ^ np.uint64(0x100000)])
        whole = module.Scorer(depth, bg.collect(rows, {(u, -1): 0 for g in groups for u, _ in g}, range(30)), given)(keys)
        mine = owner(keys, depth)
        for i in sorted({next(i for i, g in enumerate(groups) if any(b >= 0 for _, b in g)), 0}):
            at = mine == i
            assert np.allclose(module.Scorer(depth, bg.collect(rows, groups[i], range(30)), given)(keys[at]), whole[at], rtol=1e-12)


def brute_base(text):
    text = text or ""
    words = re.findall(WORD, text)
    lines = [x for x in text.split("\n") if re.search(WORD, x)]
    wins = [tuple(words[i : i + 8]) for i in range(len(words) - 7)]
    c = Counter(wins)
    hit = {i + j for i, w in enumerate(wins) if c[w] > 1 for j in range(8)}
    return len(words), sum(map(len, words)), sum(x in "#*$%&|<>" for x in text), len(lines) - len(set(lines)), len(hit)


def brute_kn(texts, depth):
    """Interpolated modified Kneser-Ney on strings; returns a function of a text: nats per byte."""
    raw = Counter()
    for t in texts:
        x = b"\n" * depth + t + b"\xff"
        raw.update(x[i - depth : i + 1] for i in range(depth, len(x)))
    count = {depth + 1: raw}
    for k in range(depth, 0, -1):
        count[k] = Counter(g[1:] for g in count[k + 1])
    d = {}
    for k in range(2, depth + 2):
        n = [sum(v == j for v in count[k].values()) for j in range(5)]
        y = n[1] / (n[1] + 2 * n[2])
        raw_d = [j - (j + 1) * y * n[j + 1] / n[j] if n[j] else j - (j + 1) * y for j in (1, 2, 3)]
        d[k] = [0] + [min(max(z, 0.05), top) for z, top in zip(raw_d, (0.95, 1.9, 2.85), strict=True)]
    ctx = {k: defaultdict(list) for k in range(2, depth + 2)}
    for k in ctx:
        for g, c in count[k].items():
            ctx[k][g[:-1]].append(c)
    tot1 = sum(count[1].values())

    def p(g):
        k = len(g)
        if k == 1:
            return (max(count[1][g] - 0.75, 0) + 0.75 * len(count[1]) / 256) / tot1
        held = ctx[k].get(g[:-1])
        if not held:
            return p(g[1:])
        c = count[k][g]
        return (c - d[k][min(c, 3)] + sum(d[k][min(z, 3)] for z in held) * p(g[1:])) / sum(held)

    def score(t):
        x = b"\n" * depth + t + b"\xff"
        return -sum(math.log(p(x[i - depth : i + 1])) for i in range(depth, len(x))) / (len(t) + 1)

    return score


@pytest.mark.parametrize("budget", [10**7, 300])
def test_rules_against_definition(spark, budget):
    rows = [(r["doc_id"], r["lang"], r["text"]) for r in docs_of(SF)[:40]]
    rows += [(i, "xx", t) for i, t in ODD] + [(90010, None, "a b c d e f g h i " * 9), (90011, "en", "l\n" * 30 + "\r\nl"), (90012, "en", " \n\n")]
    df = spark.createDataFrame(rows, "doc_id long, lang string, text string").repartition(3)
    depth = 3
    got = qr.rules(df, depth=depth, budget=budget).collect()
    assert len(got) == len(rows)
    score = brute_kn([(t or "").encode() for _, _, t in rows], depth)
    text = {i: t for i, _, t in rows}
    for r in got:
        t = text[r["doc_id"]]
        w = brute_base(t)
        assert tuple(r[c] for c in qr.COUNTS) == w, r["doc_id"]
        assert r["base_failed"] == (w[0] < 20 or 100 * w[4] > 30 * w[0])
        assert r["entropy"] == pytest.approx(score((t or "").encode()), rel=1e-9)
        assert not (r["kept"] and r["base_failed"])
    assert qr.rules(df.limit(0), depth=depth).count() == 0


def test_band_rejects_strangers(spark):
    rng = np.random.default_rng(3)
    words = ["lorem", "ipsum", "dolor", "amet", "sit", "elit", "sed", "do"]
    rows = [(i, "en", " ".join(rng.choice(words, 60))) for i in range(200)]
    rows.append((999, "en", " ".join("".join(map(chr, rng.integers(33, 126, 9))) for _ in range(60))))
    df = spark.createDataFrame(rows, "doc_id long, lang string, text string").selectExpr("*", "doc_id AS th", "1 AS _i")
    kept = {r["doc_id"] for r in qr.keep_good(df).collect()}
    assert kept == set(range(200))


def test_band_rejects_labelled_junk(spark):
    """Texts that pass the base rules and are labelled 0 are beyond the band much more often than those labelled 1."""
    d = {r["doc_id"]: r for r in qr.op9_quality_rules(spark, "/root/testdata/sf0.01").collect()}
    out = {0: [], 1: []}
    for r in pq.read_table("/root/testdata/sf0.01/labels.parquet").to_pylist():
        if not d[r["doc_id"]]["base_failed"]:
            out[r["quality"]].append(not d[r["doc_id"]]["kept"])
    assert sum(out[0]) >= 0.25 * len(out[0]) and sum(out[1]) <= 0.02 * len(out[1])


def test_band_limits_from_labels(spark):
    z = lambda lg, lo, hi, q: [(lg, float(x), q) for x in np.linspace(lo, hi, 401)]
    rows = z("a", -2, 2, 1) + z("a", 3, 6, 0) + z("b", -1, 1, 1)[:50]
    got = qr.limits(spark.createDataFrame(rows, "lg string, z double, quality int"), 12.0, 8.0, 0.01, 100).collect()
    assert len(got) == 1 and got[0]["lg"] == "a" and got[0]["low"] == -12.0 and got[0]["high"] == pytest.approx(1.96)
