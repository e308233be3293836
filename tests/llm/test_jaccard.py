"""Operator 4 against all pairs."""

import re

import numpy as np
import pyarrow.parquet as pq
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from gausplit.llm import jaccard_join as jj
from gausplit.llm.common import WORD

LOW = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})


def shingles(text):
    w = re.findall(WORD, (text or "").translate(LOW))
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def brute(rows):
    sets = [shingles(t) for _, t in rows]
    up = list(range(len(rows)))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    inverted = {}
    for i, s in enumerate(sets):
        for x in s:
            inverted.setdefault(x, []).append(i)
    pairs = {(a, b) for v in inverted.values() for k, a in enumerate(v) for b in v[k + 1 :]}
    links = [set() for _ in rows]
    for a, b in pairs:
        inter = len(sets[a] & sets[b])
        if 100 * inter >= 75 * (len(sets[a]) + len(sets[b]) - inter):
            up[find(a)] = find(b)
            if sets[a] != sets[b]:
                links[a].add(frozenset(sets[b])), links[b].add(frozenset(sets[a]))
    least = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            least[find(i)] = min(least.get(find(i), d), d)
    return sorted((str(d), len(sets[i]), least.get(find(i)), len(links[i])) for i, (d, _) in enumerate(rows))


def check(spark, rows, **o):
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    got = jj.jaccard_components(df, **o).collect()
    assert sorted((str(r["doc_id"]), r["n_shingles"], r["component_id"], r["n_links"]) for r in got) == brute(rows)


@pytest.mark.parametrize("family", [3000, 7])
def test_edits(spark, family):
    rng = np.random.default_rng(11)
    vocab = [f"w{i}" for i in range(3000)]
    rows = []
    common = list(rng.choice(vocab, 14))
    for f in range(12):
        base = (common if f % 2 else []) + list(rng.choice(vocab, int(rng.integers(5, 120))))
        for _ in range(int(rng.integers(1, 14))):
            w = list(base)
            for _ in range(int(rng.integers(0, 1 + len(w) // 25))):
                w[int(rng.integers(len(w)))] = str(rng.choice(vocab))
            if rng.random() < 0.3:
                w = w[: -int(rng.integers(1, 1 + len(w) // 6))] if len(w) > 6 else w
            rows.append((len(rows), " ".join(w).upper() if rng.random() < 0.2 else "\n".join(w)))
    rows += [(1000, None), (1001, ""), (1002, "one two"), (1003, "One  TWO"), (1004, "two one"), (1005, " "), (1006, "a b c d e"), (1007, "a b c d e f"), (1002, "one two"), (None, rows[0][1]), (None, "solo null id")]
    check(spark, rows, family=family)


def test_given_table(spark):
    t = pq.read_table("/root/testdata/sf0.01/documents.parquet", columns=["doc_id", "text"]).to_pylist()
    check(spark, [(r["doc_id"], r["text"]) for r in t])


def test_empty_and_keep(spark):
    df = spark.createDataFrame([(3, "a b c d e f g", 1), (2, "a b c d e f g", 2), (9, "", 3), (9, "", 3), (None, "q", 4)], "doc_id long, text string, label int")
    assert jj.jaccard_components(df.limit(0)).count() == 0
    assert sorted(r["label"] for r in jj.one_of_each(df).collect()) == [2, 3, 4]


@settings(max_examples=40, deadline=None)
@given(st.lists(st.sets(st.integers(0, 40), min_size=1, max_size=25), min_size=2, max_size=90), st.booleans(), st.integers(50, 90))
def test_dual_traversal(sets, two_sides, percent):
    side = np.array([i % 2 if two_sides else 0 for i in range(len(sets))])
    arrays = [np.array(sorted(s), np.uint64) for s in sets]
    i, j = jj.links(arrays, np.array([len(s) for s in sets]), side, percent)
    got = sorted(tuple(sorted(p)) for p in zip(i.tolist(), j.tolist(), strict=True))
    want = sorted(
        (a, b) for a in range(len(sets)) for b in range(a + 1, len(sets))
        if (not two_sides or side[a] != side[b]) and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b])
    )
    assert got == want
