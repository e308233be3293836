"""Operators 3 and 5: exact round trips and brute force."""

import hashlib
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow.parquet as pq
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from gausplit.llm import packing as pk
from gausplit.llm import suffix_dedup as sd

SF = "/root/testdata/sf0.001"
ODD = [(90001, None), (90002, ""), (90003, "a <|endoftext|> ÿ😀<|endoftext|>"), (90004, "a" * 30000), (90005, "x"), (90005, "x"), (None, "no id")]


def test_packing_is_exact(spark):
    from gausplit import _tokenizer_assets
    from tokenizers import Tokenizer

    rows = [(r["doc_id"], r["text"]) for r in pq.read_table(f"{SF}/documents.parquet").to_pylist()] + ODD
    tok = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    want = {i: [*tok.encode(t or "", add_special_tokens=False).ids, 0] for i, t in rows}
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    packed = pk.pack(df, with_ids=True)
    got = packed.collect()
    cover = defaultdict(list)
    for r in got:
        ids = want[r["doc_id"]][r["start"] : r["start"] + r["length"]]
        assert list(r["ids"]) == ids and r["doc_tokens"] == len(want[r["doc_id"]])
        assert r["ids_crc32"] == zlib.crc32(np.array(ids, "<u4").tobytes())
        cover[r["doc_id"]].append((r["start"], r["length"]))
    copies = Counter(i for i, _ in rows)
    for i, spans in cover.items():
        assert sum(n for _, n in spans) == copies[i] * len(want[i])
    seqs = defaultdict(list)
    for r in got:
        seqs[r["sequence_id"]].append((r["offset"], r["length"]))
    for s in seqs.values():
        at = 0
        for o, n in sorted(s):
            assert o == at
            at += n
        assert at <= 1024
    total = sum(n for s in seqs.values() for _, n in s)
    assert len(seqs) <= 1.03 * total / 1024 + 1
    out = pk.sequences(packed).collect()
    assert len(out) == len(seqs) and all(len(r["ids"]) == 1024 for r in out)
    assert pk.pack(df.limit(0)).count() == 0


@settings(max_examples=30, deadline=None)
@given(st.dictionaries(st.integers(1, 60), st.integers(1, 500), min_size=1, max_size=25))
def test_patterns_hold_every_piece(hist):
    lengths, demand = np.array(list(hist)), np.array(list(hist.values()))
    plan = pk.solve(lengths, demand, 60)
    got = Counter()
    for times, p in plan:
        assert sum(k * c for k, c in p.items()) <= 60
        for k, c in p.items():
            got[k] += times * c
    assert got == Counter(hist)
    # First-fit decreasing, piece by piece; rounding down may add a sequence for each length.
    room: list[int] = []
    for k in sorted(got.elements(), reverse=True):
        at = next((i for i, r in enumerate(room) if r >= k), None)
        if at is None:
            room.append(60 - k)
        else:
            room[at] -= k
    assert sum(t for t, _ in plan) <= len(room) + len(hist)


@settings(max_examples=60, deadline=None)
@given(st.lists(st.sampled_from([b"a", b"b", b"ab", b"aab", b"\x00", b"\xff", b"cc"]), max_size=60).map(b"".join))
def test_suffix_order(t):
    sa = sd.two_stage_order(np.frombuffer(t, np.uint8), 400)
    assert sa.tolist() == sorted(range(len(t)), key=lambda i: t[i:])


def brute(rows, length):
    seen = Counter(t[i : i + length] for _, t in rows for i in range(len(t) - length + 1))
    out = []
    for i, t in rows:
        gone = np.zeros(len(t) + 1, bool)
        for s in range(len(t) - length + 1):
            if seen[t[s : s + length]] > 1:
                gone[s : s + length] = True
        g = gone[:-1]
        spans = int(np.count_nonzero(g & ~np.concatenate([[False], g[:-1]]))) if len(t) else 0
        kept = bytes(np.frombuffer(t, np.uint8)[~g])
        out.append((i, len(t), int(g.sum()), spans, hashlib.sha256(kept).hexdigest()))
    return out


@pytest.mark.parametrize("limit", [4000, 2])
def test_repeats_brute(spark, limit):
    rng = np.random.default_rng(5)
    word = lambda n: "".join(rng.choice(list("abcdé"), n))
    common = [word(k) for k in (39, 40, 41, 60, 200, 30)]
    rows = [(i, word(int(rng.integers(0, 90))) + "".join(rng.choice(common, 3)) + word(int(rng.integers(0, 50)))) for i in range(120)]
    rows += [(200, None), (201, ""), (202, "z" * 500), (203, "xyxyxyxy" * 30), (204, rows[0][1]), (204, rows[0][1]), (None, rows[3][1]), (None, word(300))]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    got = sd.remove_repeats(df, length=40, gram=10, group_limit=limit, array_bytes=3000, text_out=False).collect()
    key = lambda r: (r[0] is None, r[0] or 0, r[1:])
    assert sorted(map(tuple, got), key=key) == sorted(brute([(i, (t or "").encode()) for i, t in rows], 40), key=key)
    assert sd.remove_repeats(df.limit(0)).count() == 0


def test_repeats_given_table(spark):
    rows = [(r["doc_id"], r["text"]) for r in pq.read_table(f"{SF}/documents.parquet").to_pylist()]
    got = sorted(map(tuple, sd.op5_suffix_dedup(spark, SF).collect()))
    assert got == sorted(brute([(i, t.encode()) for i, t in rows], 400))


def test_planted_passages(spark):
    """Passages of over 50 words in two documents: those of 400 bytes go from both, shorter ones and clean documents stay."""
    rng = np.random.default_rng(8)
    prose = lambda n: " ".join("".join(rng.choice(list("abcdefghijklmno"), int(k))) for k in rng.integers(2, 10, n))
    rows, planted = [(i, prose(int(rng.integers(80, 200)))) for i in range(0, 120, 3)], []
    for i in range(1, 120, 3):
        words = prose(int(rng.integers(51, 81)))
        planted.append((i, len(words)))
        # delimiters of their own: no byte beside a passage is the same in both documents
        rows += [(i, f"{prose(60)}<{words}>{prose(60)}"), (i + 1, f"{prose(60)}[{words}]{prose(60)}")]
    assert min(n for _, n in planted) < 380 and max(n for _, n in planted) > 420
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    got = sorted(map(tuple, sd.remove_repeats(df, text_out=False).collect()))
    assert got == sorted(brute([(i, t.encode()) for i, t in rows], 400))
    gone = {r[0]: r[2] for r in got}
    assert all(gone[i] == 0 for i in range(0, 120, 3))
    assert all(gone[i] == gone[i + 1] == (n if n >= 400 else 0) for i, n in planted)


def thue_morse(n):
    t = b"a"
    for _ in range(n):
        t += t.translate(bytes.maketrans(b"ab", b"ba"))
    return t, t.translate(bytes.maketrans(b"ab", b"ba"))


@pytest.mark.parametrize("n", [10, 11])
def test_regular_words_differ(n):
    """Words that a polynomial modulo 2^64 takes for equal."""
    from gausplit.llm import bytekit as bk

    a, b = thue_morse(n)
    z = np.frombuffer(a + b + a, np.uint8)
    s = np.arange(3) * len(a)
    for long in (256, 1 << 20):
        h = bk.span_hash(z, s, s + len(a), long)
        assert h[0] == h[2] != h[1]
    x, y = bk.field_hashes(z, len(a))
    assert x[0] == x[-1] != x[len(a)] and y[0] == y[-1] != y[len(a)]
    assert bk.field_hashes(z[len(a) :], len(a))[0][0] == x[len(a)]


@pytest.mark.parametrize("limit", [4000, 1])
def test_regular_segments_stay(spark, limit):
    """Segments equal under the rolling hash, but not in their bytes, are no repeats."""
    a, b = thue_morse(10)
    rows = [(1, a.decode()), (2, b.decode()), (3, (b"c" * 50 + a).decode())]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for length in (1024, 700):
        got = sd.remove_repeats(df, length=length, gram=100, group_limit=limit, text_out=False).collect()
        assert sorted(map(tuple, got)) == brute([(i, t.encode()) for i, t in rows], length)
