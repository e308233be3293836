"""Operators 1, 8 and 10: small cases and brute force."""

import hashlib
import re

import duckdb
import pytest

from gausplit.llm.chat import OP8_SQL, format_chat, op8_chat_format, read_back
from gausplit.llm.line_dedup import OP1_SQL, dedup_lines, op1_line_dedup
from gausplit.llm.pii import find_pii


def duck(sql, sf):
    con = duckdb.connect()
    for t in ("documents", "conversations"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con.sql(sql)


@pytest.mark.parametrize("query,sql", [(op1_line_dedup, OP1_SQL), (op8_chat_format, OP8_SQL)])
def test_oracle(spark, query, sql):
    sf = "/root/testdata/sf0.01"
    got = query(spark, sf)
    want = duck(sql, sf)
    cols = got.columns
    assert set(cols) == set(want.columns)
    assert sorted(map(tuple, got.collect())) == sorted(want.select(*cols).fetchall())


def test_line_dedup_cases(spark):
    rows = [
        (1, "a\nb\nc\nd", 1), (2, "x\na\nb\nc\nd\ny", 2), (3, None, 3), (4, "", 4), (5, "z\nz\nz\nz\nz", 5),
        (None, "a\nb\n\nc", 6), (7, "a\nb", 7), (1, "a\nb\nc\nd", 8), (9, "q\r\n\n \nb", 9),
    ]
    df = spark.createDataFrame(rows, "doc_id long, text string, _row int")
    got = {r["_row"]: r["text"] for r in dedup_lines(df).collect()}
    assert got == {1: "a\nb\nc\nd", 2: "x\ny", 3: None, 4: "", 5: "z\nz\nz", 6: "", 7: "a\nb", 8: "a\nb\nc\nd", 9: "q\r\n\n \nb"}
    assert dedup_lines(df.limit(0)).count() == 0


def test_chat_parts_round_trip(spark):
    rows = [
        (1, 1, "assistant", [("text", "see <|image:1|> \\<|close|>\n", None, None), ("image", None, "s/a.png", 2.0)]),
        (1, 0, "user", [("audio", None, "b.wav", 1.5), ("text", "hi<", None, None), ("document", None, "c", None)]),
        (2, 0, None, None), (3, 0, "<|body|>", [("text", None, None, None), ("odd<|", None, "r", None)]),
    ]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, parts array<struct<kind:string,text:string,ref:string,units:double>>")
    chats = format_chat(df)
    got = {r["conv_id"]: r for r in chats.collect()}
    assert [(a.ordinal, a.turn, a.kind, a.ref, a.tokens) for a in got[1]["attachments"]] == [
        (1, 0, "audio", "b.wav", 38), (2, 0, "document", "c", 800), (3, 1, "image", "s/a.png", 512)
    ]
    assert got[1]["expanded_tokens"] == 1350 and got[3]["attachments"][0]["tokens"] == 0
    assert sum(got[1]["turn_chars"]) == len(got[1]["formatted"])
    back = {r["conv_id"]: r for r in read_back(chats).collect()}
    assert [tuple(t) for t in back[1]["turns"]] == [
        ("user", "<|audio:1|>hi<<|document:2|>"), ("assistant", "see <|image:1|> \\<|close|>\n<|image:3|>")
    ]
    assert back[1]["loss_texts"] == ["see <|image:1|> \\<|close|>\n<|image:3|>"]
    assert [tuple(t) for t in back[3]["turns"]] == [("<|body|>", "<|odd<\\|:1|>".replace("\\", ""))]
    assert [tuple(t) for t in back[2]["turns"]] == [("", "")]


EXACT = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def luhn(d):
    return sum(int(c) if i % 2 == 0 else sum(divmod(2 * int(c), 10)) for i, c in enumerate(reversed(d))) % 10 == 0


def exact(text):
    out = []
    for kind, e in EXACT.items():
        for m in re.finditer(e, text or ""):
            d = re.sub("[^0-9]", "", m.group())
            ok = {"email": True, "ip": all(int(p) <= 255 for p in m.group().split(".")) if kind == "ip" else 0,
                  "card": 16 <= len(d) <= 19 and luhn(d), "phone": 8 <= len(d) <= 15}[kind]
            if ok:
                out.append(f"{kind}:{m.start()}:{m.end()}")
    return out


HARD = [
    "a@b.c@d.e._w@q.r x@y", "1.2.3.4.5.6.7.8 256.1.1.1 0001.2.3.4 300.1.2.3.4", "+1 (234) 555-7713 +12345678 +1+2345678-9.",
    "4111 1111 1111 1111 4111-1111-1111-1112 5 4111111111111111", None, "", "é@x.y ünï@z.de 😀 +49 30 1234567 😀",
    "a" * 50000 + "@b.cd " + "1" * 50000 + " " + "1 " * 20000 + "1." * 3000, "@@a.b x@.c a@b..c +1 () 2345678",
]


def test_pii_exact(spark):
    import pyarrow.parquet as pq

    t = pq.read_table("/root/testdata/sf0.01/documents.parquet", columns=["doc_id", "text"]).to_pylist()
    rows = [(r["doc_id"], r["text"]) for r in t] + [(10_000 + i, h) for i, h in enumerate(HARD)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    got = {r["doc_id"]: [f"{s.kind}:{s.start}:{s.end}" for s in r["spans"] if s.kind in EXACT] for r in find_pii(df).collect()}
    for i, text in rows:
        assert got[i] == exact(text), i


def test_pii_contexts(spark):
    rows = [(i, f"Write to contact me{i}@example.com now") for i in range(8)] + [
        (100, "Please contact QX-99120-7 today"), (101, "the year 20251 was fine"), (101, "the year 20251 was fine"), (None, None)
    ]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: [(s.kind, s.start, s.end) for s in r["spans"]] for r in find_pii(df, threshold=0.7).collect()}
    assert got[100] == [("ident", 15, 25)] and got[101] == [] and got[None] == []
    assert find_pii(df.limit(0)).count() == 0
    assert hashlib.sha256(b"").hexdigest()


def test_pii_second_hop(spark):
    """A context that occurs with no exact kind is learned from identifiers that a first context found."""
    rows = [(i, f"Write to contact me{i}@example.com now") for i in range(40)]
    rows += [(100 + i, f"Please contact QX-9912{i}-7 today") for i in range(8)] + [(200 + i, f"my badge QX-9912{i}-7 here") for i in range(8)]
    rows += [(300, "my badge deadbe3f there"), (301, "my page deadbe4f there"), (302, "a page deadbe5f here")]  # 302: the word after it was learned
    got = {r["doc_id"]: [(s.kind, s.start, s.end) for s in r["spans"]] for r in find_pii(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[100] == [("ident", 15, 25)] and got[200] == [("ident", 9, 19)] and got[300] == [("ident", 9, 17)] and got[301] == [] and got[302] == [("ident", 7, 15)]


def test_pii_forms_and_long_gap(spark):
    url = "https://example.com/" + "a" * 100
    rows = [(i, f"see contact {url} me{i}@example.com now") for i in range(40)]
    forms = ["a1b2c3", "12 34 56 78", "12-34-56", "jo_doe", "@jodoe"]
    rows += [(100 + k, f"see contact {url} {x} end") for k, x in enumerate(forms)] + [(200, f"see contact {url} words end 12 ab1")]
    got = {r["doc_id"]: [(s.start, s.end) for s in r["spans"]] for r in find_pii(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    at = 13 + len(url)
    assert [got[100 + k] for k in range(len(forms))] == [[(at, at + len(x))] for x in forms] and got[200] == []


def test_lines_with_clashing_ids(spark):
    """Texts that share an id are told apart by their hash; one copy of each window stays, no line is torn out."""
    texts = ["a b c", "a b c zzz", "x a b c d"]
    df = spark.createDataFrame([(1, t.replace(" ", "\n")) for t in texts], "doc_id long, text string")
    got = [r["text"].split("\n") for r in dedup_lines(df).collect()]
    assert sum("a" in t for t in got) == 1 and all(("a" in t) == ("b" in t) == ("c" in t) for t in got)
    kept = sorted(x for t in got for x in t if x)
    assert kept == sorted(["a", "b", "c", "zzz", "x", "d"])


def plain_words(piece):
    return [w for w in re.split(r"[\x20\x09-\x0D]+", piece) if w]


def trimmed(words):
    import regex

    return regex.sub(r"^[^\p{L}\p{N}]+|[^\p{L}\p{N}=:#]+$", "", " ".join(words).lower())


def brute_bootstrap(found, min_seeds=5, threshold=0.8, rounds=3):
    """The bootstrap on plain sets. ``found``: (doc, kind, start, end, value, text before, text after)."""
    ctx = {}
    for d, kind, a, z, value, before, after in found:
        left = plain_words(re.sub(r"""["'(\[{<]+$""", "", before))[-2:]
        right = plain_words(re.sub(r"""^["')\]}>,.;:!?]+""", "", after))[:2]
        got = set()
        for k in (1, 2):
            for side, w in (("L", left[-k:]), ("R", right[:k])):
                if len(w) == k and trimmed(w):
                    got.add((side, k, trimmed(w)))
        ctx[d, kind, a, z] = got
    seeds = {v for _, kind, _, _, v, _, _ in found if kind != "cand"}
    edges = {}
    for d, kind, a, z, v, _, _ in found:
        for p in ctx[d, kind, a, z]:
            edges.setdefault(p, {})
            edges[p][v] = edges[p].get(v, False) or kind != "cand"
    known = {(p, v) for p, vs in edges.items() for v, s in vs.items() if s}
    while True:
        seed_values = {v for _, v in known}
        score = {v: 1.0 if v in seed_values else 0.0 for vs in edges.values() for v in vs}
        for _ in range(rounds):
            conf = {p: sum(score[v] for v in vs) / (len(vs) + 1) for p, vs in edges.items() if sum((p, v) in known for v in vs) >= min_seeds}
            score = {v: max([1.0 if v in seed_values else 0.0] + [conf[p] for p, vs in edges.items() if v in vs and p in conf]) for v in score}
        more = known | {(p, v) for p, vs in edges.items() for v in vs if score[v] >= threshold}
        if {v for _, v in more} == {v for _, v in known}:
            break
        known = more
    sure = {p for p, c in conf.items() if c >= threshold}
    return seeds, {k for k, got in ctx.items() if k[1] == "cand" and got & sure}


def test_pii_bootstrap_brute(spark):
    """Secrets, contexts on both sides, quotes, decoys: spans as the plain bootstrap gives them; precision and recall of what was planted."""
    import random

    rng = random.Random(4)
    word = lambda: "".join(rng.choice("aeioulnrst") for _ in range(rng.randint(3, 8)))
    hexa = lambda n: "".join(rng.choice("0123456789abcdef") for _ in range(n - 2)) + "1a"
    rows, want, found = [], set(), []

    def add(kind, value, before, after, planted):
        d = len(rows)
        pre, post = " ".join(word() for _ in range(6)) + " " + before, after + " " + " ".join(word() for _ in range(6))
        rows.append((d, pre + value + post))
        found.append((d, kind, len(pre), len(pre) + len(value), value, pre, post))
        if planted:
            want.add((d, len(pre), len(pre) + len(value)))

    for i in range(40):
        add("secret", hexa(40), 'token = "', '"', False)
        add("email", f"me{i}@example.com", "", " reach me", False)
    for i in range(25):
        add("cand", f"Zx{i}9-ab7", 'token = "', '"', True)
        add("cand", f"AB-9{i}1", "", " reach me", True)
        add("cand", f"Zx{i}9-ab7", "badge number ", "", True)  # learned from what the first found
        add("cand", f"77{i}55x1", f'{word()} {word()} "', '"', False)  # decoys
    seeds, spans = brute_bootstrap(found)
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = {(r["doc_id"], s.start, s.end) for r in find_pii(df).collect() for s in r["spans"] if s.kind == "ident"}
    assert got == {(d, a, z) for d, _, a, z in spans}
    hit = len(got & want)
    assert hit >= 0.99 * len(want) and hit >= 0.95 * len(got)
    kinds = {s.kind for r in find_pii(df.where("doc_id = 0")).collect() for s in r["spans"]}
    assert kinds == {"secret"}
