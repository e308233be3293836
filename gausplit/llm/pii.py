r"""Operator 10: personal data by seed patterns and bootstrapped contexts.

Four exact kinds (email, ip, card, phone) are found first; they are never taken back. Their matches, and
hexadecimal strings of 32 characters or more with a digit and a letter (kind ``secret``), are the seeds. A *lexical
pattern* is the word (or the two words) left or right of an identifier, opening quotes and brackets left out; an
*instance* is an identifier's value. The pattern-instance graph is scored by alternating steps: a
pattern's confidence is the smoothed mean of its instances' scores, an instance's score is the
largest confidence among its patterns (seeds keep 1). After some steps the instances that reach the threshold
become seeds, and the steps start anew, until no instance is new: contexts that occur only with found
identifiers are learned, too. Patterns that many distinct seeds support and that reach the threshold extract
the identifiers that no exact kind knows and that overlap no exact match: words with at least four digits, or of
six characters with a digit and a letter, or of four with an inner ``_`` or a leading ``@``; and whole numbers in
groups parted by single spaces; quotes, brackets and closing punctuation around them are not part of them. They are added as kind ``ident``.

Positions are code points. Spark has no function for the positions of all matches, so the text is split
by the same expression: gaps and matches alternate, and a running sum of their lengths gives starts.

Expressions use possessive repeats and a run-start guard (``\G`` or no run character to the left), which
match the same strings as the plain expressions but in linear time and without recursion.

Defined results: null or empty text: no spans; repeated rows: the same spans on each; null
doc_id: kept; other columns are ignored. Texts of any length are searched whole.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from gausplit.llm.common import cut, read, same

# Fixed values of the exact kinds, in their order.
KINDS = ("email", "ip", "card", "phone")
SECRET, FOUND = "secret", "ident"
_L = "A-Za-z0-9._%+-"
_WS = r"\x20\x09-\x0D"
EXPRESSIONS = {
    "email": rf"(?:(?<![{_L}])|\G)[{_L}]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:(?<![0-9])|\G)[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9]++(?:[\x20-][0-9]++)*+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
    "secret": r"(?<![0-9A-Za-z])[0-9A-Fa-f]{32,}+(?![0-9A-Za-z])",
    "cand": rf"(?<![^{_WS}])(?:(?=(?:[0-9]\x20?){{4}})[0-9]++(?![^{_WS}])(?:\x20[0-9]++(?![^{_WS}]))*+"
    rf"|(?:(?=(?:[^0-9{_WS}]*+[0-9]){{4}})|(?=[^{_WS}]{{6}})(?=[^0-9{_WS}]*+[0-9])(?=[^A-Za-z{_WS}]*+[A-Za-z])|(?=[^{_WS}]{{4}})(?=@|[^_{_WS}]++_))[^{_WS}]++)",
}
#: A cheap test that a text can hold the kind at all.
_GATE = {"email": "@", "ip": None, "card": None, "phone": "+", "secret": None, "cand": None}
_DIGITS = {"ip": r"[0-9]\.[0-9]", "card": r"[0-9](?:[\x20-]?[0-9]){15}", "secret": "[0-9A-Fa-f]{32}", "cand": "[0-9_@]"}


def _valid(kind: Column, s: Column) -> Column:
    digits = F.regexp_replace(s, "[^0-9]", "")
    n = F.length(digits)
    # Luhn: every second digit from the right is doubled, digits of the doubled value added.
    value = F.reverse(digits)
    total = F.aggregate(
        F.sequence(F.lit(1), F.greatest(n, F.lit(1))),
        F.lit(0),
        lambda acc, i: acc
        + F.when(i % 2 == 1, F.substring(value, i, F.lit(1)).cast("int")).otherwise(
            (F.substring(value, i, F.lit(1)).cast("int") * 2) % 10
            + F.floor(F.substring(value, i, F.lit(1)).cast("int") / 5).cast("int")
        ),
    )
    # A part of more than three digits can still be at most 255 when it starts with zeros.
    small = F.forall(F.split(s, r"\."), lambda p: F.regexp_replace(p, "^0+", "").rlike("^([0-9]{0,2}|1[0-9]{2}|2[0-4][0-9]|25[0-5])$"))
    return (
        F.when(kind == "ip", small)
        .when(kind == "card", F.when(n.between(16, 19), total % 10 == 0).otherwise(False))
        .when(kind == "phone", n.between(8, 15))
        .when(kind == SECRET, (n > 0) & s.rlike("[A-Fa-f]"))
        .when(kind == "cand", (n >= 4) | s.rlike("[A-Za-z_@]"))
        .otherwise(True)
    )


def _gate(kind: str, text: Column) -> Column:
    if _GATE[kind]:
        return F.contains(text, F.lit(_GATE[kind]))
    return text.rlike(_DIGITS[kind])


#: What may stand between a context and an identifier.
_OPEN, _CLOSE = r"""["'(\[{<]""", r"""["')\]}>,.;:!?]"""


def _words(gap: Column) -> Column:
    return F.filter(F.split(gap, rf"[{_WS}]+"), lambda x: x != "")


def _last_two(gap: Column) -> Column:
    w = _words(F.regexp_replace(gap, _OPEN + "++$", ""))
    return F.array_join(F.slice(w, F.greatest(F.size(w) - 1, F.lit(1)), F.lit(2)), " ")


def _first_two(gap: Column) -> Column:
    return F.array_join(F.slice(_words(F.regexp_replace(gap, "^" + _CLOSE + "++", "")), 1, 2), " ")


def _matches(kind: str, text: Column) -> Column:
    """array<struct<kind, gap, tail, head, size, value>>: gap is the length of the piece before the match, tail its last two words, head the first two of the piece after."""
    e = EXPRESSIONS[kind]
    gaps = F.split(text, e, -1)
    found = F.regexp_extract_all(text, F.lit(e), F.lit(0))
    around = F.zip_with(F.slice(gaps, 1, F.size(found)), F.slice(gaps, 2, F.size(found)), lambda b, a: F.struct(F.char_length(b).alias("gap"), _last_two(b).alias("tail"), _first_two(a).alias("head")))
    rows = F.zip_with(
        around,
        found,
        lambda g, m: F.struct(
            F.lit(kind).alias("kind"),
            g["gap"].alias("gap"),
            g["tail"].alias("tail"),
            g["head"].alias("head"),
            F.char_length(m).alias("size"),
            m.alias("value"),
        ),
    )
    none = F.array().cast("array<struct<kind:string,gap:int,tail:string,head:string,size:int,value:string>>")
    return F.when(_gate(kind, text), rows).otherwise(none)


def _context(side: str, piece: Column, words: int) -> Column:
    """The nearest words before (L) or after (R) a match, lower-cased, outer punctuation dropped; null if there are too few."""
    w = _words(F.lower(piece))
    near = F.slice(w, -words, words) if side == "L" else F.slice(w, 1, words)
    plain = F.regexp_replace(F.array_join(near, " "), r"^[^\p{L}\p{N}]+|[^\p{L}\p{N}=:#]+$", "")
    return F.when((F.size(w) >= words) & (plain != ""), F.concat(F.lit(f"{side}{words} "), plain))


CONTEXTS = (("L", 1), ("L", 2), ("R", 1), ("R", 2))


def positioned(docs: DataFrame) -> DataFrame:
    """(_id, _th, kind, start, end, value, patterns): all matches of all expressions, failing ones dropped."""
    rows = docs.select(
        "_id", "_th", F.concat(*[_matches(k, F.col("_text")) for k in EXPRESSIONS]).alias("m")
    ).where(F.size("m") > 0)
    flat = rows.select("_id", "_th", F.posexplode("m").alias("i", "m")).select("_id", "_th", "i", "m.*")
    upto = W.partitionBy("_id", "_th", "kind").orderBy("i").rowsBetween(W.unboundedPreceding, W.currentRow)
    end = F.sum(F.col("gap") + F.col("size")).over(upto)
    patterns = F.array_compact(F.array(*[_context(s, F.col("tail" if s == "L" else "head"), k) for s, k in CONTEXTS]))
    rows = flat.dropDuplicates(["_id", "_th", "i"]).withColumn("end", end).where(_valid(F.col("kind"), F.col("value")))
    # Candidates without what encloses them.
    is_cand = F.col("kind") == "cand"
    lead = F.when(is_cand, F.char_length(F.regexp_extract("value", "^" + _OPEN + "*+", 0))).otherwise(0)
    bare = F.when(is_cand, F.regexp_replace("value", f"^{_OPEN}++|{_CLOSE}++$", "")).otherwise(F.col("value"))
    start = F.col("end") - F.col("size") + lead
    return rows.select(
        "_id", "_th", "kind", start.alias("start"), F.when(is_cand, start + F.char_length(bare)).otherwise(F.col("end")).alias("end"),
        bare.alias("value"), patterns.alias("patterns"),
    ).where("start < end")


def _free(spans: DataFrame) -> DataFrame:
    """Candidates that overlap no exact match: one running maximum per document, no pairs."""
    before = W.partitionBy("_id", "_th").orderBy("start", "end").rowsBetween(W.unboundedPreceding, -1)
    after = W.partitionBy("_id", "_th").orderBy("start", "end").rowsBetween(1, W.unboundedFollowing)
    exact_end = F.when(F.col("kind") != "cand", F.col("end"))
    exact_start = F.when(F.col("kind") != "cand", F.col("start"))
    return (
        spans.withColumn("_b", F.max(exact_end).over(before))
        .withColumn("_a", F.min(exact_start).over(after))
        .where("kind = 'cand' AND (_b IS NULL OR _b <= start) AND (_a IS NULL OR _a >= end)")
        .drop("_a", "_b")
    )


def bootstrap(
    spans: DataFrame, rounds: int = 3, min_seeds: int = 5, threshold: float = 0.8, smoothing: float = 1.0
) -> DataFrame:
    """(_id, _th, kind, start, end): identifiers found by contexts that the seeds, and then the found ones, teach."""
    free = cut(_free(spans), "pii-free")
    seeds = spans.where("kind != 'cand'").withColumn("seed", F.lit(True))
    both = seeds.unionByName(free.withColumn("seed", F.lit(False)))
    edges = cut(
        both.select("value", "seed", F.explode("patterns").alias("pattern"))
        .groupBy("pattern", "value")
        .agg(F.max("seed").alias("seed")),
        "pii-edges",
    )
    known = edges.where("seed").select("value").distinct().count()
    while True:
        score = edges.groupBy("value").agg(F.max(F.col("seed").cast("double")).alias("score"))
        for r in range(rounds):
            patterns = (
                edges.join(score, "value")
                .groupBy("pattern")
                .agg((F.sum("score") / (F.count(F.lit(1)) + smoothing)).alias("conf"), F.sum(F.col("seed").cast("int")).alias("seeds"))
                .where(F.col("seeds") >= min_seeds)
            )
            patterns = cut(patterns, f"pii-patterns{r}")
            score = cut(
                edges.join(patterns, "pattern", "left")
                .groupBy("value")
                .agg(F.greatest(F.max(F.col("seed").cast("double")), F.coalesce(F.max("conf"), F.lit(0.0))).alias("score")),
                f"pii-scores{r}",
            )
        reached = score.where(F.col("score") >= threshold).select("value", F.lit(True).alias("_new"))
        # Seeds of the next turn; an exact match stays one whatever the threshold.
        more = cut(edges.join(reached, "value", "left").select("pattern", "value", (F.col("seed") | F.col("_new").isNotNull()).alias("seed")), "pii-edges")
        now = more.where("seed").select("value").distinct().count()
        if now == known:
            break
        edges, known = more, now
    sure = patterns.where(F.col("conf") >= threshold).select("pattern")
    return (
        free.select("_id", "_th", "start", "end", F.explode("patterns").alias("pattern"))
        .join(sure, "pattern", "left_semi")
        .select("_id", "_th", F.lit(FOUND).alias("kind"), "start", "end")
        .distinct()
    )


def find_pii(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """(id, spans array<struct<rank, start, end, kind>>) for every row of ``docs``; options go to :func:`bootstrap`."""
    key = docs.select(F.col(id_col).alias("_id"), F.coalesce(F.col(text_col), F.lit("")).alias("_text"))
    key = key.withColumn("_th", F.xxhash64("_text"))
    spans = cut(positioned(key), "pii-spans")
    every = spans.where("kind != 'cand'").select("_id", "_th", "kind", "start", "end")
    every = every.unionByName(bootstrap(spans, **options))
    rank = F.array_position(F.array(*[F.lit(k) for k in (*KINDS, SECRET, FOUND)]), F.col("kind")).cast("int")
    per_doc = every.groupBy("_id", "_th").agg(
        F.array_sort(F.collect_list(F.struct(rank.alias("rank"), "start", "end", "kind"))).alias("spans")
    )
    none = F.array().cast("array<struct<rank:int,start:bigint,end:bigint,kind:string>>")
    return (
        key.drop("_text").alias("d")
        .join(per_doc.alias("s"), same("d", "s", "_id", "_th"), "left")
        .select(F.col("d._id").alias(id_col), F.coalesce("s.spans", none).alias("spans"))
    )


def _joined(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def op10_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_pii(read(spark, sf_dir, "documents").select("doc_id", "text"))
    count = lambda k: F.size(F.filter("spans", lambda s: s["kind"] == k)).cast("long").alias(f"n_{k}")
    base = F.filter("spans", lambda s: s["rank"] <= len(KINDS))
    return found.select(
        "doc_id", *[count(k) for k in KINDS],
        F.sha2(_joined(base).cast("binary"), 256).alias("base_sha256"),
        _joined(F.col("spans")).alias("spans"),
    )
