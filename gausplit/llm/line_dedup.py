"""Operator 1: repeated three-line windows.

A document's *content lines* are its ``\\n``-split lines that hold a character other than white
space. Every three consecutive content lines form a window, named by two independent 64-bit hashes.
Of all occurrences of a window in the corpus the first, by (doc_id, hash of the text, position), stays; the lines of
every later occurrence are removed, overlapping windows merging to one covered run. A later
occurrence that overlaps the first one in the same document covers only the lines after it, so one
whole copy always stays.

Defined results: null text is empty; documents with fewer than three content lines, blank lines and
line order are left alone; a null doc_id comes after all others; rows that repeat an id and a text
are one document, given twice; other columns pass through ``dedup_lines`` untouched, whatever their
names.

Everything is DataFrame functions. A hot window (a third of all rows) is counted with map-side
partial aggregates, and the join back is one that Spark can split where it is skewed.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gausplit.llm.common import cut, read, same

WIDTH = 3


def _lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def _content(lines: Column) -> Column:
    """Line numbers and hashes of the lines that hold a word."""
    marked = F.transform(
        lines,
        lambda line, i: F.when(
            line.rlike(r"[^\x20\x09-\x0D]"),
            F.struct(i.alias("i"), F.xxhash64(line).alias("a"), F.xxhash64(F.lit(7), line).alias("b")),
        ),
    )
    return F.filter(marked, lambda x: x.isNotNull())


def _windows(docs: DataFrame, width: int) -> DataFrame:
    """One row per window: key of its document, ordinal of its first content line, hashes."""
    n = F.size("_c")
    part = lambda k, j: F.col("_c")[k + F.lit(j)]
    rows = F.transform(
        F.sequence(F.lit(0), n - width),
        lambda k: F.struct(
            k.alias("k"),
            F.xxhash64(*[part(k, j)["a"] for j in range(width)]).alias("h1"),
            F.xxhash64(*[part(k, j)["b"] for j in range(width)]).alias("h2"),
        ),
    )
    return (
        docs.select("_id", "_th", _content(_lines(F.col("_text"))).alias("_c"))
        .where(n >= width)
        .select("_id", "_th", F.inline(rows))
    )


def covered_lines(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """(_id, _th, covered): ordinals of the content lines to remove, ascending.

    ``docs`` has _id, _th (hash of the text) and _text.
    """
    windows = _windows(docs, width)
    # Written first: a join with a written table is one that Spark can split where a window is hot.
    repeated = cut(
        windows.groupBy("h1", "h2")
        .agg(F.count(F.lit(1)).alias("n"), F.min("_id").alias("first_id"))
        .where("n > 1")
        .drop("n"),
        "lines-repeated",
    )
    hits = windows.join(repeated, ["h1", "h2"]).select(
        "_id", "_th", "k", "h1", "h2", F.col("_id").eqNullSafe(F.col("first_id")).alias("home")
    )
    # In the document of the first occurrence (of texts with one id: the smaller hash) the earliest position stays.
    at_home = hits.where("home").groupBy("h1", "h2").agg(F.min(F.struct("_th", "k")).alias("f"))
    within = F.col("_th") == F.col("f._th")
    later = (
        hits.where("home")
        .join(at_home, ["h1", "h2"])
        .where(~within | (F.col("k") > F.col("f.k")))
        .select("_id", "_th", F.when(within, F.greatest(F.col("k"), F.col("f.k") + width)).otherwise(F.col("k")).alias("a"), "k")
        .unionByName(hits.where("not home").select("_id", "_th", F.col("k").alias("a"), "k"))
    )
    return later.groupBy("_id", "_th").agg(
        F.array_sort(
            F.array_distinct(F.flatten(F.collect_list(F.sequence("a", F.col("k") + (width - 1)))))
        ).alias("covered")
    )


def dedup_lines(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, report: bool = False
) -> DataFrame:
    """``docs`` with repeated windows removed from ``text_col``; all other columns as they were.

    ``report`` adds n_lines, n_removed and n_spans (long; spans: maximal runs of removed content lines).
    """
    key = docs.select(
        F.struct("*").alias("_row"), F.col(id_col).alias("_id"), F.col(text_col).alias("_text")
    ).withColumn("_th", F.xxhash64("_text"))
    spans = covered_lines(key.select("_id", "_th", "_text"), width)
    none = F.array().cast("array<int>")
    joined = (
        key.alias("d")
        .join(spans.alias("s"), same("d", "s", "_id", "_th"), "left")
        .select("d._row", "d._text", F.coalesce("s.covered", none).alias("_cov"))
        .withColumn("_lines", _lines(F.col("_text")))
    )
    number = F.transform(F.col("_cov"), lambda o: F.col("_c")[o]["i"])
    keep = F.array_except(F.sequence(F.lit(0), F.size("_lines") - 1), number)
    text = F.when(F.size("_cov") == 0, F.col("_text")).otherwise(
        F.array_join(F.transform(keep, lambda i: F.col("_lines")[i]), "\n")
    )
    out = joined.withColumn(
        "_c", F.when(F.size("_cov") > 0, _content(F.col("_lines")))
    )
    columns = [
        (text.alias(f.name) if f.name == text_col else F.col("_row")[f.name].alias(f.name)) for f in docs.schema.fields
    ]
    if report:
        columns += [
            F.size("_lines").cast("long").alias("n_lines"),
            F.size("_cov").cast("long").alias("n_removed"),
            F.size(F.array_except("_cov", F.transform("_cov", lambda x: x + 1))).cast("long").alias("n_spans"),
        ]
    return out.select(*columns)


def op1_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    return dedup_lines(docs, report=True).select(
        "doc_id",
        "n_lines",
        "n_removed",
        "n_spans",
        F.sha2(F.coalesce("text", F.lit("")).cast(T.BinaryType()), 256).alias("kept_sha256"),
    )


OP1_SQL = r"""
WITH lines AS (
  SELECT doc_id, CAST(unnest(range(len(l))) AS BIGINT) AS i, unnest(l) AS line
  FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS l FROM documents)
), content AS (
  SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY i) - 1 AS k
  FROM lines WHERE regexp_matches(line, '[^\x20\x09-\x0D]')
), win AS (
  SELECT a.doc_id, a.k, a.line AS x, b.line AS y, c.line AS z
  FROM content a JOIN content b ON a.doc_id = b.doc_id AND b.k = a.k + 1
  JOIN content c ON a.doc_id = c.doc_id AND c.k = a.k + 2
), ranked AS (
  SELECT doc_id, k,
    first_value(doc_id) OVER w AS d0, first_value(k) OVER w AS k0, row_number() OVER w AS r
  FROM win WINDOW w AS (PARTITION BY x, y, z ORDER BY doc_id, k)
), cover AS (
  SELECT DISTINCT doc_id, unnest(range(
    CASE WHEN doc_id = d0 THEN greatest(k, k0 + 3) ELSE k END, k + 3)) AS k
  FROM ranked WHERE r > 1
), gone AS (
  SELECT c.doc_id, c.i, c.k, (p.k IS NULL) AS opens
  FROM content c JOIN cover v ON c.doc_id = v.doc_id AND c.k = v.k
  LEFT JOIN cover p ON p.doc_id = v.doc_id AND p.k = v.k - 1
), kept AS (
  SELECT l.doc_id, count(*) AS n_lines, count(g.i) AS n_removed,
    count(*) FILTER (WHERE g.opens) AS n_spans,
    coalesce(string_agg(CASE WHEN g.i IS NULL THEN l.line END, chr(10) ORDER BY l.i), '') AS body
  FROM lines l LEFT JOIN gone g ON l.doc_id = g.doc_id AND l.i = g.i GROUP BY l.doc_id
)
SELECT doc_id, n_lines, n_removed, n_spans, sha256(body) AS kept_sha256 FROM kept
"""
