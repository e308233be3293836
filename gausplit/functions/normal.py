"""Normal distribution function and the Anderson-Darling statistic: as Columns, in NumPy and as SQL text.

One rule is written three times: inside |z| < 3 a nested odd series, outside a continued fraction
for the tail, so that the logarithm of a far tail stays finite and exact.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

SERIES, FRACTION, INNER = 48, 60, 3.0
_ROOT = math.sqrt(2 * math.pi)

# Critical values of the corrected statistic, mean and variance both estimated.
CRITICAL = {0.1: 0.631, 0.05: 0.752, 0.025: 0.873, 0.01: 1.035, 0.005: 1.159, 1e-4: 1.8692}
#: The older table for the correction with 4/n - 25/n^2.
CRITICAL_OLDER = {0.1: 0.656, 0.05: 0.787, 0.025: 0.918, 0.01: 1.092, 1e-4: 1.8692}


def critical_value(alpha: float, correction: str = "stephens4_25") -> float:
    table = CRITICAL_OLDER if correction == "stephens4_25" else CRITICAL
    if alpha not in table:
        raise ValueError(f"alpha must be one of {sorted(table)}")
    return table[alpha]


def log_tails(z: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(ln Phi(z), ln(1 - Phi(z)))."""
    z = np.asarray(z, float)
    a = np.abs(z)
    q, lnq = np.empty_like(a), np.empty_like(a)
    near = a < INNER
    x = a[near]
    s = np.ones_like(x)
    for k in range(SERIES, 0, -1):
        s = 1 + s * x * x / (2 * k + 1)
    q[near] = 0.5 - x * s * np.exp(-x * x / 2) / _ROOT
    lnq[near] = np.log(q[near])
    x = a[~near]
    f = x.copy()
    for k in range(FRACTION, 0, -1):
        f = x + k / f
    lnq[~near] = -x * x / 2 - math.log(_ROOT) - np.log(f)
    q[~near] = np.exp(lnq[~near])
    other = np.log(1 - q)
    return np.where(z < 0, lnq, other), np.where(z < 0, other, lnq)


def tail_sql(a: str) -> tuple[str, str]:
    """SQL text of (Q, ln Q) at a = |z| (a column name), for Spark and DuckDB alike."""
    s = "1.0e0"
    for k in range(SERIES, 0, -1):
        s = f"(1.0e0 + {s} * {a} * {a} / {2 * k + 1}.0e0)"
    f = a
    for k in range(FRACTION, 0, -1):
        f = f"({a} + {k}.0e0 / {f})"
    near = f"(0.5e0 - {a} * {s} * exp(-{a} * {a} / 2.0e0) / {_ROOT!r}e0)"
    far = f"(-{a} * {a} / 2.0e0 - {math.log(_ROOT)!r}e0 - ln({f}))"
    return (
        f"(CASE WHEN {a} < {INNER!r}e0 THEN {near} ELSE exp({far}) END)",
        f"(CASE WHEN {a} < {INNER!r}e0 THEN ln({near}) ELSE {far} END)",
    )


def with_log_tails(df: DataFrame, z: str) -> DataFrame:
    """Adds ln_lower = ln Phi(z) and ln_upper = ln(1 - Phi(z)); JVM expressions only."""
    q, lnq = tail_sql("_a")
    df = df.withColumn("_a", F.abs(F.col(z))).withColumn("_q", F.expr(q)).withColumn("_lq", F.expr(lnq))
    low = F.when(F.col(z) < 0, F.col("_lq")).otherwise(F.log(1 - F.col("_q")))
    up = F.when(F.col(z) < 0, F.log(1 - F.col("_q"))).otherwise(F.col("_lq"))
    return df.withColumn("ln_lower", low).withColumn("ln_upper", up).drop("_a", "_q", "_lq")


def corrected(a2: Column | float, n: Column | float, correction: str = "stephens4_25"):
    """The statistic with its small-sample correction."""
    if correction == "stephens4_25":
        return a2 * (1 + 4.0 / n - 25.0 / (n * n))
    return a2 * (1 + 0.75 / n + 2.25 / (n * n))


def anderson_darling(values: np.ndarray, correction: str = "stephens4_25") -> float:
    """Corrected A^2 of one sample; nan for fewer than two values or zero variance."""
    x = np.sort(np.asarray(values, float))
    n = len(x)
    if n < 2 or not np.isfinite(dev := x.std(ddof=1)) or dev <= 1e-12 * max(1.0, np.abs(x).max()):
        return math.nan
    low, up = log_tails((x - x.mean()) / dev)
    i = np.arange(1, n + 1)
    a2 = -n - ((2 * i - 1) * low + (2 * (n - i) + 1) * up).sum() / n
    return float(corrected(a2, n, correction))


def anderson_darling_of_groups(t: np.ndarray, at: np.ndarray, n: np.ndarray, correction: str = "stephens4_25") -> np.ndarray:
    """Corrected A^2 of each group (``at``: ascending, ``n``: sizes) of values; nan for fewer than two values or no spread."""
    out = np.full(len(n), math.nan)
    t = t[np.lexsort((t, at))]
    some = np.flatnonzero(n)
    start = (np.cumsum(n) - n)[some]
    n = n[some]
    if not len(n):
        return out
    at = np.repeat(np.arange(len(n)), n)
    flat = t[start] == t[start + n - 1]
    t = t - (np.add.reduceat(t, start) / n)[at]
    dev = np.sqrt(np.add.reduceat(t * t, start) / np.maximum(1, n - 1))
    low, up = log_tails(t / np.where(flat, 1.0, dev)[at])
    rank = np.arange(1, len(t) + 1) - start[at]
    s = np.add.reduceat((2 * rank - 1) * low + (2 * (n[at] - rank) + 1) * up, start)
    out[some] = np.where(flat, math.nan, corrected(-n - s / n, n, correction))
    return out


def ad_by_group(df: DataFrame, group: str, value: str, correction: str = "stephens4_25") -> DataFrame:
    """(group, n, a2, a2_star): one sort per group, spillable. Groups of one value or no spread: null."""
    w = W.partitionBy(group)
    z = (F.col(value) - F.avg(value).over(w)) / F.nullif(F.stddev_samp(value).over(w), F.lit(0.0))
    rows = (
        df.where(F.col(value).isNotNull())
        .select(group, z.alias("z"), F.count(F.lit(1)).over(w).alias("n"), F.row_number().over(w.orderBy(value)).alias("i"))
    )
    return ad_from_ranks(rows, group, correction)


def ad_from_ranks(rows: DataFrame, group: str, correction: str = "stephens4_25") -> DataFrame:
    """The same from rows (group, z, n, i): every summand needs its own rank only. Tasks sum what they hold of a group."""
    kind = T.StructType([rows.schema[group], T.StructField("n", T.LongType()), T.StructField("s", T.DoubleType())])
    part = rows.select(group, "z", "n", "i").mapInArrow(_rank_sums, kind)
    out = part.groupBy(group).agg(F.first("n").alias("n"), F.sum("s").alias("s"))
    a2 = -F.col("n") - F.col("s") / F.col("n")
    return out.select(group, "n", a2.alias("a2"), corrected(a2, F.col("n"), correction).alias("a2_star"))


def _rank_sums(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Partial sums of the summands of a statistic, by group; a group without spread (z null) has none."""
    for b in stream:
        if not len(b):
            continue
        key, z, n, i = (b.column(j) for j in range(4))
        each = pc.dictionary_encode(key, null_encoding="encode")
        at, k = each.indices.to_numpy(), len(each.dictionary)
        low, up = log_tails(z.to_numpy(zero_copy_only=False))
        n, i = n.to_numpy(), i.to_numpy()
        total = np.bincount(at, (2 * i - 1) * low + (2 * (n - i) + 1) * up, k)
        first = np.zeros(k, np.int64)
        first[at] = n
        void = np.bincount(at, np.asarray(z.is_null()), k) > 0
        yield pa.RecordBatch.from_arrays([each.dictionary, pa.array(first), pa.array(total, mask=void)], names=[b.schema.names[0], "n", "s"])
