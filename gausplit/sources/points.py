"""Point frames (id long, features array<double>[, truth int]) from the given tables, and text formats.

Mixtures are functions of a table's unique ids: hexadecimal slices of md5 give uniforms, the
Box-Muller rule normal noise. Every one has a DuckDB twin. A kernel over Arrow batches makes them.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gausplit.sources.md5 import Texts

CARRIERS = {
    "orders": "o_orderkey",
    "events": "event_id",
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _slice_sql(key: str, at: int) -> str:
    return f"CAST(CAST('0x' || substr(md5({key}), {at}, 8) AS BIGINT) AS DOUBLE)"


def mixture(carrier: DataFrame, id_col: str, k: int, dims: int, sigma: float = 1.0, salt: str = "m", spread: tuple[float, ...] | None = None, weighted: bool = False, carry: tuple[str, ...] = ()) -> DataFrame:
    """k Gaussian clusters with centers uniform in [0, 100]^dims, one point for each id.

    ``spread`` stretches single axes; ``weighted`` gives component c a weight proportional to c + 1; ``carry``: columns to keep.
    """
    # Ids are dealt first, so that the expressions run in all slots whatever the carrier's files are.
    ids = carrier.select(F.col(id_col).cast("long").alias("id"), *carry).repartition(carrier.sparkSession.sparkContext.defaultParallelism, "id")
    scale = [sigma * (spread[d] if spread else 1.0) for d in range(dims)]
    ddl = T.StructType([*ids.schema.fields, T.StructField("features", T.ArrayType(T.DoubleType())), T.StructField("truth", T.IntegerType())])
    return ids.mapInArrow(_mixture_kernel(k, scale, salt, weighted, ddl.names), ddl)


def _mixture_kernel(k: int, scale: list[float], salt: str, weighted: bool, names: list[str]):
    """Component and values of each id; the centers are the same for all rows and made once."""
    dims = len(scale)
    slice8 = lambda text: float(int(hashlib.md5(text.encode(), usedforsecurity=False).hexdigest()[:8], 16))
    centers = np.array([[100 * slice8(f"{c}|{d}|center|{salt}") / 4294967296.0 for d in range(dims)] for c in range(k)])

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in stream:
            texts = Texts(batch.column("id"))
            u = texts.slices(f"comp|{salt}")[0] / 4294967296.0
            if weighted:
                comp = np.searchsorted([c * (c + 1) / 2 for c in range(1, k)], u * (k * (k + 1) // 2), side="right")
            else:
                comp = np.floor(u * k).astype(np.int64)
            x = np.empty((len(batch), dims))
            for d in range(dims):
                u1, u2 = texts.slices(f"{d}|{salt}")
                g = np.sqrt(-2 * np.log((u1 + 1) / 4294967297.0)) * np.cos(2 * np.pi * u2 / 4294967296.0)
                x[:, d] = np.rint((centers[comp, d] + scale[d] * g) * 1e6) / 1e6
            at = pa.array(np.arange(0, x.size + 1, dims, dtype=np.int32))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.ListArray.from_arrays(at, pa.array(x.ravel())), pa.array(comp.astype(np.int32))], names=names)

    return run


def mixture_sql(table_name: str, id_col: str, k: int, dims: int, sigma: float = 1.0, salt: str = "m") -> str:
    """The twin: id, x0.., truth."""
    u = _slice_sql(f"concat_ws('|', CAST({id_col} AS VARCHAR), 'comp', '{salt}')", 1) + " / 4294967296.0e0"
    cols = []
    for d in range(dims):
        noise = f"concat_ws('|', CAST(id AS VARCHAR), '{d}', '{salt}')"
        center = _slice_sql(f"concat_ws('|', CAST(truth AS VARCHAR), '{d}', 'center', '{salt}')", 1)
        g = f"sqrt(-2 * ln(({_slice_sql(noise, 1)} + 1) / 4294967297.0e0)) * cos(2 * pi() * {_slice_sql(noise, 9)} / 4294967296.0e0)"
        cols.append(f"round(100 * {center} / 4294967296.0e0 + {float(sigma)!r}e0 * {g}, 6) AS x{d}")
    return f"SELECT id, {', '.join(cols)}, truth FROM (SELECT CAST({id_col} AS BIGINT) AS id, CAST(floor({u} * {k}) AS INTEGER) AS truth FROM {table_name})"


def mix10(spark: SparkSession, sf_dir: str, k: int = 10, salt: str = "m") -> DataFrame:
    return mixture(table(spark, sf_dir, "orders"), "o_orderkey", k, 10, 1.0, salt)


def mix2(spark: SparkSession, sf_dir: str, k: int = 10, sigma: float = 3.0, salt: str = "m", **o) -> DataFrame:
    return mixture(table(spark, sf_dir, "events"), "event_id", k, 2, sigma, salt, **o)


def mix10_large(spark: SparkSession, sf_dir: str, k: int = 20, salt: str = "m") -> DataFrame:
    rows = table(spark, sf_dir, "lineitem")
    return mixture(rows.select(F.xxhash64(*rows.columns).alias("row_id")), "row_id", k, 10, 1.0, salt)


def features(df: DataFrame, id_col: str, *columns: str) -> DataFrame:
    """Any numeric columns as points."""
    return df.select(F.col(id_col).cast("long").alias("id"), F.array(*[F.col(c).cast("double") for c in columns]).alias("features"))


def wide(points: DataFrame, dims: int) -> DataFrame:
    """features -> x0.. (the form whose expressions stay in generated code)."""
    keep = [c for c in points.columns if c != "features"]
    return points.select(*keep, *[F.col("features")[d].alias(f"x{d}") for d in range(dims)])


def narrow(points: DataFrame, dims: int) -> DataFrame:
    keep = [c for c in points.columns if c not in {f"x{d}" for d in range(dims)}]
    return points.select(*keep, F.array(*[F.col(f"x{d}") for d in range(dims)]).alias("features"))


def valid(points: DataFrame, dims: int) -> DataFrame:
    """Rows with an id, the right arity and finite values; all others are left out."""
    bad = F.exists("features", lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == float("inf")))
    return points.where(F.col("id").isNotNull() & (F.size("features") == dims) & ~F.coalesce(bad, F.lit(True)))


def embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("features"), F.col("label").alias("truth"))


def lineitem_box(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "lineitem")
    return features(rows.withColumn("row_id", F.xxhash64(*rows.columns)), "row_id", "l_quantity", "l_extendedprice", "l_discount", "l_tax")


def doc_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Length, words a line, share of digits, word length of each document, as wide rows."""
    t = F.coalesce("text", F.lit(""))
    n, words = F.char_length(t), F.size(F.split(F.trim(t), " "))
    return table(spark, sf_dir, "documents").select(
        F.col("doc_id").alias("id"), F.log1p(n.cast("double")).alias("x0"), F.log1p(words.cast("double")).alias("x1"),
        (F.char_length(F.regexp_replace(t, "[^0-9]", "")) / F.greatest(n, F.lit(1))).alias("x2"), (n / words).alias("x3"),
    )


def page_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Length, tags, length of the address, links of each page, as wide rows."""
    parts = lambda tag: F.log1p(F.size(F.split("html", tag, -1)).cast("double"))
    return table(spark, sf_dir, "pages").select(
        F.col("page_id").alias("id"), F.log1p(F.char_length("html").cast("double")).alias("x0"), parts("<").alias("x1"),
        F.char_length("url").cast("double").alias("x2"), parts("<a ").alias("x3"),
    )


def conversation_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Turns, mean log length of a turn, share of user turns of each conversation, as wide rows."""
    n = F.count(F.lit(1))
    return table(spark, sf_dir, "conversations").groupBy(F.col("conv_id").alias("id")).agg(
        n.cast("double").alias("x0"), F.avg(F.log1p(F.char_length(F.coalesce("text", F.lit(""))).cast("double"))).alias("x1"),
        (F.count(F.when(F.col("role") == "user", 1)) / n).alias("x2"),
    )


def lineitem_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quantity, price, discount and tax of each line, standardised, as wide rows; moments come from one read."""
    cols = ("l_quantity", "l_extendedprice", "l_discount", "l_tax")
    t = table(spark, sf_dir, "lineitem")
    one = t.agg(*[g(c).alias(f"{n}{j}") for j, c in enumerate(cols) for n, g in (("m", F.avg), ("s", F.stddev_samp))])
    z = [((F.col(c) - F.col(f"m{j}")) / F.col(f"s{j}")).alias(f"x{j}") for j, c in enumerate(cols)]
    return t.crossJoin(F.broadcast(one)).select("l_orderkey", "l_linenumber", *z)


def write_text(points: DataFrame, path: str) -> None:
    """Delimited text, one point a line: id, then its values."""
    points.select(F.concat_ws(" ", F.col("id").cast("string"), F.array_join(F.transform("features", lambda v: v.cast("string")), " ")).alias("value")).write.mode("overwrite").text(path)


def read_text(spark: SparkSession, path: str) -> DataFrame:
    p = F.split("value", " ")
    return spark.read.text(path).select(p[0].cast("long").alias("id"), F.transform(F.slice(p, 2, F.size(p) - 1), lambda v: v.cast("double")).alias("features"))


def read_csv(spark: SparkSession, path: str, dims: int) -> DataFrame:
    """Bad lines are kept aside in _corrupt and left out."""
    schema = T.StructType([T.StructField("id", T.LongType())] + [T.StructField(f"x{d}", T.DoubleType()) for d in range(dims)] + [T.StructField("_corrupt", T.StringType())])
    rows = spark.read.schema(schema).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt").csv(path)
    return narrow(rows.where("_corrupt IS NULL").drop("_corrupt"), dims)


def read_json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("id long, features array<double>, _corrupt string").option("columnNameOfCorruptRecord", "_corrupt").json(path).where("_corrupt IS NULL").drop("_corrupt")
