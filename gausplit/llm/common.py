"""What the operators of this subpackage share: scratch tables, document keys, reading tables."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space of the word rules: space, tab, line feed, vertical tab, form feed, carriage return.
WORD = r"[^\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

#: Whether a finished execution removes its shuffle files.
_CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"

_own_scratch: dict[str, str] = {}
_scopes: list[list[str]] = []


def scratch_root(spark: SparkSession) -> str:
    """The shared folder the cluster names; a folder of our own only where none is named."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    app = spark.sparkContext.applicationId
    if app not in _own_scratch:
        local = spark.sparkContext.master.startswith(("local[", "local"))
        local = local and not spark.sparkContext.master.startswith("local-cluster")
        warehouse = spark.conf.get("spark.sql.warehouse.dir").rstrip("/")
        _own_scratch[app] = f"file://{tempfile.mkdtemp(prefix='gausplit-')}" if local else f"{warehouse}/_scratch"
    return _own_scratch[app]


def cut(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: lineage ends here.

    A lost executor re-reads the files; nothing upstream runs again. The files live until
    :func:`release` or until the folder's owner clears it; the shuffle files that led to them
    go as soon as the table is written, not when the driver next collects garbage.
    """
    spark = df.sparkSession
    path = f"{scratch_root(spark)}/{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex}"
    schema = df.schema
    before = spark.conf.get(_CLEAN, "false")
    spark.conf.set(_CLEAN, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(_CLEAN, before)
    for held in _scopes:
        held.append(path)
    return spark.read.schema(schema).parquet(path)


@contextmanager
def scope() -> Iterator[list[str]]:
    """Paths of the tables that :func:`cut` writes inside, for :func:`drop`."""
    held: list[str] = []
    _scopes.append(held)
    try:
        yield held
    finally:
        _scopes[:] = [s for s in _scopes if s is not held]


def drop(spark: SparkSession, paths: list[str]) -> None:
    """Delete written tables that no plan needs any more."""
    jvm = spark.sparkContext._jvm
    for p in paths:
        path = jvm.org.apache.hadoop.fs.Path(p)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
    paths.clear()


def release(spark: SparkSession) -> None:
    """Delete all scratch tables of this application; call it when results have been consumed."""
    drop(spark, [f"{scratch_root(spark)}/{spark.sparkContext.applicationId}"])


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def lower_ascii(text: Column) -> Column:
    return F.translate(text, UPPER, LOWER)


def crc_mod(doc_id: Column, modulus: int) -> Column:
    """crc32 of the id as text, modulo ``modulus`` (null ids: remainder 0)."""
    return F.coalesce(F.crc32(doc_id.cast("string")) % modulus, F.lit(0))


def same(a: str, b: str, *columns: str) -> Column:
    """Null-safe equality of key columns of two aliased frames."""
    out = F.lit(True)
    for c in columns:
        out = out & F.col(f"{a}.{c}").eqNullSafe(F.col(f"{b}.{c}"))
    return out
