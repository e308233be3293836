"""Written intermediate tables in the shared folder that the session names."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterable
from concurrent.futures import ThreadPoolExecutor

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession

_own: dict[str, str] = {}


def root(spark: SparkSession) -> str:
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    app = spark.sparkContext.applicationId
    if app not in _own:
        local = spark.sparkContext.master.startswith("local") and not spark.sparkContext.master.startswith("local-cluster")
        _own[app] = f"file://{tempfile.mkdtemp(prefix='gausplit-')}" if local else spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_scratch"
    return _own[app]


#: For rows of megabytes of bytes: small row groups, looked at after every row, so that a task buffers little.
LARGE_ROWS = {
    "compression": "none", "parquet.enable.dictionary": "false", "parquet.block.size": str(16 << 20),
    "parquet.block.size.row.check.min": "1", "parquet.page.size.row.check.min": "1",
}


def cut_at(df: DataFrame, name: str, options: dict[str, str] | None = None) -> tuple[DataFrame, str]:
    """:func:`cut`, and the path for :func:`drop`."""
    spark, schema = df.sparkSession, df.schema
    path = f"{root(spark)}/{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex}"
    df.write.options(**options or {}).parquet(path)
    return spark.read.schema(schema).parquet(path), path


def cut(df: DataFrame, name: str) -> DataFrame:
    """Write and read back; a lost executor re-reads files and nothing upstream runs again."""
    return cut_at(df, name)[0]


def drop(spark: SparkSession, path: str) -> None:
    """Delete a written table that no plan needs any more."""
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def together(spark: SparkSession, f: Callable, given: Iterable) -> list:
    """``f`` of each, in the order given, run at once: the jobs of one fill slots that another's driver steps leave idle. For a few runs that share nothing."""
    given = list(given)
    with ThreadPoolExecutor(max(1, len(given))) as pool:
        return [r.result() for r in [pool.submit(inheritable_thread_target(spark)(f), v) for v in given]]
