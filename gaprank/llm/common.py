"""Shared helpers of the training-data operators."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space of the word contracts: space, tab, line feed, vertical tab, form feed, return.
WORD = r"[^\x20\x09-\x0D]+"
SPACE = r"[\x20\x09-\x0D]+"

_made: list[tuple[SparkSession, str]] = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir of the session.

    Only where nothing is set, as in tests in one JVM, a temporary folder is set once.
    """
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        return found.rstrip("/")
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    if held.isDefined():
        return held.get().rstrip("/")
    if not spark.sparkContext.master.startswith("local") or "cluster" in spark.sparkContext.master:
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    made = "file://" + tempfile.mkdtemp(prefix="gaprank-")
    spark.sparkContext.setCheckpointDir(made)
    return made


def scratch(spark: SparkSession, name: str) -> str:
    """A new path below the shared folder; removed when the driver's Python ends."""
    if not _made:
        atexit.register(release)
    path = f"{shared_dir(spark)}/gaprank-{name}-{uuid.uuid4().hex}"
    _made.append((spark, path))
    return path


def release() -> None:
    """Delete every scratch path. Call it only when no result is still to be computed from them."""
    while _made:
        spark, path = _made.pop()
        try:
            jvm = spark.sparkContext._jvm
            p = jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
        except Exception:  # the session has ended: the folder's owner clears it
            pass


def stored(df: DataFrame, name: str) -> DataFrame:
    """df written once as a compressed table in the shared folder and read back: lineage is cut there,
    a lost executor loses nothing, and later readers don't repeat the work."""
    path = scratch(df.sparkSession, name)
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


#: Bytes of a table that may be broadcast.
BROADCAST_BYTES = 128 << 20


def small(df: DataFrame, limit: int | None = None) -> bool:
    """Whether a table's rows, written out, stay within the bytes that may be broadcast. One aggregate over a stored table."""
    size = df.agg(F.sum(F.octet_length(F.to_json(F.struct(*df.columns))) + 32)).first()[0] or 0
    return size <= (BROADCAST_BYTES if limit is None else limit)


def sent(df: DataFrame, limit: int | None = None) -> DataFrame:
    """df with a broadcast hint if it is small; else it is joined by a shuffle."""
    return F.broadcast(df) if small(df, limit) else df


def words(text: Column) -> Column:
    """Array of the contract's words of a text; null and blank texts give an empty array."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), SPACE), lambda w: w != "")


def ascii_lower(text: Column) -> Column:
    """A-Z only, so that the result doesn't depend on a locale or a Unicode version."""
    return F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
