"""Shared pieces of the training-data operators: input columns, scratch tables, hashing."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from typing import Any

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: The white space that separates words: blank and the controls from tab to carriage return.
WORD_PATTERN = r"[^\x20\x09-\x0D]+"

_written: list[tuple[SparkSession, str]] = []


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """Read one of the given tables, with the named columns only."""
    df = spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")
    return df.select(*columns) if columns else df


def scratch_root(spark: SparkSession) -> str:
    """The shared folder for intermediate tables: spark.checkpoint.dir; where it is unset and all of Spark runs in one process, as in tests, one of our own."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root and spark.sparkContext.master.split("[")[0] != "local":
        raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
    return (root or f"file://{tempfile.gettempdir()}/flowcluster-scratch").rstrip("/")


def save(df: DataFrame, name: str, compression: str = "zstd") -> DataFrame:
    """Write a table to the shared folder and read it again, so that lost executors need no recomputation.

    The lineage ends here, and each later reader prunes its own columns.
    """
    spark = df.sparkSession
    path = scratch_path(spark, name)
    df.write.option("compression", compression).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._saved_at = path
    return out


def free(*frames: DataFrame) -> None:
    """Delete saved tables whose readers are all saved themselves."""
    for df in frames:
        path = getattr(df, "_saved_at", None)
        if (df.sparkSession, path) in _written:
            _written.remove((df.sparkSession, path))
            _delete(df.sparkSession, path)


def _delete(spark: SparkSession, path: str) -> None:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def scratch_path(spark: SparkSession, name: str) -> str:
    """A new folder's path in the shared folder, deleted at the end of the process."""
    if not _written:
        atexit.register(clean)
    _written.append((spark, f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex}"))
    return _written[-1][1]


def clean() -> None:
    """Delete every folder of scratch_path() in this process."""
    while _written:
        spark, path = _written.pop()
        try:
            _delete(spark, path)
        except Exception:  # the JVM may be gone at exit
            return


def pieces(df: DataFrame) -> int:
    """Partitions for a shuffle that this code sizes itself: the session's setting."""
    return int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))


def crc_mod(column: str, modulus: int) -> Any:
    """crc32 of the decimal text of a column, modulo a number (null ids count as the empty text)."""
    return F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary")) % modulus


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of unsigned 64-bit integers (xor-shift and multiply rounds)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(33)
    x *= np.uint64(0xFF51AFD7ED558CCD)
    x ^= x >> np.uint64(33)
    x *= np.uint64(0xC4CEB9FE1A85EC53)
    x ^= x >> np.uint64(33)
    return x
