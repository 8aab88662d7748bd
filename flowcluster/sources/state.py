"""Saved state: tables in the shared folder, which end the lineage and outlive lost executors; levels to restart from."""

from __future__ import annotations

import atexit
import json
import tempfile
import uuid
from typing import Any

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_written: dict[str, SparkSession] = {}


def root(spark: SparkSession) -> str:
    """spark.checkpoint.dir; a folder of our own where it is unset and all of Spark runs in one process, as in tests."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found and not spark.sparkContext.master.split("[")[0] == "local":
        raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
    return (found or f"file://{tempfile.gettempdir()}/flowcluster-state").rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    """A new folder's path in the shared folder, deleted at the end of the process."""
    path = f"{root(spark)}/{name}-{uuid.uuid4().hex}"
    if not _written:
        atexit.register(clean)
    _written[path] = spark
    return path


def save(df: DataFrame, name: str = "state") -> DataFrame:
    """Write a table and read it again."""
    path = new_path(df.sparkSession, name)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._saved_at = path
    return out


def save_bucketed(df: DataFrame, name: str, key: str, buckets: int) -> DataFrame:
    """Write a table in buckets by one column and read it again: joins and groups on that column don't shuffle it."""
    spark = df.sparkSession
    path = new_path(spark, name)
    at = f"fc_{path.rpartition('-')[2]}"
    df.repartition(buckets, key).write.bucketBy(buckets, key).option("path", path).saveAsTable(at)
    out = spark.table(at)
    out._saved_at, out._saved_as = path, at
    return out


def free(*frames: DataFrame | None) -> None:
    """Delete saved tables that nothing reads any more."""
    for df in frames:
        path = getattr(df, "_saved_at", None)
        if path in _written:
            if name := getattr(df, "_saved_as", None):
                df.sparkSession.sql(f"DROP TABLE IF EXISTS {name}")
            _delete(_written.pop(path), path)


def _delete(spark: SparkSession, path: str) -> None:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def clean() -> None:
    """Delete all tables that this process saved."""
    while _written:
        path, spark = _written.popitem()
        try:
            _delete(spark, path)
        except Exception:  # the JVM may be gone at exit
            return


def exists(spark: SparkSession, path: str) -> bool:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(p)


def write_level(folder: str, level: int, tables: dict[str, DataFrame], facts: dict[str, Any]) -> None:
    """Keep what a run needs to go on behind a level. The facts come last: a level without them was not finished."""
    spark = next(iter(tables.values())).sparkSession
    for name, df in tables.items():
        df.write.mode("overwrite").parquet(f"{folder}/{level}/{name}")
    spark.createDataFrame([(json.dumps(facts),)], "facts string").coalesce(1).write.mode("overwrite").parquet(f"{folder}/{level}/facts")


def read_levels(spark: SparkSession, folder: str, names: tuple[str, ...]) -> list[tuple[dict[str, DataFrame], dict[str, Any]]]:
    """The finished levels of a folder, in order."""
    out = []
    while exists(spark, f"{folder}/{len(out)}/facts/_SUCCESS"):
        at = f"{folder}/{len(out)}"
        facts = json.loads(spark.read.parquet(f"{at}/facts").select(F.col("facts")).first()[0])
        out.append(({n: spark.read.parquet(f"{at}/{n}") for n in names if exists(spark, f"{at}/{n}")}, facts))
    return out
