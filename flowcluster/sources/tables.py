"""The given tables, edge lists in common formats, and sinks for results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

NAMES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
EDGES = "src long, dst long, w long"


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """One table, with the named columns only."""
    df = spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")
    return df.select(*columns) if columns else df


def register(spark: SparkSession, sf_dir: str) -> None:
    """Temporary views of all tables."""
    for name in NAMES:
        table(spark, sf_dir, name).createOrReplaceTempView(name)


def edge_text(spark: SparkSession, path: str, comment: str = "#") -> DataFrame:
    """Links from text lines ``src dst [w]`` with blanks or tabs between; comment lines are left out."""
    cells = F.split(F.trim("value"), r"\s+")
    rows = spark.read.text(path).where(~F.trim("value").startswith(comment) & (F.trim("value") != ""))
    return rows.select(F.element_at(cells, 1).cast("long").alias("src"), F.try_element_at(cells, F.lit(2)).cast("long").alias("dst"), F.coalesce(F.try_element_at(cells, F.lit(3)).cast("long"), F.lit(1).cast("long")).alias("w"))


def edges(spark: SparkSession, path: str, fmt: str = "parquet", **options: str) -> DataFrame:
    """Links from Parquet, ORC, CSV or JSON files with columns src, dst and w."""
    return spark.read.format(fmt).options(**options).schema(EDGES).load(path)


def from_adjacency(df: DataFrame, vertex: str = "v", neighbours: str = "neighbours") -> DataFrame:
    """Links of weight 1 from (vertex, array of neighbours)."""
    return df.select(F.col(vertex).alias("src"), F.explode(neighbours).alias("dst"), F.lit(1).cast("long").alias("w"))


def adjacency(arcs: DataFrame) -> DataFrame:
    """(v, neighbours) with sorted neighbours; a hub's list must fit one row."""
    return arcs.groupBy(F.col("src").alias("v")).agg(F.array_sort(F.collect_list("dst")).alias("neighbours"))


def write(df: DataFrame, path: str, fmt: str = "parquet", by: tuple[str, ...] = ()) -> None:
    """Write a result, partitioned by the named columns."""
    out = df.write.mode("overwrite").format(fmt)
    (out.partitionBy(*by) if by else out).save(path)


def write_bucketed(df: DataFrame, name: str, key: str = "v", buckets: int = 64) -> None:
    """Save a table bucketed and sorted by its key, so that later joins on the key need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)


def write_tree(paths: DataFrame, path: str) -> None:
    """One text line ``top:…:v`` for each vertex, from (v, path array)."""
    paths.select(F.concat_ws(":", F.transform("path", lambda x: x.cast("string")), F.col("v").cast("string")).alias("value")).write.mode("overwrite").text(path)
