"""Mixing sources to target weights, with DataFrame operations only.

Each document gets a hash-random key. Within its source the key range is cut into buckets of
bounded size; bucket sums give a prefix per bucket, and a window inside each bucket gives the prefix
per document, so no source passes through one task. The source's budget then cuts the key order.
Budgets above the source's size repeat it: whole epochs first, then the cut.

Defined results: a null text has size 0 and is never taken; a null source is a source of its own,
last in order; rows with equal ids and texts are separate rows; equal keys are ordered by id and size; very long texts are counted whole and
never cut; an empty table gives an empty result; other columns are ignored by ``plan`` and kept by ``mix``, whatever their names.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from .common import WORD_PATTERN, save

#: Rows that one bucket of a source's key range holds on average.
BUCKET_ROWS = 4_096


def sized(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """(doc_id, source, size): the number of words of each whole text."""
    return docs.select(
        F.col(id_col).alias("doc_id"),
        F.col(source_col).alias("source"),
        F.coalesce(F.regexp_count(F.col(text_col), F.lit(WORD_PATTERN)), F.lit(0)).cast("long").alias("size"),
    )


def budgets(sizes: DataFrame, weights: Sequence[int], share: float, most: float) -> DataFrame:
    """(source, n, source_size, target): one row per source.

    Weights repeat over the sources in code-point order. A source stops at ``most`` times its size;
    what it leaves goes to the others by weight. With the sources ordered by cap/weight, the level
    each would fill to, were all before it full, peaks at the level that the rest share.
    """
    per = sizes.groupBy("source").agg(F.count("*").alias("n"), F.sum("size").alias("source_size"))
    by_name = W.orderBy(F.col("source").asc_nulls_last())
    w = F.element_at(F.array(*[F.lit(float(x)) for x in weights]), ((F.row_number().over(by_name) - 1) % len(weights) + 1).cast("int"))
    full = W.orderBy("ratio", F.col("source").asc_nulls_last())
    upto = full.rowsBetween(W.unboundedPreceding, W.currentRow)
    every = W.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return (
        per.withColumn("weight", w)
        .withColumn("cap", F.col("source_size") * F.lit(float(most)))
        .withColumn("ratio", F.col("cap") / F.col("weight"))
        .withColumn("left", F.sum("source_size").over(every) * F.lit(float(share)) - (F.sum("cap").over(upto) - F.col("cap")))
        .withColumn("level", F.col("left") / (F.sum("weight").over(every) - F.sum("weight").over(upto) + F.col("weight")))
        .withColumn("target", F.least("cap", F.max("level").over(every) * F.col("weight")))
        .select("source", "n", "source_size", "target")
    )


def plan(
    docs: DataFrame,
    *,
    weights: Sequence[int] = (3, 1, 2),
    share: float = 1.5,
    most: float = 2.0,
    seed: str = "mix",
    id_col: str = "doc_id",
    text_col: str = "text",
    source_col: str = "source",
    bucket_rows: int = BUCKET_ROWS,
) -> DataFrame:
    """(doc_id, source, size, source_size, target, times, taken): how often the mix takes each document.

    ``share`` is the mix's size over the input's. The document on the cut is taken when at least half
    of it fits, so a source misses its target by half a document at most.
    """
    sizes = save(sized(docs, id_col, text_col, source_col), "mix-sizes")
    known = save(budgets(sizes, weights, share, most), "mix-budgets")
    key = F.md5(F.concat(F.lit(seed + ":"), F.coalesce(F.col("doc_id").cast("string"), F.lit(""))))
    part = F.conv(F.substring("key", 1, 8), 16, 10).cast("double") / F.lit(float(2**32))
    rows = (
        sizes.alias("a")
        .join(known.alias("b"), F.col("a.source").eqNullSafe(F.col("b.source")))
        .select("doc_id", "a.source", "size", "source_size", "target", key.alias("key"), "n")
        .withColumn("bucket", F.floor(part * F.ceil(F.col("n") / F.lit(bucket_rows))))
    )
    sums = rows.groupBy("source", "bucket").agg(F.sum("size").alias("s"))
    upto = W.partitionBy("source").orderBy("bucket").rowsBetween(W.unboundedPreceding, W.currentRow)
    starts = sums.select("source", "bucket", (F.sum("s").over(upto) - F.col("s")).alias("start"))
    inside = W.partitionBy("source", "bucket").orderBy("key", "doc_id", "size").rowsBetween(W.unboundedPreceding, W.currentRow)
    placed = (
        rows.alias("a")
        .join(starts.alias("b"), F.col("a.source").eqNullSafe(F.col("b.source")) & (F.col("a.bucket") == F.col("b.bucket")))
        .select("doc_id", "a.source", "size", "source_size", "target", "key", "a.bucket", "start")
        .withColumn("before", F.col("start") + F.sum("size").over(inside) - F.col("size"))
    )
    epochs = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long")
    rest = F.col("target") - F.col("epochs") * F.col("source_size")
    last = (F.col("size") > 0) & (F.col("before") + F.col("size") / F.lit(2.0) <= rest)
    return (
        placed.withColumn("epochs", epochs)
        .withColumn("times", F.when(F.col("size") > 0, F.col("epochs")).otherwise(F.lit(0)).cast("long") + last.cast("long"))
        .select("doc_id", "source", "size", "source_size", "target", "times", (F.col("times") * F.col("size")).alias("taken"))
    )


def mix(docs: DataFrame, **options) -> DataFrame:
    """The mixed documents themselves: each row of ``docs`` as often as the plan takes it.

    Rows that share a doc_id count as one document here (the plan takes the first by source, then size).
    """
    id_col = options.get("id_col", "doc_id")
    one = plan(docs, **options).groupBy("doc_id").agg(F.max("times").alias("_mix_times"))
    repeated = docs.alias("a").join(one.withColumnRenamed("doc_id", "_mix_id").alias("b"), F.col(f"a.{id_col}").eqNullSafe(F.col("_mix_id")))
    return (
        repeated.where(F.col("_mix_times") > 0)
        .withColumn("_mix_epoch", F.explode(F.sequence(F.lit(1), F.col("_mix_times").cast("int"))))
        .select(*[F.col(f"a.`{c}`") for c in docs.columns])
    )
