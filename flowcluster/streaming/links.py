"""Links from event streams, online assignment, and re-clustering batch by batch.

Event times must be timestamps with a zone for watermarks; ``events`` casts them.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.graph import FlowGraph, build, clean, from_labels, singletons
from ..plans.result import ClusterResult
from ..sources.state import exists, new_path

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
#: New users of a group whose links one row makes.
PIECE = 512


def events(spark: SparkSession, path: str, *, files_per_trigger: int = 100) -> DataFrame:
    """A stream over a folder of Parquet files of events."""
    raw = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def window_counts(stream: DataFrame, late: str = "2 hours", length: str = "1 hour", slide: str | None = None) -> DataFrame:
    """(start, event_type, n) in tumbling windows, or sliding ones with ``slide``."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return stream.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(stream: DataFrame, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    """(user_id, start, end, n): runs of a user's events with gaps below ``gap``."""
    w = F.session_window("ts", gap)
    return stream.withWatermark("ts", late).groupBy("user_id", w.alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def coactive_groups(stream: DataFrame, late: str = "2 hours") -> DataFrame:
    """(hour, event_type, users, fresh): what a batch adds to the users with an event of one type in the same hour.

    The first ``fresh`` users are new, the others known from batches before; each is there once. A group's state, its users, goes
    when the watermark passes its hour; events of such hours are dropped. Rows with a null are in no group.
    """
    rows = stream.withWatermark("ts", late).select("event_type", F.window("ts", "1 hour").alias("w"), "user_id").where("event_type is not null and user_id is not null")
    rows = rows.select("event_type", F.unix_micros("w.start").alias("start"), F.window_time("w").alias("until"), "user_id")  # until: has the watermark

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        start, kind = key
        known = np.frombuffer(state.get[0], np.int64) if state.exists else np.zeros(0, np.int64)
        fresh = np.setdiff1d(np.concatenate([f["user_id"].to_numpy(np.int64) for f in frames]), known)
        if len(fresh):
            users = np.concatenate([fresh, known])
            state.update((users.tobytes(),))
            state.setTimeoutTimestamp(max(int(start) // 1000 + 3_600_000, state.getCurrentWatermarkMs() + 1))
            yield pd.DataFrame({"start": [start], "event_type": [kind], "users": [users], "fresh": [len(fresh)]})

    found = rows.groupBy("start", "event_type").applyInPandasWithState(step, "start long, event_type string, users array<long>, fresh int", "users binary", "append", GroupStateTimeout.EventTimeTimeout)
    return found.select(F.timestamp_micros("start").alias("hour"), "event_type", "users", "fresh")


def links_of_groups(groups: DataFrame) -> DataFrame:
    """(hour, event_type, src, dst) of what coactive_groups put out: each new user with those behind it. Groups are dealt out in
    pieces of PIECE new users, so that no task has a whole hot group."""
    parts = 4 * groups.sparkSession.sparkContext.defaultParallelism
    pieces = groups.select("hour", "event_type", "users", "fresh", F.explode(F.sequence(F.lit(0), F.col("fresh") - 1, F.lit(PIECE))).alias("low")).repartition(parts)
    piece = F.slice("users", F.col("low") + 1, F.least(F.lit(PIECE), F.col("fresh") - F.col("low")))
    each = pieces.select("hour", "event_type", "users", "low", F.posexplode(piece).alias("i", "x"))
    pairs = each.select("hour", "event_type", "x", F.explode(F.slice("users", F.col("low") + F.col("i") + 2, F.size("users"))).alias("y"))
    return pairs.select("hour", "event_type", F.least("x", "y").alias("src"), F.greatest("x", "y").alias("dst"))


def coactive_links(stream: DataFrame, late: str = "2 hours") -> DataFrame:
    """(hour, event_type, src, dst): users with an event of one type in the same hour, each link once."""
    return links_of_groups(coactive_groups(stream, late))


def unique_links(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each link (src, dst) once while it stays within the watermark."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["src", "dst"])


def degree_state(links: DataFrame) -> DataFrame:
    """(v, deg, strength) of all links so far; update mode."""
    ends = links.select(F.explode(F.array("src", "dst")).alias("v"), "w")
    return ends.groupBy("v").agg(F.count("*").alias("deg"), F.sum("w").alias("strength"))


def assign_online(stream: DataFrame, snapshot: DataFrame, key: str = "user_id") -> DataFrame:
    """Events with the module of the last snapshot (v, module); vertices that it lacks have none yet."""
    return stream.join(snapshot.select(F.col("v").alias(key), "module"), key, "left")


def with_unseen(links: DataFrame, snapshot: DataFrame) -> DataFrame:
    """(v, module): the snapshot, and for each other vertex of the links the module that most of its neighbours have there,
    ties to the smaller; a vertex without such neighbours is its own module."""
    ends = F.explode(F.array(F.struct(F.col("src").alias("v"), F.col("dst").alias("u")), F.struct(F.col("dst").alias("v"), F.col("src").alias("u"))))
    near = links.select(ends.alias("x")).select("x.v", "x.u").distinct().join(snapshot.select("v"), "v", "left_anti")
    votes = near.join(snapshot.select(F.col("v").alias("u"), "module"), "u", "left").groupBy("v", "module").agg(F.count("*").alias("n"))
    order = F.struct(F.col("module").isNull().alias("none"), (-F.col("n")).alias("n"), "module")
    found = votes.groupBy("v").agg(F.min(order).alias("x")).select("v", F.coalesce("x.module", "v").alias("module"))
    return snapshot.select("v", "module").unionByName(found)


def recluster(stream: DataFrame, folder: str, cluster: Callable[[FlowGraph, DataFrame], ClusterResult]) -> StreamingQuery:
    """Merge each batch of links (src, dst, w) into the graph, and cluster it anew from the modules known before.

    Vertices of the batch that are new start in their neighbours' module. ``folder`` holds a table of links and one of modules for each
    batch; a batch that is handed over again after a failure writes the same ones anew.
    """

    def step(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        old = number - 1
        known = number > 0 and exists(spark, f"{folder}/links-{old}/_SUCCESS")
        links = clean(batch)
        if known:
            links = links.unionByName(spark.read.parquet(f"{folder}/links-{old}")).groupBy("src", "dst").agg(F.sum("w").alias("w"))
        links.write.mode("overwrite").parquet(f"{folder}/links-{number}")
        links = spark.read.parquet(f"{folder}/links-{number}")
        g = build(links)
        start = from_labels(g, with_unseen(links, spark.read.parquet(f"{folder}/modules-{old}")).withColumnRenamed("module", "label")) if known else singletons(g)
        cluster(g, start).assign.write.mode("overwrite").parquet(f"{folder}/modules-{number}")

    return stream.writeStream.foreachBatch(step).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start()


def to_memory(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over all input that there is now, and return what it put out."""
    query = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return stream.sparkSession.table(name)


def to_table(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all input that there is now, and return what it put out as a saved table: the driver holds no rows.

    A batch that is handed over again after a failure writes its folder anew. In complete mode the last batch has everything.
    """
    spark = stream.sparkSession
    path = new_path(spark, "stream")
    written: dict[int, str] = {}

    def step(batch: DataFrame, number: int) -> None:
        written[number] = f"{path}/rows-{number}"
        batch.write.mode("overwrite").parquet(written[number])

    stream.writeStream.foreachBatch(step).outputMode(mode).option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    read = [written[max(written)]] if written and mode == "complete" else [written[k] for k in sorted(written)]
    return spark.read.schema(stream.schema).parquet(*read) if read else spark.createDataFrame([], stream.schema)
