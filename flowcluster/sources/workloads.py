"""Graphs over the given tables, as links (src, dst, w) with src < dst and one row for each pair.

Ids of different kinds are kept apart by offsets, multiples of 512, so that owners by remainder stay the same.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from .state import free, save
from .tables import table

SUPPLIER, NATION, REGION = 1_000_000_000, 2_000_000_000, 3_000_000_000
PATH = 1 << 60
BLOCK = 12
#: Cells of the matrix of items for each pair of a group up to which pairs are counted in it; cells that a task holds at a time.
CELLS_A_PAIR, CELLS = 32, 1 << 22


def _links(df: DataFrame) -> DataFrame:
    return df.groupBy("src", "dst").agg(F.sum("w").cast("long").alias("w"))


def pairs_within(rows: DataFrame, group: list[str], item: str, max_group: int | None = None, block: int = 4_096) -> DataFrame:
    """Links between the items of a group; w counts the groups that both are in. Groups above ``max_group`` items are left out.

    A group of more than ``block`` items is dealt into blocks, and the pairs of each two blocks are made by themselves: no task
    has a whole hot group. Each item is copied once for each block of its group.
    """
    rows = rows.select(*group, F.col(item).alias("x")).distinct()
    sized = rows.groupBy(*group).agg(F.ceil(F.count("*") / F.lit(block)).cast("int").alias("blocks"), F.count("*").alias("n"))
    if max_group is not None:
        sized = sized.where(F.col("n") <= max_group)
    own = F.pmod(F.xxhash64("x"), F.col("blocks")).cast("int")
    dealt = rows.join(sized.drop("n"), group).withColumn("own", own)
    left = dealt.select(*group, "x", F.col("own").alias("i"), F.explode(F.sequence("own", F.col("blocks") - 1)).alias("j"))
    right = dealt.select(*group, F.col("x").alias("y"), F.col("own").alias("j"), F.explode(F.sequence(F.lit(0), F.col("own"))).alias("i"))
    pairs = left.join(right, [*group, "i", "j"]).where((F.col("i") < F.col("j")) | (F.col("x") < F.col("y")))
    return pairs.groupBy(F.least("x", "y").alias("src"), F.greatest("x", "y").alias("dst")).agg(F.count("*").alias("w"))


def pairs_of_blocks(rows: DataFrame, group: list[str], item: str, block: int = 8_192) -> DataFrame:
    """What pairs_within makes of all groups, where items meet in many of them: links are counted where they are made.

    Items are dealt into blocks. A task gets what the items of two blocks are in, and counts their common groups in a matrix, some
    items at a time; so items are shuffled, once for each block, and no pair is. Where the matrix would be far larger than the pairs
    are many, pairs_within makes them.
    """
    rows = save(rows.select(*group, F.col(item).alias("x")).na.drop().distinct(), "incidence")
    n = F.col("n")
    pairs = rows.groupBy(*group).agg(F.count("*").alias("n")).agg(F.sum(n * (n - 1) / 2)).first()[0] or 0
    items = rows.select("x").distinct().count()
    if pairs * CELLS_A_PAIR < items * items:
        return pairs_within(rows, group, "x")
    cores = rows.sparkSession.sparkContext.defaultParallelism
    blocks = max(1, -(-items // block), min(-(-items // 256), int((8 * cores) ** 0.5)))
    packed = rows.groupBy(*group, F.pmod(F.xxhash64("x"), F.lit(blocks)).cast("int").alias("i")).agg(F.collect_list("x").alias("xs"))
    left = packed.select(*group, "i", "xs", F.explode(F.sequence("i", F.lit(blocks - 1))).alias("j"))
    met = left.join(packed.select(*group, F.col("i").alias("j"), F.col("xs").alias("ys")), [*group, "j"]).select("i", "j", "xs", "ys")
    dealt = met.repartition(blocks * (blocks + 1) // 2, "i", "j").sortWithinPartitions("i", "j")
    return dealt.mapInArrow(_counted, "src long, dst long, w long")


def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Links (src, dst, w) of rows (i, j, xs, ys), which come block pair by block pair."""
    at: tuple[int, int] | None = None
    held: list[pa.RecordBatch] = []
    for b in batches:
        i, j = (b.column(c).to_numpy() for c in ("i", "j"))
        cuts = [0, *(np.flatnonzero((i[1:] != i[:-1]) | (j[1:] != j[:-1])) + 1).tolist(), len(i)]
        for first, last in zip(cuts, cuts[1:], strict=False):
            if first == last:
                continue
            here = (int(i[first]), int(j[first]))
            if held and here != at:
                yield from _links_of(held, at[0] == at[1])
                held = []
            at = here
            held.append(b.slice(first, last - first))
    if held:
        yield from _links_of(held, at[0] == at[1])


def _links_of(held: list[pa.RecordBatch], same: bool) -> Iterator[pa.RecordBatch]:
    """Links between the items of two blocks, or within one (``same``), from the rows of their common groups."""

    def lists(c: str) -> tuple[np.ndarray, np.ndarray]:
        parts = [b.column(c) for b in held]
        return np.concatenate([p.flatten().to_numpy() for p in parts]), np.concatenate([p.value_lengths().to_numpy() for p in parts]).astype(np.int64)

    (x, many_x), (y, many_y) = lists("xs"), lists("ys")
    names_x, x = np.unique(x, return_inverse=True)
    names_y, y = np.unique(y, return_inverse=True)
    row = np.repeat(np.arange(len(many_x)), many_x)
    order = np.argsort(x, kind="stable")
    x, row = x[order], row[order]
    start, wide = np.cumsum(many_y) - many_y, len(names_y)
    upto = np.concatenate([[0], np.cumsum(many_y[row])])  # pairs before each place of an x
    some = max(1, CELLS // wide)
    for low in range(0, len(names_x), some):
        n = min(some, len(names_x) - low)
        a, last = np.searchsorted(x, [low, low + n]).tolist()
        counts = np.zeros(n * wide, np.int64)
        while a < last:
            b = min(last, max(a + 1, int(np.searchsorted(upto, upto[a] + CELLS, "right")) - 1))
            k = many_y[row[a:b]]
            place = np.arange(upto[b] - upto[a]) + np.repeat(start[row[a:b]] - upto[a:b] + upto[a], k)
            cell = np.repeat((x[a:b] - low) * wide, k) + y[place]
            counts += np.bincount(cell, minlength=n * wide)
            a = b
        found = np.flatnonzero(counts)
        i, j = found // wide + low, found % wide
        if same:
            above = i < j
            found, i, j = found[above], i[above], j[above]
        src, dst, w = names_x[i], names_y[j], counts[found]
        src, dst = np.minimum(src, dst), np.maximum(src, dst)
        for k in range(0, len(w), 1 << 17):
            yield pa.record_batch([pa.array(c[k : k + (1 << 17)]) for c in (src, dst, w)], names=["src", "dst", "w"])


def copurchase(spark: SparkSession, sf_dir: str, max_group: int | None = None) -> DataFrame:
    """Parts in the same order."""
    return pairs_within(table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey"), ["l_orderkey"], "l_partkey", max_group)


def cosupply(spark: SparkSession, sf_dir: str, max_group: int | None = None) -> DataFrame:
    """Suppliers in the same order."""
    return pairs_within(table(spark, sf_dir, "lineitem", "l_orderkey", "l_suppkey"), ["l_orderkey"], "l_suppkey", max_group)


def trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers and the suppliers of their order lines."""
    lines = table(spark, sf_dir, "lineitem", "l_orderkey", "l_suppkey")
    orders = table(spark, sf_dir, "orders", "o_orderkey", "o_custkey")
    return _links(lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(F.col("o_custkey").alias("src"), (F.col("l_suppkey") + SUPPLIER).alias("dst"), F.lit(1).alias("w")))


def geo(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The tree of regions, nations, and their customers and suppliers."""
    one = F.lit(1).cast("long").alias("w")
    nation = lambda c: (F.col(c).cast("long") + NATION).alias("dst")
    return (
        table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("src"), nation("c_nationkey"), one)
        .unionByName(table(spark, sf_dir, "supplier").select((F.col("s_suppkey") + SUPPLIER).alias("src"), nation("s_nationkey"), one))
        .unionByName(table(spark, sf_dir, "nation").select((F.col("n_nationkey").cast("long") + NATION).alias("src"), (F.col("n_regionkey").cast("long") + REGION).alias("dst"), one))
    )


def path_id(path: Column) -> Column:
    """A number for a path: the first 60 bits of its md5, above all other ids."""
    return F.conv(F.substring(F.md5(path), 1, 15), 16, 10).cast("long") + F.lit(PATH)


def weblink(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages and the paths that they refer to."""
    hrefs = F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1))
    return _links(table(spark, sf_dir, "pages", "page_id", "html").select(F.col("page_id").alias("src"), hrefs.alias("p")).select("src", path_id(F.col("p")).alias("dst"), F.lit(1).alias("w")))


def coactive(spark: SparkSession, sf_dir: str, max_group: int | None = None) -> DataFrame:
    """Users with an event of one type in the same hour."""
    rows = table(spark, sf_dir, "events", "ts", "event_type", "user_id").withColumn("hour", F.date_trunc("hour", "ts"))
    return pairs_of_blocks(rows, ["event_type", "hour"], "user_id") if max_group is None else pairs_within(rows, ["event_type", "hour"], "user_id", max_group)


def coactive_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(event_type, hour, user_id), once each; rows with a null are in no group."""
    rows = table(spark, sf_dir, "events", "ts", "event_type", "user_id").select("event_type", F.date_trunc("hour", "ts").alias("hour"), "user_id")
    return rows.na.drop().distinct()


def coactive_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(kind, src, dst, w): the coactive users without their copies.

    Users with events in the same groups (types and hours) are a class, named by its least user. ``link``: two classes' names and the number of
    groups that both are in, which is the weight between any two of their members. ``member``: a class's name, a user of it (the name's
    own user too) and the number of its groups, which is the weight between any two users of the class.
    """
    rows = save(coactive_rows(spark, sf_dir), "coactive")
    groups = rows.groupBy("user_id").agg(F.array_sort(F.collect_list(F.struct("event_type", "hour"))).alias("g"))
    sized = save(groups.select("user_id", F.sha2(F.to_json("g"), 256).alias("key"), F.size("g").cast("long").alias("w")), "groups")
    names = sized.groupBy("key").agg(F.min("user_id").alias("name"))
    links = pairs_of_blocks(rows.join(names.select(F.col("name").alias("user_id")), "user_id", "left_semi"), ["event_type", "hour"], "user_id")
    members = sized.join(names, "key").select(F.lit("member").alias("kind"), F.col("name").alias("src"), F.col("user_id").alias("dst"), "w")
    return links.select(F.lit("link").alias("kind"), "src", "dst", "w").unionByName(members)


def coactive_strengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(v, strength) of the coactive graph without its links: in each group a user is linked once with every other one."""
    rows = coactive_rows(spark, sf_dir)
    sizes = rows.groupBy("event_type", "hour").agg((F.count("*") - 1).alias("others"))
    found = rows.join(sizes, ["event_type", "hour"]).groupBy(F.col("user_id").alias("v")).agg(F.sum("others").alias("strength"))
    return found.where("strength > 0")


def block_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(v, nation, block): customers of a nation, in order of their keys, in runs of BLOCK."""
    rank = F.row_number().over(W.partitionBy("c_nationkey").orderBy("c_custkey")) - 1
    return table(spark, sf_dir, "customer", "c_custkey", "c_nationkey").select(F.col("c_custkey").alias("v"), F.col("c_nationkey").alias("nation"), F.floor(rank / BLOCK).alias("block"))


def next_in_order(rows: DataFrame, key: str, value: str) -> DataFrame:
    """``rows`` with column ``next_value``: the value of the row with the next larger key.

    Keys are dealt into ranges; the first row of a range reaches the range before it in a join of one row
    for each range, so no task sees all rows.
    """
    step = 1 << 16
    placed = rows.withColumn("_range", F.floor(F.col(key) / step))
    inside = placed.withColumn("_next", F.lead(value).over(W.partitionBy("_range").orderBy(key)))
    first = placed.groupBy("_range").agg(F.min(F.struct(key, value)).alias("_first"))
    follows = first.withColumn("_after", F.lead(F.col(f"_first.{value}")).over(W.orderBy("_range"))).select("_range", "_after")
    last = placed.groupBy("_range").agg(F.max(key).alias("_last")).join(follows, "_range")
    return inside.join(last, "_range").withColumn("next_value", F.when(F.col(key) == F.col("_last"), F.col("_after")).otherwise(F.col("_next"))).drop("_range", "_next", "_after", "_last")


def blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cliques of customers, with noise between the customers of consecutive orders."""
    cliques = pairs_within(block_of(spark, sf_dir), ["nation", "block"], "v")
    orders = table(spark, sf_dir, "orders", "o_orderkey", "o_custkey")
    noise = next_in_order(orders, "o_orderkey", "o_custkey").where("o_orderkey % 5 = 0 and o_custkey <> next_value")
    noise = noise.select(F.least("o_custkey", "next_value").alias("src"), F.greatest("o_custkey", "next_value").alias("dst"), F.lit(1).cast("long").alias("w"))
    return _links(cliques.unionByName(noise))


def shingle_sets(rows: DataFrame, *keys: str) -> DataFrame:
    """(keys, runs): the sorted 64-bit hashes of each text's distinct word 5-shingles."""
    words = F.split(F.regexp_replace(F.trim(F.lower("text")), r"\s+", " "), " ")
    # five shifted copies of the words side by side; a column of words inside a lambda would be split anew for each run
    starts = F.greatest(F.size("words") - 4, F.lit(1))
    beside = F.arrays_zip(*[F.slice("words", i + 1, starts).alias(f"w{i}") for i in range(5)])
    runs = F.array_distinct(F.transform(beside, lambda x: F.xxhash64(F.concat_ws(" ", *[x[f"w{i}"] for i in range(5)]))))
    return rows.select(*keys, words.alias("words")).select(*keys, F.sort_array(runs).alias("runs"))


def neardup_classes(spark: SparkSession, sf_dir: str, least: float = 0.5) -> DataFrame:
    """(kind, src, dst, w): documents by the Jaccard similarity of their word 5-shingles, in percent, without their copies.

    Documents with equal sets are a class, named by its least document. ``link``: two classes' names and the similarity of any two of their
    members; ``member``: a class's name, a document of it (the name's own too) and 100.

    Of two sets that are similar enough, the first shingles in one common order meet: all but ``least`` of each set, and one more.
    Rare shingles come first; those of one set alone meet nothing and are only counted. Pairs that meet are compared on full sets.
    Exact but for collisions of 64-bit hashes.
    """
    docs = table(spark, sf_dir, "documents", "doc_id", "text").where("text is not null and doc_id is not null")
    saved = save(shingle_sets(docs, "doc_id"), "shingles")
    rows = saved.withColumn("node", F.xxhash64("runs"))
    member = save(rows.select("doc_id", "node").distinct(), "members")
    heads = member.groupBy("node").agg(F.min("doc_id").alias("name"))
    sets = save(rows.dropDuplicates(["node"]).select("node", "runs", F.size("runs").alias("n")), "sets")
    free(saved)
    every = sets.select("node", "n", F.explode("runs").alias("run"))
    common = save(every.groupBy("run").agg(F.count("*").alias("f")).where("f > 1"), "common-shingles")
    ranked = every.join(common, "run").groupBy("node", "n").agg(F.array_sort(F.collect_set(F.struct("f", "run"))).alias("ranked"))
    alone = F.col("n") - F.size("ranked")
    first = F.slice("ranked", 1, F.greatest(F.col("n") - F.ceil(F.col("n") * least - 1e-9).cast("int") + 1 - alone, F.lit(0)))
    rare = save(ranked.select("node", "n", F.explode(first).alias("x")).select("node", "n", "x.run"), "first-shingles")
    free(common)
    a, b = rare.select("run", F.col("node").alias("a"), F.col("n").alias("na")), rare.select("run", F.col("node").alias("b"), F.col("n").alias("nb"))
    near = (F.col("a") < F.col("b")) & (F.least("na", "nb") >= F.greatest("na", "nb") * least - 1e-9)
    meet = save(a.join(b, "run").where(near).select("a", "b").distinct(), "pairs")
    free(rare)
    full = lambda x: sets.select(F.col("node").alias(x), F.col("runs").alias(f"runs_{x}"), F.col("n").alias(f"n{x}"))
    k = F.size(F.array_intersect("runs_a", "runs_b"))
    shared = meet.join(full("a"), "a").join(full("b"), "b").select("a", "b", "na", "nb", k.alias("k"))
    j = F.col("k") / (F.col("na") + F.col("nb") - F.col("k"))
    similar = shared.where(j >= least).select("a", "b", F.floor(j * 100).cast("long").alias("w"))
    ends = lambda x: heads.select(F.col("node").alias(x), F.col("name").alias(f"doc_{x}"))
    apart = similar.join(ends("a"), "a").join(ends("b"), "b").where("doc_a <> doc_b")
    links = apart.select(F.lit("link").alias("kind"), F.least("doc_a", "doc_b").alias("src"), F.greatest("doc_a", "doc_b").alias("dst"), "w")
    return links.unionByName(member.join(heads, "node").select(F.lit("member").alias("kind"), F.col("name").alias("src"), F.col("doc_id").alias("dst"), F.lit(100).cast("long").alias("w")))


def neardup(spark: SparkSession, sf_dir: str, least: float = 0.5) -> DataFrame:
    """Documents by the Jaccard similarity of their word 5-shingles, in percent: neardup_classes with a link for every two documents."""
    rows = save(neardup_classes(spark, sf_dir, least), "classes")
    links, member = rows.where("kind = 'link'"), rows.where("kind = 'member'")
    ends = lambda x: member.select(F.col("src").alias(x), F.col("dst").alias(f"doc_{x}"))
    apart = links.select(F.col("src").alias("a"), F.col("dst").alias("b"), "w").join(ends("a"), "a").join(ends("b"), "b").where("doc_a <> doc_b")
    apart = apart.select(F.least("doc_a", "doc_b").alias("src"), F.greatest("doc_a", "doc_b").alias("dst"), "w")
    other = member.select(F.col("src").alias("name"), F.col("dst").alias("other"))
    equal = member.join(other, F.col("src") == F.col("name")).where("dst < other").select(F.col("dst").alias("src"), F.col("other").alias("dst"), "w")
    return apart.unionByName(equal)


def hyperplanes(dim: int, planes: int, table: int, seed: int) -> list[list[float]]:
    """Normal vectors of random planes through the origin, reproducible."""
    return np.random.default_rng([seed, table]).standard_normal((planes, dim)).tolist()


def knn(spark: SparkSession, sf_dir: str, k: int = 10, block: int = 2_048, planes: int = 0, tables: int = 8, seed: int = 0) -> DataFrame:
    """Each vector and its k most similar by cosine, weight in thousandths; pairs that don't point the same way are left out.

    With ``planes`` 0 all vectors are compared: exact, but quadratic. Else a vector meets those that lie on the same sides of
    that many random planes, in each of several tables; the larger the planes' number, the fewer it meets and the more it misses.
    Groups are dealt into blocks and blocks compared in pairs, one task for each; a window keeps k for each vector.
    """
    import pandas as pd

    v = table(spark, sf_dir, "embeddings", "vec_id", "embedding").where("vec_id is not null and embedding is not null")
    if planes:
        dim = v.agg(F.max(F.size("embedding"))).first()[0] or 0
        x = F.col("embedding")
        side = lambda n: F.aggregate(F.zip_with(x, F.array(*[F.lit(c) for c in n]), lambda a, b: a * b), F.lit(0.0), lambda a, b: a + b) > 0
        keys = [F.concat_ws("", F.lit(f"{t}:"), *[side(n).cast("int").cast("string") for n in hyperplanes(dim, planes, t, seed)]) for t in range(tables)]
        v = save(v.withColumn("g", F.explode(F.array(*keys))), "hashed")
    else:
        v = v.withColumn("g", F.lit(""))
    sizes = v.groupBy("g").agg(F.ceil(F.count("*") / F.lit(block)).cast("int").alias("n"))
    dealt = v.join(F.broadcast(sizes), "g").withColumn("a", F.pmod(F.xxhash64("vec_id"), F.col("n")).cast("int"))  # a row for each group: at most tables * 2 ** planes
    every = F.explode(F.sequence(F.lit(0), F.col("n") - 1))
    left = dealt.select("vec_id", "embedding", "g", "a", every.alias("b"))
    right = dealt.select("vec_id", "embedding", "g", F.col("a").alias("b"), every.alias("a")).toDF("vec_id", "embedding", "g", "b", "a")

    def best(x: pd.DataFrame, y: pd.DataFrame) -> pd.DataFrame:
        if not len(x) or not len(y):
            return pd.DataFrame({"src": [], "dst": [], "c": []})
        y = y.sort_values("vec_id")  # ties go to the smaller id
        p, q = (np.stack(t["embedding"].to_list()).astype(float) for t in (x, y))
        p, q = (t / np.linalg.norm(t, axis=1, keepdims=True) for t in (p, q))
        cos = np.round(p @ q.T, 6)
        i, j = x["vec_id"].to_numpy(), y["vec_id"].to_numpy()
        cos[i[:, None] == j] = -2
        top = np.argsort(-cos, 1, kind="stable")[:, :k]
        return pd.DataFrame({"src": np.repeat(i, top.shape[1]), "dst": j[top].ravel(), "c": np.take_along_axis(cos, top, 1).ravel()})

    pairs = left.toDF("vec_id", "embedding", "g", "a", "b").groupBy("g", "a", "b").cogroup(right.groupBy("g", "a", "b")).applyInPandas(best, "src long, dst long, c double")
    rank = F.row_number().over(W.partitionBy("src").orderBy(F.desc("c"), "dst"))
    near = (pairs.distinct() if planes else pairs).withColumn("r", rank).where((F.col("r") <= k) & (F.col("c") > 0))
    once = near.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), F.round(F.col("c") * 1000).cast("long").alias("w"))
    return once.groupBy("src", "dst").agg(F.max("w").alias("w")).where("w > 0")


def partsupp(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts and their suppliers."""
    return _links(table(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("src"), (F.col("l_suppkey") + SUPPLIER).alias("dst"), F.lit(1).alias("w")))


def talk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Consecutive turns of conversations."""
    turns = table(spark, sf_dir, "conversations", "conv_id", "turn").withColumn("v", F.col("conv_id") * 1000 + F.col("turn"))
    follows = turns.select(F.col("v").alias("src"), F.lead("v").over(W.partitionBy("conv_id").orderBy("turn")).alias("dst"))
    return follows.where("dst is not null").withColumn("w", F.lit(1).cast("long"))


def powerlaw(spark: SparkSession, links: int, vertices: int, skew: float = 2.0, seed: int = 0) -> DataFrame:
    """A skewed random graph of any size, reproducible by its seed: low vertex numbers get most links."""
    u = lambda salt: F.pmod(F.xxhash64("id", F.lit(seed), F.lit(salt)), F.lit(1 << 40)) / F.lit(float(1 << 40))
    ends = spark.range(links).select(F.floor(F.pow(u("a"), F.lit(skew)) * vertices).alias("a"), F.floor(F.pow(u("b"), F.lit(skew)) * vertices).alias("b"))
    return _links(ends.where("a <> b").select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst"), F.lit(1).alias("w")))


def truth(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """(v, truth) where a graph has known groups: geo, blocks, talk, neardup."""
    if name == "blocks":
        return block_of(spark, sf_dir).select("v", (F.col("nation") * 1_000_000 + F.col("block")).cast("long").alias("truth"))
    if name == "geo":
        links = geo(spark, sf_dir)
        leaves = links.where(f"src < {NATION}").select(F.col("src").alias("v"), F.col("dst").alias("truth"))
        nations = links.where(f"src >= {NATION}")
        return leaves.unionByName(nations.select(F.col("src").alias("v"), F.col("src").alias("truth"))).unionByName(nations.select(F.col("dst").alias("v"), F.col("dst").alias("truth")).distinct())
    if name == "talk":
        return table(spark, sf_dir, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("v"), F.col("conv_id").alias("truth"))
    if name == "neardup":
        return table(spark, sf_dir, "documents").select(F.col("doc_id").alias("v"), (F.conv(F.substring(F.md5("text"), 1, 15), 16, 10)).cast("long").alias("truth"))
    raise KeyError(name)


GRAPHS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (copurchase, cosupply, trade, geo, weblink, coactive, blocks, neardup, knn, partsupp, talk)
}
