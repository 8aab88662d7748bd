"""URL verdicts from prefix rules and a list of canonical URLs, with DataFrame operations only.

The listed URLs fill a blocked Bloom filter: each hashes to one block of eight 32-bit words and sets
one bit in every word. The filter is a table of blocks, broadcast while its size, which is known from
the count of listed URLs, stays under a bound, and joined by block number beyond it. URLs that pass go
to an exact join with the list, which removes the false positives.

Defined results: a null or empty URL, or one without ``://``, has an empty host and path, fits no rule and is
never listed; listed URLs that are null or repeated count once; an empty list blocks nothing. Repeated pages get a row each,
with equal verdicts, and a null page_id stays null. Rules of equal length can't both fit, unless they are the same: of those the
last given wins. Very long URLs are matched whole. An empty pages table gives an empty result. Other columns are ignored, whatever
their names.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import save

#: Bits of the filter for each listed URL; about one URL in 3,000 passes without being listed.
BITS_PER_URL = 16
WORDS, WORD_BITS = 8, 32
#: Bytes of filter blocks up to which the filter is broadcast.
BROADCAST_BYTES = 32 << 20


def host(url: Column) -> Column:
    """Lower-cased (A-Z) text from behind the first ``://`` up to ``/``, ``?``, ``#`` or the end."""
    raw = F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1)
    return F.coalesce(F.translate(raw, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), F.lit(""))


def path(url: Column) -> Column:
    """What follows the host up to ``?``, ``#`` or the end."""
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def canonical(url: Column) -> Column:
    """Host without ``www.``, path without its last ``/``, query without tracking parameters; null without a host."""
    query = F.regexp_extract(url, r"(?s)^[^?#]*\?([^#]*)", 1)
    kept = F.array_sort(F.filter(F.split(query, "&"), lambda p: (p != "") & ~p.rlike("^(utm_[^=]*|ref)(=|$)")))
    tail = F.when(F.size(kept) > 0, F.concat(F.lit("?"), F.array_join(kept, "&"))).otherwise("")
    name = F.regexp_replace(host(url), r"^www\.", "")
    return F.when(name != "", F.concat(name, F.regexp_replace(path(url), "/$", ""), tail))


def best_rule(host_col: Column, path_col: Column, rules: Sequence[tuple[str, str]]) -> Column:
    """The longest fitting rule as struct(rule, verdict); null if none fits.

    ``rules``: (verdict, rule), the rule as ``host/path``. It fits its host and the subdomains.
    """
    out = F.lit(None).cast("struct<rule:string,verdict:string>")
    for verdict, rule in sorted(rules, key=lambda r: len(r[1])):
        name, slash, rest = rule.partition("/")
        fits = ((host_col == name) | host_col.endswith("." + name)) & path_col.startswith(slash + rest)
        out = F.when(fits, F.struct(F.lit(rule).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(out)
    return out


def _bits(hashed: Column) -> list[Column]:
    places = [F.shiftrightunsigned(hashed, 5 * i).bitwiseAND(F.lit(WORD_BITS - 1).cast("long")).cast("int") for i in range(WORDS)]
    return [F.call_function("shiftleft", F.lit(1), p) for p in places]


def bloom(listed: DataFrame, blocks: int) -> DataFrame:
    """(block, w0..w7): the filter's non-empty blocks over column ``canonical``."""
    bits = _bits(F.xxhash64(F.lit("bits"), "canonical"))
    set_ = listed.select(F.pmod(F.xxhash64("canonical"), F.lit(blocks)).alias("block"), *[b.alias(f"w{i}") for i, b in enumerate(bits)])
    return set_.groupBy("block").agg(*[F.bit_or(f"w{i}").alias(f"w{i}") for i in range(WORDS)])


def listed_only(rows: DataFrame, listed: DataFrame) -> DataFrame:
    """``rows`` (with a column ``canonical``) and a boolean ``is_listed``."""
    known = save(listed.where(F.col("canonical").isNotNull()).select("canonical").distinct(), "url-list")
    n = known.count()
    blocks = max(1, math.ceil(n * BITS_PER_URL / (WORDS * WORD_BITS)))
    filled = bloom(known, blocks)
    if blocks * (WORDS * 4 + 16) <= BROADCAST_BYTES:
        filled = F.broadcast(filled)
    probe = _bits(F.xxhash64(F.lit("bits"), "canonical"))
    passes = F.col("w0").isNotNull()
    for i, bit in enumerate(probe):
        passes = passes & (F.col(f"w{i}").bitwiseAND(bit) != 0)
    tested = (
        rows.where(F.col("canonical").isNotNull())
        .withColumn("block", F.pmod(F.xxhash64("canonical"), F.lit(blocks)))
        .join(filled, "block", "left")
        .withColumn("passes", F.coalesce(passes, F.lit(False)))
        .select(*rows.columns, "passes")
    )
    hits = tested.where("passes").drop("passes").join(known.withColumn("is_listed", F.lit(True)), "canonical", "left")
    none = F.lit(False).alias("is_listed")
    return (
        hits.select(*rows.columns, F.coalesce("is_listed", F.lit(False)).alias("is_listed"))
        .unionByName(tested.where(~F.col("passes")).select(*rows.columns, none))
        .unionByName(rows.where(F.col("canonical").isNull()).select(*rows.columns, none))
    )


def judge(pages: DataFrame, listed: DataFrame, rules: Sequence[tuple[str, str]], id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """(page_id, host, path, rule, verdict, is_listed): the rule's verdict, else block for listed URLs and allow for the rest.

    ``listed`` has URLs in a column ``url``; they are brought to canonical form here.
    """
    rows = pages.select(F.col(id_col).alias("page_id"), host(F.col(url_col)).alias("host"), path(F.col(url_col)).alias("path"), canonical(F.col(url_col)).alias("canonical"))
    rows = rows.withColumn("fit", best_rule(F.col("host"), F.col("path"), rules))
    ruled = rows.where(F.col("fit").isNotNull()).withColumn("is_listed", F.lit(None).cast("boolean"))
    free = listed_only(rows.where(F.col("fit").isNull()), listed.select(canonical(F.col("url")).alias("canonical")))
    verdict = F.coalesce(F.col("fit.verdict"), F.when(F.col("is_listed"), "block").otherwise("allow"))
    return ruled.unionByName(free).select("page_id", "host", "path", F.col("fit.rule").alias("rule"), verdict.alias("verdict"), "is_listed")
