"""URL verdicts from listed canonical URLs: a blocked Bloom filter before an exact hash join.

A listing has entries host + path, each with a verdict. Rules are entries that fit a host
with its subdomains and all paths that start with theirs; the longest that fits decides. Where no
rule fits, a URL is blocked if it is listed: as a canonical URL of its own, or below a listed
site, that is an entry whose path is only "/".

Each URL gives its keys: every suffix of its host with every path prefix as long as some
rule's, with "/", and with its own path. Its keys are tested against the Bloom filter where the URL lies: the filter's
words (bounded bytes) are a literal of the plan. A URL goes on with the set of its keys that pass; most sets are empty or hold
rules only, hence distinct sets are few and cheap to find by partial aggregation. Each distinct set meets the
listing in an exact hash join, which removes the false positives, and its verdict comes back to the URLs that have
it. No URL is shuffled unless sets in use are too many to broadcast. All of it is SQL expressions.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import stored

#: Bits of the filter for each entry; most blocks (32 bytes each), which bounds what goes to every task.
BITS_PER_ENTRY, MOST_BLOCKS = 16, 1 << 18
#: Entries up to this many are broadcast for the exact join; beyond it both sides are shuffled by key.
BROADCAST_ENTRIES = 100_000
#: Distinct sets of passing keys up to this many are broadcast with their verdicts (some 200 bytes each); more are joined by hash.
BROADCAST_SETS = 100_000

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_and_path(url: Column) -> tuple[Column, Column]:
    """Canonical host (A-Z lower-cased) and path; both empty for a null URL or one without ``://``."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise(F.lit(""))
    host = F.regexp_extract(rest, r"^[^/?#]*", 0)
    path = F.regexp_extract(F.substring(rest, F.length(host) + 1, F.length(rest)), r"^[^?#]*", 0)
    return F.translate(host, _UPPER, _LOWER), path


def bloom_words(listing: DataFrame, blocks: int) -> Column:
    """The blocked filter of column ``key`` as a literal array: four words a block, a bit in each word for every key."""
    spark, name = listing.sparkSession, f"bloom_{uuid.uuid4().hex}"
    bits = [F.bit_or(m).alias(f"w{j}") for j, m in enumerate(_masks(F.col("key")))]
    held = listing.groupBy(_block(F.col("key"), blocks).cast("long").alias("id")).agg(*bits)
    zero = F.lit(0).cast("long")
    rows = spark.range(blocks).join(held, "id", "left").select("id", F.array(*[F.coalesce(f"w{j}", zero) for j in range(4)]).alias("w"))
    whole = rows.agg(F.flatten(F.transform(F.sort_array(F.collect_list(F.struct("id", "w"))), lambda x: x["w"])).alias("words"))
    # a session variable turns the row into a literal, which lambda functions may read
    whole.createOrReplaceTempView(name)
    spark.sql(f"DECLARE OR REPLACE VARIABLE {name}_words ARRAY<BIGINT>")
    spark.sql(f"SET VAR {name}_words = (SELECT words FROM {name})")
    spark.catalog.dropTempView(name)
    return F.col(f"{name}_words")


def _block(key: Column, blocks: int) -> Column:
    return F.pmod(F.xxhash64(key), F.lit(blocks)).cast("int")


def _masks(key: Column) -> list[Column]:
    spread = F.xxhash64(key, F.lit(17))
    one = F.lit(1).cast("long")
    return [F.call_function("shiftleft", one, F.shiftrightunsigned(spread, 6 * j).bitwiseAND(F.lit(63)).cast("int")) for j in range(4)]


def judge_urls(pages: DataFrame, rules: DataFrame, listed: DataFrame) -> DataFrame:
    """Verdict of every page's url.

    ``pages``: page_id, url. ``rules``: host, path, verdict (allow or block). ``listed``: key, a
    canonical URL (host + path) or site (host + "/"). Returns a row per input row: page_id, host,
    path, rule (host + path of the longest rule that fits, else null) and verdict. Ties of length go to
    the longer host. Repeated rules with different verdicts block. Null urls have an empty host
    and path and are allowed unless listed. Other columns are ignored; empty tables are fine on any side.
    """
    rules = rules.select(F.translate("host", _UPPER, _LOWER).alias("host"), "path", "verdict").where("host is not null and path is not null")
    entries = rules.groupBy(F.concat("host", "path").alias("key"), F.length("host").alias("host_length")).agg(F.max("verdict").alias("rule_verdict"))
    listed = listed.select("key").where("key is not null").distinct()
    listing = entries.select("key", "host_length", "rule_verdict", F.lit(False).alias("is_listed")).unionByName(
        listed.select("key", F.lit(-1).alias("host_length"), F.lit(None).cast("string").alias("rule_verdict"), F.lit(True).alias("is_listed"))
    )
    listing = stored(listing, "listing")
    size = listing.count()
    lengths = sorted(r[0] for r in rules.select(F.length("path")).distinct().collect())
    blocks = min(MOST_BLOCKS, max(1, -(-size * BITS_PER_ENTRY // 256)))
    words = bloom_words(listing, blocks)

    host, path = host_and_path(F.col("url"))
    rows = pages.select(F.col("page_id"), F.col("url").cast("string").alias("url"))
    rows = rows.select("page_id", host.alias("host"), path.alias("path"))
    labels = F.split("host", r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))

    def rule_keys(suffix: Column) -> Column:
        fit = [F.when(F.length("path") >= n, F.struct(F.concat(suffix, F.substring("path", 1, n)).alias("key"), F.length(suffix).alias("host_length"))) for n in lengths]
        site = F.struct(F.concat(suffix, F.lit("/")).alias("key"), F.lit(-1).alias("host_length"))
        return F.array_compact(F.array(*fit, site))

    def passes(k: Column) -> Column:
        out = F.lit(True)
        for j, mask in enumerate(_masks(k["key"])):
            out = out & (F.element_at(words, _block(k["key"], blocks) * 4 + (j + 1)).bitwiseAND(mask) != 0)
        return out

    own = F.array(F.struct(F.concat("host", "path").alias("key"), F.lit(-1).alias("host_length")))
    keys = F.array_distinct(F.concat(F.flatten(F.transform(suffixes, rule_keys)), own))
    rows = rows.withColumn("passing", F.filter(keys, passes))
    sets = stored(rows.select("passing").where(F.size("passing") > 0).distinct(), "passing-keys")
    probes = sets.select("passing", F.explode("passing").alias("k")).select("passing", "k.key", "k.host_length")
    hits = probes.join(F.broadcast(listing) if size <= BROADCAST_ENTRIES else listing.hint("shuffle_hash"), ["key", "host_length"])
    best = F.max(F.when(F.col("rule_verdict").isNotNull(), F.struct(F.length("key").alias("n"), "host_length", F.col("key").alias("rule"), F.col("rule_verdict").alias("verdict"))))
    judged = hits.groupBy("passing").agg(best.alias("best"), F.bool_or("is_listed").alias("hit"))
    if sets.count() <= BROADCAST_SETS:
        judged = F.broadcast(judged)
    verdict = F.coalesce("best.verdict", F.when(F.col("hit"), F.lit("block")).otherwise(F.lit("allow")))
    return rows.join(judged, "passing", "left").select("page_id", "host", "path", F.col("best.rule").alias("rule"), verdict.alias("verdict"))
