"""Benchmark decontamination by size-partitioned MinHash containment search, in SQL expressions.

A document is contaminated by a test item when it holds at least a given share of the
item's distinct n-word shingles, however long the document is.

1. Documents' shingles meet the set of all items' shingles; what is not in it can't count
   towards any containment. What is left of a document, its relevant part, is small.
2. Relevant parts and items get MinHash signatures. Relevant parts are partitioned by size
   (powers of two): with a partition's upper size u, containment t of an item of q shingles means a
   Jaccard similarity of at least t q / (u + (1 - t) q). Where that lower bound makes one agreeing minimum
   all but certain, the agreeing pairs are the candidates.
3. Where a partition is too large for an item, all pairs that share a shingle are candidates, so
   nothing is lost.
4. Candidates are verified by counting the shingles they share.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import stored

#: Hash functions, and the chance allowed that a true pair of a searched partition agrees in none.
HASHES, MISS = 48, 1e-9
#: Item shingles up to this many (8 bytes each) are broadcast to the scan; beyond it both sides are shuffled.
BROADCAST_SHINGLES = 1_000_000
#: Flagged documents up to this many ids are broadcast to the filter.
BROADCAST_IDS = 1_000_000


def words(text: Column) -> Column:
    """Lower-case runs of letters, marks and digits; white space, punctuation and case don't matter."""
    return F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{M}\p{N}]+"), lambda w: w != "")


def shingle_hashes(w: Column, n: int) -> Column:
    """Hashes of all n-word runs of a word array (empty if it has fewer words)."""
    at = F.sequence(F.lit(0), F.size(w) - n)
    hashed = F.transform(at, lambda i: F.xxhash64(F.lit(n), *[w[i + j] for j in range(n)]))
    return F.when(F.size(w) >= n, hashed).otherwise(F.array().cast("array<bigint>"))


def _signature(h: str) -> list[Column]:
    return [F.min(F.xxhash64(F.col(h), F.lit(i))).alias(f"m{i}") for i in range(HASHES)]


def _slots(df: DataFrame, *keep: str) -> DataFrame:
    pairs = F.array(*[F.struct(F.lit(i).alias("slot"), F.col(f"m{i}").alias("low")) for i in range(HASHES)])
    return df.select(*keep, F.explode(pairs).alias("s")).select(*keep, "s.slot", "s.low")


def contaminated_pairs(docs: DataFrame, items: DataFrame, n: int = 5, share: tuple[int, int] = (80, 100)) -> DataFrame:
    """All (doc_id, item_id) where the document holds at least the share of the item's shingles.

    ``docs``: doc_id, text; ``items``: item_id, text. Returns doc_id, item_id, n_shared, n_item. An item of
    fewer than n words is one shingle, its whole word sequence; an item without words matches
    nothing. Null ids and null texts are never reported; rows that repeat an id count as one text with all
    their shingles. Other columns are ignored and empty tables give no rows.
    """
    num, den = share
    t = num / den
    item_words = items.where("item_id is not null").select("item_id", words(F.col("text")).alias("w"))
    sizes = sorted(r[0] for r in item_words.where(F.size("w") > 0).select(F.least(F.size("w"), F.lit(n)).alias("k")).distinct().collect())
    own = F.array().cast("array<bigint>")
    for k in sizes:
        own = F.when(F.least(F.size("w"), F.lit(n)) == k, shingle_hashes(F.col("w"), k)).otherwise(own)
    item_shingles = stored(item_words.select("item_id", F.explode(own).alias("h")).distinct(), "item-shingles")

    universe = item_shingles.select("h").distinct()
    if universe.count() <= BROADCAST_SHINGLES:
        universe = F.broadcast(universe)
    doc_words = docs.where("doc_id is not null and text is not null").select("doc_id", words(F.col("text")).alias("w"))
    all_sizes = F.concat(*[shingle_hashes(F.col("w"), k) for k in sizes]) if sizes else F.array().cast("array<bigint>")
    relevant = doc_words.select("doc_id", F.explode(all_sizes).alias("h")).join(universe, "h", "left_semi").distinct()
    relevant = stored(relevant, "relevant-shingles")

    # the lowest Jaccard similarity at which HASHES minima agree somewhere but for a chance of MISS
    least = 1 - MISS ** (1 / HASHES)
    doc_marks = relevant.groupBy("doc_id").agg(F.count("*").alias("size"), *_signature("h"))
    doc_marks = doc_marks.withColumn("upper", F.pow(F.lit(2.0), F.ceil(F.log2("size"))))
    item_marks = item_shingles.groupBy("item_id").agg(F.count("*").alias("n_item"), *_signature("h"))
    searched = F.col("n_item") * t >= F.lit(least) * (F.col("upper") + F.col("n_item") * (1 - t))

    item_marks, doc_marks = stored(item_marks, "item-marks"), stored(doc_marks, "document-marks")
    # documents too large for even the largest item make no slots; slots of few items go to the documents', so that no popular minimum gathers rows
    largest, count = item_marks.agg(F.max("n_item"), F.count("*")).first()
    within = doc_marks.where(F.lit(largest or 0) * t >= F.lit(least) * (F.col("upper") + F.lit(largest or 0) * (1 - t)))
    item_slots = _slots(item_marks, "item_id", "n_item")
    item_slots = F.broadcast(item_slots) if count * HASHES <= BROADCAST_SHINGLES else item_slots
    agreeing = _slots(within, "doc_id", "upper").join(item_slots, ["slot", "low"]).where(searched)
    found = stored(agreeing.select("doc_id", "item_id", "n_item").distinct(), "searched-pairs")
    of_found = relevant.join(found, "doc_id").join(item_shingles, ["item_id", "h"])

    too_large = relevant.join(doc_marks.select("doc_id", "upper"), "doc_id")
    smallest = item_marks.agg(F.min("n_item")).scalar()
    too_large = too_large.where(smallest * t < F.lit(least) * (F.col("upper") + smallest * (1 - t)))
    rest = too_large.join(item_shingles, "h").join(item_marks.select("item_id", "n_item"), "item_id").where(~searched)
    keep = ["doc_id", "item_id", "n_item"]
    shared = of_found.select(keep).union(rest.select(keep)).groupBy(keep).agg(F.count("*").alias("n_shared"))
    return shared.where(F.lit(den) * F.col("n_shared") >= F.lit(num) * F.col("n_item")).select("doc_id", "item_id", "n_shared", "n_item")


def decontaminate(docs: DataFrame, items: DataFrame, n: int = 5, share: tuple[int, int] = (80, 100)) -> DataFrame:
    """``docs`` without the contaminated documents; rows without a doc_id can't be named and stay."""
    flagged = stored(contaminated_pairs(docs, items, n, share).select("doc_id").distinct(), "contaminated")
    if flagged.count() <= BROADCAST_IDS:
        flagged = F.broadcast(flagged)
    return docs.join(flagged, "doc_id", "left_anti").select(docs.columns)
