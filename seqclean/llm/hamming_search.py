"""Exact top-k search of binary codes by incremental multi-index hashing.

A code of b bits is cut into m segments. The index is one table over all codes, (segment, value, code), m rows a
code. A query probes it at segment radius r = 0, 1, 2, ...: all values that differ from its own segment's in
exactly r bits. After radius r every code within distance m(r+1) - 1 has been met, for a code
further than r in all segments differs in at least m(r+1) bits. The search of a query ends when its k-th verified
distance is within that bound; until then its k-th distance so far, at first that to a fixed number of codes, cuts what a radius returns.

Segments are about as long as the logarithm of the number of codes, so that a probe meets few codes whatever the size. Index
and probes meet in a hash join by (segment, value): each code and each probe goes to one place only. An index of
bounded size is broadcast instead, and no probe moves. All of it is DataFrame operations, each round's answers being stored
in the shared folder.

Codes are deduplicated before indexing; a code keeps its k + 1 smallest ids, the only
ones that can enter a result ordered by distance and id.
"""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import stored

#: Least and most bits of a segment; the number of codes decides between them.
LEAST_SEGMENT, MOST_SEGMENT = 16, 22
#: Probes of a segment that the first round may make: radii that need no more are searched together.
FIRST_PROBES = 200
#: Codes of distinct ids whose distances give each query a first bound on its k-th distance.
FIRST_CODES = 1_024
#: Index rows up to this many (some 64 bytes each) are broadcast to the probes.
BROADCAST_INDEX = 1_000_000


def sign_codes(vectors: DataFrame, id_col: str, vector_col: str, bits: int) -> DataFrame:
    """(id, code: long) from the signs of vectors of ``bits`` (at most 64) numbers.

    A null, NaN or non-positive number gives bit 0. Rows with a null vector, one of another
    length, or a null id have no code and are left out.
    """
    if not 1 <= bits <= 64:
        raise ValueError("bits must be from 1 to 64")
    fit = vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).alias("v")).where(F.col("id").isNotNull() & (F.size("v") == bits))
    high = F.transform("v", lambda x, i: F.when((x > 0) & ~F.isnan(x), F.call_function("shiftleft", F.lit(1).cast("long"), (F.lit(bits - 1) - i).cast("int"))).otherwise(F.lit(0).cast("long")))
    return fit.select("id", F.aggregate(high, F.lit(0).cast("long"), lambda a, x: a.bitwiseOR(x)).alias("code"))


def segments(bits: int, count: int) -> list[tuple[int, int]]:
    """(shift, width) of the segments for ``count`` codes."""
    width = min(MOST_SEGMENT, max(LEAST_SEGMENT, math.ceil(math.log2(max(2, count)))), bits)
    m = max(1, round(bits / width))
    edges = [bits * k // m for k in range(m + 1)]
    return [(a, b - a) for a, b in zip(edges, edges[1:])]


def _key(segment: str, value: str) -> Column:
    return (F.shiftleft(F.col(segment).cast("long"), 58) + F.col(value)).alias("key")


def _cut(code: Column, shift: int, width: int) -> Column:
    return F.shiftrightunsigned(code, shift).bitwiseAND(F.lit((1 << width) - 1))


def _masks(spark: SparkSession, widths: set[int], radii: list[int]) -> DataFrame:
    """(width, masks): all numbers of ``width`` bits of which a number in ``radii`` are set.

    A table, made where tasks run: as literals they would stand in every copy of the plan that the driver keeps.
    """
    each = [spark.range(1 << w).where(F.bit_count("id").isin(radii)).agg(F.collect_list("id").alias("masks")).select(F.lit(w).alias("width"), "masks") for w in sorted(widths)]
    return reduce(DataFrame.unionByName, each)


def _probes(left: DataFrame, parts: list[tuple[int, int]], masks: DataFrame) -> DataFrame:
    """(query_id, own, bound, segment, value): the own value of each segment with each mask of its width."""
    rows = [F.struct(F.lit(s).alias("segment"), F.lit(width).alias("width"), _cut(F.col("own"), shift, width).alias("at")) for s, (shift, width) in enumerate(parts)]
    cut = left.select("query_id", "own", "bound", F.explode(F.array(*rows)).alias("p")).select("query_id", "own", "bound", "p.*")
    spread = cut.join(F.broadcast(masks), "width").select("query_id", "own", "bound", "segment", "at", F.explode("masks").alias("mask"))
    return spread.select("query_id", "own", "bound", "segment", F.col("at").bitwiseXOR(F.col("mask")).alias("value"))


def _nearest(found: DataFrame, k: int) -> DataFrame:
    """(query_id, neighbor_id, distance) with an id's smallest distance, cut to the k nearest ids of each query, with their rank."""
    best = found.groupBy("query_id", "neighbor_id").agg(F.min("distance").alias("distance"))
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy("distance", "neighbor_id"))
    return best.withColumn("rank", rank).where(F.col("rank") <= k)


def hamming_topk(base: DataFrame, queries: DataFrame, k: int, bits: int) -> DataFrame:
    """The k nearest ids of each query by (Hamming distance, id), other ids only.

    ``base`` and ``queries`` hold (id, code). Returns query_id, rank (from 1), neighbor_id,
    distance; fewer than k rows where the base is smaller. Exact, ties by id. An id that
    repeats counts once with its smallest distance, also where its codes differ; a query id with several
    codes is searched by all of them. Empty inputs give no rows.
    """
    own = Window.partitionBy("code").orderBy("id")
    kept = base.distinct().withColumn("nth", F.row_number().over(own)).where(F.col("nth") <= k + 1)
    codes = stored(kept.groupBy("code").agg(F.sort_array(F.collect_list("id")).alias("ids")), "codes")
    count = codes.count()
    asked = stored(queries.distinct().select(F.col("id").alias("query_id"), F.col("code").alias("own")), "code-queries")
    parts = segments(bits, count)
    m, widest = len(parts), max(w for _, w in parts)

    rows = F.array(*[F.struct(F.lit(s).alias("segment"), _cut(F.col("code"), *p).alias("value")) for s, p in enumerate(parts)])
    # one long as key and no ids: a broadcast row takes about 64 bytes, several times less than with them
    index = codes.select("code", F.explode(rows).alias("p")).select(_key("p.segment", "p.value"), "code")
    index = F.broadcast(index) if count * m <= BROADCAST_INDEX else stored(index, "segment-index")

    # k + 1 codes of different ids hold k of other ids than the query's
    some = codes.select("code", F.element_at("ids", 1).alias("id")).groupBy("id").agg(F.min("code").alias("code")).orderBy(F.xxhash64("id"), "id").limit(FIRST_CODES)
    known = [r["code"] for r in some.select("code").collect()]
    reach = F.lit(bits)
    if len(known) > k:
        away = F.transform(F.split(F.lit(",".join(map(str, known))), ",").cast("array<bigint>"), lambda c: F.bit_count(F.col("own").bitwiseXOR(c)))
        reach = F.element_at(F.array_sort(away), k + 1)
    tasks = int(base.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    closed, best, left = [], None, asked.withColumn("bound", reach)
    radii = [r for r in range(widest + 1) if sum(math.comb(widest, x) for x in range(r + 1)) <= FIRST_PROBES]
    while radii and not left.isEmpty():
        radius = radii[-1]
        # few rows that grow to very many: dealt over all tasks first, which run-time coalescing would undo without a number
        probes = _probes(left.repartition(tasks, "query_id"), parts, _masks(base.sparkSession, {w for _, w in parts}, radii))
        met = probes.select("query_id", "own", "bound", _key("segment", "value")).join(index, "key")
        met = met.withColumn("distance", F.bit_count(F.col("own").bitwiseXOR(F.col("code")))).where("distance <= bound").select("query_id", "code", "distance")
        met = met.join(codes, "code").select("query_id", F.explode("ids").alias("neighbor_id"), "distance").where("neighbor_id <> query_id")
        before = met if best is None else met.unionByName(best.select("query_id", "neighbor_id", "distance").join(left.select("query_id").distinct(), "query_id", "left_semi"))
        best = stored(_nearest(before, k), "nearest")
        # the k-th distance so far: queries that have it within what this radius covers are done
        kth_now = best.where(F.col("rank") == k).select("query_id", F.col("distance").alias("kth"))
        covered = F.coalesce(F.col("kth") <= m * (radius + 1) - 1, F.lit(False)) | F.lit(radius == widest)
        judged = stored(left.join(kth_now, "query_id", "left").withColumn("covered", covered), "judged-queries")
        closed.append(best.join(judged.where("covered").select("query_id").distinct(), "query_id", "left_semi"))
        left = judged.where("not covered").select("query_id", "own", F.least("bound", "kth").alias("bound"))
        radii = [radius + 1] if radius < widest else []
    if not closed:
        return _nearest(asked.select("query_id", F.col("query_id").alias("neighbor_id"), F.lit(0).alias("distance")).limit(0), k).select("query_id", "rank", "neighbor_id", "distance")
    out = closed[0]
    for more in closed[1:]:
        out = out.unionByName(more)
    return out.select("query_id", "rank", "neighbor_id", "distance")


def embedding_topk(vectors: DataFrame, k: int = 10, bits: int = 64, every: int = 20) -> DataFrame:
    """Sign codes of ``embedding``; every vec_id divisible by ``every`` is a query against all rows."""
    codes = sign_codes(vectors, "vec_id", "embedding", bits)
    return hamming_topk(codes, codes.where(F.pmod("id", F.lit(every)) == 0), k, bits)
