"""Connected components of a distributed edge list by random contraction."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discarded, map_arrow, stored

_FOREST_EDGES = 200_000
#: Rounds that rank vertices by id.
PLAIN_ROUNDS = 4


def _forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Replace the edges of a partition by stars around their local minimum, in bounded pieces."""
    parent: dict[int, int] = {}

    def root(x: int) -> int:
        top = x
        while parent[top] != top:
            top = parent[top]
        while parent[x] != top:
            parent[x], x = top, parent[x]
        return top

    def stars() -> pa.RecordBatch:
        pairs = [(root(x), x) for x in list(parent) if root(x) != x]
        a, b = np.array(pairs, dtype=np.int64).reshape(-1, 2).T
        parent.clear()
        return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["a", "b"])

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            parent.setdefault(a, a)
            parent.setdefault(b, b)
            a, b = root(a), root(b)
            if a != b:
                parent[max(a, b)] = min(a, b)
            if len(parent) > _FOREST_EDGES:
                yield stars()
    if parent:
        yield stars()


def components(edges: DataFrame) -> DataFrame:
    """``edges`` (a, b: long) to (id, component), component being the smallest id reachable.

    Each round maps every vertex to the lowest-ranked vertex of its closed neighbourhood, follows that
    map twice more, and contracts the edges. The rank is the id itself at first, which ends the
    shallow graphs of near copies in a round or two; after PLAIN_ROUNDS it is a hash that changes by round, so
    that a long chain shrinks by a constant factor each time whatever its numbering.
    Rows with a null end are ignored; vertices without edges are not returned.
    Edges between already joined vertices vanish, which bounds the work by the
    shrinking edge list. Nothing is collected but the count of edges left.
    """
    ends = edges.select(F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b")).where("a is not null and b is not null and a <> b")
    # tables instead of checkpoints: a checkpoint keeps the estimated size of its plan, which grows by squaring from join to join
    left = stored(map_arrow(ends, _forest, "a long, b long").distinct(), "edges")
    labels, turn = None, 0
    while not left.isEmpty():
        turn += 1
        both = left.union(left.select(F.col("b").alias("a"), F.col("a").alias("b")))
        rank = lambda c: F.xxhash64(F.lit(turn), F.col(c)) if turn > PLAIN_ROUNDS else F.lit(0)  # noqa: B023, E731
        ranked = lambda c: F.struct(rank(c).alias("rank"), F.col(c).alias("v"))  # noqa: B023, E731
        best = both.groupBy(F.col("a").alias("id")).agg(F.min(ranked("b")).alias("best"))
        # stored apart from its aggregation, so that the joins below can split the vertices that follow one vertex
        lows = stored(best.select("id", F.least(ranked("id"), F.col("best"))["v"].alias("low")), "lows")
        jump = lows.select(F.col("id").alias("low"), F.col("low").alias("lower"))
        once = lows.join(jump, "low").select("id", F.col("lower").alias("low"))
        near = stored(once.join(jump, "low").select("id", F.col("lower").alias("low")), "near")
        discarded(lows)
        if labels is None:
            labels = stored(near.select("id", F.col("low").alias("component")), "labels")
        else:
            step = near.select(F.col("id").alias("component"), "low")
            last, labels = labels, stored(labels.join(step, "component", "left").select("id", F.coalesce("low", "component").alias("component")), "labels")
            discarded(last)
        starts = near.select(F.col("id").alias("a"), F.col("low").alias("a_low"))
        other = near.select(F.col("id").alias("b"), F.col("low").alias("b_low"))
        joined = left.join(starts, "a").join(other, "b").where("a_low <> b_low")
        last, left = left, stored(joined.select(F.least("a_low", "b_low").alias("a"), F.greatest("a_low", "b_low").alias("b")).distinct(), "edges")
        discarded(last)
        discarded(near)
    if labels is None:
        return left.select(F.col("a").alias("id"), F.col("b").alias("component"))
    if turn <= PLAIN_ROUNDS:
        return labels
    least = labels.groupBy("component").agg(F.min("id").alias("least"))
    return labels.join(least, "component").select("id", F.col("least").alias("component"))
