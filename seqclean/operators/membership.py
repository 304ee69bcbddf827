"""Rows whose key is in a set of keys of any size: a broadcast, a Bloom filter before a hash join, or a hash join."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.shared import stored

#: Bytes of keys that are broadcast whole; keys that a filter of bounded size can still tell apart.
BROADCAST_BYTES, FILTER_KEYS = 32 << 20, 8_000_000
#: Bits of the filter for a key, and bits of a block (four words).
KEY_BITS, BLOCK_BITS = 10, 256


@dataclass
class KeySet:
    """Distinct keys (one column) stored once, with their number, bytes, and whether null is among them."""

    keys: DataFrame
    count: int
    size: int
    has_null: bool

    @classmethod
    def of(cls, keys: DataFrame) -> KeySet:
        (name,) = keys.columns
        kept = stored(keys.distinct(), "keys")
        n, size, nulls = kept.agg(F.count("*"), F.sum(F.coalesce(F.octet_length(F.col(name).cast("string")), F.lit(0)) + 32), F.sum(F.col(name).isNull().cast("int"))).first()
        return cls(kept, n, size or 0, bool(nulls))

    @property
    def small(self) -> bool:
        return self.size <= BROADCAST_BYTES

    def rows_in(self, rows: DataFrame, column: str, hint: str = "shuffle_hash") -> tuple[DataFrame, bool]:
        """``rows`` whose ``column`` is among the keys, null too if it is; and whether they are dealt by it now.

        Few keys go to the rows, which stay where they are. Of many, a Bloom filter goes ahead, so that only rows
        that may match (one in a hundred of the others) are dealt. Beyond FILTER_KEYS both sides are dealt. ``hint`` says
        how dealt sides meet: shuffle_hash or merge.
        """
        keys = self.keys.select(F.col(self.keys.columns[0]).alias("__key"))
        same = F.col(column).eqNullSafe(F.col("__key")) if self.has_null else F.col(column) == F.col("__key")
        if self.small:
            return rows.join(F.broadcast(keys), same, "left_semi"), False
        if self.count <= FILTER_KEYS:
            rows = _maybe_in(rows, column, keys, self.count, self.has_null)
        return rows.join(keys.hint(hint), same, "left_semi"), not self.has_null


def _bits(key: Column) -> list[Column]:
    spread = F.xxhash64(key, F.lit(29))
    return [F.call_function("shiftleft", F.lit(1).cast("long"), F.shiftrightunsigned(spread, 6 * j).bitwiseAND(F.lit(63)).cast("int")) for j in range(4)]


def _maybe_in(rows: DataFrame, column: str, keys: DataFrame, count: int, nulls: bool) -> DataFrame:
    blocks = max(1, count * KEY_BITS // BLOCK_BITS)
    block = lambda c: F.pmod(F.xxhash64(c), F.lit(blocks))
    words = keys.groupBy(block("__key").alias("__block")).agg(*[F.bit_or(b).alias(f"__w{j}") for j, b in enumerate(_bits(F.col("__key")))])
    columns = rows.columns
    tested = rows.join(F.broadcast(words), block(column) == F.col("__block"))
    for j, b in enumerate(_bits(F.col(column))):
        tested = tested.where(F.col(f"__w{j}").bitwiseAND(b) != 0)
    return tested.select(columns)
