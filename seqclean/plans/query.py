"""Queries over reads: a filter, n-to-1 joins with dimensions, and anything above."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.expr import TRUE, Expr, parse, to_column
from ..operators.membership import KeySet


def rows_where(e: Expr | str) -> Column:
    """A condition over a table's own columns."""
    return to_column(parse(e) if isinstance(e, str) else e, lambda c: F.col(c.name))


@dataclass
class Dim:
    """A dimension joined n-to-1 by ``reads_key = dim_key``; ``where`` is over its own columns."""

    name: str
    df: DataFrame
    reads_key: str
    dim_key: str
    where: str = ""
    select: list[str] = field(default_factory=list)
    unique: bool = True
    share: float | None = field(default=None, repr=False)  # what its filter leaves, once counted

    def filtered(self) -> DataFrame:
        return self.df.where(rows_where(self.where)) if self.where else self.df

    def keys(self) -> DataFrame:
        keys = self.filtered().select(F.col(self.dim_key).alias(self.reads_key))
        return keys if self.unique else keys.distinct()

    def selectivity(self) -> float:
        """Share of the dimension that its own filter leaves; counted once."""
        if self.share is None:
            measure_dims([self])
        return self.share


def measure_dims(dims: list[Dim]) -> None:
    """Count the shares of all dimensions not yet counted, in one job."""
    open_dims = [d for d in dims if d.share is None]
    counts = None
    for k, d in enumerate(open_dims):
        if not d.where:
            d.share = 1.0
            continue
        kept = F.sum(F.when(rows_where(d.where), 1).otherwise(0))
        one = d.df.agg(F.lit(k).alias("dim"), F.count("*").alias("n"), kept.alias("kept"))
        counts = one if counts is None else counts.unionByName(one)
    for r in counts.collect() if counts is not None else []:
        open_dims[r["dim"]].share = (r["kept"] or 0) / r["n"] if r["n"] else 1.0


@dataclass
class DerivedReads:
    """Actual reads plus the reads that a parent's reads lead one to expect; searched and restricted on both sides.

    ``combine`` builds them. An expected read has the parent read's values in the ``copied`` columns, which is what
    allows a condition on these to be tested on the parent's reads themselves.
    """

    actual: DataFrame
    parent_reads: DataFrame
    parent: DataFrame
    child_key: str
    combine: Callable[[DataFrame, DataFrame, DataFrame], DataFrame]
    parent_key: str = "parent_epc"
    copied: tuple[str, ...] = ("rtime", "biz_loc", "reader", "biz_step", "sk")

    def df(self) -> DataFrame:
        return self.combine(self.actual, self.parent_reads, self.parent)

    def keys_of(self, ckey: str, columns: set[str], found: Callable[[DataFrame], DataFrame], dims: list[Dim]) -> DataFrame:
        """Cluster keys of the rows that ``found`` (a filter over ``columns``) and the dimensions leave.

        Both sides are searched apart, and a parent's reads are reduced to keys before they meet the children. A
        filter over columns that are not copied is tested on the combined reads.
        """
        beside = [d for d in dims if d.reads_key != ckey]
        if not columns | {d.reads_key for d in beside} <= set(self.copied):
            return _semi(found(self.df()), dims).select(ckey)
        own = _semi(found(self.actual), dims).select(ckey)
        parents = _semi(found(self.parent_reads), beside).select(F.col(ckey).alias(self.parent_key)).distinct()
        children = self.parent.join(parents, self.parent_key, "left_semi").select(F.col(self.child_key).alias(ckey))
        return own.unionByName(_semi(children, [d for d in dims if d.reads_key == ckey]))

    def restricted(self, keys: KeySet, ckey: str) -> DataFrame:
        actual, _ = keys.rows_in(self.actual, ckey)
        parent, _ = keys.rows_in(self.parent, self.child_key)
        return self.combine(actual, self.parent_reads, parent)


def _semi(rows: DataFrame, dims: list[Dim]) -> DataFrame:
    for d in dims:
        rows = rows.join(d.keys(), d.reads_key, "left_semi")
    return rows


@dataclass
class ReadsQuery:
    """``finish`` over the filtered reads joined with the dimensions.

    ``time_col``: a timestamp column whose microseconds are the sequence key. Bounds on the key are then
    repeated on it, which a scan can use to skip files and row groups.
    """

    reads: DataFrame | DerivedReads
    where: Expr | str = TRUE
    dims: list[Dim] = field(default_factory=list)
    finish: Callable[[DataFrame], DataFrame] = lambda df: df
    time_col: str | None = None

    def __post_init__(self):
        if isinstance(self.where, str):
            self.where = parse(self.where)

    def source(self) -> DataFrame:
        return self.reads.df() if isinstance(self.reads, DerivedReads) else self.reads

    def dirty_source(self) -> DataFrame:
        """What the query would read without cleansing: of derived reads, the actual ones."""
        return self.reads.actual if isinstance(self.reads, DerivedReads) else self.reads

    def above(self, filtered: DataFrame) -> DataFrame:
        """The joins and the rest of the query on filtered reads. How a join runs is Spark's choice by size."""
        out = filtered
        for d in self.dims:
            keep = [F.col(c) for c in d.select if c != d.reads_key]
            right = d.filtered().select(F.col(d.dim_key).alias(d.reads_key), *keep)
            out = out.join(right, d.reads_key)
        return self.finish(out)


def check_unique(dim: Dim) -> bool:
    """Whether the dimension's key is unique, that is the join is n-to-1."""
    return dim.df.groupBy(dim.dim_key).count().where("count > 1").isEmpty()
