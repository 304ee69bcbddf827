"""Dwell analysis, site analysis and the surrounding relational operators over (cleansed) reads."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..rules.ast import SequenceSpec
from ..rules.compile import position_window


def with_previous(reads: DataFrame, seq: SequenceSpec) -> DataFrame:
    """Adds prev_loc and prev_sk: the read before, in the sequence."""
    w = position_window(seq)
    return reads.withColumn("prev_loc", F.lag("biz_loc").over(w)).withColumn("prev_sk", F.lag(seq.skey).over(w))


def dwell(reads: DataFrame, locations: DataFrame, seq: SequenceSpec, unit: int = 1_000_000) -> DataFrame:
    """Time between consecutive reads by (from, to) location description: total units, count, mean.

    A first read has no read before it and falls out of the join.
    """
    gaps = with_previous(reads, seq)
    src = locations.select(F.col("gln").alias("prev_loc"), F.col("loc_desc").alias("from_loc"))
    dst = locations.select(F.col("gln").alias("biz_loc"), F.col("loc_desc").alias("to_loc"))
    joined = gaps.join(src, "prev_loc").join(dst, "biz_loc")
    gap = F.floor((F.col(seq.skey) - F.col("prev_sk")) / unit).cast("long")
    out = joined.groupBy("from_loc", "to_loc").agg(F.sum(gap).alias("sum_units"), F.count("*").alias("n"))
    return out.withColumn("avg_units", F.round(F.col("sum_units") / F.col("n"), 3))


def site_analysis(reads: DataFrame, approx: bool = False) -> DataFrame:
    """Distinct step types and readers by manufacturer, over reads joined with their dimensions."""
    count = (lambda c: F.approx_count_distinct(c, 0.01)) if approx else F.countDistinct
    return reads.groupBy("manufacturer").agg(count("type").alias("n_types"), count("reader").alias("n_readers"))


def top_dwell_pairs(dwells: DataFrame, k: int) -> DataFrame:
    """The k slowest pairs."""
    return dwells.orderBy(F.desc("avg_units"), "from_loc", "to_loc").limit(k)


def dwell_totals(gaps: DataFrame, how: str) -> DataFrame:
    """``gaps``: from_loc, to_loc, gap. Totals by rollup or cube, with the grouping level."""
    grouped = gaps.rollup("from_loc", "to_loc") if how == "rollup" else gaps.cube("from_loc", "to_loc")
    return grouped.agg(F.grouping_id().cast("int").alias("level"), F.sum("gap").alias("sum_units"), F.count("*").alias("n"))


def gaps(reads: DataFrame, seq: SequenceSpec, unit: int = 1_000_000) -> DataFrame:
    out = with_previous(reads, seq).where("prev_loc is not null")
    return out.select(F.col("prev_loc").alias("from_loc"), F.col("biz_loc").alias("to_loc"), F.floor((F.col(seq.skey) - F.col("prev_sk")) / unit).cast("long").alias("gap"))


def reader_rank(reads: DataFrame, locations: DataFrame, k: int = 3) -> DataFrame:
    """Busiest readers of each site; ties by name."""
    counts = reads.join(locations.select(F.col("gln").alias("biz_loc"), "site"), "biz_loc").groupBy("site", "reader").agg(F.count("*").alias("n"))
    w = Window.partitionBy("site")
    return (
        counts.withColumn("row_no", F.row_number().over(w.orderBy(F.desc("n"), "reader"))).withColumn("rank_no", F.rank().over(w.orderBy(F.desc("n"))))
        .withColumn("dense_no", F.dense_rank().over(w.orderBy(F.desc("n")))).where(F.col("row_no") <= k)
    )


def last_location_asof(reads: DataFrame, probes: DataFrame, seq: SequenceSpec) -> DataFrame:
    """The last known location of a tag at an instant: probes (ckey, skey, probe) against reads, in one sorted pass."""
    r = reads.select(seq.ckey, seq.skey, F.lit(0).alias("kind"), F.lit(None).cast("long").alias("probe"), F.col("biz_loc").alias("loc"), F.col(seq.skey).alias("seen"))
    p = probes.select(seq.ckey, seq.skey, F.lit(1).alias("kind"), F.col("probe").cast("long").alias("probe"), F.lit(None).cast(reads.schema["biz_loc"].dataType).alias("loc"), F.lit(None).cast("long").alias("seen"))
    # reads before probes at the same instant; of several reads at one instant the greatest location counts
    w = Window.partitionBy(seq.ckey).orderBy(seq.skey, "kind", "loc").rowsBetween(Window.unboundedPreceding, 0)
    both = r.unionByName(p).withColumn("last_loc", F.last("loc", ignorenulls=True).over(w)).withColumn("last_sk", F.last("seen", ignorenulls=True).over(w))
    return both.where("kind = 1").select(seq.ckey, "probe", seq.skey, "last_loc", "last_sk")


def presence(reads: DataFrame, seq: SequenceSpec) -> DataFrame:
    """Intervals [arrive, leave) of a tag at a location: from each read to the next; open at the last."""
    w = position_window(seq)
    return reads.select(seq.ckey, "biz_loc", F.col(seq.skey).alias("arrive"), F.lead(seq.skey).over(w).alias("leave"))


def present_during(intervals: DataFrame, asked: DataFrame, bin_width: int) -> DataFrame:
    """Tags present at a location in [start, end): (ask, location) against intervals, by time bins, each pair once.

    Only intervals that are closed take part. A pair is kept in the first bin both reach.
    """
    bins = lambda a, b: F.sequence(F.floor(a / bin_width), F.floor((b - 1) / bin_width))
    left = intervals.where("leave is not null and leave > arrive").withColumn("bin", F.explode(bins(F.col("arrive"), F.col("leave"))))
    right = asked.where("end > start").withColumn("bin", F.explode(bins(F.col("start"), F.col("end"))))
    first = F.greatest(F.floor(F.col("arrive") / bin_width), F.floor(F.col("start") / bin_width))
    return left.join(right, ["biz_loc", "bin"]).where((F.col("arrive") < F.col("end")) & (F.col("start") < F.col("leave")) & (F.col("bin") == first)).drop("bin")


def deleted_rows(before: DataFrame, after: DataFrame, key: str) -> DataFrame:
    """Reads a chain dropped."""
    return before.join(after.select(key), key, "left_anti")


def untouched_sequences(before: DataFrame, dropped: DataFrame, ckey: str) -> DataFrame:
    """Sequences of which no read was dropped."""
    return before.select(ckey).distinct().join(dropped.select(ckey).distinct(), ckey, "left_anti")


def window_counts(reads: DataFrame, width: str, slide: str | None = None) -> DataFrame:
    """Reads by location in tumbling or sliding windows."""
    w = F.window(F.col("rtime").cast("timestamp"), width, slide) if slide else F.window(F.col("rtime").cast("timestamp"), width)
    out = reads.groupBy(w.alias("w"), "biz_loc").agg(F.count("*").alias("n"))
    return out.select(F.unix_micros("w.start").alias("start_us"), "biz_loc", "n")


def session_counts(reads: DataFrame, ckey: str, gap: str) -> DataFrame:
    """Sessions of a sequence: runs of reads less than ``gap`` apart."""
    out = reads.groupBy(F.session_window(F.col("rtime").cast("timestamp"), gap).alias("w"), ckey).agg(F.count("*").alias("n"))
    return out.select(ckey, F.unix_micros("w.start").alias("start_us"), F.unix_micros("w.end").alias("end_us"), "n")
