"""Cost estimates on whole sequences, plan shapes, and measures of answers."""

from __future__ import annotations

import math
import re
import statistics
import time
from dataclasses import dataclass

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..operators.halo import UnboundedRule, reach
from ..rules.ast import Rule
from ..rules.compile import Compiler, apply_rules, presorted
from .query import ReadsQuery, rows_where
from .rewrites import Plan

# Microseconds of a core for a row scanned, dealt by key, sorted (for each doubling of the rows), tested by a rule, and probed in a
# join: estimates. ``calibrated`` measures them for a table and a cluster (experiments/calibrate.py).
WEIGHTS = {"scan": 0.2, "deal": 1.0, "sort": 0.05, "rule": 0.3, "join": 0.3}
#: Rows of a sequence that one task may cleanse.
LONG_SEQUENCE = 5_000_000


@dataclass
class TableProfile:
    """A sample of whole sequences of a table, small enough to try plans on, with the factor it stands for.

    Whole sequences keep what a filter on rows touches in sequences, which tells join-back from expanded. ``longest`` is the
    number of rows of the longest sequence of the whole table, ``span`` the range of the sequence key in it.
    """

    sample: DataFrame
    factor: float
    rows: int
    longest: int = 0
    span: int = 0

    @classmethod
    def of(cls, reads: DataFrame, ckey: str, skey: str | None = None, most_rows: int = 200_000) -> TableProfile:
        """One job: rows are counted by sequence where they lie, and only counts are dealt."""
        span = (F.max(skey) - F.min(skey)).cast("long") if skey else F.lit(0).cast("long")
        by = reads.groupBy(ckey).agg(F.count("*").alias("n"), span.alias("span"))
        rows, top = by.agg(F.sum("n"), F.max(F.struct("n", "span"))).first()
        rows = rows or 0
        share = max(1, rows // most_rows)
        sample = reads.where(F.pmod(F.xxhash64(ckey), F.lit(share)) == 0) if share > 1 else reads
        return cls(sample, float(share), rows, top["n"] if top else 0, (top["span"] or 0) if top else 0)

    def key_selectivity(self, skey: str, low: int | None = None, high: int | None = None, buckets: int = 200) -> float:
        """Share of rows whose sequence key lies in [low, high], from a histogram of equal counts."""
        marks = self.sample.agg(F.percentile_approx(skey, [k / buckets for k in range(buckets + 1)], 10_000)).first()[0]
        if not marks:
            return 0.0
        inside = sum((low is None or m >= low) and (high is None or m <= high) for m in marks)
        return inside / len(marks)


def chunk_width(profile: TableProfile, rules: list[Rule]) -> int | None:
    """How much of the sequence key a task may take of the longest sequence; None if whole sequences are fine or the chain has no bound."""
    if profile.longest <= LONG_SEQUENCE or any(r.moves_rows for r in rules):
        return None
    try:
        back, forth = reach(rules)
    except UnboundedRule:
        return None
    return max(1, profile.span * LONG_SEQUENCE // (2 * profile.longest), 4 * (back + forth))


def _counted(plans: list[Plan], profile: TableProfile) -> list[tuple[int, int]]:
    """(rows, sequences) that each plan would cleanse of the sample, in one job.

    A row's membership in each dimension, in each plan's condition, and, over its sequence, in what its search asks for are flags;
    the sums over sequences give all plans at once.
    """
    rules = next(p.rules for p in plans if p.rules)
    ckey = rules[0].seq.ckey
    rows, flags = profile.sample, {}
    for d in {d.name: d for p in plans for d in p.pushed}.values():
        flags[d.name] = f"__in_{len(flags)}"
        keys = d.keys().distinct().withColumn(flags[d.name], F.lit(True))
        rows = rows.join(keys, d.reads_key, "left")
    sums = [F.count("*").alias("__all")]
    for k, p in enumerate(plans):
        inside, found = F.lit(True), F.lit(True)
        for d in p.pushed:
            if p.kind == "expanded":
                inside = inside & F.col(flags[d.name])
            else:
                found = found & F.col(flags[d.name])
        if p.ec is not None:
            inside = inside & rows_where(p.ec)
        if p.safe is not None:
            found = found & rows_where(p.safe)
        sums.append(F.sum(F.when(inside, 1).otherwise(0)).alias(f"__n{k}"))
        sums.append(F.max(F.when(found, 1).otherwise(0)).alias(f"__hit{k}") if p.safe is not None else F.lit(1).alias(f"__hit{k}"))
    by = rows.groupBy(ckey).agg(*sums)
    total = [x for k in range(len(plans)) for x in (F.sum(F.col(f"__n{k}") * F.col(f"__hit{k}")), F.sum(f"__hit{k}"))]
    got = by.agg(*total).first()
    return [(got[2 * k] or 0, got[2 * k + 1] or 0) for k in range(len(plans))]


def estimates(plans: list[Plan], profile: TableProfile) -> list[float]:
    """Cost of each plan in core seconds: its rows counted on the profile's sample and scaled."""
    out = []
    for p, (rows, sequences) in zip(plans, _counted(plans, profile)):
        cleaned, keys = rows * profile.factor, sequences * profile.factor
        cost = WEIGHTS["scan"] * profile.rows * p.scans + WEIGHTS["deal"] * cleaned
        cost += WEIGHTS["sort"] * cleaned * math.log2(max(2.0, cleaned)) + WEIGHTS["rule"] * cleaned * max(1, len(p.rules))
        if p.scans == 2:  # the reads are probed against the keys, which are dealt and stored first
            cost += WEIGHTS["join"] * profile.rows + WEIGHTS["deal"] * keys
        out.append((cost + WEIGHTS["join"] * cleaned * len(p.pushed)) / 1e6)
    return out


def estimate(plan: Plan, profile: TableProfile | None = None) -> float:
    """Cost of one plan; ``estimates`` takes many in one pass."""
    if not plan.rules:
        return 0.0
    seq = plan.rules[0].seq
    return estimates([plan], profile or TableProfile.of(plan.query.source(), seq.ckey, seq.skey))[0]


def calibrated(reads: DataFrame, rules: list[Rule], keys: DataFrame, repeats: int = 3) -> dict[str, float]:
    """Weights as measured: microseconds of a core that the steps of a plan add for a row of ``reads``.

    Each step is timed on top of the one before, without output; ``keys`` (the cluster key, a part of all) is joined.
    """
    spark, seq = reads.sparkSession, rules[0].seq
    rows = reads.count()
    cores = spark.sparkContext.defaultParallelism
    scan = time_plan(reads, repeats)
    dealt = time_plan(reads.repartition(seq.ckey), repeats)
    ordered = time_plan(presorted(reads, seq), repeats)
    ruled = time_plan(apply_rules(reads, rules), repeats)
    joined = time_plan(reads.join(F.broadcast(keys), seq.ckey, "left_semi"), repeats)
    each = lambda seconds: round(max(1e-3, seconds * cores * 1e6 / rows), 4)
    return {
        "scan": each(scan), "deal": each(dealt - scan), "sort": round(each(ordered - dealt) / math.log2(max(2, rows)), 4),
        "rule": round(each(ruled - ordered) / len(rules), 4), "join": each(joined - scan),
    }


def spark_estimate(df: DataFrame) -> int:
    """Spark's own estimate of a plan's output, bytes; a cross-check only."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def plan_shape(df: DataFrame) -> dict[str, int]:
    """Nodes of the physical plan before run-time changes."""
    text = df._jdf.queryExecution().executedPlan().toString()
    text = text.split("== Initial Plan ==")[0]
    count = lambda p: len(re.findall(p, text))
    return {"sorts": count(r"(?<!Merge)\bSort \["), "exchanges": count(r"\bExchange (?:hash|range|single|round)"), "windows": count(r"\bWindow \["), "scans": count(r"\b(?:FileScan|BatchScan|LocalTableScan|Scan ExistingRDD)"), "window_functions": len(re.findall(r"windowspecdefinition", text))}


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]*)\]", df._jdf.queryExecution().executedPlan().toString())


def time_plan(plan: Plan | DataFrame, repeats: int = 3) -> float:
    """Median seconds to run without output; of a plan, with the work of building it, such as storing keys."""
    took = []
    for _ in range(repeats):
        at = time.perf_counter()
        df = plan.df() if isinstance(plan, Plan) else plan
        df.write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - at)
    return statistics.median(took)


def overhead(plan: Plan, dirty: Plan, repeats: int = 3) -> float:
    """Time of a plan as a multiple of the dirty query's."""
    return time_plan(plan, repeats) / time_plan(dirty, repeats)


def answer_diff(a: DataFrame, b: DataFrame) -> int:
    """Rows in one answer but not in the other, with multiplicity."""
    return a.exceptAll(b.select(a.columns)).count() + b.select(a.columns).exceptAll(a).count()


def answer_error(dirty: DataFrame, clean: DataFrame, keys: list[str], value: str) -> DataFrame:
    """Side by side, by key: dirty and clean value, whether the row is wrong or missing, and the relative error."""
    d, c = dirty.select(*keys, F.col(value).alias("dirty_value")), clean.select(*keys, F.col(value).alias("clean_value"))
    both = d.join(c, keys, "full_outer")
    return both.select(*keys, "dirty_value", "clean_value", (~F.col("dirty_value").eqNullSafe(F.col("clean_value"))).alias("wrong"), F.when(F.col("clean_value") != 0, F.abs(F.col("dirty_value") - F.col("clean_value")) / F.abs("clean_value")).alias("relative_error"))


def rule_hits(df: DataFrame, rule: Rule) -> DataFrame:
    """One row: rule, rows it would change or drop, all rows."""
    c = Compiler(rule, df.columns)
    hit = c.condition(rule.when)
    base = presorted(df, rule.seq)
    base = base.withColumns(c.helpers) if c.helpers else base
    return base.agg(F.sum(F.when(F.coalesce(hit, F.lit(False)), 1).otherwise(0)).cast("long").alias("hits"), F.count("*").alias("reads")).select(F.lit(rule.name).alias("rule"), "hits", "reads")


def dirty_report(df: DataFrame, rules: list[Rule]) -> DataFrame:
    """How many reads each rule's condition meets, on the reads as stored."""
    out = rule_hits(df, rules[0])
    for r in rules[1:]:
        out = out.unionByName(rule_hits(df, r))
    return out


def sequence_selectivity(reads: DataFrame, where: str, ckey: str = "epc") -> DataFrame:
    """Rows and sequences a filter touches, and all there are; the gap tells how it correlates with the cluster key."""
    hit = rows_where(where)
    by = reads.groupBy(ckey).agg(F.sum(F.when(hit, 1).otherwise(0)).alias("hits"), F.count("*").alias("rows"))
    return by.agg(F.sum("hits").alias("rows_touched"), F.sum("rows").alias("rows_all"), F.sum(F.when(F.col("hits") > 0, 1).otherwise(0)).alias("sequences_touched"), F.count("*").alias("sequences_all"))


def order_sensitivity(df: DataFrame, rules: list[Rule]) -> DataFrame:
    """What the order of creation decides: for each two rules in a row, the rows by which the chain's result changes if they change places.

    Orders are never exchanged to save work; this only tells where it would matter.
    """
    truth, out = apply_rules(df, rules), None
    for k in range(len(rules) - 1):
        other = apply_rules(df, [*rules[:k], rules[k + 1], rules[k], *rules[k + 2 :]]).select(truth.columns)
        one = truth.exceptAll(other).unionByName(other.exceptAll(truth)).agg(F.count("*").alias("rows_differ"))
        one = one.select(F.lit(k).alias("position"), F.lit(rules[k].name).alias("first"), F.lit(rules[k + 1].name).alias("second"), "rows_differ")
        out = one if out is None else out.unionByName(one)
    return out


def rows_by_stage(plan: Plan) -> dict[str, int]:
    """Rows that a plan cleanses, that cleansing leaves, and that answer, observed while it runs once."""
    marks = {k: Observation() for k in ("to_clean", "cleaned", "answer")}
    fetched, dealt = plan.fetch()
    fetched = fetched.observe(marks["to_clean"], F.count(F.lit(1)).alias("rows"))
    kept = (apply_rules(fetched, plan.rules, dealt) if plan.rules else fetched).observe(marks["cleaned"], F.count(F.lit(1)).alias("rows"))
    answer = plan.query.above(kept.where(rows_where(plan.then))).observe(marks["answer"], F.count(F.lit(1)).alias("rows"))
    answer.write.format("noop").mode("overwrite").save()
    return {k: m.get["rows"] for k, m in marks.items()}


def rows_cleaned(query: ReadsQuery, rules: list[Rule], plans: list[Plan]) -> DataFrame:
    """Rows each plan cleanses."""
    out = None
    for p in plans:
        one = p.to_clean().agg(F.count("*").alias("rows_cleaned")).select(F.lit(p.kind).alias("strategy"), "rows_cleaned")
        out = one if out is None else out.unionByName(one)
    return out
