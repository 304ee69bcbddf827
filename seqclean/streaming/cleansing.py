"""Bounded rules over streams of reads.

A read's fate is known once the watermark has passed all reads its chain may look at. Until then it waits in a table
of the query's own, together with the reads behind it that are still looked at. Each micro-batch cleanses the waiting reads of the
sequences that can change with the same window plan as a batch query: no row passes through Python.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.expr import And, Not, Or, all_of, parse, refs_of
from ..operators.halo import UnboundedRule, reach
from ..rules.ast import Rule
from ..rules.compile import apply_rules


def edge_filter(stream: DataFrame, ckey: str, loc: str, within: str, time_col: str = "rtime") -> DataFrame:
    """Upstream de-duplication: a tag at a place counts once while it is remembered.

    Not the duplicate rule, which compares neighbours only.
    """
    return stream.withWatermark(time_col, within).dropDuplicatesWithinWatermark([ckey, loc])


def within_horizon(rule: Rule, horizon: int) -> Rule:
    """The rule with all the rows it looks at less than ``horizon`` of the sequence key from its target: unbounded rules become bounded ones."""
    t, skey = rule.target.name, rule.seq.skey
    bounds = []
    for ref in rule.contexts:
        later, earlier = (ref.name, t) if rule.offset(ref.name) > 0 else (t, ref.name)
        bounds.append((ref, parse(f"{later}.{skey} - {earlier}.{skey} < {horizon}")))

    def bounded(e):
        """The bound beside each smallest condition on the reference, so that alternatives keep their own."""
        if isinstance(e, Or):
            return Or(tuple(bounded(x) for x in e.items))
        if isinstance(e, Not) and any(r.name in refs_of(e) for r, _ in bounds):
            return Not(bounded(e.item))
        own = [b for r, b in bounds if r.name in refs_of(e)]
        if isinstance(e, And):
            nested = [bounded(x) if isinstance(x, (Or, Not)) else x for x in e.items]
            flat = [b for r, b in bounds if any(r.name in refs_of(x) for x in e.items if not isinstance(x, (Or, Not)))]
            return all_of([*nested, *flat])
        return all_of([e, *own])

    return replace(rule, when=bounded(rule.when))


@dataclass
class StreamCleaner:
    """A bounded chain over a stream of reads, as the function of ``foreachBatch``.

    ``folder`` (shared by driver and executors) gets three tables, a folder for each batch, so that a batch that runs again
    replaces what it wrote: ``cleaned`` (final reads), ``waiting`` (reads not yet final or still looked at; the last two batches'
    are kept) and ``marks`` (the watermark, reads that came and reads that came too late to matter, which are
    dropped). ``delay`` is how much of the sequence key reads may come out of order. Rules without a bound need a ``horizon``.
    """

    spark: SparkSession
    rules: list[Rule]
    folder: str
    delay: int
    horizon: int | None = None

    def __post_init__(self):
        if self.horizon is not None:
            self.rules = [within_horizon(r, self.horizon) for r in self.rules]
        self.back, self.forth = reach(self.rules)

    def _path(self, table: str, batch: int | None = None) -> str:
        return f"{self.folder}/{table}" + ("" if batch is None else f"/batch={batch}")

    def _exists(self, path: str) -> bool:
        where = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        return where.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).exists(where)

    def _drop(self, path: str) -> None:
        where = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)

    def __call__(self, rows: DataFrame, batch: int) -> None:
        """Take a micro-batch: write what has become final, and what waits."""
        seq = self.rules[0].seq
        sk = F.col(seq.skey)
        before = self._mark(batch - 1)
        rows = rows.where(sk.isNotNull())
        # one pass over the batch tells its highest time and counts what is late: at or below what was final before
        late = sk <= F.lit(before[1]) if before else F.lit(False)
        found = rows.agg(F.count("*").alias("came"), F.max(sk).alias("top"), F.sum(F.when(late, 1).otherwise(0)).alias("late")).first()
        top = max(x for x in (found["top"], before[0] if before else None, -(1 << 62)) if x is not None)
        done = before[1] if before else -(1 << 62)
        final = max(done, top - self.delay - self.forth - 1)
        waiting = rows.where(~late)
        if before and self._exists(self._path("waiting", batch - 1)):
            waiting = waiting.unionByName(self.spark.read.schema(rows.schema).parquet(self._path("waiting", batch - 1)))
        ready = (sk > F.lit(done)) & (sk <= F.lit(final))
        # only sequences with a read that becomes final are cleansed
        keys = waiting.where(ready).select(seq.ckey).distinct().withColumnRenamed(seq.ckey, "__key")
        touched = waiting.join(keys, F.col(seq.ckey).eqNullSafe(F.col("__key")), "left_semi")
        apply_rules(touched, self.rules).where(ready).write.mode("overwrite").parquet(self._path("cleaned", batch))
        waiting.where(sk > F.lit(final - self.back)).write.mode("overwrite").parquet(self._path("waiting", batch))
        marks = self.spark.range(1).select(F.lit(top).alias("top"), F.lit(final).alias("final"), F.lit(found["came"]).cast("long").alias("came"), F.lit(found["late"] or 0).cast("long").alias("late"))
        marks.write.mode("overwrite").parquet(self._path("marks", batch))
        self._drop(self._path("waiting", batch - 2))

    def _mark(self, batch: int) -> tuple[int, int] | None:
        """(highest time, final up to) after a batch."""
        if batch < 0 or not self._exists(self._path("marks", batch)):
            return None
        r = self.spark.read.parquet(self._path("marks", batch)).first()
        return r["top"], r["final"]

    def cleaned(self) -> DataFrame:
        """All final reads so far."""
        return self.spark.read.parquet(self._path("cleaned")).drop("batch")

    def marks(self) -> DataFrame:
        """By batch: top, final, came, late."""
        return self.spark.read.parquet(self._path("marks"))


def clean_stream(stream: DataFrame, rules: list[Rule], folder: str, delay: int, horizon: int | None = None) -> tuple[StreamCleaner, object]:
    """A cleaner and the writer of a query that feeds it: set a trigger and start it.

    ``stream`` has the sequence key as an integer column. A rule without a bound is refused unless there is a ``horizon``.
    """
    cleaner = StreamCleaner(stream.sparkSession, rules, folder, delay, horizon)
    return cleaner, stream.writeStream.foreachBatch(cleaner).option("checkpointLocation", f"{folder}/query")


def stream_window_counts(stream: DataFrame, width: str, slide: str | None, delay: str, time_col: str = "rtime") -> DataFrame:
    """Reads by location in tumbling or sliding windows of a stream."""
    w = F.window(time_col, width, slide) if slide else F.window(time_col, width)
    return stream.withWatermark(time_col, delay).groupBy(w.alias("w"), "biz_loc").agg(F.count("*").alias("n")).select("w.start", "w.end", "biz_loc", "n")


def stream_sessions(stream: DataFrame, ckey: str, gap: str, delay: str, time_col: str = "rtime") -> DataFrame:
    return stream.withWatermark(time_col, delay).groupBy(F.session_window(time_col, gap).alias("w"), ckey).agg(F.count("*").alias("n")).select("w.start", "w.end", ckey, "n")


__all__ = ["StreamCleaner", "UnboundedRule", "clean_stream", "edge_filter", "stream_sessions", "stream_window_counts", "within_horizon"]
