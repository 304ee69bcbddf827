"""Streams: a bounded chain over a stream equals the batch answer as far as the watermark got."""

import pytest
from pyspark.sql import functions as F

from seqclean import workloads as wl
from seqclean.operators.halo import UnboundedRule, reach
from seqclean.rules import apply_rules
from seqclean.rules import library as lib
from seqclean.sources import tables as src
from seqclean.streaming import cleansing

SF = "/root/testdata/sf0.001"


def feed(spark, tmp_path, parts=4):
    """Events of a few tags as files in time order, and as a stream over them."""
    df = src.reads_events(spark, SF).where("epc < 5").withColumn("rtime", F.col("rtime").cast("timestamp")).orderBy("sk")
    rows = df.collect()
    size = -(-len(rows) // parts)
    for k in range(parts):
        spark.createDataFrame(rows[k * size : (k + 1) * size], df.schema).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    return df, rows, stream


def drained(spark, df, name, tmp_path):
    q = df.writeStream.format("memory").queryName(name).outputMode("append").option("checkpointLocation", f"{tmp_path}/{name}").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


def cleaned(spark, stream, rules, folder, **how):
    cleaner, writer = cleansing.clean_stream(stream, rules, f"file://{folder}", **how)
    writer.trigger(availableNow=True).start().awaitTermination()
    return cleaner


@pytest.mark.parametrize("rules,horizon", [(wl.CHAIN[:3], None), (wl.CHAIN, 2 * wl.DAY)])
def test_chain_equals_batch(spark, tmp_path, rules, horizon):
    """Bounded rules; and with a horizon an unbounded one, against the batch answer of the rules within that horizon."""
    df, rows, stream = feed(spark, tmp_path)
    cleaner = cleaned(spark, stream, rules, f"{tmp_path}/out", delay=wl.HOUR, horizon=horizon)
    final = cleaner.marks().agg(F.max("final")).first()[0]
    assert final == max(r["sk"] for r in rows) - wl.HOUR - reach(cleaner.rules)[1] - 1
    got = sorted(map(str, cleaner.cleaned().select("rid", "biz_loc").collect()))
    batch = apply_rules(df, [cleansing.within_horizon(r, horizon) for r in rules] if horizon else rules)
    assert got == sorted(map(str, batch.where(F.col("sk") <= final).select("rid", "biz_loc").collect())) and len(got) > 0.4 * len(rows)
    assert cleaner.marks().agg(F.sum("came"), F.sum("late")).first()[:] == (len(rows), 0)


def test_late_reads_are_counted_and_a_batch_may_run_again(spark, tmp_path):
    df, rows, stream = feed(spark, tmp_path)
    cleaner = cleansing.StreamCleaner(spark, wl.CHAIN[:2], f"file://{tmp_path}/out", wl.HOUR)
    half = len(rows) // 2
    late = [r for r in rows[:half] if r["sk"] < rows[half]["sk"] - 5 * wl.DAY][:7]
    first = [r for r in rows[:half] if r not in late]
    for batch, part in enumerate((first, rows[half:] + late, rows[half:] + late)):
        cleaner(spark.createDataFrame(part, df.schema), min(batch, 1))
    marks = {r["batch"]: (r["came"], r["late"]) for r in cleaner.marks().collect()}
    assert marks == {0: (len(first), 0), 1: (len(rows) - half + 7, 7)}
    final = cleaner.marks().agg(F.max("final")).first()[0]
    want = apply_rules(spark.createDataFrame(first + rows[half:], df.schema), wl.CHAIN[:2]).where(F.col("sk") <= final)
    assert sorted(r["rid"] for r in cleaner.cleaned().collect()) == sorted(r["rid"] for r in want.collect())


def test_horizons(spark):
    rule = cleansing.within_horizon(lib.cycle(), 10)
    assert reach([rule]) == (9, 9)
    flag = cleansing.within_horizon(lib.missing_keep(), 50)
    assert reach([flag])[1] == 49 and flag.when != lib.missing_keep().when


def test_unbounded_rules_are_refused(spark, tmp_path):
    _, _, stream = feed(spark, tmp_path, 1)
    with pytest.raises(UnboundedRule):
        cleansing.clean_stream(stream, [lib.missing_keep()], f"file://{tmp_path}/out", wl.HOUR)


def test_edge_filter_and_windows(spark, tmp_path):
    df, rows, stream = feed(spark, tmp_path, 2)
    kept = drained(spark, cleansing.edge_filter(stream, "epc", "biz_loc", "2 hours"), "edge", tmp_path).count()
    assert 0 < kept <= len(rows)
    n = drained(spark, cleansing.stream_window_counts(stream, "1 day", None, "1 hour"), "tumbling", tmp_path)
    assert 0 < n.agg(F.sum("n")).first()[0] <= len(rows)
    s = drained(spark, cleansing.stream_sessions(stream, "epc", "6 hours", "1 hour"), "sessions", tmp_path)
    assert s.count() > 0
