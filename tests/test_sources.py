"""Sources, sinks and small operators on their own."""

import pytest
from pyspark.sql import functions as F

from seqclean import workloads as wl
from seqclean.operators import analytics as an
from seqclean.plans.cost import answer_error, overhead, spark_estimate, time_plan
from seqclean.plans import materialize_eager, rewrite_dirty, rewrite_expanded
from seqclean.rules import apply_rules
from seqclean.sources import tables as src

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("fmt", ["csv", "json", "orc", "parquet"])
def test_files_with_a_stated_schema(spark, tmp_path, fmt):
    df = spark.createDataFrame([(1, "a", 2.5), (2, None, None)], "k long, s string, x double")
    df.write.format(fmt).save(f"{tmp_path}/x")
    back = src.read(spark, fmt, f"{tmp_path}/x", df.schema)
    assert back.schema == df.schema and sorted(map(tuple, back.collect())) == sorted(map(tuple, df.collect()))
    with pytest.raises(ValueError):
        src.read(spark, "xls", "x", df.schema)


def test_reads_adapters(spark):
    for reads, seq in ((src.reads_events, src.EVENTS), (src.reads_lineitem, src.LINEITEM), (src.reads_orders, src.ORDERS), (src.reads_conversations, src.CONVERSATIONS)):
        df = reads(spark, SF)
        assert df.count() > 0 and set(seq.order) <= set(df.columns)
        assert df.groupBy(*seq.order).count().where("count > 1").isEmpty()
    df = spark.createDataFrame([(1, None, "A"), (2, 5, "B")], "rid long, t long, l string")
    mapped = {"rid": F.col("rid"), "epc": F.lit(1), "sk": F.col("t"), "biz_loc": F.col("l")}
    assert src.as_reads(df, src.EVENTS, mapped).count() == 1 and src.as_reads(df, src.EVENTS, mapped, keep_nulls=True).count() == 2


def test_expected_reads_distinct(spark):
    s = wl.supply_reads(spark, SF)
    all_rows, fewer = src.expected_reads(s.actual, s.parent_reads, s.parent), src.expected_reads(s.actual, s.parent_reads, s.parent, distinct=True)
    assert all_rows.count() == 3988 + 4428 and fewer.count() <= all_rows.count()


def test_stores(spark, tmp_path):
    reads = src.reads_events(spark, SF)
    src.write_clustered(reads, f"{tmp_path}/reads", src.EVENTS)
    back = spark.read.parquet(f"{tmp_path}/reads")
    assert back.count() == 1000 and back.where("read_date = '2024-01-03'").count() == reads.where("to_date(rtime) = '2024-01-03'").count()
    stored = materialize_eager(reads, wl.CHAIN[:2], "eager_test")
    assert stored.count() == apply_rules(reads, wl.CHAIN[:2]).count()
    spark.sql("DROP TABLE eager_test")


def test_measures(spark):
    q = wl.event_query("q1", spark, SF)
    dirty, plan = rewrite_dirty(q), rewrite_expanded(q, [wl.READER])
    assert time_plan(plan.df(), 1) > 0 and overhead(plan, dirty, 1) > 0 and spark_estimate(plan.df()) > 0
    err = answer_error(dirty.df(), plan.df(), ["from_loc", "to_loc"], "n")
    assert err.where("wrong").count() > 0 and err.where("relative_error < 0").count() == 0


def test_approximate_distinct(spark):
    df = spark.range(1000).selectExpr("id % 2 AS manufacturer", "id % 100 AS type", "id % 10 AS reader")
    exact = {r["manufacturer"]: r["n_types"] for r in an.site_analysis(df).collect()}
    close = {r["manufacturer"]: r["n_types"] for r in an.site_analysis(df, approx=True).collect()}
    assert all(abs(close[m] - n) <= 0.05 * n for m, n in exact.items())
