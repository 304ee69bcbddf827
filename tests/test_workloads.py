"""Every registered query against its oracle SQL, on the smallest tables; pinned counts on larger ones."""

import duckdb
import pytest

from seqclean import datagen, workloads
from seqclean.rules.compile import apply_rules
from seqclean.sources import tables as src

SF = "/root/testdata/sf0.001"
TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "conversations")


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return c


def same(spark, con, name):
    df = workloads.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted((tuple(r[c] for c in cols) for r in df.collect()), key=repr)
    res = con.execute(workloads.ORACLE_SQL[name])
    names = [d[0] for d in res.description]
    assert sorted(names) == cols, name
    want = sorted((tuple(r[names.index(c)] for c in cols) for r in res.fetchall()), key=repr)
    assert got == want, name


@pytest.mark.parametrize("name", sorted(n for n in workloads.ORACLE_SQL if "_sel" not in n))
def test_oracle(spark, con, name):
    same(spark, con, name)


def test_sweep_oracle(spark, con):
    for name in ("q1_sel1_expanded", "q2corr_sel40_joinback", "q2unc_sel40_expanded"):
        same(spark, con, name)


def test_queries_without_sql(spark):
    assert {n for n in workloads.QUERIES if n not in workloads.ORACLE_SQL} == {"explain_choice"}
    assert {r["chosen"] for r in workloads.explain_choice(spark, SF).collect()} <= {"naive", "expanded", "joinback", "joinback_ec"}


def test_dirtiness_and_recovery(spark):
    found = workloads.answers_by_dirtiness(spark, SF).collect()
    assert len(found) == 24 and all(r["answer_difference"] == 0 for r in found if r["strategy"] != "dirty")
    assert all(r["answer_difference"] > 0 for r in found if r["strategy"] == "dirty" and r["query"] == "q1")
    got = {r["kind"]: r for r in workloads.injected_recovery(spark, SF).collect()}
    assert set(got) == set(datagen.KINDS) and all(r["injected"] > 50 for r in got.values())
    assert all(got[k]["recovered"] >= least * got[k]["injected"] for k, least in (("duplicate", 0.9), ("reader", 0.9), ("missing", 0.3)))


@pytest.mark.parametrize("sf,after,modified", [("0.001", [900, 838, 838, 707], 30), ("0.01", [8903, 8227, 8227, 6750], 304)])
def test_pinned_chain_counts(spark, sf, after, modified):
    df = src.reads_events(spark, f"/root/testdata/sf{sf}").withColumnRenamed("biz_step", "biz_step")
    assert [apply_rules(df, workloads.CHAIN[: k + 1]).count() for k in range(4)] == after
    two, three = apply_rules(df, workloads.CHAIN[:2]), apply_rules(df, workloads.CHAIN[:3])
    assert two.select("rid", "biz_loc").subtract(three.select("rid", "biz_loc")).count() == modified


def test_pinned_supply_counts(spark):
    full = workloads.QUERIES["sc_missing_full"](spark, SF)
    assert full.where("is_pallet = 0").count() == 3988 and full.where("is_pallet = 1").count() == 472
    flagged = workloads.QUERIES["sc_missing_flag"](spark, SF)
    assert flagged.where("is_pallet = 1").count() == 4428 and flagged.where("is_pallet = 1 and case_beside = 0").count() == 480
