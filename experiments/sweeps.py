"""The sweeps of the evaluation: selectivity, number of rules, dirtiness. One JSON line a point.

    python experiments/sweeps.py [sf_dir] [selectivity|rules|dirtiness ...]
"""

from __future__ import annotations

import json
import sys
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))

import bench  # noqa: E402
from seqclean import datagen  # noqa: E402
from seqclean import workloads as wl  # noqa: E402
from seqclean.plans import ReadsQuery, expanded_candidates, joinback_candidates  # noqa: E402
from seqclean.plans.cost import answer_diff, estimate, plan_shape, time_plan  # noqa: E402
from seqclean.sources import tables as src  # noqa: E402


def point(what: str, query: ReadsQuery, rules, how: str, truth=None, /, **at) -> None:
    # of the candidates with 0, 1, ... dimensions below cleansing, the one of least estimated cost
    best = {"expanded": expanded_candidates, "joinback": joinback_candidates}.get(how)
    plans = best(query, rules) if best else [wl.rewritten(query, rules, how)]
    plan = min(plans, key=estimate, default=None)
    if plan is None:
        print(json.dumps({"sweep": what, **at, "strategy": how, "feasible": False}), flush=True)
        return
    found = plan.df()
    shape = plan_shape(plan.to_clean() if how == "dirty" else plan.cleaned())
    row = {"sweep": what, **at, "strategy": how, "seconds": round(time_plan(found, 3), 3), "rows_cleaned": 0 if how == "dirty" else plan.to_clean().count(), "sorts": shape["sorts"], "exchanges": shape["exchanges"], "scans": shape["scans"]}
    if truth is not None and how != "dirty":
        row["answer_difference"] = answer_diff(truth, found)
    print(json.dumps(row), flush=True)


def selectivity(spark, sf: str) -> None:
    for name in ("q1", "q2corr", "q2unc"):
        for p in (1, 5, 10, 20, 40):
            q = wl.event_query(name, spark, sf, p)
            truth = wl.rewritten(q, [wl.READER], "naive").df()
            for how in ("dirty", "expanded", "joinback", "naive"):
                point("selectivity", q, [wl.READER], how, truth, query=name, percent=p)


def rules(spark, sf: str) -> None:
    for name in ("q1", "q2corr"):
        for k in (1, 2, 3, 4):
            q = wl.event_query(name, spark, sf, 10)
            truth = wl.rewritten(q, wl.CHAIN[:k], "naive").df()
            for how in ("dirty", "expanded", "joinback", "naive"):
                point("rules", q, wl.CHAIN[:k], how, truth, query=name, rules=k)
    for name, q in (("q1", wl._supply_q1(spark, sf)), ("q2corr", wl._supply_q2(spark, sf))):
        truth = wl.rewritten(q, wl.SUPPLY_CHAIN, "naive").df()
        for how in ("expanded", "joinback", "naive"):
            point("rules", q, wl.SUPPLY_CHAIN, how, truth, query=name, rules=5)


def dirtiness(spark, sf: str) -> None:
    base = src.reads_events(spark, sf)
    for percent in (10, 20, 30, 40):
        path = f"{spark.conf.get('spark.checkpoint.dir')}/dirty{percent}"
        datagen.inject(base, percent).where("not gone").drop("kind", "injected", "gone").write.mode("overwrite").parquet(path)
        reads = spark.read.parquet(path)
        for name in ("q1", "q2corr"):
            q = wl.q1(reads, spark, wl.before(10)) if name == "q1" else wl.q2(reads, spark, sf, wl.since(10), **wl.FILTERS[name])
            truth = wl.rewritten(q, wl.CHAIN[:3], "naive").df()
            for how in ("dirty", "expanded", "joinback", "naive"):
                point("dirtiness", q, wl.CHAIN[:3], how, truth, query=name, percent_dirty=percent)


def main() -> None:
    args = sys.argv[1:]
    sf = next((a for a in args if "/" in a), bench.SF_DIR)
    names = [a for a in args if "/" not in a] or ["selectivity", "rules", "dirtiness"]
    spark = bench.session()
    for n in names:
        {"selectivity": selectivity, "rules": rules, "dirtiness": dirtiness}[n](spark, sf)
    spark.stop()



if __name__ == "__main__":
    main()
