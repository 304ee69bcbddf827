"""The simulated supply chain: seven tables, four databases of 10 to 40 % anomalies, both queries and the variant, all strategies.

    python experiments/benchmark.py [pallets] [copies=N] [folder] [selectivity|rules|dirtiness ...]

One JSON line a point. Tables are built once in the folder and found again. Copies: the 10 % database with every case N times under ids of
its own, which makes a large table sooner than the simulator does.
"""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))

from pyspark.sql import functions as F  # noqa: E402

import bench  # noqa: E402
from seqclean import datagen as gen  # noqa: E402
from seqclean.operators import analytics as an  # noqa: E402
from seqclean.plans import DerivedReads, Dim, ReadsQuery, choose, rewrite_dirty, rewrite_expanded, rewrite_joinback, rewrite_naive  # noqa: E402
from seqclean.plans.cost import answer_diff  # noqa: E402
from seqclean.rules import library as lib  # noqa: E402
from seqclean.sources import tables as src  # noqa: E402

MINUTE = 60_000_000
SITES = {"centres": 5, "warehouses": 25, "stores": 100}  # 13,000 locations at 100 a site
AT, THEN, INSTEAD = 700, 701, 702  # locations of the replacing rule
RULES = [lib.reader("rd3", 10 * MINUTE), lib.duplicate(5 * MINUTE), lib.replacing(str(AT), str(THEN), str(INSTEAD), 20 * MINUTE), lib.cycle()]
WIDE = [lib.reader("rd3", 10 * MINUTE, seq=src.SUPPLY), lib.duplicate(5 * MINUTE, seq=src.SUPPLY), lib.replacing(str(AT), str(THEN), str(INSTEAD), 20 * MINUTE, seq=src.SUPPLY), lib.cycle(seq=src.SUPPLY), lib.missing_flag(5 * MINUTE, seq=src.SUPPLY), lib.missing_keep(seq=src.SUPPLY)]


def build(spark, pallets: int, home: str) -> None:
    """Write the tables; locations are strings in the reads, as the replacing rule's constants are."""
    def put(df, name):
        if not os.path.exists(f"{home}/{name}/_SUCCESS"):
            df.write.mode("overwrite").parquet(f"{home}/{name}")

    text = lambda df: df.withColumn("biz_loc", F.col("biz_loc").cast("string"))
    reads = gen.normal_reads(spark, pallets, **SITES)
    parent = gen.parent_of_cases(spark, pallets)
    put(text(reads).repartitionByRange(16, "sk").sortWithinPartitions("sk"), "pallet_reads")
    put(parent, "parent")
    put(gen.locations(gen.topology(spark, **SITES)).withColumn("gln", F.col("gln").cast("string")), "locations")
    for name, df in gen.dims(spark).items():
        put(df, name)
    put(gen.tag_info(parent), "tag_info")
    cases = gen.case_reads(reads, parent)
    put(cases, "clean_cases")
    cases = spark.read.parquet(f"{home}/clean_cases")
    for percent in (10, 20, 30, 40):
        dirty = gen.inject(cases, percent, at=AT, then=THEN, instead=INSTEAD, places=gen.another_gate()).where("not gone").drop("kind", "injected", "gone")
        put(text(dirty).repartitionByRange(64, "sk").sortWithinPartitions("sk"), f"case_reads_{percent}")


def multiply(spark, home: str, copies: int) -> None:
    """Case reads of the 10 % database and the tags' table ``copies`` times."""
    for name, column in (("case_reads_10", "epc"), ("tag_info", "tag")):
        if not os.path.exists(f"{home}/{name}_x{copies}/_SUCCESS"):
            df = spark.read.parquet(f"{home}/{name}").withColumn("copy", F.explode(F.sequence(F.lit(0), F.lit(copies - 1))))
            df = df.withColumn(column, F.col(column) + F.col("copy") * 100_000_000).drop("copy")
            df = df.withColumn("rid", F.col("rid") + F.floor(F.col("epc") / 100_000_000) * 10**12) if "rid" in df.columns else df
            (df.sortWithinPartitions("sk") if "sk" in df.columns else df).write.mode("overwrite").parquet(f"{home}/{name}_x{copies}")


class Database:
    def __init__(self, spark, home: str, percent: int, copies: int = 1):
        self.spark, self.home, self.more = spark, home, f"_x{copies}" if copies > 1 else ""
        self.cases = self.table(f"case_reads_{percent}{self.more}")
        marks = self.table("clean_cases").agg(F.percentile_approx("sk", [k / 100 for k in range(101)], 10_000)).first()[0]
        self.at = lambda share: marks[share]

    def table(self, name):
        return self.spark.read.parquet(f"{self.home}/{name}")

    def reads(self, wide: bool):
        if not wide:
            return self.cases
        return DerivedReads(self.cases, self.table("pallet_reads"), self.table("parent"), "child_epc", gen.expected_reads)

    def query(self, name: str, percent: int, wide: bool = False) -> ReadsQuery:
        if name == "q1":
            places = self.table("locations")
            finish = lambda df: an.dwell(df, places, src.SUPPLY if "is_pallet" in df.columns else src.EVENTS).drop("avg_units")
            return ReadsQuery(self.reads(wide), f"sk <= {self.at(percent)}", [], finish, "rtime")
        site, kind = ("site = 7", "") if name == "q2" else ("", "type = 3")
        products = self.table(f"tag_info{self.more}").join(self.table("products"), "product").select("tag", "manufacturer")
        dims = [Dim("steps", self.table("steps"), "biz_step", "step", kind, ["type"]), Dim("locations", self.table("locations"), "biz_loc", "gln", site, []), Dim("tags", products, "epc", "tag", "", ["manufacturer"])]
        return ReadsQuery(self.reads(wide), f"sk >= {self.at(100 - percent)}", dims, an.site_analysis, "rtime")


def point(what: str, query: ReadsQuery, rules: list, check: bool = False, /, **at) -> None:
    makers = {"dirty": lambda: rewrite_dirty(query), "expanded": lambda: rewrite_expanded(query, rules), "joinback": lambda: rewrite_joinback(query, rules), "naive": lambda: rewrite_naive(query, rules)}
    answers = {}
    for how, make in makers.items():
        plan = make()
        if plan is None:
            print(json.dumps({"sweep": what, **at, "strategy": how, "feasible": False}), flush=True)
            continue
        took = []
        for _ in range(2):
            began = time.perf_counter()
            answers[how] = plan.df()
            answers[how].write.format("noop").mode("overwrite").save()
            took.append(time.perf_counter() - began)
        row = {"sweep": what, **at, "strategy": how, "seconds": round(min(took), 2)}
        if how != "dirty":
            row["rows_cleaned"] = plan.to_clean().count()
        if check and how == "naive":
            row["difference"] = {h: answer_diff(answers["naive"], a) for h, a in answers.items() if h != "naive"}
        print(json.dumps(row), flush=True)


def main() -> None:
    args = sys.argv[1:]
    pallets = next((int(a) for a in args if a.isdigit()), 2_000)
    home = next((a for a in args if "/" in a), "/tmp/seqclean-benchmark") + f"/{pallets}"
    names = [a for a in args if a.isalpha()] or ["selectivity", "rules", "dirtiness"]
    spark = bench.session()
    build(spark, pallets, home)
    copies = next((int(a.split("=")[1]) for a in args if a.startswith("copies=")), 1)
    if copies > 1:
        multiply(spark, home, copies)
    db = Database(spark, home, 10, copies)
    print(json.dumps({"pallets": pallets, "case_reads": db.cases.count()}), flush=True)
    rewrite_naive(db.query("q1", 1), RULES[:1]).df().write.format("noop").mode("overwrite").save()  # warm-up
    if "selectivity" in names:
        for name in ("q1", "q2", "q2var"):
            for share in (1, 10, 40) if copies == 1 else (10, 40):
                point("selectivity", db.query(name, share), RULES[:1], share == 10 and copies == 1, query=name, percent=share)
            picked = choose(db.query(name, 10), RULES[:1])
            print(json.dumps({"sweep": "selectivity", "query": name, "percent": 10, "chosen": picked.kind, "below": [d.name for d in picked.pushed]}), flush=True)
    if "rules" in names:
        for name in ("q1", "q2"):
            for k in (2, 3, 4, 5) if copies == 1 else (3, 4):
                point("rules", db.query(name, 10, k == 5), RULES[:k] if k < 5 else WIDE, k == 4 and copies == 1, query=name, rules=k)
    if "dirtiness" in names:
        for percent in (20, 30, 40):
            for name in ("q1", "q2"):
                point("dirtiness", Database(spark, home, percent).query(name, 10), RULES[:3], False, query=name, dirty=percent)
    spark.stop()


if __name__ == "__main__":
    main()
