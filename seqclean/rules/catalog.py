"""The rules table: each application's rules, in order of creation, with their text and template."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .ast import Rule
from .compile import RuleTemplate
from .grammar import parse_rule, render_rule

SCHEMA = "app string, seq long, created_at long, event string, name string, on_table string, rule string, template string"


class RuleCatalog:
    """An append-only parquet table of rule events; the rules of an application are few."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    def _events(self) -> DataFrame:
        jvm, conf = self.spark.sparkContext._jvm, self.spark.sparkContext._jsc.hadoopConfiguration()
        where = jvm.org.apache.hadoop.fs.Path(self.path)
        if not where.getFileSystem(conf).exists(where):
            return self.spark.createDataFrame([], SCHEMA)
        return self.spark.read.schema(SCHEMA).parquet(self.path)

    def _append(self, app: str, event: str, name: str, on: str, text: str, template: str) -> None:
        last = self._events().agg(F.max("seq")).first()[0]
        row = (app, (last or 0) + 1, int(time.time() * 1_000_000), event, name, on, text, template)
        self.spark.createDataFrame([row], SCHEMA).coalesce(1).write.mode("append").parquet(self.path)

    def add(self, app: str, rule: Rule | str, columns: list[str]) -> Rule:
        """Check, compile and record a rule; its place in the order is that of its creation."""
        rule = parse_rule(rule) if isinstance(rule, str) else rule
        template = RuleTemplate(rule).render(columns)
        if any(r.name == rule.name for r in self.rules_for(app, rule.on)):
            raise ValueError(f"{app} has a rule {rule.name} on {rule.on} already")
        self._append(app, "add", rule.name, rule.on, render_rule(rule), template)
        return rule

    def drop(self, app: str, name: str, on: str) -> None:
        self._append(app, "drop", name, on, "", "")

    def history(self, app: str | None = None) -> DataFrame:
        rows = self._events()
        return rows if app is None else rows.where(F.col("app") == app)

    def rules_for(self, app: str, on: str) -> list[Rule]:
        live: dict[str, str] = {}
        for r in self.history(app).where(F.col("on_table") == on).orderBy("created_at", "seq").collect():
            if r["event"] == "add":
                live[r["name"]] = r["rule"]
            else:
                live.pop(r["name"], None)
        return [parse_rule(x) for x in live.values()]


def register_rules_function(spark: SparkSession, catalog: RuleCatalog, name: str = "rules_of") -> None:
    """``SELECT * FROM rules_of('app', 'table')``: an application's rules in order, as a table function."""
    from pyspark.sql.functions import udtf

    live = {}
    for r in catalog.history().select("app", "on_table").distinct().collect():
        live[(r["app"], r["on_table"])] = [(k, x.name, render_rule(x)) for k, x in enumerate(catalog.rules_for(r["app"], r["on_table"]))]

    class RulesOf:
        def eval(self, app: str, on: str):
            yield from live.get((app, on), [])

    spark.udtf.register(name, udtf(RulesOf, returnType="position int, name string, rule string"))
