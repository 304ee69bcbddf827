"""Applications' view of the reads: queries are rewritten, free SQL sees cleansed views."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from .functions.expr import ParseError
from .plans import Plan, ReadsQuery, choose
from .plans.cost import TableProfile
from .plans.query import DerivedReads
from .rules.ast import Rule
from .rules.catalog import RuleCatalog
from .rules.compile import apply_rules

_SIMPLE = re.compile(r"\s*SELECT\s+(?P<select>.+?)\s+FROM\s+(?P<table>\w+)(?:\s+WHERE\s+(?P<where>.+?))?(?P<rest>\s+(?:GROUP\s+BY|ORDER\s+BY|HAVING|LIMIT)\b.*)?\s*;?\s*$", re.IGNORECASE | re.DOTALL)


class DeferredSession:
    """Tables of reads with each application's rules applied when it asks."""

    def __init__(self, spark: SparkSession, catalog: RuleCatalog):
        self.spark, self.catalog = spark, catalog
        self.tables: dict[str, DataFrame | DerivedReads] = {}
        self._profiles: dict[str, TableProfile] = {}

    def register(self, name: str, reads: DataFrame | DerivedReads) -> None:
        """Name stored reads, or the derived input that some rules read."""
        self.tables[name] = reads
        self._profiles.pop(name, None)

    def rules(self, app: str, table: str) -> list[Rule]:
        return self.catalog.rules_for(app, table)

    def _input(self, table: str, rules: list[Rule]) -> DataFrame | DerivedReads:
        named = [r.source for r in rules if isinstance(r.source, str)]
        return self.tables[named[0]] if named else self.tables[table]

    def plan(self, app: str, table: str, query: ReadsQuery | None = None, **parts) -> Plan:
        """The chosen plan of a query over a table; ``parts`` are where, dims and finish."""
        rules = self.rules(app, table)
        query = query or ReadsQuery(self._input(table, rules), **parts)
        if table not in self._profiles and rules:
            self._profiles[table] = TableProfile.of(query.source(), rules[0].seq.ckey, rules[0].seq.skey)
        return choose(query, rules, self._profiles.get(table)) if rules else Plan("dirty", query, [], lambda: (query.source(), False), query.where)

    def query(self, app: str, table: str, **parts) -> DataFrame:
        return self.plan(app, table, **parts).df()

    def view(self, app: str, table: str) -> DataFrame:
        """A temporary view of the cleansed table under its own name: right for any SQL, at the price of cleansing all."""
        rules = self.rules(app, table)
        source = self._input(table, rules)
        df = source.df() if isinstance(source, DerivedReads) else source
        out = apply_rules(df, rules) if rules else df
        out.createOrReplaceTempView(table)
        return out

    def sql(self, app: str, text: str) -> DataFrame:
        """One SELECT over one table with a filter we can read is rewritten; anything else runs over the views."""
        m = _SIMPLE.match(text)
        if m and m["table"] in self.tables and not re.search(r"\b(JOIN|UNION|SELECT)\b", (m["select"] + (m["where"] or "") + (m["rest"] or "")), re.IGNORECASE):
            rest = m["rest"] or ""

            def finish(df: DataFrame) -> DataFrame:
                df.createOrReplaceTempView("__filtered")
                return self.spark.sql(f"SELECT {m['select']} FROM __filtered{rest}")

            try:
                return self.query(app, m["table"], where=m["where"] or "", finish=finish)
            except ParseError:
                pass
        for name in self.tables:
            if re.search(rf"\b{name}\b", text):
                self.view(app, name)
        return self.spark.sql(text)
