"""Independent forms of rules: a plain interpreter, and self joins. For checks and measurements."""

from __future__ import annotations

from itertools import groupby

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.expr import And, CountAtLeast, Expr, Not, Or, conjuncts, evaluate, refs_of
from ..rules.ast import Delete, Keep, Rule, SequenceSpec


def _truth(e: Expr, rule: Rule, rows: list[dict], at: int) -> bool | None:
    """Three-valued truth of a rule condition for the row at a position of its sequence."""
    sets = {r.name: r for r in rule.pattern if r.is_set}
    own = sets.keys() & refs_of(e)

    def value(c):
        k = at + rule.offset(c.ref)
        return rows[k].get(c.name) if 0 <= k < len(rows) else None

    if not own:
        return evaluate(e, value)
    if isinstance(e, Or):
        parts = [_truth(x, rule, rows, at) for x in e.items]
        return True if True in parts else None if None in parts else False
    if isinstance(e, Not):
        inner = _truth(e.item, rule, rows, at)
        return None if inner is None else not inner
    terms = conjuncts(e) if isinstance(e, And) else [e]
    parts, grouped = [], {}
    for x in terms:
        mine = [n for n in sets if n in refs_of(x)]
        if mine and (isinstance(x, Not) or (isinstance(x, Or) and not all(refs_of(y) == {mine[0]} for y in x.items))):
            parts.append(_truth(x, rule, rows, at))
        elif mine:
            grouped.setdefault(mine[0], []).append(x)
        else:
            parts.append(evaluate(x, value))
    for name, own_terms in grouped.items():
        after = rule.pattern[-1].name == name
        index = [r.name for r in rule.pattern].index(name)
        near = at + rule.offset(rule.pattern[index - 1 if after else index + 1].name)
        k = next((x.k for x in own_terms if isinstance(x, CountAtLeast)), 1)
        tests = [x for x in own_terms if not isinstance(x, CountAtLeast)]
        found = 0
        if 0 <= near < len(rows):
            edge = rows[near][rule.seq.skey]
            for row in rows:
                if (row[rule.seq.skey] > edge) if after else (row[rule.seq.skey] < edge):
                    found += all(evaluate(x, lambda c: row.get(c.name) if c.ref == name else value(c)) is True for x in tests)
        parts.append(found >= k)
    return False if False in parts else None if None in parts else True


def interpret_sequence(rows: list[dict], rule: Rule) -> list[dict]:
    """A rule over one sequence in order; every row is judged on the input."""
    out = []
    for at, row in enumerate(rows):
        truth = _truth(rule.when, rule, rows, at)
        if isinstance(rule.action, Delete):
            if truth is not True:
                out.append(row)
        elif isinstance(rule.action, Keep):
            if truth is True:
                out.append(row)
        else:
            new = dict(row)
            for c, v in rule.action.values:
                if truth is True:
                    def value(x, at=at):
                        k = at + rule.offset(x.ref)
                        return rows[k].get(x.name) if 0 <= k < len(rows) else None

                    new[c] = evaluate(v, value)
                elif c not in row:
                    new[c] = rule.action.default
            out.append(new)
    return out


def interpret(rows: list[dict], rules: list[Rule]) -> list[dict]:
    """A chain over rows of any sequences, on the driver."""
    for rule in rules:
        seq = rule.seq
        rank = lambda v: (v is not None, v)
        ordered = sorted(rows, key=lambda r: tuple(rank(r[c]) for c in seq.order))
        rows = [x for _, g in groupby(ordered, key=lambda r: r[seq.ckey]) for x in interpret_sequence(list(g), rule)]
    return rows


def interpret_frame(df: DataFrame, rules: list[Rule], schema: str | None = None) -> DataFrame:
    """The interpreter on each sequence by applyInPandas; python speed, a second opinion on small data."""
    seq = rules[0].seq

    def run(group: pd.DataFrame) -> pd.DataFrame:
        rows = [{k: None if pd.isna(v) else v for k, v in r.items()} for r in group.to_dict("records")]
        return pd.DataFrame(interpret(rows, rules), columns=group.columns)

    return df.groupBy(seq.ckey).applyInPandas(run, schema or df.schema)


def selfjoin_duplicate(df: DataFrame, seq: SequenceSpec, t: int | None, loc: str = "biz_loc") -> DataFrame:
    """The duplicate rule as a join of neighbours by row number: two scans and sorts instead of one."""
    w = Window.partitionBy(seq.ckey).orderBy(seq.skey, *seq.tie)
    numbered = df.withColumn("__n", F.row_number().over(w))
    before = numbered.select(F.col(seq.ckey), (F.col("__n") + 1).alias("__n"), F.col(loc).alias("__loc"), F.col(seq.skey).alias("__sk"))
    both = numbered.join(before, [seq.ckey, "__n"], "left")
    hit = F.col("__loc") == F.col(loc)
    if t is not None:
        hit = hit & (F.col(seq.skey) - F.col("__sk") < t)
    return both.where(~F.coalesce(hit, F.lit(False))).select(df.columns)


def selfjoin_reader(df: DataFrame, seq: SequenceSpec, x: str, t: int) -> DataFrame:
    """The reader rule as a range join over time bins of width ``t``."""
    own = df.withColumn("__bin", F.explode(F.array(F.floor(F.col(seq.skey) / t), F.floor(F.col(seq.skey) / t) + 1)))
    cross = df.where(F.col("reader") == x).select(F.col(seq.ckey).alias("__key"), F.col(seq.skey).alias("__sk"), F.floor(F.col(seq.skey) / t).alias("__bin"))
    hit = own.join(cross, (F.col(seq.ckey) == F.col("__key")) & (own["__bin"] == cross["__bin"]) & (F.col("__sk") > F.col(seq.skey)) & (F.col("__sk") - F.col(seq.skey) < t))
    return df.join(hit.select(*seq.order).distinct(), seq.order, "left_anti").select(df.columns)
