"""Rules to window expressions over one shared sort.

Single rows of a pattern become lag and lead, a set of rows becomes an aggregate over
a range frame (bounded sequence key), over the whole sequence (unbounded), with
extra partition keys (equality with the target), or, when nothing else fits, a
predicate over the collected frame. Every rule of a chain works on rows dealt by the
cluster key and sorted once.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field
from itertools import takewhile

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.expr import (
    And, Cmp, Col, CountAtLeast, Expr, IsNull, Lit, Not, Or, TooManyAlternatives, all_of, columns_of, conjuncts, dnf, refs_of, to_column, to_sql,
)
from .ast import Delete, Keep, Modify, Ref, Rule, SequenceSpec, check, differences


@dataclass
class SetUse:
    """One existential (or counting) term over a set reference, as it will be computed."""

    ref: Ref
    local: list[Expr] = field(default_factory=list)
    mixed: list[Expr] = field(default_factory=list)
    equal: list[str] = field(default_factory=list)
    low: int | None = None
    high: int | None = None
    at_least: int | None = None


def presorted(df: DataFrame, seq: SequenceSpec, shared: Sequence[str] = ()) -> DataFrame:
    """One shuffle by cluster key (and shared columns), one sort; later windows over the same keys need neither."""
    return df.repartition(seq.ckey, *shared).sortWithinPartitions(seq.ckey, *shared, *seq.order[1:])


def shared_columns(rules: list[Rule]) -> list[str]:
    """Columns in which all rows that a rule of the chain looks at agree with its target, none of them written.

    Rows may then be dealt by the cluster key and these columns: long sequences, such as all documents of a
    language, fall into as many parts as there are values.
    """
    common = None
    for rule in rules:
        try:
            alternatives = dnf(rule.when)
        except TooManyAlternatives:
            return []
        if any(not r.is_set for r in rule.contexts):  # neighbours have any values
            return []
        for terms in alternatives:
            for ref in rule.contexts:
                mine = [e for e in terms if ref.name in refs_of(e)]
                if mine:
                    equal = {e.left.name for e in mine if isinstance(e, Cmp) and e.op == "=" and isinstance(e.left, Col) and isinstance(e.right, Col) and e.left.name == e.right.name and refs_of(e) == {ref.name, rule.target.name}}
                    common = equal if common is None else common & equal
    written = set().union(*(r.modified for r in rules)) if rules else set()
    return sorted((common or set()) - written - {c for r in rules for c in (r.seq.ckey, r.seq.skey)})


class UnboundedSet(ValueError):
    """A rule would collect all rows before or after each row of a sequence."""


def _edge(n: int | None, unbounded: str) -> str:
    """A frame bound in SQL."""
    return f"UNBOUNDED {unbounded}" if n is None else "CURRENT ROW" if n == 0 else f"{abs(n)} {'PRECEDING' if n < 0 else 'FOLLOWING'}"


def _over(keys: list[str], skey: str, low: int | None, high: int | None) -> str:
    return f"OVER (PARTITION BY {', '.join(keys)} ORDER BY {skey} RANGE BETWEEN {_edge(low, 'PRECEDING')} AND {_edge(high, 'FOLLOWING')})"


def position_window(seq: SequenceSpec):
    return Window.partitionBy(seq.ckey).orderBy(seq.skey, *seq.tie)


class Compiler:
    """Compiles one rule against an input with known columns."""

    def __init__(self, rule: Rule, columns: list[str]):
        self.rule, self.seq = check(rule, columns), rule.seq
        self.columns = columns
        self.by_name = {r.name: r for r in rule.pattern}
        self.helpers: dict[str, Column] = {}
        self.sql: dict[str, str] = {}

    # -- single rows

    def single(self, c: Col) -> Column:
        offset = self.rule.offset(c.ref)
        if offset == 0:
            return F.col(c.name)
        name = f"__{c.ref}_{c.name}"
        if name not in self.helpers:
            move = F.lag if offset < 0 else F.lead
            self.helpers[name] = move(c.name, abs(offset)).over(position_window(self.seq))
            self.sql[name] = (
                f"{'lag' if offset < 0 else 'lead'}({c.name}, {abs(offset)}) OVER "
                f"(PARTITION BY {self.seq.ckey} ORDER BY {', '.join([self.seq.skey, *self.seq.tie])})"
            )
        return F.col(name)

    # -- sets of rows

    def neighbour_offset(self, ref: Ref) -> int:
        """Offset from the target of the single row next to the set."""
        at = [r.name for r in self.rule.pattern].index(ref.name)
        return self.rule.offset(self.rule.pattern[1 if at == 0 else at - 1].name)

    def analyse(self, ref: Ref, terms: list[Expr]) -> SetUse:
        use = SetUse(ref)
        skey = self.seq.skey
        for e in terms:
            if isinstance(e, CountAtLeast):
                use.at_least = e.k
                continue
            refs = refs_of(e)
            if refs == {ref.name}:
                use.local.append(e)
                continue
            bounds = differences(e)
            own = [d for d in bounds if d[0] and d[1] and {d[0].name, d[1].name} == {skey} and {d[0].ref, d[1].ref} == {ref.name, self.rule.target.name}]
            if bounds and len(own) == len(bounds):
                for x, _, c, strict in own:
                    if x.ref == ref.name:  # set - target < c
                        top = int(c) - 1 if strict and c == int(c) else int(c // 1)
                        use.high = top if use.high is None else min(use.high, top)
                    else:  # target - set < c, hence set - target > -c
                        low = int(-c) + 1 if strict and c == int(c) else int(-(c // 1))
                        use.low = low if use.low is None else max(use.low, low)
                continue
            if isinstance(e, Cmp) and e.op == "=" and isinstance(e.left, Col) and isinstance(e.right, Col) and e.left.name == e.right.name and refs == {ref.name, self.rule.target.name}:
                use.equal.append(e.left.name)
                continue
            use.mixed.append(e)
        return use

    def single_sql(self, c: Col) -> str:
        return c.name if self.rule.offset(c.ref) == 0 else f"__{c.ref}_{c.name}"

    def exists(self, ref: Ref, terms: list[Expr]) -> tuple[Column, str]:
        use = self.analyse(ref, terms)
        after = self.rule.pattern[-1] == ref
        near = self.neighbour_offset(ref)
        skey, ckey = self.seq.skey, self.seq.ckey
        name = f"__{ref.name}_set{len(self.helpers)}"
        keys = [ckey, *dict.fromkeys(use.equal)]
        local = all_of(use.local)
        matched = to_column(local, lambda c: F.col(c.name)) if use.local else F.lit(True)
        text = to_sql(local, lambda c: c.name) if use.local else "TRUE"
        known, known_sql = F.lit(True), ""
        for k in use.equal:
            known = known & F.col(k).isNotNull()
            known_sql += f"{k} IS NOT NULL AND "

        def found(holds: Column, sql: str) -> tuple[Column, str]:
            return known & holds, f"({known_sql}{sql})"

        if use.mixed or (near != 0 and (use.low is not None or use.high is not None or use.at_least is not None)):
            return found(*self.collected(use, near, after, name, keys))
        if after:
            low, high = max(1, use.low if use.low is not None else 1), use.high
        else:
            low, high = use.low, min(-1, use.high if use.high is not None else -1)
        one, one_sql = F.when(matched, 1).otherwise(0), f"CASE WHEN {text} THEN 1 ELSE 0 END"
        if (after and high is not None) or (not after and low is not None):
            if low > high:
                return F.lit(False), "FALSE"
            frame = Window.partitionBy(*keys).orderBy(skey).rangeBetween(low, high)
            over = _over(keys, skey, low, high)
            if use.at_least is not None:
                self.helpers[name], self.sql[name] = F.sum(one).over(frame), f"sum({one_sql}) {over}"
                return found(F.coalesce(F.col(name), F.lit(0)) >= use.at_least, f"coalesce({name}, 0) >= {use.at_least}")
            self.helpers[name], self.sql[name] = F.max(one).over(frame), f"max({one_sql}) {over}"
            return found(F.coalesce(F.col(name), F.lit(0)) == 1, f"coalesce({name}, 0) = 1")
        beside = Col(skey, self.rule.pattern[[r.name for r in self.rule.pattern].index(ref.name) + (-1 if after else 1)].name)
        edge = self.single(beside)
        whole = f"OVER (PARTITION BY {', '.join(keys)})"
        if use.at_least is not None:
            if (after and low > 1) or (not after and high < -1):
                return found(*self.collected(use, near, after, name + "_far", keys))
            # rows strictly beyond: the whole sequence's count without the running count
            upto = Window.partitionBy(*keys).orderBy(skey).rangeBetween(Window.unboundedPreceding, 0 if after else -1)
            running = f"sum({one_sql}) {_over(keys, skey, None, 0 if after else -1)}"
            self.helpers[name] = (F.sum(one).over(Window.partitionBy(*keys)) - F.sum(one).over(upto)) if after else F.coalesce(F.sum(one).over(upto), F.lit(0))
            self.sql[name] = f"sum({one_sql}) {whole} - {running}" if after else f"coalesce({running}, 0)"
            return found(F.col(name) >= use.at_least, f"{name} >= {use.at_least}")
        pick = F.when(matched, F.col(skey))
        self.helpers[name] = (F.max(pick) if after else F.min(pick)).over(Window.partitionBy(*keys))
        self.sql[name] = f"{'max' if after else 'min'}(CASE WHEN {text} THEN {skey} END) {whole}"
        gap, sign = (low - 1, ">") if after else (high + 1, "<")
        return found(F.coalesce((F.col(name) > edge + gap) if after else (F.col(name) < edge + gap), F.lit(False)), f"coalesce({name} {sign} {self.single_sql(beside)} + {gap}, FALSE)")

    def collected(self, use: SetUse, near: int, after: bool, name: str, keys: list[str]) -> tuple[Column, str]:
        """The general form: the frame's rows as an array. O(rows of the frame) for each row.

        A frame without a bound in time would hold all of a sequence for each of its rows. It is refused
        unless the rule says ``unbounded``.
        """
        skey = self.seq.skey
        fields = sorted({c.name for e in (*use.local, *use.mixed) for c in columns_of(e) if c.ref == use.ref.name} | {skey})
        bounded = near == 0 and (use.high if after else use.low) is not None
        if not bounded and not self.rule.unbounded:
            raise UnboundedSet(f"rule {self.rule.name}: the condition on {use.ref.name} needs all rows {'after' if after else 'before'} each row; bound it in {skey}, or declare the rule UNBOUNDED")
        if after:
            frame = (use.low or 1, use.high) if bounded else (1, None)
        else:
            frame = (use.low, use.high or -1) if bounded else (None, -1)
        window = Window.partitionBy(*keys).orderBy(skey).rangeBetween(*(Window.unboundedPreceding if k == 0 and x is None else Window.unboundedFollowing if x is None else x for k, x in enumerate(frame)))
        self.helpers[name] = F.collect_list(F.struct(*fields)).over(window)
        self.sql[name] = f"collect_list(named_struct({', '.join(f'{chr(39)}{f}{chr(39)}, {f}' for f in fields)})) {_over(keys, skey, *frame)}"
        at = [r.name for r in self.rule.pattern].index(use.ref.name)
        beside = Col(skey, self.rule.pattern[at - 1 if after else at + 1].name)
        edge = self.single(beside)
        terms = all_of([*use.local, *use.mixed])

        def holds(x: Column) -> Column:
            inside = to_column(terms, lambda c: x[c.name] if c.ref == use.ref.name else self.single(c)) if terms != Lit(True) else F.lit(True)
            beyond = x[skey] > edge if after else x[skey] < edge
            out = inside & beyond
            if use.low is not None:
                out = out & (x[skey] - F.col(skey) >= use.low)
            if use.high is not None:
                out = out & (x[skey] - F.col(skey) <= use.high)
            return F.coalesce(out, F.lit(False))

        inside = to_sql(terms, lambda c: f"x.{c.name}" if c.ref == use.ref.name else self.single_sql(c)) if terms != Lit(True) else "TRUE"
        bounds = [inside, f"x.{skey} {'>' if after else '<'} {self.single_sql(beside)}"]
        bounds += [f"x.{skey} - {skey} {op} {v}" for op, v in ((">=", use.low), ("<=", use.high)) if v is not None]
        test = f"x -> coalesce({' AND '.join(bounds)}, FALSE)"
        if use.at_least is not None:
            return F.size(F.filter(F.col(name), holds)) >= use.at_least, f"size(filter({name}, {test})) >= {use.at_least}"
        return F.exists(F.col(name), holds), f"exists({name}, {test})"

    # -- conditions

    def condition(self, e: Expr) -> Column:
        return self.condition_and_sql(e)[0]

    def condition_and_sql(self, e: Expr) -> tuple[Column, str]:
        """Quantifiers span the smallest condition that holds the set's terms: the siblings of one conjunction.

        Alternatives, and what is negated, have a quantifier of their own.
        """
        sets = [r for r in self.rule.pattern if r.is_set and r.name in refs_of(e)]
        if not sets:
            return to_column(e, self.single), to_sql(e, self.single_sql)
        if isinstance(e, Or):
            parts = [self.condition_and_sql(x) for x in e.items]
            out = parts[0][0]
            for c, _ in parts[1:]:
                out = out | c
            return out, f"({' OR '.join(t for _, t in parts)})"
        if isinstance(e, Not):
            inner, text = self.condition_and_sql(e.item)
            return ~inner, f"(NOT {text})"
        terms = conjuncts(e) if isinstance(e, And) else [e]
        parts, grouped = [], {}
        for x in terms:
            own = [r.name for r in sets if r.name in refs_of(x)]
            if own and (isinstance(x, Not) or (isinstance(x, Or) and not all(refs_of(y) == {own[0]} for y in x.items))):
                parts.append(self.condition_and_sql(x))
            elif own:
                grouped.setdefault(own[0], []).append(x)
            else:
                parts.append((to_column(x, self.single), to_sql(x, self.single_sql)))
        parts += [self.exists(self.by_name[name], own) for name, own in grouped.items()]
        out = parts[0][0]
        for c, _ in parts[1:]:
            out = out & c
        return out, f"({' AND '.join(t for _, t in parts)})"

    def apply(self, df: DataFrame) -> DataFrame:
        when = self.condition(self.rule.when)
        action = self.rule.action
        values = []
        if isinstance(action, Modify):
            values = [(c, to_column(v, self.single)) for c, v in action.values]
        # several lags of one row share a window; order-free helpers come after them so that one sort serves all
        out = df.withColumns(self.helpers) if self.helpers else df
        if isinstance(action, Keep):
            out = out.where(when)
        elif isinstance(action, Delete):
            out = out.where(~F.coalesce(when, F.lit(False)))
        else:
            changed = {}
            for c, v in values:
                old = F.col(c) if c in self.columns else F.lit(action.default)
                changed[c] = F.when(F.coalesce(when, F.lit(False)), v).otherwise(old)
            out = out.withColumns(changed)
        return out.drop(*self.helpers) if self.helpers else out


def apply_rule(df: DataFrame, rule: Rule, sort: bool = True) -> DataFrame:
    """The cleansing of ``df`` by one rule."""
    return Compiler(rule, df.columns).apply(presorted(df, rule.seq) if sort else df)


def apply_rules(df: DataFrame, rules: list[Rule], dealt: bool = False) -> DataFrame:
    """A chain in order: each rule sees the output of the one before; rows are dealt and sorted once.

    ``dealt``: a join below has dealt the rows by cluster key already, so they are only sorted. A rule that
    changes keys, and one that has other keys than the rule before it, deals them again.
    """
    seq = None
    for k, rule in enumerate(rules):
        if rule.seq != seq:
            run = list(takewhile(lambda r: r.seq == rule.seq, rules[k:]))  # noqa: B023
            df = df.sortWithinPartitions(*rule.seq.order) if dealt else presorted(df, rule.seq, shared_columns(run))
        df = apply_rule(df, rule, sort=False)
        seq, dealt = None if rule.moves_rows else rule.seq, False
    return df


class RuleTemplate:
    """The compiled form of a rule: helper columns, condition and action, as text and as a transformation."""

    def __init__(self, rule: Rule):
        self.rule = rule

    def render(self, columns: list[str]) -> str:
        """The rule as one SELECT over its input; it runs and gives what ``apply`` gives."""
        c = Compiler(self.rule, columns)
        when = c.condition_and_sql(self.rule.when)[1]
        action = self.rule.action
        changed = {}
        if isinstance(action, Modify):
            for name, value in action.values:
                for ref in columns_of(value):
                    c.single(ref)
                old = name if name in columns else to_sql(Lit(action.default))
                changed[name] = f"CASE WHEN coalesce({when}, FALSE) THEN {to_sql(value, c.single_sql)} ELSE {old} END AS {name}"
        shown = [changed.pop(n, n) for n in columns] + list(changed.values())
        source = self.rule.source if isinstance(self.rule.source, str) else self.rule.on
        helpers = "".join(f",\n         {text} AS {name}" for name, text in c.sql.items())
        inner = f"(\n  SELECT *{helpers}\n  FROM {source}\n)" if helpers else source
        where = {Delete: f"\nWHERE NOT coalesce({when}, FALSE)", Keep: f"\nWHERE {when}", Modify: ""}[type(action)]
        return f"SELECT {', '.join(shown)}\nFROM {inner}{where}"

    def apply(self, df: DataFrame) -> DataFrame:
        return apply_rule(df, self.rule)


__all__ = ["Compiler", "IsNull", "RuleTemplate", "UnboundedSet", "apply_rule", "apply_rules", "position_window", "presorted"]
