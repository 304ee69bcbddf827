"""What rows a rule needs to look at, given what rows a query asks for.

A need is a disjunction of regions: a closed interval of the (integer) sequence key and further
conjuncts on a row's own columns. Bounds travel from the target of a rule to its context
rows by shortest paths over difference constraints; other conjuncts travel by equality.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from ..functions.expr import Cmp, Col, CountAtLeast, Expr, In, Lit, Not, Or, TooManyAlternatives, all_of, any_of, columns_of, conjuncts, dnf, rebuilt, refs_of, to_sql, with_ref
from ..rules.ast import Modify, Ref, Rule, SequenceSpec, differences


@dataclass(frozen=True)
class Region:
    low: int | None = None
    high: int | None = None
    others: frozenset[Expr] = frozenset()

    @property
    def empty(self) -> bool:
        return self.low is not None and self.high is not None and self.low > self.high

    def within(self, other: Region) -> bool:
        """Whether every row of this region is in the other."""
        return (
            (other.low is None or (self.low is not None and self.low >= other.low))
            and (other.high is None or (self.high is not None and self.high <= other.high))
            and other.others <= self.others
        )

    def expr(self, skey: str) -> Expr:
        terms: list[Expr] = []
        if self.low is not None:
            terms.append(Cmp(">=", Col(skey), Lit(self.low)))
        if self.high is not None:
            terms.append(Cmp("<=", Col(skey), Lit(self.high)))
        return all_of(terms + sorted(self.others, key=to_sql))


Need = list[Region]


def region_of(terms: list[Expr], skey: str) -> Region:
    """A conjunction over one row as a region."""
    low = high = None
    others = []
    for e in terms:
        found = differences(e)
        if found and all({c.name for c in (x, y) if c} == {skey} and (x is None) != (y is None) for x, y, _, _ in found):
            for x, _, c, strict in found:
                if x is not None:
                    top = _top(c, strict)
                    high = top if high is None else min(high, top)
                else:
                    bottom = -_top(c, strict)
                    low = bottom if low is None else max(low, bottom)
        else:
            others.append(e)
    return Region(low, high, frozenset(others))


def _top(c: float, strict: bool) -> int:
    """The largest integer d with d < c or d <= c."""
    return math.ceil(c) - 1 if strict else math.floor(c)


def need_of(s: Expr, skey: str) -> Need:
    """The rows of ``s`` as regions. Conjuncts that would make too many of them are left out, which can only add rows."""
    try:
        return simplified([region_of(d, skey) for d in dnf(s)])
    except TooManyAlternatives:
        taken: list[Expr] = []
        for e in sorted(conjuncts(s), key=lambda x: isinstance(x, Or)):
            try:
                dnf(all_of([*taken, e]))
            except TooManyAlternatives:
                continue
            taken.append(e)
        return simplified([region_of(d, skey) for d in dnf(all_of(taken))])


def simplified(need: Need) -> Need:
    """Without empty regions and those within others; intervals that meet become one."""
    out: Need = []
    groups: dict[frozenset, list[Region]] = {}
    for r in need:
        if not r.empty:
            groups.setdefault(r.others, []).append(r)
    for others, rs in groups.items():
        rs.sort(key=lambda r: -math.inf if r.low is None else r.low)
        at = rs[0]
        for r in rs[1:]:
            if at.high is None or (r.low is not None and r.low > at.high + 1):
                if at.high is not None:
                    out.append(at)
                    at = r
                continue
            at = Region(at.low, None if r.high is None else max(at.high, r.high), others)
        out.append(at)
    kept = [r for k, r in enumerate(out) if not any(r.within(o) and not (o.within(r) and j > k) for j, o in enumerate(out) if j != k)]
    return kept


def to_expr(need: Need, skey: str) -> Expr:
    return any_of(r.expr(skey) for r in need)


def is_position_preserving(e: Expr, rule: Rule) -> bool:
    """Whether a conjunct on a single context row keeps its place beside the target: only keys' equality, order and distance do."""
    cols = columns_of(e)
    if {c.name for c in cols} == {rule.seq.ckey}:
        return isinstance(e, Cmp) and e.op == "="
    found = differences(e)
    return bool(found) and {c.name for c in cols} == {rule.seq.skey}


def correlation(rule: Rule, ref: Ref, terms: list[Expr]) -> list[Expr]:
    """Conjuncts that tie a context reference to its rule's other rows, those stated and those its place implies."""
    t, seq = rule.target.name, rule.seq
    stated = [e for e in terms if ref.name in refs_of(e) and not isinstance(e, CountAtLeast)]
    if not ref.is_set:
        stated = [e for e in stated if is_position_preserving(e, rule)]
    later = rule.offset(ref.name) > 0
    order = (">" if later else "<") + ("" if ref.is_set else "=")
    return [Cmp("=", Col(seq.ckey, ref.name), Col(seq.ckey, t)), Cmp(order, Col(seq.skey, ref.name), Col(seq.skey, t)), *stated]


def _positive(e: Expr, sets: set[str]) -> Expr:
    """Negated conditions over sets as they are inside: the same rows decide them."""
    return rebuilt(e, lambda x: _positive(x.item, sets) if isinstance(x, Not) and refs_of(x) & sets else None)


def derive_context(rule: Rule, ref: Ref, terms: list[Expr], asked: Region) -> Region | None:
    """The rows a context reference may stand for when the target lies in ``asked``; None if unrestricted."""
    seq, target = rule.seq, rule.target.name
    names = [r.name for r in rule.pattern]
    node = {n: k + 1 for k, n in enumerate(names)}  # 0 is the constant zero
    size = len(names) + 1
    dist = [[0 if i == j else math.inf for j in range(size)] for i in range(size)]

    def bound(x: int, y: int, c: int) -> None:
        dist[x][y] = min(dist[x][y], c)

    for earlier, later in zip(rule.pattern, rule.pattern[1:]):
        bound(node[earlier.name], node[later.name], -1 if earlier.is_set or later.is_set else 0)
    ties = [e for r in rule.contexts for e in correlation(rule, r, terms)] + [e for e in terms if refs_of(e) == {target}]
    for e in ties:
        found = differences(e)
        if found and {c.name for c in columns_of(e)} == {seq.skey}:
            for x, y, c, strict in found:
                bound(node[x.ref] if x else 0, node[y.ref] if y else 0, _top(c, strict))
    if asked.high is not None:
        bound(node[target], 0, asked.high)
    if asked.low is not None:
        bound(0, node[target], -asked.low)
    for k in range(size):
        for i in range(size):
            for j in range(size):
                if dist[i][k] + dist[k][j] < dist[i][j]:
                    dist[i][j] = dist[i][k] + dist[k][j]
    if any(dist[k][k] < 0 for k in range(size)):
        return Region(1, 0)  # contradiction: no row
    at = node[ref.name]
    high = None if dist[at][0] == math.inf else int(dist[at][0])
    low = None if dist[0][at] == math.inf else -int(dist[0][at])

    shared = {seq.ckey}
    others: set[Expr] = set()
    if ref.is_set:
        for e in terms:
            refs = refs_of(e)
            if refs == {ref.name} and not isinstance(e, CountAtLeast) and not differences_on(e, seq.skey):
                others.add(with_ref(e, None))
            if isinstance(e, Cmp) and e.op == "=" and isinstance(e.left, Col) and isinstance(e.right, Col) and e.left.name == e.right.name and refs == {ref.name, target}:
                shared.add(e.left.name)
    others |= {e for e in asked.others if {c.name for c in columns_of(e)} <= shared and columns_of(e)}
    keyed = any({c.name for c in columns_of(e)} == {seq.ckey} for e in others)
    if low is None and high is None and not keyed:
        return None
    return Region(low, high, frozenset(others))


def differences_on(e: Expr, skey: str) -> bool:
    return bool(differences(e)) and {c.name for c in columns_of(e)} == {skey}


def context_condition(rule: Rule, asked: Need) -> Need | None:
    """All context rows of a rule for the asked targets; None if some reference can't be restricted."""
    sets = {r.name for r in rule.pattern if r.is_set}
    value_refs = set()
    if isinstance(rule.action, Modify):
        value_refs = {r for _, v in rule.action.values for r in refs_of(v)}
    out: Need = []
    try:
        alternatives = dnf(_positive(rule.when, sets))
    except TooManyAlternatives:
        return None
    for terms in alternatives:
        mentioned = set().union(value_refs, *map(refs_of, terms)) if terms else value_refs
        for ref in rule.contexts:
            if ref.name not in mentioned:
                continue  # this alternative looks at no such row
            for region in asked:
                found = derive_context(rule, ref, terms, region)
                if found is None:
                    return None
                out.append(found)
    return simplified(out)


def preimage(rule: Rule, need: Need) -> Need:
    """The rows whose output may fall in ``need``: conjuncts on columns the rule writes are widened or dropped."""
    if not rule.modified:
        return need
    written = {c: v.value for c, v in rule.action.values if isinstance(v, Lit)}

    def back(e: Expr) -> Expr | None:
        cols = {c.name for c in columns_of(e)}
        if not cols & rule.modified:
            return e
        item, values = (e.left, [e.right]) if isinstance(e, Cmp) and e.op == "=" else (e.item, list(e.values)) if isinstance(e, In) else (None, [])
        if isinstance(item, Col) and len(cols) == 1 and item.name in written and all(isinstance(v, Lit) for v in values):
            if written[item.name] not in [v.value for v in values]:
                return e
            before = _fixed_before(rule, item.name)
            if before is not None:
                return In(item, tuple(dict.fromkeys([*values, Lit(before)])))
        return None

    return simplified([Region(r.low, r.high, frozenset(x for e in r.others if (x := back(e)) is not None)) for r in need])


def _fixed_before(rule: Rule, column: str) -> object | None:
    """The value a written column must have had, if the condition fixes it in every alternative."""
    found = set()
    try:
        alternatives = dnf(rule.when)
    except TooManyAlternatives:
        return None
    for terms in alternatives:
        own = [e.right.value for e in terms if isinstance(e, Cmp) and e.op == "=" and e.left == Col(column, rule.target.name) and isinstance(e.right, Lit)]
        if not own:
            return None
        found.add(own[0])
    return found.pop() if len(found) == 1 else None


def push_safe(s: Expr, rules: list[Rule], skey: str) -> Need:
    """Raw rows that may satisfy ``s`` once cleansed."""
    need = need_of(s, skey)
    for rule in reversed(rules):
        need = preimage(rule, need)
    return need


def need_closure(s: Expr, rules: list[Rule], chain: str = "closure") -> Need | None:
    """The expanded condition of a chain; None if there is none.

    ``closure`` goes from the last rule to the first: what a rule must output decides what it must see, and that is
    what the rule before it must output. ``union`` only ors each rule's own context for the query's condition; it is
    here to show that this is not enough when an earlier rule changes a later rule's context.
    """
    if not rules:
        return need_of(s, "sk")
    skey = rules[0].seq.skey
    if any(r.moves_rows for r in rules):
        return None
    if chain == "union":
        out = push_safe(s, rules, skey)
        asked = list(out)
        for rule in rules:
            found = context_condition(rule, asked)
            if found is None:
                return None
            out = out + found
        return simplified(out)
    need = need_of(s, skey)
    for rule in reversed(rules):
        need = preimage(rule, need)
        found = context_condition(rule, need)
        if found is None:
            return None
        need = simplified(need + found)
    return need


def relaxed(need: Need, seq: SequenceSpec) -> Need:
    """Plain ranges and key conditions only: other conjuncts go, which can only add rows."""
    return simplified([Region(r.low, r.high, frozenset(e for e in r.others if {c.name for c in columns_of(e)} <= {seq.ckey})) for r in need])


def residual(s: Expr, need: Need, rules: list[Rule], skey: str) -> Expr:
    """The conjuncts of ``s`` that still have to be tested after cleansing: those not implied by every region or over written columns."""
    written = set().union(*(r.modified for r in rules)) if rules else set()
    left = []
    for e in conjuncts(s):
        own = region_of([e], skey)
        implied = need and all(r.within(own) for r in need) and not ({c.name for c in columns_of(e)} & written)
        if not implied:
            left.append(e)
    return all_of(left)
