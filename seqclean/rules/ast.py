"""Rules over ordered rows: pattern, condition, action, and their validation."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from ..functions.expr import Arith, Cmp, Col, CountAtLeast, Expr, children, columns_of, refs_of


class RuleError(ValueError):
    """The rule is not well formed."""


@dataclass(frozen=True)
class SequenceSpec:
    """How rows form sequences: cluster key, sequence key (integer), and columns that break its ties."""

    ckey: str = "epc"
    skey: str = "sk"
    tie: tuple[str, ...] = ("rid",)

    @property
    def order(self) -> list[str]:
        return [self.ckey, self.skey, *self.tie]


@dataclass(frozen=True)
class Ref:
    """A pattern reference: one row, or a set of rows (only first or last)."""

    name: str
    is_set: bool = False


@dataclass(frozen=True)
class Delete:
    """Rows flow out where the condition is not true."""

    ref: str


@dataclass(frozen=True)
class Keep:
    """Rows flow out where the condition is true."""

    ref: str


@dataclass(frozen=True)
class Modify:
    """All rows flow out; where the condition is true the columns change.

    A column that the input lacks is created, with ``default`` elsewhere.
    """

    ref: str
    values: tuple[tuple[str, Expr], ...]
    default: object = None


Action = Delete | Keep | Modify


@dataclass(frozen=True)
class Rule:
    """A cleansing rule. ``source`` names the input it reads if that is wider than the table it is defined on.

    ``unbounded`` allows a condition on a set of rows that only all rows before or after can decide, at a cost that grows with
    the square of a sequence's length.
    """

    name: str
    on: str
    seq: SequenceSpec
    pattern: tuple[Ref, ...]
    when: Expr
    action: Action
    source: str | Callable[..., DataFrame] | None = field(default=None, compare=False)
    unbounded: bool = field(default=False, compare=False)

    @property
    def target(self) -> Ref:
        return next(r for r in self.pattern if r.name == self.action.ref)

    @property
    def contexts(self) -> list[Ref]:
        return [r for r in self.pattern if r.name != self.action.ref]

    @property
    def modified(self) -> set[str]:
        return {c for c, _ in self.action.values} if isinstance(self.action, Modify) else set()

    @property
    def moves_rows(self) -> bool:
        """Whether it changes membership or order of sequences; then no rewrite but the naive one is right."""
        return bool(self.modified & {self.seq.ckey, self.seq.skey, *self.seq.tie})

    def offset(self, name: str) -> int:
        """Pattern distance from the target."""
        at = {r.name: k for k, r in enumerate(self.pattern)}
        return at[name] - at[self.action.ref]

    def columns(self) -> set[str]:
        """Input columns that the condition and action read."""
        exprs = [self.when, *(v for _, v in self.action.values)] if isinstance(self.action, Modify) else [self.when]
        return {c.name for e in exprs for c in columns_of(e)}


def check(rule: Rule, columns: list[str] | None = None) -> Rule:
    """Raise RuleError unless the rule is well formed over the input's columns."""
    names = [r.name for r in rule.pattern]
    if not names or len(set(names)) != len(names):
        raise RuleError("a pattern needs distinct references")
    for k, r in enumerate(rule.pattern):
        if r.is_set and k not in (0, len(names) - 1):
            raise RuleError(f"set reference {r.name} must be first or last")
    if all(r.is_set for r in rule.pattern):
        raise RuleError("a pattern needs a reference to one row")
    if rule.action.ref not in names:
        raise RuleError(f"the action names {rule.action.ref}, which the pattern lacks")
    if rule.target.is_set:
        raise RuleError("the action's target must be one row")
    sets = {r.name for r in rule.pattern if r.is_set}
    for r in refs_of(rule.when):
        if r is None or r not in names:
            raise RuleError(f"unknown reference {r}" if r else "columns must be qualified by a reference")
    _check_counts(rule.when, sets)
    if isinstance(rule.action, Modify):
        for c, v in rule.action.values:
            if refs_of(v) & sets:
                raise RuleError(f"the value of {c} cannot come from a set of rows")
    if columns is not None:
        missing = (rule.columns() | {rule.seq.ckey, rule.seq.skey, *rule.seq.tie}) - set(columns)
        if missing:
            raise RuleError(f"the input lacks {', '.join(sorted(missing))}")
    return rule


def _check_counts(e: Expr, sets: set[str]) -> None:
    if isinstance(e, CountAtLeast) and e.ref not in sets:
        raise RuleError(f"COUNT takes a set reference, not {e.ref}")
    for x in children(e):
        _check_counts(x, sets)


def linear(e: Expr) -> tuple[Col | None, int | float] | None:
    """``column + constant`` as (column, constant), a constant alone as (None, constant); else None."""
    from ..functions.expr import Lit

    if isinstance(e, Lit) and isinstance(e.value, (int, float)) and not isinstance(e.value, bool):
        return (None, e.value)
    if isinstance(e, Col):
        return (e, 0)
    if isinstance(e, Arith) and e.op in ("+", "-"):
        a, b = linear(e.left), linear(e.right)
        if a is None or b is None or (a[0] is not None and b[0] is not None):
            return None
        if e.op == "+":
            return (a[0] or b[0], a[1] + b[1])
        if b[0] is None:
            return (a[0], a[1] - b[1])
    return None


def difference(e: Expr) -> tuple[Col | None, Col | None, float, bool] | None:
    """A comparison as ``x - y < c`` (strict) or ``<= c``: (x, y, c, strict); None stands for zero.

    Equalities give None; use ``differences``.
    """
    if not isinstance(e, Cmp) or e.op not in ("<", "<=", ">", ">="):
        return None
    left, right, op = e.left, e.right, e.op
    if op in (">", ">="):
        left, right, op = right, left, {">": "<", ">=": "<="}[op]
    # move a difference of two columns on either side to x - y
    both = _two(left)
    if both is not None:
        r = linear(right)
        if r is not None and r[0] is None:
            return (both[0], both[1], r[1] - both[2], op == "<")
        return None
    both = _two(right)
    if both is not None:
        a = linear(left)
        if a is not None and a[0] is None:
            return (both[1], both[0], both[2] - a[1], op == "<")
        return None
    a, b = linear(left), linear(right)
    if a is None or b is None:
        return None
    return (a[0], b[0], b[1] - a[1], op == "<")


def _two(e: Expr) -> tuple[Col, Col, float] | None:
    """``x - y + c`` with two columns."""
    if isinstance(e, Arith) and e.op == "-":
        a, b = linear(e.left), linear(e.right)
        if a and b and a[0] is not None and b[0] is not None:
            return (a[0], b[0], a[1] - b[1])
    if isinstance(e, Arith) and e.op in ("+", "-"):
        inner, c = _two(e.left), linear(e.right)
        if inner and c and c[0] is None:
            return (inner[0], inner[1], inner[2] + (c[1] if e.op == "+" else -c[1]))
    return None


def differences(e: Expr) -> list[tuple[Col | None, Col | None, float, bool]]:
    """All difference bounds of a conjunct; an equality gives two."""
    if isinstance(e, Cmp) and e.op == "=":
        return [d for op in ("<=", ">=") if (d := difference(Cmp(op, e.left, e.right)))]
    d = difference(e)
    return [d] if d else []
