"""Conditions over rows of a sequence: a small expression tree, its text form and its renderings.

One tree serves rule conditions (columns qualified by a pattern reference), query
filters (unqualified), the rewriter, which needs conjuncts and bounds, and a plain
Python evaluation used as an independent check.
"""

from __future__ import annotations

import re
from collections.abc import Callable
from dataclasses import dataclass, field
from datetime import datetime, timezone

from pyspark.sql import Column
from pyspark.sql import functions as F


class Expr:
    """Base of the tree; instances are immutable and hashable."""

    def __and__(self, other: Expr) -> Expr:
        return And((self, other))

    def __or__(self, other: Expr) -> Expr:
        return Or((self, other))

    def __invert__(self) -> Expr:
        return Not(self)


@dataclass(frozen=True)
class Col(Expr):
    name: str
    ref: str | None = None


@dataclass(frozen=True)
class Lit(Expr):
    value: object


@dataclass(frozen=True)
class Arith(Expr):
    op: str
    left: Expr
    right: Expr


@dataclass(frozen=True)
class Call(Expr):
    name: str
    args: tuple[Expr, ...]


@dataclass(frozen=True)
class Cmp(Expr):
    op: str
    left: Expr
    right: Expr


@dataclass(frozen=True)
class In(Expr):
    item: Expr
    values: tuple[Expr, ...]


@dataclass(frozen=True)
class IsNull(Expr):
    item: Expr


@dataclass(frozen=True)
class And(Expr):
    items: tuple[Expr, ...]


@dataclass(frozen=True)
class Or(Expr):
    items: tuple[Expr, ...]


@dataclass(frozen=True)
class Not(Expr):
    item: Expr


@dataclass(frozen=True)
class CountAtLeast(Expr):
    """At least ``k`` rows of a set reference satisfy the sibling conjuncts that mention it."""

    ref: str
    k: int


TRUE, FALSE = Lit(True), Lit(False)
_FLIP = {"<": ">", "<=": ">=", ">": "<", ">=": "<=", "=": "=", "<>": "<>"}
_NEGATE = {"<": ">=", "<=": ">", ">": "<=", ">=": "<", "=": "<>", "<>": "="}

#: Scalar functions allowed in conditions, with their Spark, SQL and Python forms.
FUNCTIONS: dict[str, tuple[Callable, str, Callable]] = {
    "upper": (F.upper, "upper", lambda x: x.upper()),
    "lower": (F.lower, "lower", lambda x: x.lower()),
    "length": (F.length, "length", len),
    "abs": (F.abs, "abs", abs),
    "md5": (F.md5, "md5", lambda x: __import__("hashlib").md5(x.encode()).hexdigest()),
    "coalesce": (F.coalesce, "coalesce", None),
}


def children(e: Expr) -> tuple[Expr, ...]:
    if isinstance(e, (Arith, Cmp)):
        return (e.left, e.right)
    if isinstance(e, (And, Or)):
        return e.items
    if isinstance(e, (Not, IsNull)):
        return (e.item,)
    if isinstance(e, Call):
        return e.args
    if isinstance(e, In):
        return (e.item, *e.values)
    return ()


def refs_of(e: Expr) -> set[str | None]:
    """References an expression mentions."""
    if isinstance(e, Col):
        return {e.ref}
    if isinstance(e, CountAtLeast):
        return {e.ref}
    return set().union(*map(refs_of, children(e))) if children(e) else set()


def columns_of(e: Expr) -> set[Col]:
    if isinstance(e, Col):
        return {e}
    return set().union(*map(columns_of, children(e))) if children(e) else set()


def rebuilt(e: Expr, change: Callable[[Expr], Expr | None]) -> Expr:
    """A copy where ``change`` gave a replacement for a node."""
    new = change(e)
    if new is not None:
        return new
    go = lambda x: rebuilt(x, change)
    if isinstance(e, Arith):
        return Arith(e.op, go(e.left), go(e.right))
    if isinstance(e, Cmp):
        return Cmp(e.op, go(e.left), go(e.right))
    if isinstance(e, And):
        return And(tuple(map(go, e.items)))
    if isinstance(e, Or):
        return Or(tuple(map(go, e.items)))
    if isinstance(e, Not):
        return Not(go(e.item))
    if isinstance(e, IsNull):
        return IsNull(go(e.item))
    if isinstance(e, Call):
        return Call(e.name, tuple(map(go, e.args)))
    if isinstance(e, In):
        return In(go(e.item), tuple(map(go, e.values)))
    return e


def with_ref(e: Expr, ref: str | None) -> Expr:
    """Qualify all columns by ``ref``."""
    return rebuilt(e, lambda x: Col(x.name, ref) if isinstance(x, Col) else None)


def conjuncts(e: Expr) -> list[Expr]:
    if isinstance(e, And):
        return [c for x in e.items for c in conjuncts(x)]
    return [] if e == TRUE else [e]


def all_of(items) -> Expr:
    items = [x for x in items if x != TRUE]
    return TRUE if not items else items[0] if len(items) == 1 else And(tuple(items))


def any_of(items) -> Expr:
    items = list(dict.fromkeys(items))
    if TRUE in items:
        return TRUE
    items = [x for x in items if x != FALSE]
    return FALSE if not items else items[0] if len(items) == 1 else Or(tuple(items))


def pushed_not(e: Expr, negate: bool = False) -> Expr:
    """Negations pushed to the leaves; sound in three-valued logic."""
    if isinstance(e, Not):
        return pushed_not(e.item, not negate)
    if isinstance(e, (And, Or)):
        flip = (Or if isinstance(e, And) else And) if negate else type(e)
        return flip(tuple(pushed_not(x, negate) for x in e.items))
    if not negate:
        return e
    if isinstance(e, Cmp):
        return Cmp(_NEGATE[e.op], e.left, e.right)
    if e in (TRUE, FALSE):
        return FALSE if e == TRUE else TRUE
    return Not(e)


class TooManyAlternatives(ValueError):
    """The disjunctive normal form of a condition is too long to reason about."""


def dnf(e: Expr, most: int = 256) -> list[list[Expr]]:
    """Disjunctive normal form as lists of conjuncts; more than ``most`` disjuncts are refused."""

    def go(x: Expr) -> list[list[Expr]]:
        if isinstance(x, Or):
            out = [d for y in x.items for d in go(y)]
            if len(out) > most:
                raise TooManyAlternatives("condition has too many alternatives")
            return out
        if isinstance(x, And):
            out: list[list[Expr]] = [[]]
            for y in x.items:
                out = [a + b for a in out for b in go(y)]
                if len(out) > most:
                    raise TooManyAlternatives("condition has too many alternatives")
            return out
        return [[]] if x == TRUE else [] if x == FALSE else [[x]]

    return [list(dict.fromkeys(d)) for d in go(pushed_not(e))]


# -- renderings


def to_column(e: Expr, resolve: Callable[[Col], Column]) -> Column:
    go = lambda x: to_column(x, resolve)
    if isinstance(e, Col):
        return resolve(e)
    if isinstance(e, Lit):
        return F.lit(e.value)
    if isinstance(e, Arith):
        a, b = go(e.left), go(e.right)
        return {"+": a + b, "-": a - b, "*": a * b, "/": a / b, "%": a % b}[e.op]
    if isinstance(e, Cmp):
        a, b = go(e.left), go(e.right)
        return {"<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b, "=": a == b, "<>": a != b}[e.op]
    if isinstance(e, In):
        if all(isinstance(v, Lit) for v in e.values):
            return go(e.item).isin([v.value for v in e.values])
        return to_column(any_of(Cmp("=", e.item, v) for v in e.values), resolve)
    if isinstance(e, IsNull):
        return go(e.item).isNull()
    if isinstance(e, Not):
        return ~go(e.item)
    if isinstance(e, Call):
        return FUNCTIONS[e.name][0](*map(go, e.args))
    if isinstance(e, (And, Or)):
        out = go(e.items[0])
        for x in e.items[1:]:
            out = out & go(x) if isinstance(e, And) else out | go(x)
        return out
    raise TypeError(f"{e} has no column form")


def to_sql(e: Expr, resolve: Callable[[Col], str] = lambda c: f"{c.ref}.{c.name}" if c.ref else c.name) -> str:
    go = lambda x: to_sql(x, resolve)
    if isinstance(e, Col):
        return resolve(e)
    if isinstance(e, Lit):
        if e.value is None:
            return "NULL"
        if isinstance(e.value, bool):
            return str(e.value).upper()
        return "'" + e.value.replace("'", "''") + "'" if isinstance(e.value, str) else str(e.value)
    if isinstance(e, (Arith, Cmp)):
        return f"({go(e.left)} {e.op} {go(e.right)})"
    if isinstance(e, In):
        return f"({go(e.item)} IN ({', '.join(map(go, e.values))}))"
    if isinstance(e, IsNull):
        return f"({go(e.item)} IS NULL)"
    if isinstance(e, Not):
        return f"(NOT {go(e.item)})"
    if isinstance(e, Call):
        return f"{FUNCTIONS[e.name][1]}({', '.join(map(go, e.args))})"
    if isinstance(e, CountAtLeast):
        return f"(COUNT({e.ref}) >= {e.k})"
    word = " AND " if isinstance(e, And) else " OR "
    return "(" + word.join(map(go, e.items)) + ")"


def evaluate(e: Expr, value_of: Callable[[Col], object]) -> object:
    """Plain three-valued evaluation; None is unknown."""
    go = lambda x: evaluate(x, value_of)
    if isinstance(e, Col):
        return value_of(e)
    if isinstance(e, Lit):
        return e.value
    if isinstance(e, (Arith, Cmp)):
        a, b = go(e.left), go(e.right)
        if a is None or b is None:
            return None
        if isinstance(e, Arith):
            return {"+": lambda: a + b, "-": lambda: a - b, "*": lambda: a * b, "/": lambda: a / b if b else None, "%": lambda: a % b if b else None}[e.op]()
        return {"<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b, "=": a == b, "<>": a != b}[e.op]
    if isinstance(e, In):
        return go(any_of(Cmp("=", e.item, v) for v in e.values))
    if isinstance(e, IsNull):
        return go(e.item) is None
    if isinstance(e, Not):
        v = go(e.item)
        return None if v is None else not v
    if isinstance(e, Call):
        args = [go(a) for a in e.args]
        if e.name == "coalesce":
            return next((a for a in args if a is not None), None)
        return None if None in args else FUNCTIONS[e.name][2](*args)
    values = [go(x) for x in e.items]
    stop = isinstance(e, Or)
    if stop in values:
        return stop
    return None if None in values else not stop


# -- text form

_TOKEN = re.compile(
    r"""\s*(?:(?P<number>\d+(?:\.\d+)?)|(?P<string>'(?:[^']|'')*')|(?P<name>[A-Za-z_]\w*)|(?P<op><=|>=|<>|!=|[<>=+\-*/%(),.]))""",
    re.VERBOSE,
)
# Units of durations in microseconds (fixed values).
UNITS = {
    "microsecond": 1, "millisecond": 1_000, "second": 1_000_000, "minute": 60_000_000, "min": 60_000_000,
    "hour": 3_600_000_000, "day": 86_400_000_000,
}


class ParseError(ValueError):
    """The text is no valid condition or rule."""


@dataclass
class Tokens:
    """A token stream with one token of look-ahead."""

    text: str
    items: list[tuple[str, str, int]] = field(default_factory=list)
    at: int = 0

    def __post_init__(self):
        pos, text = 0, self.text.rstrip()
        while pos < len(text):
            m = _TOKEN.match(text, pos)
            if not m:
                raise ParseError(f"unexpected {text[pos:pos + 10]!r} at {pos}")
            self.items.append((m.lastgroup, m[m.lastgroup], m.start(m.lastgroup)))
            pos = m.end()

    def peek(self, ahead: int = 0) -> tuple[str, str]:
        return self.items[self.at + ahead][:2] if self.at + ahead < len(self.items) else ("end", "")

    def next(self) -> tuple[str, str]:
        found = self.peek()
        self.at += 1
        return found

    def word(self) -> str:
        kind, text = self.peek()
        return text.upper() if kind == "name" else text if kind == "op" else ""

    def take(self, *words: str) -> bool:
        if self.word() in words:
            self.at += 1
            return True
        return False

    def need(self, *words: str) -> None:
        for w in words:
            if not self.take(w):
                raise ParseError(f"expected {w}, found {self.peek()[1] or 'the end'!r}")

    def name(self) -> str:
        kind, text = self.next()
        if kind != "name":
            raise ParseError(f"expected a name, found {text or 'the end'!r}")
        return text


def micros(text: str) -> int:
    """Microseconds of an ISO date or time, read as UTC."""
    return round(datetime.fromisoformat(text).replace(tzinfo=timezone.utc).timestamp() * 1_000_000)


def parse_expr(t: Tokens) -> Expr:
    """or-expression of comparisons over columns, numbers, strings, durations and TIMESTAMP '...'."""
    items = [_and(t)]
    while t.take("OR"):
        items.append(_and(t))
    return items[0] if len(items) == 1 else Or(tuple(items))


def _and(t: Tokens) -> Expr:
    items = [_not(t)]
    while t.take("AND"):
        items.append(_not(t))
    return items[0] if len(items) == 1 else And(tuple(items))


def _not(t: Tokens) -> Expr:
    return Not(_not(t)) if t.take("NOT") else _comparison(t)


def _comparison(t: Tokens) -> Expr:
    if t.word() == "COUNT" and t.peek(1)[1] == "(":
        t.need("COUNT", "(")
        ref = t.name()
        t.need(")", ">=")
        kind, k = t.next()
        if kind != "number":
            raise ParseError("COUNT(reference) takes >= and a number")
        return CountAtLeast(ref, int(k))
    left = _sum(t)
    op = t.word()
    if op in ("<", "<=", ">", ">=", "=", "<>", "!="):
        t.next()
        return Cmp("<>" if op == "!=" else op, left, _sum(t))
    if t.take("IS"):
        negate = t.take("NOT")
        t.need("NULL")
        return Not(IsNull(left)) if negate else IsNull(left)
    negate = op == "NOT" and t.take("NOT")
    if t.take("IN"):
        t.need("(")
        values = [_sum(t)]
        while t.take(","):
            values.append(_sum(t))
        t.need(")")
        found: Expr = In(left, tuple(values))
    elif t.take("BETWEEN"):
        low = _sum(t)
        t.need("AND")
        found = And((Cmp(">=", left, low), Cmp("<=", left, _sum(t))))
    elif negate:
        raise ParseError("NOT must be followed by IN or BETWEEN here")
    else:
        return left
    return Not(found) if negate else found


def _sum(t: Tokens) -> Expr:
    left = _product(t)
    while t.word() in ("+", "-"):
        left = Arith(t.next()[1], left, _product(t))
    return left


def _product(t: Tokens) -> Expr:
    left = _atom(t)
    while t.word() in ("*", "/", "%"):
        left = Arith(t.next()[1], left, _atom(t))
    return left


def _atom(t: Tokens) -> Expr:
    kind, text = t.next()
    if text == "(":
        inner = parse_expr(t)
        t.need(")")
        return inner
    if text == "-":
        inner = _atom(t)
        return Lit(-inner.value) if isinstance(inner, Lit) else Arith("-", Lit(0), inner)
    if kind == "number":
        unit = t.peek()[1].lower().rstrip("s") if t.peek()[0] == "name" else ""
        value = float(text) if "." in text else int(text)
        if unit in UNITS:
            t.next()
            return Lit(round(value * UNITS[unit]))
        return Lit(value)
    if kind == "string":
        return Lit(text[1:-1].replace("''", "'"))
    if kind == "name":
        word = text.upper()
        if word in ("TRUE", "FALSE", "NULL"):
            return Lit({"TRUE": True, "FALSE": False, "NULL": None}[word])
        if word == "TIMESTAMP":
            return Lit(micros(t.next()[1][1:-1]))
        if t.take("."):
            return Col(t.name(), text)
        if t.word() == "(":
            if text.lower() not in FUNCTIONS:
                raise ParseError(f"{text} is not among the allowed functions")
            t.need("(")
            args = [_sum(t)]
            while t.take(","):
                args.append(_sum(t))
            t.need(")")
            return Call(text.lower(), tuple(args))
        return Col(text)
    raise ParseError(f"unexpected {text or 'end of text'!r}")


def parse(text: str) -> Expr:
    """A whole condition text."""
    t = Tokens(text)
    if not t.items:
        return TRUE
    out = parse_expr(t)
    if t.peek()[0] != "end":
        raise ParseError(f"unexpected {t.peek()[1]!r}")
    return out
