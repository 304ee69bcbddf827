"""Plans of a query over deferred cleansing."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.expr import TRUE, Cmp, Col, Expr, TooManyAlternatives, columns_of, dnf, refs_of, to_sql
from ..operators.halo import apply_rules_in_chunks
from ..operators.membership import KeySet
from ..rules.ast import Rule
from ..rules.compile import apply_rules
from .context import Need, need_closure, need_of, push_safe, relaxed, residual, to_expr
from .query import DerivedReads, Dim, ReadsQuery, measure_dims, rows_where


@dataclass
class Plan:
    """A rewritten query. ``fetch`` gives the rows to cleanse, and whether it leaves them dealt by cluster key.

    ``safe`` is, for join-back, what finds the relevant sequences. ``chunk``: sequences are cleansed in pieces of that much
    of the sequence key, each with a halo, because some are too long for one task.
    """

    kind: str
    query: ReadsQuery
    rules: list[Rule]
    fetch: Callable[[], tuple[DataFrame, bool]]
    then: Expr
    ec: Expr | None = None
    pushed: list[Dim] = field(default_factory=list)
    scans: int = 1
    safe: Expr | None = None
    chunk: int | None = None
    cost: float | None = None

    def to_clean(self) -> DataFrame:
        """The rows that go into cleansing."""
        return self.fetch()[0]

    def cleaned(self) -> DataFrame:
        out, dealt = self.fetch()
        if not self.rules:
            return out
        return apply_rules_in_chunks(out, self.rules, self.chunk) if self.chunk else apply_rules(out, self.rules, dealt)

    def df(self) -> DataFrame:
        out = self.cleaned()
        return self.query.above(out.where(rows_where(self.then)) if self.then != TRUE else out)

    def explain(self) -> str:
        lines = [
            f"plan {self.kind}" + (f", dimensions below cleansing: {', '.join(d.name for d in self.pushed)}" if self.pushed else ""),
            f"  query filter: {to_sql(self.query.where)}",
            f"  rows to cleanse: {to_sql(self.ec) if self.ec is not None else 'all' if self.kind == 'naive' else '-'}",
            f"  filter after cleansing: {to_sql(self.then)}",
            f"  rules: {', '.join(r.name for r in self.rules) or 'none'}",
        ]
        if self.chunk:
            lines.append(f"  sequences in chunks of {self.chunk}")
        if self.cost is not None:
            lines.append(f"  estimated cost: {self.cost:.0f}")
        return "\n".join(lines)


def in_need(reads: DataFrame, need: Need, skey: str, time_col: str | None) -> DataFrame:
    """The rows of a need; its outer bounds also on the stored time, where Spark can push them to the scan."""
    return _bounded(reads.where(rows_where(to_expr(need, skey))), need, time_col)


def _bounded(out: DataFrame, need: Need, time_col: str | None) -> DataFrame:
    if time_col is None or not need:
        return out
    stored = out.schema[time_col].dataType
    low = None if any(r.low is None for r in need) else min(r.low for r in need)
    high = None if any(r.high is None for r in need) else max(r.high for r in need)
    if low is not None:
        out = out.where(F.col(time_col) >= F.timestamp_micros(F.lit(low)).cast(stored))
    if high is not None:
        out = out.where(F.col(time_col) <= F.timestamp_micros(F.lit(high)).cast(stored))
    return out


def _asked(query: ReadsQuery, skey: str = "sk") -> tuple[DataFrame, bool]:
    """The rows the query's own filter asks for."""
    reads = query.source()
    return (_bounded(reads.where(rows_where(query.where)), need_of(query.where, skey), query.time_col) if query.where != TRUE else reads), False


def rewrite_dirty(query: ReadsQuery) -> Plan:
    """Baseline: the query as it stands, over uncleansed reads. Its answer may be wrong."""
    bare = ReadsQuery(query.dirty_source(), query.where, query.dims, query.finish, query.time_col)
    return Plan("dirty", bare, [], lambda: _asked(bare), TRUE, query.where)


def rewrite_naive(query: ReadsQuery, rules: list[Rule]) -> Plan:
    """Baseline: cleanse all reads, then filter. It defines the right answer."""
    return Plan("naive", query, rules, lambda: (query.source(), False), query.where)


def rewrite_pushdown_unsafe(query: ReadsQuery, rules: list[Rule]) -> Plan:
    """The filter pushed below cleansing as it is: cheap and wrong. For tests and measurements only."""
    return Plan("unsafe", query, rules, lambda: _asked(query), TRUE, query.where)


def materialize_eager(reads: DataFrame, rules: list[Rule], table: str, files: int | None = None) -> DataFrame:
    """Cleanse once and store, clustered by the sequence key: a day's rows lie in one or a few files, whatever the number of tasks.

    Ranges of the key are cut by a sample, so that a day with very many rows is spread and quiet days share a file's
    task; within files rows are sorted by the key, so that the minima and maxima of row groups skip the rest.
    """
    seq = rules[0].seq
    out = apply_rules(reads, rules).withColumn("read_date", F.to_date(F.timestamp_micros(F.col(seq.skey))))
    out = out.repartitionByRange(files, seq.skey) if files else out.repartitionByRange(seq.skey)
    out = out.sortWithinPartitions("read_date", seq.skey, seq.ckey)
    out.write.mode("overwrite").format("parquet").partitionBy("read_date").saveAsTable(table)
    return reads.sparkSession.table(table)


def rewrite_eager(query: ReadsQuery, stored: DataFrame) -> Plan:
    """Baseline: the query over reads that were cleansed and stored before."""
    bare = ReadsQuery(stored.drop("read_date"), query.where, query.dims, query.finish, query.time_col)
    return Plan("eager", bare, [], lambda: _asked(bare), TRUE, query.where)


def _carried(rule: Rule, column: str) -> bool:
    """Whether every context reference of the rule must agree with the target in ``column``."""
    if column == rule.seq.ckey:
        return True
    try:
        alternatives = dnf(rule.when)
    except TooManyAlternatives:
        return False
    for ref in rule.contexts:
        if not ref.is_set:  # filtering single rows by it would change who the neighbours are
            return False
        for terms in alternatives:
            if ref.name in set().union(*map(refs_of, terms)) and Cmp("=", Col(column, ref.name), Col(column, rule.target.name)) not in terms and Cmp("=", Col(column, rule.target.name), Col(column, ref.name)) not in terms:
                return False
    return True


def pushable_dims(query: ReadsQuery, rules: list[Rule]) -> list[Dim]:
    """Filtered dimensions whose join may go below cleansing, the most selective first."""
    written = set().union(*(r.modified for r in rules)) if rules else set()
    return by_selectivity([d for d in query.dims if d.where and d.reads_key not in written and all(_carried(r, d.reads_key) for r in rules)])


def by_selectivity(dims: list[Dim]) -> list[Dim]:
    """The most selective first; nothing is counted where there is nothing to order."""
    if len(dims) > 1:
        measure_dims(dims)
        return sorted(dims, key=lambda d: d.share)
    return dims


def rewrite_expanded(query: ReadsQuery, rules: list[Rule], relax: str = "auto", chain: str = "closure", dims: list[Dim] = ()) -> Plan | None:
    """Cleanse the rows the query asks for and the rows the rules look at to judge those; None if that is no restriction."""
    if not rules:
        return None
    seq = rules[0].seq
    need = need_closure(query.where, rules, chain)
    if need is None or any(not r.others and r.low is None and r.high is None for r in need):
        return None
    if relax == "always" or (relax == "auto" and len(need) > 1):
        wide = relaxed(need, seq)
        if not any(not r.others and r.low is None and r.high is None for r in wide):
            need = wide
    ec = to_expr(need, seq.skey)

    def fetch() -> tuple[DataFrame, bool]:
        out = in_need(query.source(), need, seq.skey, query.time_col)
        for d in dims:
            out = out.join(d.keys(), d.reads_key, "left_semi")
        return out, False

    return Plan("expanded", query, rules, fetch, residual(query.where, need, rules, seq.skey), ec, list(dims))


def expanded_candidates(query: ReadsQuery, rules: list[Rule]) -> list[Plan]:
    """m + 1 plans for m pushable dimensions: the first 0, 1, ..., m of them below cleansing."""
    dims = pushable_dims(query, rules)
    plans = [rewrite_expanded(query, rules, dims=dims[:k]) for k in range(len(dims) + 1)]
    return [p for p in plans if p is not None]


def finder_dims(query: ReadsQuery, rules: list[Rule]) -> list[Dim]:
    """Filtered dimensions that may help find the relevant sequences: those not keyed by a written column."""
    written = set().union(*(r.modified for r in rules)) if rules else set()
    return by_selectivity([d for d in query.dims if d.where and d.reads_key not in written])


def relevant_keys(query: ReadsQuery, rules: list[Rule], dims: list[Dim] = ()) -> DataFrame:
    """Cluster keys of the sequences with a read that may be in the answer; reads only what the test needs."""
    seq = rules[0].seq
    safe: Need = push_safe(query.where, rules, seq.skey)
    columns = {c.name for c in columns_of(to_expr(safe, seq.skey))} | ({query.time_col} if query.time_col else set())

    def found(reads: DataFrame) -> DataFrame:
        return in_need(reads, safe, seq.skey, query.time_col)

    if isinstance(query.reads, DerivedReads):
        return query.reads.keys_of(seq.ckey, columns, found, list(dims))
    out = found(query.reads)
    for d in dims:
        out = out.join(d.keys(), d.reads_key, "left_semi")
    return out.select(seq.ckey)


def rewrite_joinback(query: ReadsQuery, rules: list[Rule], use_ec: bool = False, dims: list[Dim] | None = None, hint: str = "shuffle_hash") -> Plan | None:
    """Find the relevant sequences, fetch them whole (or what of them the expanded condition covers), cleanse those.

    Always possible unless a rule moves rows between sequences. All filtered dimensions that may take part in the
    search do, unless ``dims`` names those to use. The keys are stored when the plan is built, and their size decides how the reads meet
    them (``KeySet.rows_in``): few keys are broadcast, so that only reads of relevant sequences are dealt and cleansed.
    ``hint`` is the join of many keys, shuffle_hash or merge. Rows without a cluster key form a sequence of their own and are
    fetched if one of them is relevant.
    """
    if not rules or any(r.moves_rows for r in rules):
        return None
    seq = rules[0].seq
    ec, need = None, None
    if use_ec:
        need = need_closure(query.where, rules)
        if need is None:
            return None
        ec = to_expr(need, seq.skey)
    used = finder_dims(query, rules) if dims is None else list(dims)

    def fetch() -> tuple[DataFrame, bool]:
        keys = KeySet.of(relevant_keys(query, rules, used))
        if isinstance(query.reads, DerivedReads) and need is None:
            return query.reads.restricted(keys, seq.ckey), False
        reads = query.source()
        return keys.rows_in(reads if need is None else in_need(reads, need, seq.skey, query.time_col), seq.ckey, hint)

    safe = to_expr(push_safe(query.where, rules, seq.skey), seq.skey)
    return Plan("joinback_ec" if use_ec else "joinback", query, rules, fetch, query.where, ec, used, 2, safe)


def joinback_candidates(query: ReadsQuery, rules: list[Rule], use_ec: bool = False) -> list[Plan]:
    """n + 1 plans for n dimensions: the first 0, 1, ..., n of them in the finder."""
    dims = finder_dims(query, rules)
    plans = [rewrite_joinback(query, rules, use_ec, dims[:k]) for k in range(len(dims) + 1)]
    return [p for p in plans if p is not None]


def candidates(query: ReadsQuery, rules: list[Rule]) -> list[Plan]:
    """Naive, m + 1 expanded, and n + 1 join-back plans with and without the expanded condition."""
    return [rewrite_naive(query, rules), *expanded_candidates(query, rules), *joinback_candidates(query, rules), *joinback_candidates(query, rules, True)]


def choose(query: ReadsQuery, rules: list[Rule], profile=None) -> Plan:
    """The candidate of least estimated cost.

    Three jobs at most: the table's profile unless it is given, the dimensions' shares, and one pass over the profile's sample
    that counts what every candidate would cleanse. A chain of bounded rules over sequences too long for a task is
    cleansed in chunks.
    """
    from .cost import TableProfile, chunk_width, estimates

    plans = candidates(query, rules)
    profile = profile or TableProfile.of(query.source(), rules[0].seq.ckey, rules[0].seq.skey)
    for plan, cost in zip(plans, estimates(plans, profile)):
        plan.cost = cost
    best = min(plans, key=lambda p: p.cost)
    best.chunk = chunk_width(profile, rules)
    return best
