"""Rewrites against the cleanse-everything answer: worked examples, derived conditions, random queries, plan shapes."""

import random

import pytest

from seqclean import datagen
from seqclean import workloads as wl
from seqclean.functions.expr import micros, parse, to_sql
from seqclean.operators.analytics import with_previous
from seqclean.operators.halo import UnboundedRule, apply_rules_in_chunks, reach
from seqclean.plans import (
    ReadsQuery, candidates, choose, expanded_candidates, joinback_candidates, rewrite_dirty, rewrite_expanded, rewrite_joinback, rewrite_naive,
    rewrite_pushdown_unsafe,
)
from seqclean.plans.context import Region, is_position_preserving, need_closure, preimage, residual, to_expr
from seqclean.operators import membership
from seqclean.plans import cost
from seqclean.plans.cost import TableProfile, _counted, answer_diff, estimates, plan_shape, pushed_filters, rows_by_stage
from seqclean.plans.query import check_unique
from seqclean.plans.rewrites import relevant_keys
from seqclean.rules import Modify, apply_rules, parse_rule
from seqclean.rules import library as lib
from seqclean.rules.catalog import RuleCatalog
from seqclean.session import DeferredSession
from seqclean.sources import tables as src

SF, MIN = "/root/testdata/sf0.001", 60_000_000
SCHEMA = "rid long, epc long, sk long, biz_loc string, reader string, is_pallet int"
R, D, P = wl.T_READER, wl.T_DUP, wl.T_REPL


def ids(df):
    return sorted(r["rid"] for r in df.collect())


def test_running_examples(spark):
    t = 1000 * MIN
    one = spark.createDataFrame([(1, 1, t - 2 * MIN, "A", "readerY", 0), (2, 1, t + 2 * MIN, "A", "readerX", 0)], SCHEMA)
    q, rules = ReadsQuery(one, f"sk < {t}"), [lib.reader("readerX", 5 * MIN)]
    assert ids(rewrite_naive(q, rules).df()) == [] and ids(rewrite_pushdown_unsafe(q, rules).df()) == [1] == ids(rewrite_dirty(q).df())
    e = rewrite_expanded(q, rules, relax="never")
    assert ids(e.df()) == [] == ids(rewrite_joinback(q, rules).df()) == ids(rewrite_joinback(q, rules, True).df())
    assert to_sql(e.ec) == f"((sk <= {t - 1}) OR ((sk <= {t + 5 * MIN - 2}) AND (reader = 'readerX')))"
    assert to_sql(rewrite_expanded(q, rules, relax="always").ec) == f"(sk <= {t + 5 * MIN - 2})"
    two = spark.createDataFrame([(3, 1, t - 2 * MIN, "A", "r", 0), (4, 1, t + 2 * MIN, "A", "r", 0)], SCHEMA)
    q, rules = ReadsQuery(two, f"sk > {t}"), [lib.duplicate(None)]
    assert ids(rewrite_naive(q, rules).df()) == [] and ids(rewrite_pushdown_unsafe(q, rules).df()) == [4]
    assert rewrite_expanded(q, rules) is None and rewrite_joinback(q, rules, True) is None and ids(rewrite_joinback(q, rules).df()) == []


@pytest.mark.parametrize("rule,first,second", [
    (lib.reader("x", R), Region(None, 10**15 + R - 1), Region(10**15, None)),
    (lib.duplicate(D), Region(None, 10**15), Region(10**15 - D + 1, None)),
    (lib.replacing("view", "purchase", "signup", P), Region(None, 10**15 + P - 1), Region(10**15, None)),
    (lib.cycle(), None, None),
    (lib.missing_flag(5 * MIN), Region(None, 10**15 + 5 * MIN - 1), Region(10**15 - 5 * MIN + 1, None)),
    (lib.duplicate(None), Region(None, 10**15), None),
])
def test_derived_conditions(rule, first, second):
    """Expanded conditions of a rule for ``sk <= T`` and ``sk >= T``, as ranges."""
    from seqclean.plans.context import relaxed

    for text, want in ((f"sk <= {10**15}", first), (f"sk >= {10**15}", second)):
        need = need_closure(parse(text), [rule])
        assert (None if need is None else relaxed(need, rule.seq)) == (None if want is None else [want])


def test_missing_rule_has_no_expanded_form_before_a_cut():
    chain = [lib.missing_flag(5 * MIN), lib.missing_keep()]
    assert need_closure(parse("sk <= 1000"), chain) is None and need_closure(parse("sk >= 100000000000"), chain) is not None


def test_position_preserving_conjuncts():
    rule = lib.replacing("v", "p", "s", 5)
    yes, no = ["b.epc = a.epc", "b.sk - a.sk < 5", "b.sk > a.sk"], ["b.biz_loc = 'p'", "b.reader = a.reader"]
    assert all(is_position_preserving(parse(x), rule) for x in yes) and not any(is_position_preserving(parse(x), rule) for x in no)


def test_residual_and_preimage():
    rules = [lib.replacing("view", "purchase", "signup", 5)]
    need = need_closure(parse("sk >= 100 AND reader = 'r'"), [lib.reader("x", 7)])
    assert to_sql(residual(parse("sk >= 100 AND reader = 'r'"), need, [], "sk")) == "(reader = 'r')"
    back = preimage(rules[0], [Region(1, 2, frozenset([parse("biz_loc = 'signup'")])), Region(5, 6, frozenset([parse("biz_loc = 'error'")]))])
    assert to_sql(to_expr(back, "sk")) == "(((sk >= 1) AND (sk <= 2) AND (biz_loc IN ('signup', 'view'))) OR ((sk >= 5) AND (sk <= 6) AND (biz_loc = 'error')))"


CUTS = ["2024-01-05 18:00:00", "2024-01-06 00:00:00", "2024-01-09 12:00:00", "2024-01-17 00:00:00", "2024-01-26 18:00:00", "2024-01-27 00:00:00"]


@pytest.mark.parametrize("cut", CUTS)
def test_chained_context_needs_the_closure(spark, cut):
    rules = [wl.READER, wl.REPLACING]
    q = ReadsQuery(src.reads_events(spark, "/root/testdata/sf0.01"), f"sk < {micros(cut)}")
    truth = rewrite_naive(q, rules).df()
    assert answer_diff(truth, rewrite_expanded(q, rules).df()) == 0
    if cut == CUTS[1]:
        assert answer_diff(truth, rewrite_expanded(q, rules, chain="union").df()) == 2


def test_chain_toy(spark):
    t = 1000 * MIN
    data = [(1, 1, t - MIN, "loc2", "r", 0), (2, 1, t + 15 * MIN, "locA", "readerZ", 0), (3, 1, t + 23 * MIN, "else", "readerX", 0)]
    q = ReadsQuery(spark.createDataFrame(data, SCHEMA), f"sk <= {t}")
    rules = [lib.reader("readerX", 10 * MIN), lib.replacing("loc2", "locA", "loc1", 20 * MIN)]
    place = lambda plan: [r["biz_loc"] for r in plan.df().collect()]
    assert place(rewrite_naive(q, rules)) == ["loc2"] == place(rewrite_expanded(q, rules)) and place(rewrite_expanded(q, rules, chain="union")) == ["loc1"]


WHERES = [
    "sk <= 12", "sk >= 18", "sk > 5 AND sk < 15", "sk >= 18 AND reader = 'x'", "biz_loc = 'C'", "biz_loc = 'C' AND sk <= 20", "epc = 1", "epc = 2 AND sk >= 10",
    "sk <= 8 OR sk >= 22", "biz_loc IN ('A', 'C') AND sk < 20", "is_pallet = 1 AND sk >= 10", "NOT (sk < 20)",
]


@pytest.mark.parametrize("seed", range(5))
def test_random_rewrites_equal_naive(spark, seed):
    from tests.test_rules import random_rows, random_rule

    r = random.Random(100 + seed)
    data = [d for d in random_rows(r, 70) if d[1] is not None]
    df = spark.createDataFrame(data, SCHEMA).persist()
    tried = 0
    for _ in range(6):
        rules = [random_rule(r, j) for j in range(r.randint(1, 3))]
        q = ReadsQuery(df, r.choice(WHERES))
        want = sorted(map(str, rewrite_naive(q, rules).df().collect()))
        plans = [rewrite_expanded(q, rules, relax=x) for x in ("auto", "never")] + [rewrite_joinback(q, rules), rewrite_joinback(q, rules, True)]
        for p in plans:
            if p is not None:
                tried += 1
                assert sorted(map(str, p.df().collect())) == want, (to_sql(q.where), p.explain(), [to_sql(x.when) for x in rules])
    df.unpersist()
    assert tried >= 6


def test_rules_that_move_rows_are_only_naive(spark):
    rule = parse_rule("RULE m ON reads PER epc ALONG sk SHAPE a, b WHEN a.biz_loc = b.biz_loc THEN SET a.epc = b.epc + 1")
    assert isinstance(rule.action, Modify) and rule.moves_rows
    q = ReadsQuery(spark.createDataFrame([(1, 1, 1, "A", "x", 0), (2, 1, 2, "A", "x", 0)], SCHEMA), "sk < 5")
    assert rewrite_expanded(q, [rule]) is None and rewrite_joinback(q, [rule]) is None and choose(q, [rule]).kind == "naive"


def test_null_cluster_keys(spark):
    q = ReadsQuery(spark.createDataFrame([(1, None, 1, "A", "x", 0), (2, None, 2, "A", "x", 0), (3, 1, 1, "A", "x", 0)], SCHEMA), "sk < 5")
    rules = [lib.duplicate(None)]
    assert ids(rewrite_naive(q, rules).df()) == [1, 3] == ids(rewrite_joinback(q, rules).df()) == ids(choose(q, rules).df())
    assert all(ids(p.df()) == [1, 3] for p in candidates(q, rules))


def test_candidates_and_choice(spark):
    q1, corr = wl.event_query("q1", spark, "/root/testdata/sf0.01", 10), wl.event_query("q2corr", spark, "/root/testdata/sf0.01", 40)
    assert len(expanded_candidates(q1, [wl.READER])) == 1 == len(joinback_candidates(q1, [wl.READER]))
    assert len(expanded_candidates(corr, [wl.READER])) == 2 == len(joinback_candidates(corr, [wl.READER]))
    assert choose(q1, [wl.READER]).kind == "expanded"
    picked = choose(corr, [wl.READER])
    assert [d.name for d in picked.pushed] == ["products"] and "estimated cost" in picked.explain()
    bare = [p for p in expanded_candidates(corr, [wl.READER]) if not p.pushed][0]
    # without a push the expanded plan cleanses more rows than the sequences that matter hold
    assert rewrite_joinback(corr, [wl.READER]).to_clean().count() < bare.to_clean().count() < rewrite_joinback(corr, [wl.READER], dims=[]).to_clean().count()
    assert check_unique(corr.dims[2]) and TableProfile.of(q1.source(), "epc", "sk", 2000).factor == 5
    assert abs(TableProfile.of(q1.source(), "epc").key_selectivity("sk", high=micros(wl.T1[10])) - 0.1) < 0.02


def plan_text(df):
    return df._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[0]


@pytest.mark.parametrize("bytes_,keys", [(1 << 25, 1 << 23), (0, 1 << 23), (0, 0)])
def test_joinback_by_size_of_the_keys(spark, monkeypatch, bytes_, keys):
    """Broadcast, Bloom filter before a hash join, hash join: the same answer, null keys included."""
    monkeypatch.setattr(membership, "BROADCAST_BYTES", bytes_)
    monkeypatch.setattr(membership, "FILTER_KEYS", keys)
    q = wl.event_query("q2corr", spark, SF, 10)
    naive, joinback = rewrite_naive(q, [wl.READER]), rewrite_joinback(q, [wl.READER])
    assert answer_diff(naive.df(), joinback.df()) == 0 and joinback.to_clean().count() < naive.to_clean().count() / 2
    assert ("ShuffledHashJoin" in plan_text(joinback.cleaned())) == (bytes_ == 0)
    merged = rewrite_joinback(q, [wl.READER], hint="merge")
    assert ("SortMergeJoin" in plan_text(merged.cleaned())) == (bytes_ == 0) and answer_diff(naive.df(), merged.df()) == 0
    rows = spark.createDataFrame([(None, 1), (None, 2), (1, 3), (2, 4)], "epc long, rid long")
    for wanted in ([(None,), (2,)], [(2,), (7,)], []):
        found, _ = membership.KeySet.of(spark.createDataFrame(wanted, "epc long")).rows_in(rows, "epc")
        assert ids(found) == sorted(r for e, r in [(None, 1), (None, 2), (1, 3), (2, 4)] if (e,) in wanted)


def test_the_bloom_filter_holds_back_other_rows(spark):
    rows, keys = spark.range(20_000).withColumnRenamed("id", "epc"), spark.range(500).withColumnRenamed("id", "__key")
    left = membership._maybe_in(rows, "epc", keys, 500, False)
    assert left.where("epc < 500").count() == 500 and left.count() < 1_500


def test_joinback_on_derived_reads_searches_both_sides(spark):
    for make in (wl._supply_q1, wl._supply_q2):
        q = make(spark, SF)
        naive, joinback = rewrite_naive(q, wl.SUPPLY_CHAIN), rewrite_joinback(q, wl.SUPPLY_CHAIN)
        assert answer_diff(naive.df(), joinback.df()) == 0 and joinback.to_clean().count() <= naive.to_clean().count()
    built = relevant_keys(q, wl.SUPPLY_CHAIN, [d for d in q.dims if d.where]).distinct()
    assert plan_shape(built)["windows"] == 0 and built.count() == joinback.to_clean().select("epc").distinct().count()
    assert joinback.to_clean().count() < naive.to_clean().count() / 2


def test_choice_takes_three_jobs(spark):
    """Profile, dimensions, and one count of all candidates."""
    q = wl.event_query("q2corr", spark, SF, 10)
    tracker, group = spark.sparkContext.statusTracker(), "choice"
    spark.sparkContext.setJobGroup(group, "")
    plan = choose(q, [wl.READER])
    jobs = len(tracker.getJobIdsForGroup(group))
    spark.sparkContext.setJobGroup("", "")
    assert plan.cost > 0 and jobs <= 10  # a count is two or three jobs to Spark's scheduler, one for each of its stages and broadcasts
    assert min(estimates(candidates(q, [wl.READER]), TableProfile.of(q.source(), "epc", "sk"))) == pytest.approx(plan.cost)


def test_counts_of_candidates_are_what_they_cleanse(spark):
    for name, rules in (("q2corr", [wl.READER]), ("q1", wl.CHAIN[:3]), ("q2unc", wl.CHAIN)):
        q = wl.event_query(name, spark, SF, 10)
        plans = candidates(q, rules)
        for p, (rows, _) in zip(plans, _counted(plans, TableProfile.of(q.source(), "epc", "sk"))):
            assert rows == p.to_clean().count(), (name, p.explain())


def test_rows_by_stage(spark):
    q = wl.event_query("q1", spark, SF, 10)
    for plan in (rewrite_naive(q, [wl.READER]), rewrite_expanded(q, [wl.READER])):
        seen = rows_by_stage(plan)
        assert seen == {"to_clean": plan.to_clean().count(), "cleaned": plan.cleaned().count(), "answer": plan.df().count()}


def test_conditions_with_too_many_alternatives(spark):
    data = spark.createDataFrame([(k, k % 3, k, "ABC"[k % 3], "x", 0) for k in range(30)], SCHEMA)
    wide = " AND ".join(f"(rid <> {k} OR sk <> {k + 1})" for k in range(12)) + " AND sk < 20"
    q, rules = ReadsQuery(data, wide), [lib.duplicate(None)]
    want = ids(rewrite_naive(q, rules).df())
    assert want and all(ids(p.df()) == want for p in candidates(q, rules)) and ids(choose(q, rules).df()) == want == ids(rewrite_dirty(q).df())[: len(want)]
    assert rewrite_expanded(q, rules) is not None
    many = parse_rule("RULE m ON reads PER epc ALONG sk SHAPE a, b WHEN " + " AND ".join(f"(a.rid <> {k} OR b.rid <> {k})" for k in range(12)) + " THEN DROP b")
    assert rewrite_expanded(q, [many]) is None and ids(rewrite_joinback(q, [many]).df()) == ids(rewrite_naive(q, [many]).df())


def test_long_sequences_are_chosen_in_chunks(spark, monkeypatch):
    monkeypatch.setattr(cost, "LONG_SEQUENCE", 30)
    q = wl.event_query("q1", spark, SF, 40)
    plan = choose(q, wl.CHAIN[:3])
    assert plan.chunk and "chunks" in plan.explain() and answer_diff(rewrite_naive(q, wl.CHAIN[:3]).df(), plan.df()) == 0
    assert choose(q, wl.CHAIN).chunk is None  # a cycle looks any time away


def test_plan_shapes(spark):
    reads = src.reads_events(spark, SF)
    for k in range(1, 5):
        shape = plan_shape(apply_rules(reads, wl.CHAIN[:k]))
        assert shape["sorts"] == 1 and shape["exchanges"] == 1 and shape["scans"] == 1
    q = wl.event_query("q1", spark, SF)
    naive, expanded, joinback = rewrite_naive(q, [wl.READER]), rewrite_expanded(q, [wl.READER]), rewrite_joinback(q, [wl.READER])
    assert plan_shape(expanded.cleaned())["scans"] == 1 and plan_shape(joinback.cleaned())["scans"] == 2
    # the dwell query's own window needs no sort beyond the rule's
    bare = rewrite_expanded(ReadsQuery(reads, q.where, [], lambda df: with_previous(df, src.EVENTS)), [wl.READER])
    assert plan_shape(bare.df())["sorts"] == plan_shape(expanded.cleaned())["sorts"] == 1 and plan_shape(bare.df())["windows"] == 2
    assert plan_shape(naive.df())["exchanges"] == plan_shape(expanded.df())["exchanges"]
    # few keys are broadcast to the reads: nothing but relevant reads is dealt, once
    assert plan_shape(joinback.cleaned())["sorts"] == 1 == plan_shape(joinback.cleaned())["exchanges"]
    assert 0 < plan_text(joinback.cleaned()).index("Exchange hashpartitioning") < plan_text(joinback.cleaned()).index("BroadcastHashJoin")
    # bounds on the key reach the scan through the stored time; the key finder reads two columns only
    assert any("LessThanOrEqual(ts" in x for x in pushed_filters(expanded.df())) and any("LessThanOrEqual(ts" in x for x in pushed_filters(relevant_keys(q, [wl.READER])))
    ts = ReadsQuery(spark.read.parquet(f"{SF}/events.parquet").selectExpr("event_id rid", "user_id epc", "event_id sk", "event_type biz_loc", "'r' reader"), "sk < 100")
    assert any("LessThan" in x for x in pushed_filters(rewrite_expanded(ts, [lib.duplicate(5)]).df()))


def test_halo(spark):
    li = src.reads_lineitem(spark, SF)
    rules = [lib.reader("AF", 20 * wl.DAY, seq=src.LINEITEM), lib.duplicate(30 * wl.DAY, seq=src.LINEITEM)]
    assert reach(rules) == (30 * wl.DAY - 1, 20 * wl.DAY - 1)
    assert answer_diff(apply_rules(li, rules), apply_rules_in_chunks(li, rules, 90 * wl.DAY)) == 0
    with pytest.raises(UnboundedRule):
        reach([lib.cycle()])


def test_session(spark, tmp_path):
    session = DeferredSession(spark, RuleCatalog(spark, f"file://{tmp_path}/rules"))
    reads = src.reads_events(spark, SF)
    session.register("reads", reads)
    for r in wl.CHAIN[:2]:
        session.catalog.add("app", r, reads.columns)
    cut = wl.before(10)
    want = apply_rules(reads, wl.CHAIN[:2]).where(cut).groupBy("biz_loc").count().orderBy("biz_loc").collect()
    text = f"SELECT biz_loc, count(*) AS count FROM reads WHERE {cut} GROUP BY biz_loc ORDER BY biz_loc"
    assert session.sql("app", text).collect() == want
    assert session.plan("app", "reads", where=cut).kind in ("expanded", "joinback", "joinback_ec")
    assert session.sql("app", f"SELECT r.biz_loc, count(*) AS count FROM reads r JOIN (SELECT 1 AS one) ON one = 1 WHERE {cut} GROUP BY 1 ORDER BY 1").collect() == want
    assert session.query("other", "reads", where=cut).count() == reads.where(cut).count()


def test_simulator(spark):
    pallets = datagen.normal_reads(spark, 20, stores=50)
    parent = datagen.parent_of_cases(spark, 20)
    cases = datagen.case_reads(pallets, parent)
    n = parent.count()
    assert pallets.count() == datagen.sizes(20)["pallet_reads"] and 20 * 20 <= n <= 20 * 80 and cases.count() == n * 30
    assert datagen.topology(spark).count() == 103_000 and datagen.tag_info(parent).count() == n and datagen.dims(spark)["steps"].count() == 100
    assert cases.select("rid").distinct().count() == n * 30
    gaps = pallets.selectExpr("sk - lag(sk) over (partition by epc order by sk) as g").where("g is not null").selectExpr("min(g)", "max(g)").first()
    assert gaps[0] >= datagen.HOUR and gaps[1] < 36 * datagen.HOUR
    assert answer_diff(pallets, datagen.normal_reads(spark, 20, stores=50).repartition(3)) == 0
    injected = datagen.inject(src.reads_events(spark, SF), 20).where("injected").groupBy("kind").count().collect()
    assert {r["kind"] for r in injected} == set(datagen.KINDS)
