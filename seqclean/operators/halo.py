"""Cleansing of very long sequences in time chunks with a halo.

A bounded chain looks only so far back and forth. Rows are copied into the chunks
whose core they can influence, chunks are cleansed like sequences of their own, and rows outside
their chunk's core go. A sequence of any length is then spread over many tasks.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.expr import Cmp, Col, Lit
from ..rules.ast import Rule, SequenceSpec
from ..rules.compile import apply_rules


class UnboundedRule(ValueError):
    """A rule may look at rows any time away."""


def reach(rules: list[Rule]) -> tuple[int, int]:
    """How far back and forth the chain looks from a row, in units of the sequence key."""
    from ..plans.context import need_closure  # the plans use this module

    skey, at = rules[0].seq.skey, 10**15
    here = Cmp("=", Col(skey), Lit(at))
    need = need_closure(here, rules)
    if need is None or any(r.low is None or r.high is None for r in need):
        raise UnboundedRule("the chain has a rule without a bound; give it one or cleanse whole sequences")
    return at - min(r.low for r in need), max(r.high for r in need) - at


def apply_rules_in_chunks(df: DataFrame, rules: list[Rule], width: int) -> DataFrame:
    """As ``apply_rules`` for a chain of bounded rules, with sequences cut into chunks of ``width``."""
    seq = rules[0].seq
    back, forth = reach(rules)
    sk = F.col(seq.skey)
    chunks = F.sequence(F.floor((sk - forth) / width), F.floor((sk + back) / width))
    own = F.floor(sk / width)
    spread = df.withColumn("__chunk", F.explode(chunks))
    pair = "__chunk_key"
    spread = spread.withColumn(pair, F.struct(seq.ckey, "__chunk")).withColumn("__core", F.col("__chunk") == own)
    chunked = SequenceSpec(pair, seq.skey, seq.tie)
    moved = [replace(r, seq=chunked) for r in rules]
    return apply_rules(spread, moved).where("__core").drop("__chunk", pair, "__core")
