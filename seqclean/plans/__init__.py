"""Query rewrites over deferred cleansing: baselines, expanded, join-back, and the choice among them."""

from .query import DerivedReads, Dim, ReadsQuery
from .rewrites import (
    Plan, candidates, choose, expanded_candidates, joinback_candidates, materialize_eager, rewrite_dirty, rewrite_eager, rewrite_expanded,
    rewrite_joinback, rewrite_naive, rewrite_pushdown_unsafe,
)

__all__ = [
    "DerivedReads", "Dim", "Plan", "ReadsQuery", "candidates", "choose", "expanded_candidates", "joinback_candidates", "materialize_eager",
    "rewrite_dirty", "rewrite_eager", "rewrite_expanded", "rewrite_joinback", "rewrite_naive", "rewrite_pushdown_unsafe",
]
