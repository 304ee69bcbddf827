"""Rules: language, library, compilation and catalog."""

from .ast import Delete, Keep, Modify, Ref, Rule, RuleError, SequenceSpec, check
from .compile import RuleTemplate, apply_rule, apply_rules
from .grammar import parse_rule, render_rule

__all__ = ["Delete", "Keep", "Modify", "Ref", "Rule", "RuleError", "RuleTemplate", "SequenceSpec", "apply_rule", "apply_rules", "check", "parse_rule", "render_rule"]
