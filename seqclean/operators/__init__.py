"""Operators beside the rules: as-of and interval joins, analytics, halo chunks, independent forms of rules."""
