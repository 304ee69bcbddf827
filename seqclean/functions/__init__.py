"""Condition expressions and column functions."""
