"""Cleansing of streams: edge filtering, and bounded rules with event time."""
