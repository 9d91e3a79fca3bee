"""Invariants, measures, aggregates on views."""
