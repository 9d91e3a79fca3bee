"""Bag algebra, changes, logs and differentiation."""
