"""Transactions that arrive as a stream."""
