"""Deferred maintenance of materialized views over Spark DataFrames."""
