"""Operators of a large training-data pipeline.

Nothing else in the library imports this subpackage.  Every operator takes and
returns DataFrames; ``queries`` registers one query per operator.
"""
