"""Aggregates over a maintained view, kept from its signed change."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deferview.operators import bag


def sums(rows: DataFrame, keys: Sequence[str], values: Sequence[str]) -> DataFrame:
    """keys, n, and for each value its sum and count of non-nulls, of counted or signed rows."""
    b = bag.counted(rows)
    each = [x for v in values for x in (F.sum(F.col(v) * F.col(bag.N)).alias(f"sum_{v}"), F.sum(F.when(F.col(v).isNotNull(), F.col(bag.N)).otherwise(0)).alias(f"cnt_{v}"))]
    return b.groupBy(*keys).agg(F.sum(bag.N).alias("n"), *each)


def apply_sums(state: DataFrame, change: DataFrame, keys: Sequence[str]) -> DataFrame:
    """State and change added up; a group whose count is 0 is gone."""
    both = state.unionByName(change)
    return both.groupBy(*keys).agg(*[F.sum(F.coalesce(c, F.lit(0))).alias(c) for c in state.columns if c not in keys]).where("n <> 0")


def extremes(rows: DataFrame, keys: Sequence[str], value: str) -> DataFrame:
    return bag.counted(rows).groupBy(*keys).agg(F.min(value).alias("lo"), F.max(value).alias("hi"))


def refresh_extremes(state: DataFrame, change: DataFrame, current: DataFrame, keys: Sequence[str], value: str) -> DataFrame:
    """Min and max after a signed change.

    Puts only widen.  A drop at an extreme sends its group, and only it, to be computed
    again from the current rows.
    """
    one = bag.consolidate(change)
    puts = extremes(one.where(F.col(bag.N) > 0), keys, value)
    drops = one.where(F.col(bag.N) < 0).select(*keys, value).withColumnRenamed(value, "__v")
    dirty = bag_join(drops, state, keys).where("__v <= lo OR __v >= hi").select(*keys).distinct()
    clean = anti(state, dirty, keys).unionByName(anti(puts, dirty, keys)).groupBy(*keys).agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"))
    again = extremes(anti(bag.counted(current), dirty, keys, "left_semi"), keys, value)
    return clean.unionByName(again)


def bag_join(a: DataFrame, b: DataFrame, keys: Sequence[str]) -> DataFrame:
    right = b.withColumnsRenamed({k: f"__k_{k}" for k in keys})
    return a.join(right, _same(keys)).drop(*[f"__k_{k}" for k in keys])


def anti(a: DataFrame, keys_of: DataFrame, keys: Sequence[str], how: str = "left_anti") -> DataFrame:
    return a.join(keys_of.select(*[F.col(k).alias(f"__k_{k}") for k in keys]), _same(keys), how)


def _same(keys: Sequence[str]) -> object:
    cond = F.lit(True)
    for k in keys:
        cond = cond & F.col(k).eqNullSafe(F.col(f"__k_{k}"))
    return cond


def distinct_counts(rows: DataFrame, keys: Sequence[str], value: str) -> DataFrame:
    """Distinct values of each group, from (key, value) counts that a helper view keeps."""
    one = bag.consolidate(bag.counted(rows).select(*keys, value, bag.N)).where(F.col(bag.N) > 0)
    return one.groupBy(*keys).agg(F.count(value).alias(f"distinct_{value}"))
