"""Bag algebra on DataFrames.

Two encodings.  *Expanded*: one row per copy, as Spark has it.  *Counted*: the
columns plus ``__n``; a tuple's multiplicity is the sum of ``__n`` over its rows, so
equal rows need not be merged until an operator has to know the count.  *Signed* is
counted with negative ``__n`` allowed, for changes.

Union, selection, projection and product never merge rows and stay narrow (or one
join); only duplicate elimination, monus, min, max and wipe need counts, and get them
from one hash aggregate over a tagged union.  Null equals null, NaN equals NaN.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

N = "__n"


def columns(b: DataFrame) -> list[str]:
    return [c for c in b.columns if c != N]


def is_counted(b: DataFrame) -> bool:
    return N in b.columns


def counted(b: DataFrame) -> DataFrame:
    """Counted form without merging rows: narrow."""
    return b if is_counted(b) else b.withColumn(N, F.lit(1).cast("bigint"))


def to_counted(b: DataFrame) -> DataFrame:
    """Counted form with one row per tuple."""
    return consolidate(counted(b)).where(F.col(N) > 0)


def to_expanded(b: DataFrame) -> DataFrame:
    """One row per copy; the reader's edge only, as heavy tuples become many rows."""
    if not is_counted(b):
        return b
    one = consolidate(b).where(F.col(N) > 0)
    return one.withColumn("__copy", F.explode(F.array_repeat(F.lit(0), F.col(N).cast("int")))).select(*columns(b))


def consolidate(b: DataFrame) -> DataFrame:
    """One row per tuple with its summed count; zero counts vanish.  One shuffle, partly summed before; none for ``merged`` rows."""
    if getattr(b, "_merged", False):
        return b
    cols = columns(b)
    if not cols:
        return b.agg(F.coalesce(F.sum(N), F.lit(0)).alias(N)).where(F.col(N) != 0)
    return b.groupBy(*[F.col(f"`{c}`") for c in cols]).agg(F.sum(N).alias(N)).where(F.col(N) != 0)


def merged(b: DataFrame) -> DataFrame:
    """Says of a counted bag that no tuple stands in two rows and no count is zero; what is made from it says so no more."""
    b._merged = True
    return b


def to_signed(dropped: DataFrame, put: DataFrame) -> DataFrame:
    """put - dropped, unmerged."""
    return counted(put).unionByName(negate(counted(dropped)))


def split_signed(s: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(dropped, put) of a signed bag: disjoint."""
    one = consolidate(s)
    return negate(one.where(F.col(N) < 0)), one.where(F.col(N) > 0)


def negate(b: DataFrame) -> DataFrame:
    return b.withColumn(N, -F.col(N))


def empty(spark: SparkSession, schema: str) -> DataFrame:
    return spark.createDataFrame([], schema)


def singleton(spark: SparkSession, rows: Iterable[Sequence], schema: str) -> DataFrame:
    return spark.createDataFrame(list(rows), schema)


def where(b: DataFrame, pred: str | Column) -> DataFrame:
    return b.where(pred)


def project(b: DataFrame, cols: Sequence[tuple[str, str]]) -> DataFrame:
    """(name, SQL) pairs; copies are kept."""
    return b.select(*[F.expr(e).alias(n) for n, e in cols], *([N] if is_counted(b) else []))


def rename(b: DataFrame, names: dict[str, str]) -> DataFrame:
    return b.withColumnsRenamed(names)


def plus(a: DataFrame, b: DataFrame) -> DataFrame:
    if is_counted(a) or is_counted(b):
        a, b = counted(a), counted(b)
    return a.unionByName(b)


def product(a: DataFrame, b: DataFrame, on: str | None = None) -> DataFrame:
    """Cartesian product, or a join when a predicate is given; column names must be disjoint."""
    if both := set(columns(a)) & set(columns(b)):
        raise ValueError(f"columns on both sides: {sorted(both)}; rename one side")
    if not (is_counted(a) or is_counted(b)):
        return a.join(b, F.expr(on)) if on else a.crossJoin(b)
    x, y = counted(a).withColumnRenamed(N, "__na"), counted(b).withColumnRenamed(N, "__nb")
    if on:
        from deferview.operators.ranged import binned

        x, y, on = binned(x, y, on)
    out = x.join(y, F.expr(on)) if on else x.crossJoin(y)
    return out.select(*columns(a), *columns(b), (F.col("__na") * F.col("__nb")).alias(N))


def join(a: DataFrame, b: DataFrame, on: str) -> DataFrame:
    return product(a, b, on)


def tagged(parts: dict[str, DataFrame]) -> DataFrame:
    """Sums of several counted bags side by side: one union, one aggregate."""
    cols = columns(next(iter(parts.values())))
    rows = None
    for tag, b in parts.items():
        one = counted(b).select(*[F.col(f"`{c}`") for c in cols], *[(F.col(N) if t == tag else F.lit(0).cast("bigint")).alias(f"__{t}") for t in parts])
        rows = one if rows is None else rows.unionByName(one)
    return rows.groupBy(*[F.col(f"`{c}`") for c in cols]).agg(*[F.sum(f"__{t}").alias(f"__{t}") for t in parts])


#: Multiplicity rule of each counting operator, from operand counts.
RULES: dict[str, Callable[[Column, Column], Column]] = {
    "dedup": lambda n, _: F.when(n > 0, 1).otherwise(0),
    "monus": lambda n, m: F.greatest(n - m, F.lit(0)),
    "min": lambda n, m: F.least(n, m),
    "max": lambda n, m: F.greatest(n, m),
    "wipe": lambda n, m: F.when(m > 0, 0).otherwise(n),
}


def by_rule(rule: str, a: DataFrame, b: DataFrame | None = None) -> DataFrame:
    """Counted result of a counting operator."""
    cols = columns(a)
    t = tagged({"a": a}).withColumn("__b", F.lit(0).cast("bigint")) if b is None else tagged({"a": a, "b": b})
    return t.select(*[F.col(f"`{c}`") for c in cols], RULES[rule](F.col("__a"), F.col("__b")).cast("bigint").alias(N)).where(F.col(N) > 0)


def dedup(b: DataFrame) -> DataFrame:
    return by_rule("dedup", b) if is_counted(b) else b.distinct()


def monus(a: DataFrame, b: DataFrame) -> DataFrame:
    """EXCEPT ALL on expanded bags; by counts on counted ones (maps included)."""
    if is_counted(a) or is_counted(b):
        return by_rule("monus", counted(a), counted(b))
    return a.exceptAll(b.select(*a.columns))


def bag_min(a: DataFrame, b: DataFrame) -> DataFrame:
    if is_counted(a) or is_counted(b):
        return by_rule("min", counted(a), counted(b))
    return a.intersectAll(b.select(*a.columns))


def bag_max(a: DataFrame, b: DataFrame) -> DataFrame:
    if is_counted(a) or is_counted(b):
        return by_rule("max", counted(a), counted(b))
    return to_expanded(by_rule("max", counted(a), counted(b)))


def same_row(a: DataFrame, cols: Sequence[str], prefix: str = "__r_") -> Column:
    cond = F.lit(True)
    for c in cols:
        cond = cond & F.col(f"`{c}`").eqNullSafe(F.col(f"`{prefix}{c}`"))
    return cond


def semi(a: DataFrame, keys: DataFrame, how: str = "left_semi", small: bool = False) -> DataFrame:
    """Rows of ``a`` whose tuple occurs (left_semi) or not (left_anti) among ``keys``."""
    cols = columns(a)
    right = keys.select(*[F.col(f"`{c}`").alias(f"__r_{c}") for c in cols])
    return a.join(F.broadcast(right) if small else right, same_row(a, cols), how)


def wipe(a: DataFrame, b: DataFrame) -> DataFrame:
    """All copies of what is in ``b`` go; survivors keep their count (not SQL's EXCEPT)."""
    return semi(a, b, "left_anti")


def bag_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Tuples whose counts differ, with the signed difference."""
    return consolidate(to_signed(b, a))


def bag_equal(a: DataFrame, b: DataFrame) -> bool:
    return bag_diff(a, b).limit(1).count() == 0


def is_subbag(a: DataFrame, b: DataFrame) -> bool:
    return bag_diff(a, b).where(F.col(N) > 0).limit(1).count() == 0
