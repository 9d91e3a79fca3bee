"""Joins on equal values and a range of integers, whose pairs far outnumber their operands' rows.

``binned`` turns the range into one more equality.  ``sums`` computes several sums of such
products side by side: operands are merged and tagged first, so that one join meets each
pair of rows once, and a pair whose halves each stand in one row only needs no summing.
``pairs`` does so for merged operands, and spreads those of a frequent key over tasks.
"""

from __future__ import annotations

import re
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from deferview.operators import bag

RANGE = re.compile(r"`?(\w+)`? - `?(\w+)`? BETWEEN (-?\d+) AND (-?\d+)")
#: Ranges of more integers stay a condition on the pairs.
WIDEST = 32
INTEGERS = ("tinyint", "smallint", "int")
BIN = "__bin"
EQUAL = re.compile(r"\s*`?(\w+)`? = `?(\w+)`?\s*")
#: Rows of one operand that meet a row of the other in one task.
RUN = 1024


def is_ranged(on: str | None) -> bool:
    return bool(on and (m := RANGE.search(on)) and 0 <= int(m[4]) - int(m[3]) < WIDEST and not re.search(r"\bOR\b|\bNOT\b|[()'\"]", on, re.I))


def binned(x: DataFrame, y: DataFrame, on: str) -> tuple[DataFrame, DataFrame, str]:
    """Operands and predicate of the same join, its range ``p - q BETWEEN i AND j`` as an equality.

    The rows with q stand once for each value that p may have, so a pair meets once or
    never; a null meets nothing.
    """
    m = RANGE.search(on) if is_ranged(on) else None
    if m is None:
        return x, y, on
    p, q, lo, hi = m.groups()
    kinds = dict(x.dtypes) | dict(y.dtypes)
    if (p in x.columns) == (q in x.columns) or any(kinds.get(c) not in INTEGERS for c in (p, q)):
        return x, y, on
    bins = F.explode(F.expr(f"sequence(CAST(`{q}` AS bigint) + {lo}, CAST(`{q}` AS bigint) + {hi})"))
    x, y = (d.withColumn(BIN, bins) if q in d.columns else d for d in (x, y))
    return x, y, on[: m.start()] + f"CAST(`{p}` AS bigint) = `{BIN}`" + on[m.end() :]


def sums(terms: Sequence[tuple[str, DataFrame, DataFrame]], on: str, keep: Sequence[str]) -> DataFrame:
    """Columns ``keep`` and, for each name, ``__<name>``: the sum of the products with that name (counts, signs allowed).

    Each tuple stands in one row.
    """
    names = list(dict.fromkeys(k for k, _, _ in terms))

    def side(i: int) -> tuple[DataFrame, dict[int, str], list[str]]:
        operands = list({id(t[i + 1]): t[i + 1] for t in terms}.values())
        words = set(re.findall(r"\w+", on))
        cols = [c for c in bag.columns(operands[0]) if c in keep or c in words]
        tags = {id(d): f"{'xy'[i]}{k}" for k, d in enumerate(operands)}
        rows = bag.tagged({tags[id(d)]: d.select(*cols, bag.N) for d in operands})
        mine = [c for c in cols if c in keep]
        return rows.withColumn(f"__many{i}", F.count(F.lit(1)).over(Window.partitionBy(*mine)) > 1 if mine else F.lit(True)), tags, mine

    (x, tx, _), (y, ty, _) = side(0), side(1)
    n = {k: sum((F.col(f"__{tx[id(a)]}") * F.col(f"__{ty[id(b)]}") for k2, a, b in terms if k2 == k), F.lit(0).cast("bigint")) for k in names}

    def met(a: DataFrame, b: DataFrame) -> DataFrame:
        a, b, cond = binned(a, b, on)
        return a.join(b, F.expr(cond)).select(*keep, *[n[k].cast("bigint").alias(f"__{k}") for k in names])

    once = met(x.where("NOT __many0"), y.where("NOT __many1"))
    rest = met(x.where("__many0"), y).unionByName(met(x.where("NOT __many0"), y.where("__many1")))
    return once.unionByName(rest.groupBy(*keep).agg(*[F.sum(f"__{k}").alias(f"__{k}") for k in names]))


def keys(on: str | None, left: Sequence[str], right: Sequence[str]) -> tuple[list[tuple[str, str]], str, str, int, int] | None:
    """Equalities (left, right) and range (p, q, lowest, highest) of a predicate of nothing else, by the operands' columns."""
    m = RANGE.search(on) if is_ranged(on) else None
    if m is None or not (m[1] in left and m[2] in right or m[1] in right and m[2] in left):
        return None
    out = []
    for word in re.split(r"\bAND\b", on[: m.start()] + on[m.end() :], flags=re.I):
        if word.strip():
            e = EQUAL.fullmatch(word)
            a, b = (e[2], e[1]) if e and e[1] in right else (e[1], e[2]) if e else (None, None)
            if a not in left or b not in right:
                return None
            out.append((a, b))
    return out, m[1], m[2], int(m[3]), int(m[4])


def pairs(x: DataFrame, y: DataFrame, on: str, keep: Sequence[str]) -> DataFrame:
    """Merged bag of a range join's columns ``keep``; its operands are merged bags of positive counts.

    Pairs are written out where their halves meet.  Only those that may come twice are summed:
    both halves stand in several rows, or one half in rows so near that the other meets both.
    """
    same, p, q, lo, hi = keys(on, x.columns, y.columns)
    tasks = int(x.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def side(i: int, d: DataFrame) -> tuple[DataFrame, list[str]]:
        """Rows by their bins; ``__often``: 2 near another row of the same half, 1 one of several, 0 alone."""
        mine, eq, at = [c for c in bag.columns(d) if c in keep], [e[i] for e in same], p if p in d.columns else q
        d = d.where(" AND ".join(f"`{c}` IS NOT NULL" for c in [*eq, at])).withColumn("__at", F.col(at).cast("bigint"))
        near = Window.partitionBy(*mine, *eq).orderBy("__at").rangeBetween(lo - hi, hi - lo)
        often = F.when(F.count(F.lit(1)).over(near) > 1, 2).when(F.count(F.lit(1)).over(Window.partitionBy(*mine)) > 1, 1).otherwise(0)
        d = d.withColumn(f"__often{i}", often if mine else F.lit(2))
        bins = F.col("__at") if at == p else F.explode(F.sequence(F.col("__at") + lo, F.col("__at") + hi))
        return d.select(*dict.fromkeys([*mine, *eq]), f"__often{i}", F.col(bag.N).alias(f"__n{i}"), bins.alias(f"{BIN}{i}")), [*eq, f"{BIN}{i}"]

    (a, at0), (b, at1) = side(0, x), side(1, y)
    place = Window.partitionBy(*at0, "__often0").orderBy(*[c for c in a.columns if c not in at0])
    a = a.withColumn("__run0", ((F.row_number().over(place) - 1) / RUN).cast("int"))
    runs = a.groupBy(*at0, "__often0").agg(F.max("__run0").alias("__last"))
    equal = " AND ".join(f"`{c}` = `{d}`" for c, d in zip([*at0, "__often0"], [*at1, "__often1"]))

    def met(partners: str) -> DataFrame:
        """Joined by runs of at most ``RUN`` rows of the left operand; ``partners``: their ``__often`` by that of the right one."""
        one = b.withColumn("__often1", F.explode(F.expr(partners)))
        one = one.join(runs, F.expr(equal)).select(*one.columns, F.explode(F.sequence(F.lit(0), "__last")).alias("__run1"))
        left = one.repartition(tasks, *at1, "__often1", "__run1")
        got = left.join(a.repartition(tasks, *at0, "__often0", "__run0").hint("merge"), F.expr(f"{equal} AND __run0 = __run1"))
        return got.select(*keep, (F.col("__n0") * F.col("__n1")).alias(bag.N))

    once = met("CASE __often1 WHEN 0 THEN array(0, 1) WHEN 1 THEN array(0) END")
    rest = met("CASE __often1 WHEN 0 THEN array(2) WHEN 1 THEN array(1, 2) ELSE array(0, 1, 2) END")
    return bag.merged(once.unionByName(bag.consolidate(rest)))


def counted(rows: DataFrame, n: Column) -> DataFrame:
    """A merged bag of the tuples of ``sums`` with counts ``n``."""
    cols = [c for c in rows.columns if not c.startswith("__")]
    return bag.merged(rows.select(*cols, n.cast("bigint").alias(bag.N)).where(F.col(bag.N) != 0))
