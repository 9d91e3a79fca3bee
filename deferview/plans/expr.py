"""Query trees of the bag algebra.

Predicates and projections are SQL expressions without subqueries; they must be
deterministic, because a query is evaluated then and now and both must agree.
A tree knows its output columns, so products of equal names are refused at once.
``compile_tree`` turns it into one DataFrame and leaves the physical plan to Catalyst.
"""

from __future__ import annotations

import re
from collections.abc import Callable
from dataclasses import dataclass
from functools import cache

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from deferview.operators import bag
from deferview.operators.ranged import counted as ranged_counted
from deferview.operators.ranged import is_ranged
from deferview.operators.ranged import keys as ranged_keys
from deferview.operators.ranged import sums as ranged_sums


@cache
def ddl_names(schema: str) -> tuple[str, ...]:
    return tuple(StructType.fromDDL(schema).names)


class Tree:
    """A query; all subclasses are immutable."""

    cols: tuple[str, ...]

    def where(self, pred: str) -> Filter:
        return Filter(self, pred)

    def project(self, *cols: str | tuple[str, str]) -> Project:
        return Project(self, tuple((c, c) if isinstance(c, str) else c for c in cols))

    def rename(self, **names: str) -> Project:
        return Project(self, tuple((names.get(c, c), f"`{c}`") for c in self.cols))

    def prefixed(self, p: str) -> Project:
        return Project(self, tuple((p + c, f"`{c}`") for c in self.cols))

    def dedup(self) -> Dedup:
        return Dedup(self)

    def plus(self, other: Tree) -> Plus:
        return Plus(self, other)

    def monus(self, other: Tree) -> Monus:
        return Monus(self, other)

    def product(self, other: Tree) -> Product:
        return Product(self, other)

    def join(self, other: Tree, on: str) -> Product:
        return Product(self, other, on)

    def bag_min(self, other: Tree) -> Rule:
        return Rule("min", self, other)

    def bag_max(self, other: Tree) -> Rule:
        return Rule("max", self, other)

    def wipe(self, other: Tree) -> Rule:
        return Rule("wipe", self, other)

    @property
    def kids(self) -> tuple[Tree, ...]:
        return ()


@dataclass(frozen=True)
class Empty(Tree):
    schema: str

    @property
    def cols(self) -> tuple[str, ...]:
        return ddl_names(self.schema)


@dataclass(frozen=True)
class Const(Tree):
    rows: tuple[tuple, ...]
    schema: str

    @property
    def cols(self) -> tuple[str, ...]:
        return ddl_names(self.schema)


@dataclass(frozen=True)
class Table(Tree):
    name: str
    cols: tuple[str, ...] = ()


@dataclass(frozen=True)
class Filter(Tree):
    of: Tree
    pred: str

    @property
    def cols(self) -> tuple[str, ...]:
        return self.of.cols

    @property
    def kids(self) -> tuple[Tree, ...]:
        return (self.of,)


@dataclass(frozen=True)
class Project(Tree):
    of: Tree
    items: tuple[tuple[str, str], ...]

    @property
    def cols(self) -> tuple[str, ...]:
        return tuple(n for n, _ in self.items)

    @property
    def kids(self) -> tuple[Tree, ...]:
        return (self.of,)


@dataclass(frozen=True)
class Dedup(Tree):
    of: Tree

    @property
    def cols(self) -> tuple[str, ...]:
        return self.of.cols

    @property
    def kids(self) -> tuple[Tree, ...]:
        return (self.of,)


@dataclass(frozen=True)
class _Two(Tree):
    a: Tree
    b: Tree

    @property
    def cols(self) -> tuple[str, ...]:
        return self.a.cols

    @property
    def kids(self) -> tuple[Tree, ...]:
        return (self.a, self.b)

    def __post_init__(self) -> None:
        if set(self.a.cols) != set(self.b.cols):
            raise ValueError(f"different columns: {self.a.cols} and {self.b.cols}")


class Plus(_Two):
    pass


class Monus(_Two):
    pass


@dataclass(frozen=True)
class Rule(Tree):
    """Bag min, bag max or wipe."""

    rule: str
    a: Tree
    b: Tree

    @property
    def cols(self) -> tuple[str, ...]:
        return self.a.cols

    @property
    def kids(self) -> tuple[Tree, ...]:
        return (self.a, self.b)

    def plain(self) -> Tree:
        """The same bag by union, monus, dedup and product."""
        if self.rule == "min":
            return Monus(self.a, Monus(self.a, self.b))
        if self.rule == "max":
            return Plus(self.a, Monus(self.b, self.a))
        kept = Monus(Dedup(self.a), self.b).prefixed("__w_")
        on = " AND ".join(f"`{c}` <=> `__w_{c}`" for c in self.a.cols)
        return Project(Product(self.a, kept, on), tuple((c, f"`{c}`") for c in self.a.cols))


@dataclass(frozen=True)
class Product(Tree):
    a: Tree
    b: Tree
    on: str | None = None

    def __post_init__(self) -> None:
        if both := set(self.a.cols) & set(self.b.cols):
            raise ValueError(f"columns on both sides: {sorted(both)}; rename one side")

    @property
    def cols(self) -> tuple[str, ...]:
        return self.a.cols + self.b.cols

    @property
    def kids(self) -> tuple[Tree, ...]:
        return (self.a, self.b)


def tables_of(t: Tree) -> list[str]:
    """Names of base tables, one for each place they stand in."""
    return [t.name] if isinstance(t, Table) else [n for k in t.kids for n in tables_of(k)]


def rebuild(t: Tree, f: Callable[[Tree], Tree]) -> Tree:
    """The same node over f(kids)."""
    if isinstance(t, (Filter, Project, Dedup)):
        rest = {k: v for k, v in t.__dict__.items() if k not in ("of", "cols")}
        return type(t)(f(t.of), **rest)
    if isinstance(t, Rule):
        return Rule(t.rule, f(t.a), f(t.b))
    if isinstance(t, Product):
        return Product(f(t.a), f(t.b), t.on)
    if isinstance(t, _Two):
        return type(t)(f(t.a), f(t.b))
    return t


def substitute(t: Tree, by: dict[str, Tree]) -> Tree:
    """All tables replaced at once; what is put in is not rewritten again."""
    return by.get(t.name, t) if isinstance(t, Table) else rebuild(t, lambda k: substitute(k, by))


def simplify(t: Tree, memo: dict[int, tuple[Tree, Tree]] | None = None) -> Tree:
    """Empty operands folded away: what a change does not touch costs nothing.

    Nodes that stand several times stay one; ``memo`` keeps them over several calls.
    """
    memo = {} if memo is None else memo
    if id(t) not in memo:
        changed = any(simplify(k, memo) is not k for k in t.kids)
        out = _fold(rebuild(t, lambda k: simplify(k, memo)) if changed else t)
        memo[id(t)] = t, out
        memo[id(out)] = out, out
    return memo[id(t)][1]


def _fold(t: Tree) -> Tree:
    if not any(isinstance(k, Empty) for k in t.kids):
        return t
    void = lambda x: isinstance(x, Empty)
    none = Empty(", ".join(f"`{c}` void" for c in t.cols)) if t.cols else t
    if isinstance(t, (Filter, Project, Dedup)):
        return none
    if isinstance(t, Product):
        return none
    if isinstance(t, Plus):
        return t.b if void(t.a) else t.a
    if isinstance(t, Monus):
        return none if void(t.a) else t.a
    if isinstance(t, Rule):
        if void(t.a):
            return t.b if t.rule == "max" else none
        return none if t.rule == "min" else t.a
    return t


def is_void(t: Tree) -> bool:
    return isinstance(simplify(t), Empty)


Reader = Callable[[str], DataFrame]


def compile_tree(t: Tree, read: Reader, spark: SparkSession) -> DataFrame:
    """Counted DataFrame of a tree; rows of equal tuples may stand apart.

    ``read`` gives each table, expanded or counted.  A node that stands several times
    is compiled once.
    """
    memo: dict[int, DataFrame] = {}

    def go(x: Tree) -> DataFrame:
        key = id(x)
        if key not in memo:
            memo[key] = one(x)
        return memo[key]

    def one(x: Tree) -> DataFrame:
        if isinstance(x, Empty):
            return bag.counted(bag.empty(spark, x.schema))
        if isinstance(x, Const):
            return bag.counted(bag.singleton(spark, x.rows, x.schema))
        if isinstance(x, Table):
            got = bag.counted(read(x.name))
            return got.select(*x.cols, bag.N) if x.cols else got
        if isinstance(x, Filter):
            return go(x.of).where(x.pred)
        if isinstance(x, Project):
            return bag.project(go(x.of), x.items)
        if isinstance(x, Dedup):
            return bag.dedup(go(x.of))
        if isinstance(x, Plus):
            return bag.plus(go(x.a), go(x.b))
        if isinstance(x, Monus):
            return bag.monus(go(x.a), go(x.b))
        if isinstance(x, Rule):
            return bag.by_rule(x.rule, go(x.a), go(x.b))
        if isinstance(x, Product):
            return bag.product(go(x.a), go(x.b), x.on)
        raise TypeError(f"no such node: {x!r}")

    return go(t)


def ranged_terms(t: Tree) -> tuple[list[tuple[Tree, Tree]], str, tuple[str, ...]] | None:
    """(operands of each product, predicate, columns kept) of a projected sum of range joins on one predicate."""
    if not isinstance(t, Project) or any(e.strip("`") != n for n, e in t.items):
        return None
    terms: list[Product] = []

    def walk(x: Tree) -> bool:
        if isinstance(x, Product):
            terms.append(x)
        return isinstance(x, Product) or isinstance(x, Plus) and walk(x.a) and walk(x.b)

    if not walk(t.of) or len({x.on for x in terms}) > 1 or not is_ranged(terms[0].on):
        return None
    return [(x.a, x.b) for x in terms], terms[0].on, t.cols


def factors(t: Tree) -> tuple[Tree, Tree] | None:
    """Operands of a projected range join, cut to the columns it keeps or compares; None where it compares by anything else."""
    shape = ranged_terms(t)
    if shape is None or not isinstance(t.of, Product) or len(set(t.cols)) < len(t.cols) or ranged_keys(t.of.on, t.of.a.cols, t.of.b.cols) is None:
        return None
    used = {*t.cols, *re.findall(r"\w+", t.of.on)}
    return tuple(x.project(*[c for c in x.cols if c in used]) for x in (t.of.a, t.of.b))


def compile_sums(parts: dict[str, Tree], read: Reader, spark: SparkSession) -> DataFrame | None:
    """Counts of several trees side by side (``__<name>``), one row for each tuple; None unless all are sums of the same range joins."""
    parts = {k: x for k, t in parts.items() if not isinstance(x := simplify(t), Empty)}
    shapes = {k: ranged_terms(t) for k, t in parts.items()}
    if not shapes or None in shapes.values() or len({s[1:] for s in shapes.values()}) > 1:
        return None
    made: dict[int, DataFrame] = {}

    def one(x: Tree) -> DataFrame:
        if id(x) not in made:
            made[id(x)] = compile_tree(x, read, spark)
        return made[id(x)]

    _, on, keep = next(iter(shapes.values()))
    return ranged_sums([(k, one(a), one(b)) for k, s in shapes.items() for a, b in s[0]], on, keep)


def compile_merged(t: Tree, read: Reader, spark: SparkSession) -> DataFrame:
    """Counted DataFrame of a tree, one row for each tuple."""
    got = compile_sums({"n": t}, read, spark)
    return bag.consolidate(compile_tree(t, read, spark)) if got is None else ranged_counted(got, F.col("__n"))


def check_deterministic(t: Tree, df: DataFrame) -> None:
    """Refuse views whose value may differ when computed again."""

    def walk(plan: object) -> bool:
        exprs = plan.expressions()
        ok = all(exprs.apply(i).deterministic() for i in range(exprs.size()))
        kids = plan.children()
        return ok and all(walk(kids.apply(i)) for i in range(kids.size()))

    if not walk(df._jdf.queryExecution().analyzed()):
        raise ValueError("a view must be deterministic: no rand, uuid, current time or such functions")
    if any(f.dataType.typeName() == "variant" for f in df.schema):
        raise ValueError("a variant column cannot be grouped; cast it to string first")

