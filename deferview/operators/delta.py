"""Differentiation: what a query loses and gains under a substitution of its tables.

``differentiate`` works on trees and gives a pair of trees (lost, gained) with
``new = (old - lost) + gained`` and lost a subbag of the old value.  The same routine
serves a transaction (forward substitution, before the update) and a log (backward
substitution, after the update, outputs swapped).

``signed_delta`` works on DataFrames and gives one signed bag.  Linear operators pass
signed rows on, a product is three joins with the full current operands, and
operators that count look only at the tuples their operands' changes touch.  No
operand of full size is ever subtracted from or shuffled for a small change.
"""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deferview.operators import bag, ranged
from deferview.operators.change import Factored, Pair, apply_pair, backward, forward, leaf_columns, reader_with, void_factor
from deferview.plans.expr import Const, Dedup, Empty, Filter, Monus, Plus, Product, Project, Reader, Rule, Table, Tree, compile_sums, compile_tree, ranged_terms, rebuild, simplify, substitute, tables_of


@dataclass(frozen=True)
class DeltaPair:
    lost: Tree
    gained: Tree


def differentiate(t: Tree, f: Factored, fold: bool = True) -> DeltaPair:
    """Weakly minimal pair; ``fold`` drops terms of tables that do not change."""
    known: dict[int, tuple[Tree, Tree]] = {}
    tidy = (lambda x: simplify(x, known)) if fold else (lambda x: x)
    memo: dict[int, tuple[Tree, DeltaPair]] = {}  # holds its nodes, so that no later one gets the id of one that is gone

    def go(x: Tree) -> DeltaPair:
        if id(x) not in memo:
            p = one(x)
            memo[id(x)] = x, DeltaPair(tidy(p.lost), tidy(p.gained))
        return memo[id(x)][1]

    def one(x: Tree) -> DeltaPair:
        if isinstance(x, Table):
            return DeltaPair(*f.get(x.name, void_factor(x.cols)))
        if isinstance(x, (Empty, Const)):
            return DeltaPair(*void_factor(x.cols))
        if isinstance(x, (Filter, Project)):
            p = go(x.of)
            return DeltaPair(rebuild(x, lambda _: p.lost), rebuild(x, lambda _: p.gained))
        if isinstance(x, Dedup):
            p = go(x.of)
            kept = Monus(x.of, p.lost)
            return DeltaPair(Monus(Dedup(p.lost), kept), Monus(Dedup(p.gained), kept))
        if isinstance(x, Plus):
            p, q = go(x.a), go(x.b)
            return DeltaPair(Plus(p.lost, q.lost), Plus(p.gained, q.gained))
        if isinstance(x, Monus):
            p, q = go(x.a), go(x.b)
            down, up = Plus(p.lost, q.gained), Plus(p.gained, q.lost)
            over, under = Monus(x.a, x.b), Monus(x.b, x.a)
            return DeltaPair(Rule("min", down, over).plain(), Monus(Monus(up, under), Monus(down, over)))
        if isinstance(x, Product):
            p, q = go(x.a), go(x.b)
            ka, kb = tidy(Monus(x.a, p.lost)), tidy(Monus(x.b, q.lost))
            each = lambda a, b: tidy(Product(a, b, x.on))
            three = lambda a, b: Plus(Plus(each(a, b), each(a, kb)), each(ka, b))
            return DeltaPair(three(p.lost, q.lost), three(p.gained, q.gained))
        if isinstance(x, Rule):
            return go(x.plain())
        raise TypeError(f"no rule for {x!r}")

    return go(t)


def updated(t: Tree, parts: Mapping[str, Pair], when: str, before: Reader, after: Reader, spark: SparkSession) -> DataFrame:
    """The old value less the weak drops plus the puts; they meet tuple by tuple, in one join where all are range joins.

    The old value is always read from the tables before; the pair from those before or after.
    """
    names = [n for n in parts if n in tables_of(t)]
    f = (forward if when == "pre" else backward)(names, leaf_columns(t))
    d = differentiate(t, f)
    lost, gained = (d.lost, d.gained) if when == "pre" else (d.gained, d.lost)
    then = substitute(t, {n: Table(f"{n}{BEFORE}", c) for n, c in leaf_columns(t).items()})
    now = reader_with(before if when == "pre" else after, parts)
    got = compile_sums({"old": then, "lost": lost, "gained": gained}, lambda n: before(n.removesuffix(BEFORE)) if n.endswith(BEFORE) else now(n), spark)
    if got is None:
        return apply_pair(compile_tree(t, before, spark), view_pair("weak", when, t, parts, before if when == "pre" else after, spark))
    n = {k: F.col(f"__{k}") if f"__{k}" in got.columns else F.lit(0) for k in ("old", "lost", "gained")}
    return ranged.counted(got, F.greatest(n["old"] - n["lost"], F.lit(0)) + n["gained"])


#: Ends the name of a table before its change.
BEFORE = "@before"


def strengthen(p: Pair) -> Pair:
    """Strong pair of a weak one; right because lost is a subbag of the old value."""
    return p.strong()


def pre_update_delta(t: Tree, cs: Mapping[str, Pair], read: Reader, spark: SparkSession, fold: bool = True) -> Pair:
    """View drops and puts, evaluated before the tables change."""
    d = differentiate(t, forward([n for n in cs if n in tables_of(t)], leaf_columns(t)), fold)
    get = reader_with(read, cs)
    return Pair(compile_tree(d.lost, get, spark), compile_tree(d.gained, get, spark))


def post_update_delta(t: Tree, log: Mapping[str, Pair], read: Reader, spark: SparkSession, clip: bool = False, fold: bool = True) -> Pair:
    """View drops and puts since the log began, evaluated after the tables have changed.

    The log's substitution leads back, so what it gains is what the view has lost.
    ``clip``: for logs that are not weakly minimal; it evaluates the whole query.
    """
    d = differentiate(t, backward([n for n in log if n in tables_of(t)], leaf_columns(t)), fold)
    get = reader_with(read, log)
    put = compile_tree(d.lost, get, spark)
    if clip:
        put = bag.by_rule("min", put, compile_tree(t, get, spark))
    return Pair(compile_tree(d.gained, get, spark), put)


#: Deltas of at most so many counted rows are broadcast; beyond, Spark chooses from the sizes it meets.
BROADCAST_ROWS = 100_000


def signed_delta(t: Tree, deltas: Mapping[str, DataFrame], read: Reader, spark: SparkSession, small: bool = False) -> DataFrame | None:
    """Signed change of ``t`` from its value on the read tables; None where nothing changes.

    ``deltas``: signed bag of each changed table (new - read).  ``small``: the caller
    has checked that the deltas are under ``BROADCAST_ROWS``, so that they may be
    broadcast; otherwise, and for the change of a join, whose rows nobody has counted,
    Spark chooses from the sizes it meets.
    """
    done: dict[int, DataFrame | None] = {}
    full: dict[int, DataFrame] = {}

    def whole(x: Tree) -> DataFrame:
        if id(x) not in full:
            full[id(x)] = compile_tree(x, read, spark)
        return full[id(x)]

    def bounded(x: Tree) -> bool:
        """Whether the change of a node has no more rows than those of its tables: no product below it."""
        return not isinstance(x, Product) and all(bounded(k) for k in x.kids)

    def hint(d: DataFrame, x: Tree) -> DataFrame:
        return F.broadcast(d) if small and bounded(x) else d

    def count_rule(rule: str, a: Tree, b: Tree | None) -> DataFrame | None:
        da, db = go(a), go(b) if b is not None else None
        if da is None and db is None:
            return None
        cols = bag.columns(da if da is not None else db)
        near = [bag.consolidate(d) for d in (da, db) if d is not None]
        keys = near[0].select(*cols) if len(near) == 1 else near[0].select(*cols).unionByName(near[1].select(*cols)).distinct()
        parts = {}
        for tag, tree, d in (("a", a, da), ("b", b, db)):
            if tree is not None:
                parts[tag] = bag.semi(whole(tree), keys, small=small and all(bounded(x) for x in (a, b) if x is not None))
            if d is not None:
                parts[f"d{tag}"] = d
        got = bag.tagged(parts)
        n = {k: F.col(f"__{k}") if k in parts else F.lit(0).cast("bigint") for k in ("a", "b", "da", "db")}
        f = bag.RULES[rule]
        change = f(n["a"] + n["da"], n["b"] + n["db"]) - f(n["a"], n["b"])
        return got.select(*[F.col(f"`{c}`") for c in cols], change.cast("bigint").alias(bag.N)).where(F.col(bag.N) != 0)

    def go(x: Tree | None) -> DataFrame | None:
        if id(x) not in done:
            done[id(x)] = one(x)
        return done[id(x)]

    def one(x: Tree) -> DataFrame | None:
        if isinstance(x, Table):
            d = deltas.get(x.name)
            return d if d is None or not x.cols else d.select(*x.cols, bag.N)
        if isinstance(x, (Empty, Const)):
            return None
        if (shape := ranged_terms(x)) is not None and isinstance(x.of, Product):
            (a, b), on, keep = shape[0][0], *shape[1:]
            da, db, fa, fb = go(a), go(b), whole(a), whole(b)
            terms = [("d", *y) for y in ((da, fb), (fa, db), (da, db)) if y[0] is not None and y[1] is not None]
            return ranged.counted(ranged.sums(terms, on, keep), F.col("__d")) if terms else None
        if isinstance(x, (Filter, Project)):
            d = go(x.of)
            if d is None:
                return None
            return d.where(x.pred) if isinstance(x, Filter) else bag.project(d, x.items)
        if isinstance(x, Plus):
            a, b = go(x.a), go(x.b)
            return b if a is None else a if b is None else a.unionByName(b)
        if isinstance(x, Product):
            a, b = go(x.a), go(x.b)
            terms = []
            if a is not None:
                terms.append(bag.product(hint(a, x.a), whole(x.b), x.on))
            if b is not None:
                terms.append(bag.product(whole(x.a), hint(b, x.b), x.on))
            if a is not None and b is not None:
                terms.append(bag.product(a, hint(b, x.b), x.on))
            out = None
            for y in terms:
                out = y if out is None else out.unionByName(y)
            return out
        if isinstance(x, Dedup):
            return count_rule("dedup", x.of, None)
        if isinstance(x, Monus):
            return count_rule("monus", x.a, x.b)
        if isinstance(x, Rule):
            return count_rule(x.rule, x.a, x.b)
        raise TypeError(f"no rule for {x!r}")

    return go(t)


def signed_pre(t: Tree, cs: Mapping[str, Pair], read: Reader, spark: SparkSession, small: bool = False) -> DataFrame | None:
    """Signed view change of a transaction, on the tables before it."""
    return signed_delta(t, {n: p.signed() for n, p in cs.items()}, read, spark, small)


def signed_post(t: Tree, log: Mapping[str, Pair], read: Reader, spark: SparkSession, small: bool = False) -> DataFrame | None:
    """Signed view change since the log began, on the tables after it."""
    d = signed_delta(t, {n: bag.negate(p.signed()) for n, p in log.items()}, read, spark, small)
    return None if d is None else bag.merged(bag.negate(d)) if getattr(d, "_merged", False) else bag.negate(d)


def view_pair(mode: str, when: str, t: Tree, parts: Mapping[str, Pair], read: Reader, spark: SparkSession) -> Pair:
    """Pair of a view in a mode (weak, strong, signed) and a state (pre, post)."""
    if mode == "signed":
        d = (signed_pre if when == "pre" else signed_post)(t, parts, read, spark)
        if d is None:
            none = compile_tree(t, read, spark).limit(0)
            return Pair(none, none)
        return Pair.of(d)
    p = (pre_update_delta if when == "pre" else post_update_delta)(t, parts, read, spark)
    return p.strong() if mode == "strong" else p
