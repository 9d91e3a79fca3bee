"""What the engine is compared with, right or wrong."""

from __future__ import annotations

from collections.abc import Mapping
from itertools import product as every

from pyspark.sql import DataFrame, SparkSession

from deferview.operators import bag
from deferview.operators.change import Pair, apply_pair, reader_with, rewind, subst_names
from deferview.operators.delta import pre_update_delta, signed_delta
from deferview.plans.expr import Dedup, Filter, Plus, Product, Project, Reader, Table, Tree, compile_tree, rebuild, tables_of


class Unsupported(ValueError):
    """The view or the change is outside the class that a baseline can keep."""


def nodes_of(t: Tree) -> list[Tree]:
    return [t, *(n for k in t.kids for n in nodes_of(k))]


def recompute(t: Tree, read: Reader, spark: SparkSession) -> DataFrame:
    """The query run anew: always right, cost of the whole query."""
    return compile_tree(t, read, spark)


def spj_delta(t: Tree, deltas: Mapping[str, DataFrame], read: Reader, spark: SparkSession) -> DataFrame:
    """Classic join delta: for each non-empty choice of changed operands, the join of their changes with the rest.

    Right on the tables before the update; on the later ones it counts rows twice.
    """
    if any(not isinstance(n, (Table, Filter, Project, Product)) for n in nodes_of(t)):
        raise Unsupported("select, project and join only")
    places: list[str] = []

    def number(x: Tree) -> Tree:
        if isinstance(x, Table):
            places.append(x.name)
            return Table(f"{x.name}@{len(places) - 1}", x.cols)
        return rebuild(x, number)

    numbered = number(t)
    moved = [i for i, n in enumerate(places) if n in deltas]
    out = None
    for pick in every((False, True), repeat=len(moved)):
        if any(pick):
            chosen = {i for i, p in zip(moved, pick, strict=True) if p}
            term = compile_tree(numbered, lambda name, c=chosen: deltas[name.split("@")[0]] if int(name.split("@")[1]) in c else read(name.split("@")[0]), spark)
            out = term if out is None else out.unionByName(term)
    return compile_tree(t, read, spark).limit(0) if out is None else out


def set_difference_delta(r: DataFrame, s: DataFrame, r_dropped: DataFrame, s_put: DataFrame) -> DataFrame:
    """Tuples that r - s loses, by sets: dropped from r and not in s, or put into s and in r."""
    return bag.semi(r_dropped, s, "left_anti").unionByName(bag.semi(s_put, r)).distinct()


def naive_post_update_delta(t: Tree, cs: Mapping[str, Pair], read_after: Reader, spark: SparkSession) -> Pair:
    """Pre-update queries on the updated tables: the state bug, kept to be measured."""
    return pre_update_delta(t, cs, read_after, spark)


class SuspendedTable:
    """The base stays old; every reader pays for the pending change."""

    def __init__(self, base: DataFrame) -> None:
        self.base = bag.counted(base)
        self.wait: Pair | None = None

    def execute(self, p: Pair) -> None:
        from deferview.operators.change import compose_weak

        self.wait = p if self.wait is None else compose_weak(self.wait, p)

    def read(self) -> DataFrame:
        return self.base if self.wait is None else apply_pair(self.base, self.wait)

    def flush(self) -> None:
        self.base, self.wait = self.read(), None


def restricted_post_update(t: Tree, cs: Mapping[str, Pair], read_after: Reader, spark: SparkSession, force: bool = False) -> Pair:
    """Warehouse-style: one changed table that stands once in a select-project-join view.

    Then the other operands are the same before and after, so the pre-update formula
    may be read on the later state.  ``force`` runs it outside its class, wrongly.
    """
    moved = [n for n in tables_of(t) if n in cs]
    if not force:
        if any(not isinstance(n, (Table, Filter, Project, Product)) for n in nodes_of(t)):
            raise Unsupported("select, project and join only")
        if len(cs) > 1:
            raise Unsupported("one changed table only")
        if len(moved) > 1:
            raise Unsupported("no self-join")
    return Pair.of(spj_delta(t, {n: p.signed() for n, p in cs.items()}, read_after, spark))


def self_maintain(t: Tree, cs: Mapping[str, Pair], spark: SparkSession) -> Pair:
    """Select-project(-union) views: the change alone, no base table is read."""
    if any(not isinstance(n, (Table, Filter, Project, Plus)) for n in nodes_of(t)):
        raise Unsupported("select, project and union only")

    def never(name: str) -> DataFrame:
        raise AssertionError(f"{name} was read")

    d = signed_delta(t, {n: p.signed() for n, p in cs.items()}, never, spark)
    if d is None:
        raise Unsupported("no table of the view changes")
    return Pair.of(d)


def transition_delta(t: Tree, log: Mapping[str, Pair], read_now: Reader, spark: SparkSession) -> Pair:
    """Old tables rebuilt from the log, then the pre-update queries on them."""
    get = reader_with(read_now, log)

    def old(name: str) -> DataFrame:
        if name not in log:
            return read_now(name)
        cols = tuple(bag.columns(log[name].put))
        return compile_tree(rewind(Table(name, cols), [name]), get, spark)

    return pre_update_delta(t, log, old, spark)


__all__ = ["Dedup", "SuspendedTable", "Unsupported", "naive_post_update_delta", "recompute", "restricted_post_update", "self_maintain", "set_difference_delta", "spj_delta", "subst_names", "transition_delta"]
