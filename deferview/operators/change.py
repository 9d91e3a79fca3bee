"""Changes, logs and substitutions.

A ``ChangeSet`` tells what one transaction drops from and puts into each table, a
base log what has been dropped and put since a past state: the same shape, read in
opposite directions.  Both are held as signed counted bags per table or as a
(dropped, put) pair of counted bags.
"""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deferview.operators import bag
from deferview.plans.expr import Empty, Monus, Plus, Reader, Table, Tree, compile_tree, substitute, tables_of


@dataclass(frozen=True)
class Pair:
    """Counted bags of what goes and what comes."""

    dropped: DataFrame
    put: DataFrame
    net: DataFrame | None = None  # both in one merged signed bag, where they come from one

    def signed(self) -> DataFrame:
        return bag.to_signed(self.dropped, self.put) if self.net is None else self.net

    def swapped(self) -> Pair:
        return Pair(self.put, self.dropped)

    @staticmethod
    def of(signed: DataFrame) -> Pair:
        one = bag.consolidate(signed)
        return Pair(bag.merged(bag.negate(one.where(F.col(bag.N) < 0))), bag.merged(one.where(F.col(bag.N) > 0)), bag.merged(one))

    def strong(self) -> Pair:
        """The common part cancelled: strongly minimal."""
        return Pair.of(self.signed())


@dataclass(frozen=True)
class ChangeSet:
    """What a transaction drops and puts, by table."""

    parts: Mapping[str, Pair] = field(default_factory=dict)

    @staticmethod
    def of(table: str, dropped: DataFrame | None = None, put: DataFrame | None = None) -> ChangeSet:
        if dropped is None and put is None:
            return ChangeSet({})
        none = (put if dropped is None else dropped).limit(0)
        return ChangeSet({table: Pair(bag.counted(none if dropped is None else dropped), bag.counted(none if put is None else put))})

    def merge(self, other: ChangeSet) -> ChangeSet:
        """Simultaneous: neither sees the other; a table may be in one of them only."""
        if both := set(self.parts) & set(other.parts):
            raise ValueError(f"written by both: {sorted(both)}")
        return ChangeSet({**self.parts, **other.parts})

    @staticmethod
    def from_assignment(targets: Mapping[str, Tree], read: Reader) -> ChangeSet:
        """Tables := queries, as drops and puts; strongly minimal by construction."""
        parts = {}
        for name, tree in targets.items():
            old = bag.counted(read(name))
            new = compile_tree(tree, read, old.sparkSession)
            parts[name] = Pair.of(bag.to_signed(old, new))
        return ChangeSet(parts)


    def then(self, later: ChangeSet) -> ChangeSet:
        """One change for two in a row, both weakly minimal where they happen."""
        both = {n: compose_weak(p, later.parts[n]) if n in later.parts else p for n, p in self.parts.items()}
        return ChangeSet({**later.parts, **both})


def clip(dropped: DataFrame, table: DataFrame, small: bool = False) -> DataFrame:
    """Drops that exist: bag min with the table, which is first cut to the dropped tuples.

    The table's rows may stand unmerged, drops of earlier transactions among them: only
    those that the semi join lets pass are summed.  ``small``: the caller has counted
    the drops as few, so that they may be broadcast and the table is not shuffled.
    """
    d = bag.consolidate(bag.counted(dropped))
    return bag.by_rule("min", d, bag.semi(bag.counted(table), d, small=small))


def normalise(cs: ChangeSet, read: Reader, mode: str = "weak", small: bool = False) -> ChangeSet:
    """weak: nothing is dropped that is not there.  strong: nor dropped and put at once."""
    out = {}
    for name, p in cs.parts.items():
        w = Pair(clip(p.dropped, read(name), small), bag.counted(p.put))
        out[name] = w.strong() if mode == "strong" else w
    return ChangeSet(out)


def apply_pair(old: DataFrame, p: Pair) -> DataFrame:
    """old, less the drops, plus the puts (counted)."""
    return bag.plus(bag.by_rule("monus", bag.counted(old), p.dropped), p.put)


def invert(old: DataFrame, p: Pair) -> Pair:
    """The change that leads back from the new value to ``old``."""
    return Pair(p.put, clip(p.dropped, old))


def compose_weak(first: Pair, second: Pair) -> Pair:
    """One pair for two in a row; the second's drops first cancel the first's puts."""
    t = bag.tagged({"d1": first.dropped, "p1": first.put, "d2": second.dropped, "p2": second.put})
    cols = [F.col(f"`{c}`") for c in bag.columns(first.dropped)]
    drop = F.col("__d1") + F.greatest(F.col("__d2") - F.col("__p1"), F.lit(0))
    put = F.greatest(F.col("__p1") - F.col("__d2"), F.lit(0)) + F.col("__p2")
    return Pair(*(t.select(*cols, x.cast("bigint").alias(bag.N)).where(F.col(bag.N) > 0) for x in (drop, put)))


def compose_strong(first: Pair, second: Pair) -> Pair:
    """Sum of both, signed: what is dropped and put again leaves no trace."""
    return Pair.of(first.signed().unionByName(second.signed()))


def compose_none(first: Pair, second: Pair) -> Pair:
    """No cancelling at all, for comparison: right only where copies are summed with their signs."""
    return Pair(bag.plus(first.dropped, second.dropped), bag.plus(first.put, second.put))


COMPOSE = {"none": compose_none, "weak": compose_weak, "strong": compose_strong}


def compose(first: Pair, second: Pair, minimality: str = "weak") -> Pair:
    return COMPOSE[minimality](first, second)


def subst_names(table: str) -> tuple[str, str]:
    """Names under which a tree finds a table's drops and puts."""
    return f"{table}#dropped", f"{table}#put"


Factored = dict[str, tuple[Tree, Tree]]


def forward(names: list[str], cols: Mapping[str, tuple[str, ...]]) -> Factored:
    """Substitution of a transaction: (what goes, what comes) of each changed table."""
    return {n: tuple(Table(x, cols[n]) for x in subst_names(n)) for n in names}


def backward(names: list[str], cols: Mapping[str, tuple[str, ...]]) -> Factored:
    """Substitution of a log, from now back to then: puts go, drops come."""
    return {n: (put, drop) for n, (drop, put) in forward(names, cols).items()}


def put_in(t: Tree, f: Factored) -> Tree:
    """The tree with each changed table replaced by (table - what goes) + what comes."""
    cols = {x: y for x, y in _leaves(t)}
    return substitute(t, {n: Plus(Monus(Table(n, cols[n]), gone), come) for n, (gone, come) in f.items() if n in cols})


def _leaves(t: Tree) -> list[tuple[str, tuple[str, ...]]]:
    return [(t.name, t.cols)] if isinstance(t, Table) else [x for k in t.kids for x in _leaves(k)]


def leaf_columns(t: Tree) -> dict[str, tuple[str, ...]]:
    return dict(_leaves(t))


def rewind(t: Tree, changed: list[str]) -> Tree:
    """Query over current tables and the log whose value is the old value of ``t``."""
    return put_in(t, backward([n for n in changed if n in tables_of(t)], leaf_columns(t)))


def foresee(t: Tree, changed: list[str]) -> Tree:
    """Query over old tables and a change whose value is the new value of ``t``."""
    return put_in(t, forward([n for n in changed if n in tables_of(t)], leaf_columns(t)))


def reader_with(read: Reader, parts: Mapping[str, Pair]) -> Reader:
    """A reader that also gives the drops and puts by their names."""

    def get(name: str) -> DataFrame:
        base, _, side = name.partition("#")
        if side:
            return parts[base].dropped if side == "dropped" else parts[base].put
        return read(name)

    return get


def void_factor(cols: tuple[str, ...]) -> tuple[Tree, Tree]:
    none = Empty(", ".join(f"`{c}` void" for c in cols))
    return none, none


def extend_log(log: Pair | None, change: Pair) -> Pair:
    """Eager log: a new drop first cancels earlier logged puts.  Both halves read the old log."""
    return change if log is None else compose_weak(log, change)


def log_records(log: Mapping[str, Pair], old: Reader, now: Reader) -> bool:
    """Whether the log leads from now back to the old tables."""
    return all(bag.bag_equal(apply_pair(now(n), p.swapped()), bag.counted(old(n))) for n, p in log.items())


def log_is_weak(log: Mapping[str, Pair], now: Reader) -> bool:
    """Whether every logged put is still in its table, as often."""
    return all(bag.is_subbag(p.put, bag.counted(now(n))) for n, p in log.items())
