"""Views kept by scenario over versioned tables.

Scenarios (what a view's auxiliary tables hold between refreshes):

* ``immediate``: nothing; every transaction changes the view too.
* ``base_log``: what has happened to the base tables since the view's state.
* ``view_delta``: the finished change of the view, waiting to be applied.
* ``combined``: both; ``propagate`` moves the log into the waiting change without
  touching the view, ``partial_refresh`` applies it.

All right sides of a transaction read one snapshot, and one commit ends it.

A view that is a range join is held by its two factors, the merged operands cut to the
columns it keeps or compares: its pairs grow with the product of these.  Its change waits
and is applied by factor too; the pairs are written out when the view is read.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import asdict, dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deferview.operators import bag, ranged
from deferview.operators.change import ChangeSet, Pair, clip, compose, compose_weak, foresee, leaf_columns, normalise, reader_with, rewind
from deferview.operators.delta import BROADCAST_ROWS, post_update_delta, pre_update_delta, signed_post, signed_pre
from deferview.plans.codec import constants_are_plain, policy_from_data, policy_to_data, tree_from_data, tree_to_data
from deferview.plans.expr import Reader, Tree, check_deterministic, compile_tree, factors, tables_of
from deferview.sources.store import Segment, Snapshot, Store, with_bucket

SCENARIOS = ("immediate", "base_log", "view_delta", "combined")


@dataclass(frozen=True)
class Metric:
    """One maintenance step: rows it read of logs or changes, rows it applied or kept aside, times."""

    view: str
    scenario: str
    op: str
    seq: int
    rows_in: int
    rows_out: int
    aux_rows: int
    ms_compute: float
    ms_swap: float


@dataclass
class View:
    name: str
    tree: Tree
    scenario: str = "combined"
    minimality: str = "weak"  # of the waiting change: weak or strong
    log_kind: str = "lazy"  # lazy: one log for all views, netted on reading; eager: one netted log per view
    mode: str = "signed"  # differentiation: signed, weak or strong
    storage: str = "copy_on_write"  # or merge_on_read
    policy: object = None
    buckets: int = 4  # of the view table
    recompute_above: float | None = None  # refresh by recomputation when the log exceeds this share of the base rows
    factored: bool = False  # held by factors; create_view says so

    @property
    def held(self) -> dict[str, Tree]:
        """Query of each table that holds the view, by the end of its name."""
        return dict(zip(("/x", "/y"), factors(self.tree))) if self.factored else {"": self.tree}

    @property
    def tables(self) -> list[str]:
        return sorted(set(tables_of(self.tree)))

    @property
    def logs(self) -> bool:
        return self.scenario in ("base_log", "combined")

    @property
    def waits(self) -> bool:
        return self.scenario in ("view_delta", "combined")


def pair_rows(p: Pair) -> DataFrame:
    """A pair as one bag: drops negative, puts positive, never merged with each other."""
    if p.net is not None:
        return p.net
    return bag.negate(bag.consolidate(p.dropped)).unionByName(bag.consolidate(p.put))


def pair_from(rows: DataFrame) -> Pair:
    return Pair(bag.negate(rows.where(F.col(bag.N) < 0)), rows.where(F.col(bag.N) > 0))


class Engine:
    """Base tables, views, their auxiliary tables and a logical clock."""

    #: Segments of a table beyond which a tick of the clock folds the small ones.
    SEGMENTS = 32

    def __init__(self, spark: SparkSession, root: str, buckets: int | None = None) -> None:
        """Opens what the last manifest has: tables, logs, views with their scenarios and policies."""
        self.spark, self.store = spark, Store(spark, root, buckets)
        self.snap: Snapshot = self.store.current()
        self.views: dict[str, View] = {n: self._view_from(n, d) for n, d in self.snap.state.get("views", {}).items()}
        self.metrics: list[Metric] = []
        self.snap.state.setdefault("clock", {"now": 0})

    # catalog

    def register(self, name: str, df: DataFrame) -> None:
        """A base table; its schema is frozen here."""
        if any(f.dataType.typeName() == "variant" for f in df.schema):
            raise ValueError("a variant column cannot be grouped; cast it to string first")
        self._commit({name: [self.store.write(name, df)]}, {name: self._ddl(df)})

    def create_view(self, name: str, tree: Tree | str, **options: object) -> View:
        """Runs the query once; the log and the waiting change are empty."""
        if isinstance(tree, str):
            from deferview.plans.frontend_sql import lower

            tree = lower(self.spark, tree, {t: self.read_base(t) for t in self.base_tables()})
        v = View(name, tree, **options)
        if v.scenario not in SCENARIOS:
            raise ValueError(f"no such scenario: {v.scenario}")
        if missing := [t for t in v.tables if t not in self.base_tables()]:
            raise ValueError(f"views read base tables only; unknown: {missing}")
        if not constants_are_plain(tree):
            raise ValueError("constants of a view must be numbers, strings, booleans or null")
        df = compile_tree(tree, self.reader(), self.spark)
        check_deterministic(tree, df)
        v.factored = v.mode == "signed" and self._has_factors(tree)
        v.buckets = self.store.buckets_for(self._base_rows(v))
        self.views[name] = v
        held = {h: compile_tree(x, self.reader(), self.spark) if v.factored else df for h, x in v.held.items()}
        tables, schemas = {}, {}
        for h, rows in held.items():
            tables |= {self._mv(name, h): self.store.write_buckets(self._mv(name, h), bag.consolidate(rows), v.buckets), self._wait(name, h): []}
            schemas |= dict.fromkeys((self._mv(name, h), self._wait(name, h)), self._ddl(rows))
        self._commit(
            tables,
            schemas,
            {
                name: {"cursor": self.snap.version + 1, "shown": self.clock, "propagated": self.clock},
                "views": {**self.snap.state.get("views", {}), name: self._view_data(v)},
            },
        )
        return v

    def _has_factors(self, tree: Tree) -> bool:
        """Whether a tree is a range join of integers that cannot overflow."""
        if factors(tree) is None:
            return False
        _, p, q, _, _ = ranged.keys(tree.of.on, tree.of.a.cols, tree.of.b.cols)
        kinds = {c: k for x in factors(tree) for c, k in compile_tree(x, self.reader(), self.spark).dtypes}
        return kinds[p] in ranged.INTEGERS and kinds[q] in ranged.INTEGERS

    @staticmethod
    def _view_data(v: View) -> dict:
        rest = {k: x for k, x in v.__dict__.items() if k not in ("name", "tree", "policy")}
        return {**rest, "tree": tree_to_data(v.tree), "policy": policy_to_data(v.policy)}

    @staticmethod
    def _view_from(name: str, d: dict) -> View:
        return View(name, **{**d, "tree": tree_from_data(d["tree"]), "policy": policy_from_data(d["policy"])})

    def base_tables(self) -> list[str]:
        return [t for t in self.snap.schemas if "/" not in t]

    @staticmethod
    def _ddl(df: DataFrame) -> str:
        return ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema if f.name != bag.N)

    @staticmethod
    def _mv(view: str, held: str = "") -> str:
        return f"mv/{view}{held}"

    @staticmethod
    def _wait(view: str, held: str = "") -> str:
        return f"vdelta/{view}{held}"

    @staticmethod
    def _log(table: str, view: str | None = None) -> str:
        return f"log/{table}" if view is None else f"elog/{view}/{table}"

    def _commit(self, tables: dict[str, list[Segment]], schemas: dict[str, str] | None = None, state: dict[str, dict] | None = None) -> float:
        began = time.perf_counter()
        s = self.snap
        self.snap = self.store.commit(Snapshot(s.version, {**s.schemas, **(schemas or {})}, {**s.tables, **tables}, {**s.state, **(state or {})}))
        return 1000 * (time.perf_counter() - began)

    # reading

    def reader(self, snap: Snapshot | None = None, merged: bool = True) -> Reader:
        at = snap or self.snap
        return lambda name: self.store.read(at, name, merged)

    def read_base(self, table: str) -> DataFrame:
        return bag.to_expanded(self.store.read(self.snap, table))

    def read(self, view: str, as_of: int | None = None) -> DataFrame:
        """The view table, one row per copy; ``as_of`` an older version for frozen analysis."""
        v = self.views[view]
        if as_of is None and v.policy is not None:
            v.policy.before_read(self, view)
        return bag.to_expanded(self.view_rows(view, self.store.current(as_of) if as_of is not None else None))

    def view_rows(self, view: str, snap: Snapshot | None = None) -> DataFrame:
        v = self.views[view]
        rows = [self.store.read(snap or self.snap, self._mv(view, h)) for h in v.held]
        return ranged.pairs(*rows, v.tree.of.on, v.tree.cols) if v.factored else rows[0]

    def freeze(self) -> int:
        """Pin this version: its files outlive vacuum."""
        self.store.pins.add(self.snap.version)
        return self.snap.version

    @property
    def clock(self) -> int:
        return self.snap.state.get("clock", {"now": 0})["now"]

    def lag(self, view: str) -> int:
        return self.clock - self.snap.state[view]["shown"]

    def log_pairs(self, view: str) -> dict[str, Pair]:
        """The view's log, netted, by table; tables without entries are left out."""
        v, out = self.views[view], {}
        for t in v.tables:
            if v.log_kind == "lazy":
                segs = [s for s in self.snap.tables.get(self._log(t), []) if s.seq > self.snap.state[view]["cursor"]]
                if any(s.rows for s in segs):
                    out[t] = Pair.of(self.store.read_segments(self.snap.schemas[t], segs))
            else:
                segs = self.snap.tables.get(self._log(t, view), [])
                if any(s.rows for s in segs):
                    out[t] = pair_from(self.store.read_segments(self.snap.schemas[t], segs))
        return out

    def log_rows(self, view: str) -> int:
        v = self.views[view]
        if v.log_kind == "lazy":
            return sum(s.rows for t in v.tables for s in self.snap.tables.get(self._log(t), []) if s.seq > self.snap.state[view]["cursor"])
        return sum(s.rows for t in v.tables for s in self.snap.tables.get(self._log(t, view), []))

    def pending(self, view: str) -> Pair:
        """The waiting change of the view; of factors, what their waiting changes come to."""
        v = self.views[view]
        waits = [self._waiting(view, h) for h in v.held]
        if not v.factored:
            return waits[0]
        (x, y), (dx, dy) = (self.store.read(self.snap, self._mv(view, h)) for h in v.held), (p.signed() for p in waits)
        got = ranged.sums([("d", dx, y), ("d", x, dy), ("d", dx, dy)], v.tree.of.on, v.tree.cols)
        return Pair.of(ranged.counted(got, F.col("__d")))

    def _waiting(self, view: str, held: str) -> Pair:
        name = self._wait(view, held)
        return pair_from(self.store.read_segments(self.snap.schemas[name], self.snap.tables.get(name, [])))

    def pending_rows(self, view: str) -> int:
        """Rows in which the waiting change is held."""
        return sum(s.rows for h in self.views[view].held for s in self.snap.tables.get(self._wait(view, h), []))

    def past(self, view_or_tree: str | Tree, view: str | None = None) -> DataFrame:
        """Value of a query in the state that the view's log goes back to."""
        name = view or view_or_tree
        tree = self.views[view_or_tree].tree if isinstance(view_or_tree, str) else view_or_tree
        logs = self.log_pairs(name)
        return bag.to_expanded(compile_tree(rewind(tree, list(logs)), reader_with(self.reader(), logs), self.spark))

    def future(self, tree: Tree, cs: ChangeSet) -> DataFrame:
        """Value that a query will have after a change."""
        cs = normalise(cs, self.reader())
        return bag.to_expanded(compile_tree(foresee(tree, list(cs.parts)), reader_with(self.reader(), cs.parts), self.spark))

    # transactions

    def execute(self, cs: ChangeSet, assume_weak: bool = False, state: dict[str, dict] | None = None) -> Metric:
        """A user transaction, with the work that keeps every view's invariant.

        ``state``: entries that are committed with it, or not at all.
        """
        if bad := [t for t in cs.parts if t not in self.base_tables()]:
            raise PermissionError(f"not a base table: {bad}")
        for t, p in cs.parts.items():
            if self._ddl(p.put.select(*[c for c in p.put.columns if c != bag.N])) != self.snap.schemas[t]:
                raise ValueError(f"columns or types differ from {t}: {self.snap.schemas[t]}")
        began = time.perf_counter()
        seq = self.snap.version + 1
        asked: list[Segment] = []
        clean = cs if assume_weak else self._clipped(cs, seq, asked)
        segs = {t: self.store.write(f"change/{t}", pair_rows(p), seq, True) for t, p in clean.parts.items()}
        segs = {t: s for t, s in segs.items() if s.rows}
        parts = {t: pair_from(self.store.read_segments(self.snap.schemas[t], [s])) for t, s in segs.items()}
        tables: dict[str, list[Segment]] = {}
        state = dict(state or {})
        schemas: dict[str, str] = {}
        for t, s in segs.items():
            negative = self.snap.tables[t] and self._has_drops(parts[t])
            tables[t] = [*self.snap.tables[t], Segment(s.path, s.rows, negative, seq)]
            if any(v.logs and v.log_kind == "lazy" and t in v.tables for v in self.views.values()):
                tables[self._log(t)] = [*self.snap.tables.get(self._log(t), []), s]
        aux = 0
        for v in self.views.values():
            mine = {t: p for t, p in parts.items() if t in v.tables}
            if v.scenario == "immediate":
                aux += self._apply_into(v, self._deltas(v, mine, "pre", segs), seq, tables) if mine else 0
                state[v.name] = {**self.snap.state[v.name], "shown": self.clock, "propagated": self.clock}
            elif v.scenario == "view_delta" and mine:
                aux += self._wait_for(v, self._deltas(v, mine, "pre", segs), seq, tables)
                state[v.name] = {**self.snap.state[v.name], "propagated": self.clock}
            elif v.scenario == "view_delta":
                state[v.name] = {**self.snap.state[v.name], "propagated": self.clock}
            elif v.log_kind == "eager":
                old = self.log_pairs(v.name)
                for t, p in mine.items():
                    new = compose_weak(old[t], p) if t in old else p
                    seg = self.store.write(f"elog/{v.name}/{t}", pair_rows(new), seq, True)
                    tables[self._log(t, v.name)], aux = [seg], aux + seg.rows
        aux += sum(s.rows for t, s in segs.items() if self._log(t) in tables)
        spent = 1000 * (time.perf_counter() - began)
        swap = self._commit(tables, schemas, state)
        self.store.remove(asked)
        return self._note("*", "*", "execute", sum(s.rows for s in segs.values()), sum(s.rows for s in segs.values()), aux, spent, swap)

    def execute_all(self, changes: list[ChangeSet], **options: object) -> Metric:
        """Several weakly minimal changes, one after the other, as one transaction: maintenance is paid once."""
        whole = ChangeSet({})
        for cs in changes:
            whole = whole.then(cs)
        return self.execute(whole, **{"assume_weak": True, **options})

    def _clipped(self, cs: ChangeSet, seq: int, asked: list[Segment]) -> ChangeSet:
        """Drops that exist.  They are written first, so their number is known: few are
        broadcast to the table's segments, which are neither merged nor shuffled."""
        out = {}
        for t, p in cs.parts.items():
            want = self.store.write(f"asked/{t}", bag.consolidate(p.dropped), seq)
            asked.append(want)
            none = not want.rows
            rows = self.store.read_segments(self.snap.schemas[t], [want])
            out[t] = Pair(rows if none else clip(rows, self.store.read(self.snap, t, merged=False), want.rows <= BROADCAST_ROWS), bag.counted(p.put))
        return ChangeSet(out)

    @staticmethod
    def _has_drops(p: Pair) -> bool:
        return p.dropped.limit(1).count() > 0

    def _deltas(self, v: View, parts: dict[str, Pair], when: str, segs: dict[str, Segment] | None = None) -> dict[str, Pair]:
        """Pair of the change of each table that holds the view."""
        return {h: self._delta(v, parts, when, segs, x) for h, x in v.held.items()}

    def _delta(self, v: View, parts: dict[str, Pair], when: str, segs: dict[str, Segment] | None = None, tree: Tree | None = None) -> Pair:
        """Pair of the change of the view, or of another tree over its tables; deltas are broadcast only if their rows have been counted."""
        tree = v.tree if tree is None else tree
        if v.mode == "signed":
            rows = sum(s.rows for t, s in (segs or {}).items() if t in parts) if segs is not None else self.log_rows(v.name)
            d = (signed_pre if when == "pre" else signed_post)(tree, parts, self.reader(merged=False), self.spark, 0 < rows <= BROADCAST_ROWS)
            if d is not None:
                return Pair.of(d)
            none = compile_tree(tree, self.reader(), self.spark).limit(0)
            return Pair(none, none)
        p = (pre_update_delta if when == "pre" else post_update_delta)(tree, parts, self.reader(), self.spark)
        return p.strong() if v.mode == "strong" else p

    def _wait_for(self, v: View, new: dict[str, Pair], seq: int, tables: dict[str, list[Segment]]) -> int:
        """Put the waiting change and what comes to it into ``tables``; rows that wait."""
        for h, p in new.items():
            both = compose(self._waiting(v.name, h), p, v.minimality)
            tables[self._wait(v.name, h)] = [self.store.write(self._wait(v.name, h), pair_rows(both), seq, True)]
        return sum(tables[self._wait(v.name, h)][0].rows for h in new)

    def _apply_into(self, v: View, new: dict[str, Pair], seq: int, tables: dict[str, list[Segment]]) -> int:
        """Put the view's new segments into ``tables``; rows applied."""
        return sum(self._apply_segments(v, h, [self.store.write(f"step/{v.name}{h}", pair_rows(p), seq, True)], seq, tables) for h, p in new.items())

    def _apply_segments(self, v: View, held: str, segs: list[Segment], seq: int, tables: dict[str, list[Segment]]) -> int:
        n = sum(s.rows for s in segs)
        name = self._mv(v.name, held)
        have = tables.get(name, self.snap.tables[name])
        if not n:
            return 0
        if v.storage == "merge_on_read":
            tables[name] = [*have, *(Segment(s.path, s.rows, True, seq) for s in segs)]
            return n
        change = self.store.read_segments(self.snap.schemas[name], segs)
        touched = {r[0] for r in with_bucket(change, v.buckets).select("__b").distinct().collect()}
        old = [s for s in have if s.buckets is None or touched & set(s.buckets)]
        rows = bag.consolidate(self.store.read_segments(self.snap.schemas[name], old).unionByName(change)).where(F.col(bag.N) > 0)
        tables[name] = [s for s in have if s not in old] + self.store.write_buckets(name, rows, v.buckets, seq)
        return n

    # maintenance

    def propagate(self, view: str) -> Metric:
        """Move the log into the waiting change; the view table is not touched."""
        v = self._need(view, ("combined",))
        began = time.perf_counter()
        logged, tables = self.log_rows(view), {}
        if logged:
            self._wait_for(v, self._deltas(v, self.log_pairs(view), "post"), self.snap.version + 1, tables)
        spent = 1000 * (time.perf_counter() - began)
        swap = self._commit({**tables, **self._emptied_log(v)}, None, {view: {**self.snap.state[view], "cursor": self.snap.version + 1, "propagated": self.clock}})
        return self._note(view, v.scenario, "propagate", logged, self.pending_rows(view), self.pending_rows(view), spent, swap)

    def partial_refresh(self, view: str) -> Metric:
        """Apply the waiting change; the log is not touched."""
        v = self._need(view, ("view_delta", "combined"))
        began = time.perf_counter()
        tables: dict[str, list[Segment]] = {}
        n = sum(self._apply_segments(v, h, self.snap.tables.get(self._wait(view, h), []), self.snap.version + 1, tables) for h in v.held)
        spent = 1000 * (time.perf_counter() - began)
        st = self.snap.state[view]
        # without a log nothing else is waiting: the view is the query as it is now
        shown = st["propagated"] if v.logs else self.clock
        swap = self._commit({**tables, **{self._wait(view, h): [] for h in v.held}}, None, {view: {**st, "shown": shown}})
        return self._note(view, v.scenario, "partial_refresh", n, n, 0, spent, swap)

    def refresh(self, view: str, order: str = "propagate_first") -> Metric:
        """Bring the view up to date."""
        v = self.views[view]
        if v.scenario == "immediate":
            return self._note(view, v.scenario, "refresh", 0, 0, 0, 0.0, 0.0)
        if v.scenario == "view_delta":
            m = self.partial_refresh(view)
            return self._note(view, v.scenario, "refresh", m.rows_in, m.rows_out, 0, m.ms_compute, m.ms_swap)
        if v.scenario == "combined" and order == "propagate_first":
            a, b = self.propagate(view), self.partial_refresh(view)
            return self._note(view, v.scenario, "refresh", a.rows_in, b.rows_out, 0, a.ms_compute + b.ms_compute, a.ms_swap + b.ms_swap)
        first = self.partial_refresh(view) if v.scenario == "combined" else None
        began = time.perf_counter()
        logged, tables, n = self.log_rows(view), {}, 0
        if logged and v.recompute_above is not None and logged > v.recompute_above * self._base_rows(v):
            for h, x in v.held.items():
                rows = bag.consolidate(compile_tree(x, self.reader(), self.spark)).where(F.col(bag.N) > 0)
                tables[self._mv(view, h)] = self.store.write_buckets(self._mv(view, h), rows, v.buckets, self.snap.version + 1)
                n += sum(s.rows for s in tables[self._mv(view, h)])
        elif logged:
            n = self._apply_into(v, self._deltas(v, self.log_pairs(view), "post"), self.snap.version + 1, tables)
        spent = 1000 * (time.perf_counter() - began)
        swap = self._commit({**tables, **self._emptied_log(v)}, None, {view: {"cursor": self.snap.version + 1, "shown": self.clock, "propagated": self.clock}})
        more = (first.rows_out, first.ms_compute, first.ms_swap) if first else (0, 0.0, 0.0)
        return self._note(view, v.scenario, "refresh", logged, n + more[0], 0, spent + more[1], swap + more[2])

    def _base_rows(self, v: View) -> int:
        return sum(s.rows for t in v.tables for s in self.snap.tables.get(t, []))

    def _emptied_log(self, v: View) -> dict[str, list[Segment]]:
        """Eager: the view's own log.  Lazy: segments that every other view has passed."""
        if v.log_kind == "eager":
            return {self._log(t, v.name): [] for t in v.tables}
        out = {}
        for t in v.tables:
            users = [w for w in self.views.values() if w.logs and w.log_kind == "lazy" and t in w.tables and w.name != v.name]
            low = min([self.snap.state[w.name]["cursor"] for w in users], default=self.snap.version + 1)
            out[self._log(t)] = [s for s in self.snap.tables.get(self._log(t), []) if s.seq > low]
        return out

    def _need(self, view: str, scenarios: tuple[str, ...]) -> View:
        v = self.views[view]
        if v.scenario not in scenarios:
            raise ValueError(f"{view} is kept as {v.scenario}, not {' or '.join(scenarios)}")
        return v

    def _note(self, view: str, scenario: str, op: str, rows_in: int, rows_out: int, aux: int, compute: float, swap: float) -> Metric:
        m = Metric(view, scenario, op, self.snap.version, rows_in, rows_out, aux, compute, swap)
        self.metrics.append(m)
        return m

    def tick(self, n: int = 1) -> None:
        """Advance the clock; policies act at each step."""
        for _ in range(n):
            now = self.clock + 1
            current = {v.name: {**self.snap.state[v.name], "shown": now, "propagated": now} for v in self.views.values() if v.scenario == "immediate"}
            self._commit(self._folded(), None, {**current, "clock": {"now": now}})
            for v in list(self.views.values()):
                if v.policy is not None:
                    v.policy.tick(self, v.name)

    def _folded(self) -> dict[str, list[Segment]]:
        """Base tables and merge-on-read views of too many segments, their small ones folded."""
        mine = [*self.base_tables(), *(self._mv(v.name, h) for v in self.views.values() if v.storage == "merge_on_read" for h in v.held)]
        return {t: self.store.folded(self.snap, t, self.SEGMENTS) for t in mine if len(self.snap.tables.get(t, [])) > self.SEGMENTS}

    # checks

    def check(self, view: str) -> dict[str, bool]:
        """The scenario's invariant and the subbag facts; True where they hold."""
        v = self.views[view]
        logs = self.log_pairs(view) if v.logs else {}
        then = compile_tree(rewind(v.tree, list(logs)), reader_with(self.reader(), logs), self.spark)
        rows, wait = self.view_rows(view), self.pending(view) if v.waits else None
        shown = rows if wait is None else rows.unionByName(bag.negate(wait.dropped)).unionByName(wait.put)
        out = {"invariant": bag.bag_equal(then, shown)}
        if wait is not None:
            out["drops_in_view"] = bag.is_subbag(wait.dropped, rows)
        if logs:
            out["puts_in_base"] = all(bag.is_subbag(p.put, self.store.read(self.snap, t)) for t, p in logs.items())
        return out

    def delta_rows(self, view: str) -> DataFrame:
        """The view change since its log began, drops negative."""
        return pair_rows(self._delta(self.views[view], self.log_pairs(view), "post"))

    def explain_delta(self, view: str) -> str:
        """Formatted plan of the view change since its log began."""
        rows = self.delta_rows(view)
        return rows._sc._jvm.PythonSQLUtils.explainString(rows._jdf.queryExecution(), "formatted")

    def stats(self) -> DataFrame:
        kind = "view string, scenario string, op string, seq long, rows_in long, rows_out long, aux_rows long, ms_compute double, ms_swap double"
        return self.spark.createDataFrame([tuple(asdict(m).values()) for m in self.metrics], kind)


def columns_of(engine: Engine, table: str) -> tuple[str, ...]:
    return tuple(bag.columns(engine.store.read(engine.snap, table)))


def assert_safe(engine: Engine, step: Callable[[], object], invariant: Callable[[], bool]) -> None:
    """An invariant that holds before a step holds after it."""
    assert invariant(), "the invariant does not hold before"
    step()
    assert invariant(), "the invariant does not hold after"


def assert_triple(before: Callable[[], bool], step: Callable[[], object], after: Callable[[], bool]) -> None:
    """Pre-condition, step, post-condition."""
    assert before(), "the pre-condition fails"
    step()
    assert after(), "the post-condition fails"


__all__ = ["Engine", "Metric", "View", "assert_safe", "assert_triple", "columns_of", "leaf_columns"]
