from __future__ import annotations

import random
from collections import Counter

import pytest
from model import apply, random_bag, random_change, random_tree, value

from deferview import policy as pol
from deferview.baselines import SuspendedTable, Unsupported, restricted_post_update, self_maintain
from deferview.engine import Engine, assert_safe, assert_triple
from deferview.operators import bag
from deferview.operators.change import ChangeSet, Pair
from deferview.plans.expr import Table
from deferview.sources.shared import scratch

R, S = Table("R", ("x",)), Table("S", ("x",))


def df(spark, b):
    return spark.createDataFrame([k for k, n in b.items() for _ in range(n)], "x string")


def bag_of(frame):
    return Counter(r[0] for r in frame.collect())


def golden(spark, **options):
    e = Engine(spark, scratch(spark, "t"))
    e.register("R", df(spark, {("a",): 3, ("b",): 1, ("c",): 2}))
    e.register("S", df(spark, {("a",): 1, ("d",): 1}))
    e.create_view("v", R.monus(S), **options)
    return e


def step(e, spark, **tables):
    cs = ChangeSet({})
    for name, (drop, put) in tables.items():
        cs = cs.merge(ChangeSet.of(name, df(spark, {(k,): n for k, n in drop.items()}), df(spark, {(k,): n for k, n in put.items()})))
    e.execute(cs)


def halves(p):
    return tuple(Counter({r[0]: r[1] for r in x.collect()}) for x in (p.dropped, p.put))


def test_golden_trace_of_the_combined_scenario(spark):
    e = golden(spark, scenario="combined", log_kind="eager", mode="weak")
    step(e, spark, R=({"b": 1}, {}), S=({}, {"b": 1}))
    assert halves(e.log_pairs("v")["R"]) == (Counter(b=1), Counter()) and halves(e.log_pairs("v")["S"]) == (Counter(), Counter(b=1))
    e.propagate("v")
    assert halves(e.pending("v")) == (Counter(b=1), Counter()) and bag_of(e.read("v")) == Counter(a=2, b=1, c=2)
    step(e, spark, R=({"c": 1}, {"a": 1, "b": 3}), S=({"a": 1}, {"c": 1}))
    assert halves(e.log_pairs("v")["R"]) == (Counter(c=1), Counter(a=1, b=3)) and all(e.check("v").values())
    e.partial_refresh("v")
    assert bag_of(e.read("v")) == Counter(a=2, c=2) and all(e.check("v").values())
    e.propagate("v")
    assert halves(e.pending("v")) == (Counter(c=2), Counter(a=2, b=2))
    step(e, spark, R=({"b": 1}, {}))
    e.propagate("v")
    assert halves(e.pending("v")) == (Counter(c=2), Counter(a=2, b=1)) and all(e.check("v").values())
    e.partial_refresh("v")
    assert bag_of(e.read("v")) == Counter(a=4, b=1)


@pytest.mark.parametrize(("kind", "rows"), [("weak", 7), ("strong", 5)])
def test_strong_waiting_change_is_smaller(spark, kind, rows):
    e = golden(spark, scenario="combined", mode="weak", minimality=kind)
    step(e, spark, R=({"b": 1}, {}), S=({}, {"b": 1}))
    e.propagate("v")
    step(e, spark, R=({"c": 1}, {"a": 1, "b": 3}), S=({"a": 1}, {"c": 1}))
    e.propagate("v")
    assert sum(sum(h.values()) for h in halves(e.pending("v"))) == rows
    e.partial_refresh("v")
    assert bag_of(e.read("v")) == Counter(a=4, b=2)


@pytest.mark.parametrize("options", [
    {"scenario": "immediate"}, {"scenario": "base_log"}, {"scenario": "base_log", "log_kind": "eager", "mode": "weak"}, {"scenario": "view_delta", "minimality": "strong"},
    {"scenario": "combined"}, {"scenario": "combined", "storage": "merge_on_read"},
])
def test_invariants_hold_after_every_step(spark, options):
    r = random.Random(str(options))
    state = {n: random_bag(r) for n in "RS"}
    tree = random_tree(r, 2)
    if not {"R", "S"} & {x for x in _names(tree)}:
        tree = R.monus(S)
    e = Engine(spark, scratch(spark, "t"))
    frame = lambda b: spark.createDataFrame([k for k, n in b.items() for _ in range(n)], "x int")
    for n in "RS":
        e.register(n, frame(state[n]))
    e.create_view("v", tree, **options)
    for i in range(3):
        change = random_change(r, state)
        state = apply(state, change)
        e.execute(ChangeSet({n: Pair(bag.counted(frame(d)), bag.counted(frame(p))) for n, (d, p) in change.items()}))
        assert all(e.check("v").values())
        if i == 1 and options["scenario"] == "combined":
            e.propagate("v")
            assert all(e.check("v").values())
    order = {"order": "partial_first"} if options["scenario"] == "combined" else {}
    e.refresh("v", **order)
    assert all(e.check("v").values())
    want = value(tree, state)
    assert Counter(tuple(x) for x in e.read("v").collect()) == want


def _names(t):
    return [t.name] if isinstance(t, Table) else [n for k in t.kids for n in _names(k)]


def test_policies_bound_the_lag(spark):
    e = golden(spark, scenario="combined", policy=pol.PropagateThenPartial(2, 6))
    lags = []
    for i in range(6):
        step(e, spark, R=({}, {f"n{i}": 1}))
        e.tick()
        lags.append(e.lag("v"))
    assert lags[-1] == 2 and bag_of(e.read("v"))["n3"] == 1 and "n4" not in bag_of(e.read("v"))
    with pytest.raises(ValueError, match="k < m"):
        pol.PropagateThenRefresh(3, 3)


def test_views_survive_a_restart(spark):
    e = golden(spark, scenario="combined", policy=pol.PropagateThenPartial(1, 2), minimality="strong")
    e.create_view("w", R.dedup().product(S.rename(x="y")).where("x <> y").project("x"), scenario="base_log", storage="merge_on_read", policy=pol.IdlePropagate(lambda now: True))
    step(e, spark, R=({"b": 1}, {"q": 2}))
    again = Engine(spark, e.store.root)
    assert again.views["v"] == e.views["v"] and again.views["w"].tree == e.views["w"].tree
    assert again.views["w"].policy is None  # a load probe is code and has to be given again
    again.tick()
    again.propagate("v")
    again.partial_refresh("v")
    again.refresh("w")
    assert bag_of(again.read("v")) == Counter(a=2, c=2, q=2) and all(again.check("w").values())
    last = Engine(spark, e.store.root)
    assert bag_of(last.read("v")) == Counter(a=2, c=2, q=2) and last.lag("v") == again.lag("v")


def test_a_failed_batch_is_taken_when_it_comes_again(spark, monkeypatch):
    from deferview.streaming.feed import handler

    e = golden(spark, scenario="base_log")
    batch = spark.createDataFrame([("q", "put"), ("b", "drop")], "x string, op string")
    take, execute = handler(e, "R"), e.execute
    monkeypatch.setattr(e, "execute", lambda *a, **k: (_ for _ in ()).throw(OSError("lost")))
    with pytest.raises(OSError, match="lost"):
        take(batch, 0)
    monkeypatch.setattr(e, "execute", execute)
    take(batch, 0)
    take(batch, 0)
    assert bag_of(e.read_base("R")) == Counter(a=3, c=2, q=1)
    assert Engine(spark, e.store.root).snap.state["feed"] == {"R": 0}


def test_view_delta_is_up_to_date_after_its_refresh(spark):
    e = golden(spark, scenario="view_delta")
    step(e, spark, R=({"b": 1}, {}))
    e.tick()
    assert e.lag("v") == 1
    e.refresh("v")
    assert e.lag("v") == 0 and bag_of(e.read("v")) == Counter(a=2, c=2)


def test_special_cases_of_the_combined_scenario(spark):
    """With an empty waiting change it is the base log, with an empty log the view delta."""
    log_only, wait_only = golden(spark, scenario="combined"), golden(spark, scenario="combined")
    base, delta = golden(spark, scenario="base_log"), golden(spark, scenario="view_delta")
    for e in (log_only, wait_only, base, delta):
        step(e, spark, R=({"b": 1}, {"q": 2}), S=({}, {"a": 1}))
    wait_only.propagate("v")
    assert not log_only.pending_rows("v") and not wait_only.log_rows("v")
    assert {n: halves(p) for n, p in log_only.log_pairs("v").items()} == {n: halves(p) for n, p in base.log_pairs("v").items()}
    assert halves(wait_only.pending("v")) == halves(delta.pending("v"))
    for e in (log_only, base):
        e.refresh("v", "partial_first") if e is log_only else e.refresh("v")
    wait_only.partial_refresh("v")
    delta.refresh("v")
    assert len({tuple(sorted(bag_of(e.read("v")).items())) for e in (log_only, wait_only, base, delta)}) == 1


def test_small_drops_do_not_shuffle_a_table_with_drop_segments(spark):
    from deferview.operators.change import clip

    e = Engine(spark, scratch(spark, "t"))
    e.register("T", spark.range(50_000).selectExpr("id % 5000 AS x"))
    gone = spark.createDataFrame([(1,), (1,), (9999,)], "x long")
    e.execute(ChangeSet.of("T", dropped=gone))
    e.execute(ChangeSet.of("T", dropped=gone.unionAll(gone.unionAll(gone.unionAll(gone.unionAll(gone.unionAll(gone)))))))
    assert Counter(r[0] for r in e.read_base("T").collect())[1] == 0 and e.read_base("T").count() == 50_000 - 10
    plan = clip(gone, e.store.read(e.snap, "T", merged=False), True)._jdf.queryExecution().executedPlan().toString()
    scan = plan[: plan.index("FileScan")]
    assert "BroadcastHashJoin" in scan and "SortMergeJoin" not in plan
    assert "Exchange" not in plan[plan.rindex("BroadcastHashJoin") : plan.index("FileScan")]


def test_small_segments_fold(spark):
    e = Engine(spark, scratch(spark, "t"))
    e.SEGMENTS = 6
    e.register("T", spark.range(1000).selectExpr("id AS x"))
    e.create_view("v", Table("T", ("x",)).where("x % 2 = 0"), scenario="combined", storage="merge_on_read", policy=pol.Periodic(1))
    for i in range(9):
        e.execute(ChangeSet.of("T", dropped=spark.createDataFrame([(i,)], "x long"), put=spark.createDataFrame([(5000 + i,)], "x long")), assume_weak=True)
        e.tick()
    assert len(e.snap.tables["T"]) <= 7 and any(s.rows == 1000 for s in e.snap.tables["T"])
    want = {*range(9, 1000), *range(5000, 5009)}
    assert {r.x for r in e.read_base("T").collect()} == want and {r.x for r in e.read("v").collect()} == {x for x in want if x % 2 == 0}


def test_sql_views_leave_the_sessions_own_views(spark):
    spark.range(3).createOrReplaceTempView("R")
    e = golden(spark, scenario="combined")
    e.create_view("s", "SELECT x FROM R", scenario="combined")
    assert spark.table("R").count() == 3 and not spark.catalog.tableExists("S")
    spark.catalog.dropTempView("R")


def test_only_base_tables_are_for_users(spark):
    e = golden(spark, scenario="combined")
    with pytest.raises(PermissionError):
        e.execute(ChangeSet.of("mv/v", put=df(spark, {("a",): 1})))
    with pytest.raises(ValueError, match="differ"):
        e.execute(ChangeSet.of("R", put=spark.createDataFrame([(1,)], "x int")))
    with pytest.raises(ValueError, match="deterministic"):
        e.create_view("bad", R.where("rand() < 0.5"))


def test_a_crash_between_write_and_commit_leaves_the_last_version(spark):
    e = golden(spark, scenario="base_log")
    e.store.write("change/R", df(spark, {("z",): 1}))
    again = Engine(spark, e.store.root)
    assert again.snap.version == e.snap.version and bag_of(again.read_base("R")) == Counter(a=3, b=1, c=2)
    late = Engine(spark, e.store.root)
    step(e, spark, R=({}, {"q": 1}))
    with pytest.raises(RuntimeError, match="another writer"):
        late.register("T", df(spark, {("z",): 1}))


def test_frozen_versions_and_vacuum(spark):
    e = golden(spark, scenario="combined")
    at = e.freeze()
    step(e, spark, R=({}, {"q": 1}))
    e.refresh("v")
    e.store.vacuum()
    assert bag_of(e.read("v", as_of=at)) == Counter(a=2, b=1, c=2) and bag_of(e.read("v"))["q"] == 1
    e.snap = e.store.compact(e.snap, "R")
    assert bag_of(e.read_base("R"))["q"] == 1


def test_one_lazy_log_serves_views_by_cursor(spark):
    e = golden(spark, scenario="combined")
    e.create_view("w", R.dedup(), scenario="base_log")
    step(e, spark, R=({"a": 1}, {"q": 1}))
    e.propagate("v")
    assert e.log_rows("v") == 0 and e.log_rows("w") == 2
    e.refresh("w")
    assert bag_of(e.read("w")) == Counter(a=1, b=1, c=1, q=1)
    assert not e.snap.tables["log/R"]


def test_safety_helpers(spark):
    e = golden(spark, scenario="base_log")
    assert_safe(e, lambda: step(e, spark, R=({}, {"q": 1})), lambda: e.check("v")["invariant"])
    assert_triple(lambda: e.log_rows("v") > 0, lambda: e.refresh("v"), lambda: e.log_rows("v") == 0)


def test_baselines_refuse_what_they_cannot_keep(spark):
    p = {"R": Pair(bag.counted(df(spark, {("a",): 1})), bag.counted(df(spark, {("z",): 1})))}
    read = lambda n: bag.counted(df(spark, {("a",): 2}))
    with pytest.raises(Unsupported):
        restricted_post_update(R.monus(S), p, read, spark)
    with pytest.raises(Unsupported, match="self-join"):
        restricted_post_update(R.join(R.rename(x="y"), "x = y"), p, read, spark)
    with pytest.raises(Unsupported):
        self_maintain(R.join(S.rename(x="y"), "x = y"), p, spark)
    assert halves(self_maintain(R.where("x <> 'a'"), p, spark)) == (Counter(), Counter(z=1))
    t = SuspendedTable(df(spark, {("a",): 2}))
    t.execute(p["R"])
    assert bag_of(bag.to_expanded(t.read())) == Counter(a=1, z=1)
    t.flush()
    assert t.wait is None and bag_of(bag.to_expanded(t.read())) == Counter(a=1, z=1)


def test_sql_views(spark):
    e = golden(spark, scenario="combined")
    e.create_view("s", "SELECT DISTINCT r.x FROM R r JOIN S s ON r.x = s.x WHERE r.x <> 'zz' UNION ALL SELECT x FROM S", scenario="combined")
    e.create_view("t", "SELECT x FROM R EXCEPT ALL SELECT x FROM S", scenario="base_log")
    step(e, spark, R=({"a": 3}, {"d": 2}))
    e.refresh("s")
    e.refresh("t")
    assert bag_of(e.read("s")) == Counter(a=1, d=2) and bag_of(e.read("t")) == Counter(b=1, c=2, d=1)
    from deferview.plans.frontend_sql import UnsupportedView

    with pytest.raises(UnsupportedView):
        e.create_view("u", "SELECT x, count(*) AS n FROM R GROUP BY x")


def test_small_deltas_do_not_shuffle_the_base(spark, sf):
    from deferview import workloads as w

    e = w.build(spark, sf, scratch(spark, "t"), w.w1e(), "E3", scenario="base_log")
    e.execute(w.change(spark, sf, "E3"))
    plan = e.explain_delta("v")
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan


def test_measures_and_invariants(spark):
    from deferview.functions import invariants, measures

    e = golden(spark, scenario="combined")
    step(e, spark, R=({"b": 1}, {"q": 2}), S=({}, {"b": 1}))
    assert invariants.holds(e, "v") and invariants.log_is_minimal(e, "v") and not invariants.up_to_date(e, "v")
    kept = measures.auxiliary(e, "v")
    assert kept["rows"] == 3 and kept["bytes"] > 0
    e.propagate("v")
    step(e, spark, R=({"a": 1}, {}))
    e.partial_refresh("v")
    assert invariants.shows_propagated_state(e, "v") and measures.wrong_tuples(e, "v") == 1
    e.refresh("v")
    assert invariants.up_to_date(e, "v") and measures.wrong_tuples(e, "v") == 0
    assert measures.overhead(e)["aux_rows"] > 0 and measures.downtime(e)["rows"] == 1 and measures.propagation(e)["rows"] > 0


def test_aggregates_follow_signed_changes(spark):
    from deferview.functions import aggregates as agg

    old = spark.createDataFrame([("a", 1), ("a", 5), ("b", 3), ("c", None)], "k string, v int")
    change = spark.createDataFrame([("a", 5, -1), ("a", 2, 1), ("b", 3, -1), ("d", 9, 2)], "k string, v int, __n bigint")
    new = bag.to_expanded(bag.counted(old).unionByName(change))
    assert bag.bag_equal(agg.apply_sums(agg.sums(old, ["k"], ["v"]), agg.sums(change, ["k"], ["v"]), ["k"]).fillna(0), agg.sums(new, ["k"], ["v"]).fillna(0))
    got = agg.refresh_extremes(agg.extremes(old, ["k"], "v"), change, new, ["k"], "v")
    assert bag.bag_equal(got, agg.extremes(new, ["k"], "v"))
