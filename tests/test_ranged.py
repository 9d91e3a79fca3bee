"""Range joins: the same bags as by a condition on all pairs, without a shuffle of pairs."""

from __future__ import annotations

import pytest
from deferview import queries as q
from deferview.engine import Engine
from deferview.operators import bag, ranged
from deferview.operators.change import ChangeSet, apply_pair
from deferview.operators.delta import signed_pre, updated
from deferview.plans.expr import Table, compile_merged, compile_tree

ON = "g = h AND y - x BETWEEN -1 AND 1"
L, R = "a long, g string, x int", "b long, h string, y int"
LEFT = [(1, "u", 5), (1, "u", 5), (1, "v", 6), (2, "u", 7), (3, None, 5), (4, "u", None), (None, "u", 2147483647), (5, "u", -2147483648), (6, "v", 6)]
RIGHT = [(1, "u", 6), (1, "u", 4), (2, "v", 6), (2, "v", 6), (3, "u", 2147483646), (4, "u", -2147483647), (None, "u", 5), (6, "v", None)]


def tree():
    return Table("l", ("a", "g", "x")).join(Table("r", ("b", "h", "y")), ON).project("a", "b")


def truth(left, right):
    out = {}
    for a, g, x in left:
        for b, h, y in right:
            if g is not None and g == h and None not in (x, y) and -1 <= y - x <= 1:
                out[a, b] = out.get((a, b), 0) + 1
    return out


def held(df):
    rows = [tuple(r) for r in df.collect()]
    assert len({r[:-1] for r in rows}) == len(rows)
    return {r[:-1]: r[-1] for r in rows}


def test_merged_range_join_equals_all_pairs(spark):
    read = {"l": spark.createDataFrame(LEFT, L), "r": spark.createDataFrame(RIGHT, R)}.get
    assert held(compile_merged(tree(), read, spark)) == truth(LEFT, RIGHT)
    assert held(bag.consolidate(compile_tree(tree(), read, spark))) == truth(LEFT, RIGHT)


@pytest.mark.parametrize("when", ["pre", "post"])
def test_changes_of_a_range_join_equal_recomputation(spark, when):
    gone, come = [(1, "u", 5), (2, "u", 7)], [(1, "u", 5), (2, "v", 5), (7, "u", 5)]
    new = [*LEFT, *come]
    for x in gone:
        new.remove(x)
    old = {"l": bag.counted(spark.createDataFrame(LEFT, L)), "r": bag.counted(spark.createDataFrame(RIGHT, R))}
    cs = ChangeSet.of("l", spark.createDataFrame(gone, L), spark.createDataFrame(come, L)).merge(ChangeSet.of("r", put=spark.createDataFrame([(9, "u", 6)], R)))
    after = lambda n: apply_pair(old[n], cs.parts[n])
    then, now = truth(LEFT, RIGHT), truth(new, [*RIGHT, (9, "u", 6)])
    assert held(updated(tree(), cs.parts, when, old.get, after, spark)) == now
    change = {k: n for k in {*then, *now} if (n := now.get(k, 0) - then.get(k, 0))}
    assert held(signed_pre(tree(), cs.parts, old.get, spark)) == change


def test_pairs_of_a_range_join_meet_by_equal_keys_only(spark, sf):
    plan = q.QUERIES["bag_theta_join"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "__bin" in plan


#: One key on both sides: 100 rows each, all of which meet; and a few that stand in several rows or near each other.
MANY = [(i, "u", 1 + i % 2) for i in range(100)], [(i, "u", 1 + i % 2) for i in range(100)]
GONE, COME = [(1, "u", 5), (2, "u", 7)], [(1, "u", 6), (1, "u", 6), (1, "v", 7), (2, "v", 5), (7, "u", 5)]


def kept(spark, path, scenario, left=LEFT, right=RIGHT, **options):
    e = Engine(spark, str(path))
    e.register("l", spark.createDataFrame(left, L))
    e.register("r", spark.createDataFrame(right, R))
    e.create_view("v", tree(), scenario=scenario, **options)
    return e


def changed(spark, e, left=LEFT, right=RIGHT, gone=GONE, come=COME):
    """One transaction on both tables; the view's bag after it."""
    put = [(9, "u", 6), (1, "v", 7)]
    e.execute(ChangeSet.of("l", spark.createDataFrame(gone, L), spark.createDataFrame(come, L)).merge(ChangeSet.of("r", put=spark.createDataFrame(put, R))))
    new = [*left, *come]
    for x in gone:
        new.remove(x)
    return truth(new, [*right, *put])


def stored(e, kind):
    return sum(s.rows for n, segs in e.snap.tables.items() if n.startswith(f"{kind}/v") for s in segs)


@pytest.mark.parametrize("run", [1, 2, 1024])
def test_pairs_of_merged_operands_equal_all_pairs(spark, monkeypatch, run):
    monkeypatch.setattr(ranged, "RUN", run)
    left, right = [*LEFT, (1, "u", 6), (6, "v", 5)], [*RIGHT, (6, "v", 6), (6, "v", 5), (1, "u", 5)]
    x, y = (bag.merged(bag.consolidate(bag.counted(spark.createDataFrame(r, k)))) for r, k in ((left, L), (right, R)))
    for keep in (("a", "b"), ("b", "a"), ("a",), ("b", "h")):
        want = {}
        for (a, b, h), n in _triples(left, right).items():
            k = tuple({"a": a, "b": b, "h": h}[c] for c in keep)
            want[k] = want.get(k, 0) + n
        assert held(ranged.pairs(x, y, ON, keep)) == want


def _triples(left, right):
    out = {}
    for a, g, x in left:
        for (_, b), n in truth([(a, g, x)], right).items():
            out[a, b, g] = out.get((a, b, g), 0) + n
    return out


def test_frequent_keys_are_spread_over_tasks(spark):
    x, y = (spark.createDataFrame([(i, "u", 5) for i in range(3000)], k).withColumn(bag.N, ranged.F.lit(1).cast("long")) for k in (L, R))
    got = ranged.pairs(x, y, ON, ("a", "b"))
    parts = [r["count"] for r in got.groupBy(ranged.F.spark_partition_id()).count().collect()]
    assert sum(parts) == 9_000_000 and len(parts) > 1


def test_only_equalities_and_one_range_have_factors():
    cols = ("a", "g", "x"), ("b", "h", "y")
    assert ranged.keys("h = g AND y - x BETWEEN -1 AND 1", *cols) == ([("g", "h")], "y", "x", -1, 1)
    for on in ("g = h", "g = h AND a < b AND y - x BETWEEN 0 AND 1", "g = a AND y - x BETWEEN 0 AND 1", "g = h AND y - b BETWEEN 0 AND 1", "g = h AND 1 + y - x BETWEEN 0 AND 1", "g = h AND y - x BETWEEN 0 AND 1 + a"):
        assert ranged.keys(on, *cols) is None, on


@pytest.mark.parametrize("storage", ["copy_on_write", "merge_on_read"])
def test_base_log_of_a_range_join_stores_no_pairs(spark, tmp_path, storage):
    e = kept(spark, tmp_path / "few", "base_log", storage=storage)
    assert held(e.view_rows("v")) == truth(LEFT, RIGHT)
    now = changed(spark, e)
    assert held(e.view_rows("v")) == truth(LEFT, RIGHT) and all(e.check("v").values())
    old = e.freeze()
    e.refresh("v")
    assert held(e.view_rows("v")) == now and all(e.check("v").values()) and e.log_rows("v") == 0
    again = Engine(spark, str(tmp_path / "few"))  # another engine on the same folder
    assert held(again.view_rows("v")) == now and held(again.view_rows("v", again.store.current(old))) == truth(LEFT, RIGHT)
    many = kept(spark, tmp_path / "many", "base_log", *MANY, storage=storage)
    assert stored(many, "mv") == 200 and len(held(many.view_rows("v"))) == 10_000


@pytest.mark.parametrize("minimality", ["weak", "strong"])
def test_waiting_change_of_a_range_join_stores_no_pairs(spark, tmp_path, minimality):
    e = kept(spark, tmp_path / "few", "combined", minimality=minimality)
    now, then = changed(spark, e), truth(LEFT, RIGHT)
    e.propagate("v")
    assert held(e.view_rows("v")) == then and all(e.check("v").values())
    p = e.pending("v")
    assert held(p.dropped) == {k: then[k] - now.get(k, 0) for k in then if then[k] > now.get(k, 0)}
    assert held(p.put) == {k: now[k] - then.get(k, 0) for k in now if now[k] > then.get(k, 0)}
    e.execute(ChangeSet.of("l", spark.createDataFrame(COME, L), spark.createDataFrame(GONE, L)))  # the way back, left operand only
    e.propagate("v")
    e.partial_refresh("v")
    assert held(e.view_rows("v")) == truth(LEFT, [*RIGHT, (9, "u", 6), (1, "v", 7)]) and e.pending_rows("v") == 0 and e.lag("v") == 0
    many = kept(spark, tmp_path / "many", "combined", *MANY, minimality=minimality)
    many.execute(ChangeSet.of("l", spark.createDataFrame(MANY[0], L)))
    many.propagate("v")
    assert stored(many, "vdelta") == 100
    many.partial_refresh("v")
    assert held(many.view_rows("v")) == {}


def test_immediate_range_join_stores_no_pairs(spark, tmp_path):
    e = kept(spark, tmp_path / "few", "immediate")
    assert held(e.view_rows("v")) == truth(LEFT, RIGHT)
    now = changed(spark, e)
    assert held(e.view_rows("v")) == now
    assert all(e.check("v").values())
    many = kept(spark, tmp_path / "many", "immediate", *MANY)
    assert many.execute(ChangeSet.of("l", put=spark.createDataFrame([(100, "u", 1)], L))).aux_rows == 1
    assert stored(many, "mv") == 201 and len(held(many.view_rows("v"))) == 10_100
