from __future__ import annotations

import random
from collections import Counter

import pytest
from model import apply, monus, random_bag, random_change, random_tree, value

from deferview.operators import bag
from deferview.operators.change import (
    ChangeSet, Pair, apply_pair, backward, compose_strong, compose_weak, foresee, forward, invert, leaf_columns, log_is_weak, log_records, normalise, reader_with, rewind,
)
from deferview.operators.delta import differentiate, view_pair
from deferview.plans.expr import Const, Empty, Table, compile_tree, rebuild, simplify, substitute, tables_of


def df(spark, b, schema="x int"):
    rows = [(*k, n) for k, n in b.items()]
    return spark.createDataFrame(rows, f"{schema}, __n bigint")


def got(frame):
    out = Counter()
    for row in bag.consolidate(bag.counted(frame)).collect():
        out[tuple(row)[:-1]] += row[-1]
    return out


def test_random_trees_compile_to_the_model(spark):
    r = random.Random(1)
    for _ in range(8):
        state, tree = {"R": random_bag(r), "S": random_bag(r)}, random_tree(r, 3)
        assert got(compile_tree(tree, lambda n, s=state: df(spark, s[n]), spark)) == value(tree, state)
        assert value(simplify(tree), state) == value(tree, state)


@pytest.mark.parametrize("mode", ["weak", "strong"])
@pytest.mark.parametrize("when", ["pre", "post"])
def test_differentiation_of_random_trees(mode, when):
    """5,000 trees of depth 4 with their changes; both halves evaluated in the model."""
    r = random.Random(f"{mode} {when}")  # seeded by the text itself, equal in every process
    for i in range(5000):
        state, tree = {"R": random_bag(r), "S": random_bag(r)}, random_tree(r, 4)
        change = random_change(r, state)
        after = apply(state, change)
        names = [n for n in change if n in tables_of(tree)]
        d = differentiate(tree, (forward if when == "pre" else backward)(names, leaf_columns(tree)), fold=i % 4 > 0)
        lost, gained = (d.lost, d.gained) if when == "pre" else (d.gained, d.lost)
        env = {**(state if when == "pre" else after), **{f"{n}#{side}": h for n, p in change.items() for side, h in zip(("dropped", "put"), p, strict=True)}}
        memo = {}
        drop, put = value(lost, env, memo), value(gained, env, memo)
        if mode == "strong":
            both = drop & put
            drop, put = drop - both, put - both
            assert not drop & put
        old, new = value(tree, state), value(tree, after)
        assert monus(old, drop) + put == new, (i, tree)
        assert not monus(drop, old), (i, tree)


@pytest.mark.parametrize("when", ["pre", "post"])
def test_signed_differentiation_of_many_states_in_one_job(spark, when):
    """Thousands of random states and changes, 1,250 for each of four trees, told apart by a column."""
    r = random.Random(f"many signed {when}")
    for _ in range(4):
        cases, tree = 1250, random_tree(r, 3, 1250)
        while len(set(tables_of(tree))) < 2 or not 2 <= len(tables_of(tree)) <= 4:
            tree = random_tree(r, 3, cases)
        state, change = {"R": Counter(), "S": Counter()}, {"R": (Counter(), Counter()), "S": (Counter(), Counter())}
        for c in range(cases):
            one = {"R": random_bag(r), "S": random_bag(r)}
            mark = lambda b, c=c: Counter({(c, *k): n for k, n in b.items()})
            for n, b in one.items():
                state[n] += mark(b)
            for n, halves in random_change(r, one).items():
                for whole, half in zip(change[n], halves, strict=True):
                    whole.update(mark(half))
        after = apply(state, change)
        frames = {k: df(spark, b, "c int, x int").cache() for k, b in {"R": state["R"], "S": state["S"], "R2": after["R"], "S2": after["S"]}.items()}
        parts = {n: Pair(df(spark, d, "c int, x int"), df(spark, p, "c int, x int")) for n, (d, p) in change.items()}
        read = lambda n, f=frames: f[n if when == "pre" else f"{n}2"]
        p = view_pair("signed", when, tree, parts, read, spark)
        lost, gained = got(p.dropped), got(p.put)
        old, new = value_by_case(tree, state, cases), value_by_case(tree, after, cases)
        assert monus(old, lost) + gained == new, tree
        assert not monus(lost, old) and not lost & gained


def value_by_case(tree, state, cases):
    """The model's value, case by case: products then stay small."""
    split = {n: [Counter() for _ in range(cases)] for n in state}
    for n, b in state.items():
        for k, m in b.items():
            split[n][k[0]][k] = m
    out = Counter()
    for c in range(cases):
        out += value(only_case(tree, c), {n: s[c] for n, s in split.items()})
    return out


def only_case(tree, c):
    if isinstance(tree, Const):
        return Const(tuple(x for x in tree.rows if x[0] == c), tree.schema)
    return rebuild(tree, lambda k: only_case(k, c))


def test_past_and_future(spark):
    r = random.Random(7)
    for _ in range(4):
        state, tree = {"R": random_bag(r), "S": random_bag(r)}, random_tree(r, 2)
        change = random_change(r, state)
        after = apply(state, change)
        parts = {n: Pair(df(spark, d), df(spark, p)) for n, (d, p) in change.items()}
        now = lambda n, s=after: df(spark, s[n])
        then = lambda n, s=state: df(spark, s[n])
        assert got(compile_tree(rewind(tree, list(parts)), reader_with(now, parts), spark)) == value(tree, state)
        assert got(compile_tree(foresee(tree, list(parts)), reader_with(then, parts), spark)) == value(tree, after)
        assert log_records(parts, then, now) and log_is_weak(parts, now)


def test_composition_and_inversion(spark):
    r = random.Random(3)
    for _ in range(8):
        s0 = {"R": random_bag(r)}
        c1 = {"R": random_change(r, {"R": s0["R"], "S": Counter()}).get("R", (Counter(), Counter()))}
        s1 = apply(s0, c1)
        c2 = {"R": random_change(r, {"R": s1["R"], "S": Counter()}).get("R", (Counter(), Counter()))}
        s2 = apply(s1, c2)
        p, q = (Pair(df(spark, c["R"][0]), df(spark, c["R"][1])) for c in (c1, c2))
        for f in (compose_weak, compose_strong):
            assert got(apply_pair(df(spark, s0["R"]), f(p, q))) == s2["R"]
        strong = compose_strong(p, q)
        assert not got(strong.dropped) & got(strong.put)
        assert got(apply_pair(df(spark, s1["R"]), invert(df(spark, s0["R"]), p))) == s0["R"]


def test_over_deletion_is_clipped(spark):
    o = spark.createDataFrame([(1,), (1,), (2,)], "x int")
    cs = ChangeSet.of("o", spark.createDataFrame([(1,)] * 3 + [(9,)], "x int"), spark.createDataFrame([(1,)], "x int"))
    weak, strong = (normalise(cs, lambda _: o, m).parts["o"] for m in ("weak", "strong"))
    assert got(weak.dropped) == Counter({(1,): 2}) and got(weak.put) == Counter({(1,): 1})
    assert got(strong.dropped) == Counter({(1,): 1}) and not got(strong.put)


def test_lookalikes_nulls_and_floats(spark):
    a = spark.createDataFrame([(1, None), (1, None), (2, "x"), (2, "x"), (3, "z")], "k int, v string")
    b = spark.createDataFrame([(1, None), (2, "x"), (9, "q")], "k int, v string")
    assert (bag.monus(a, b).count(), a.subtract(b).count(), bag.wipe(a, b).count()) == (3, 1, 1)
    assert got(bag.bag_max(a, b)) == Counter({(1, None): 2, (2, "x"): 2, (3, "z"): 1, (9, "q"): 1})
    f = spark.createDataFrame([(float("nan"),), (float("nan"),), (-0.0,), (0.0,)], "x double")
    assert sorted(r["__n"] for r in bag.consolidate(bag.counted(f)).collect()) == [2, 2]


def test_maps_work_in_counted_form(spark):
    m = spark.sql("SELECT map('a', 1) AS m UNION ALL SELECT map('a', 1)")
    one = spark.sql("SELECT map('a', 1) AS m")
    assert [r["__n"] for r in bag.monus(bag.counted(m), bag.counted(one)).collect()] == [1]


def test_converters_and_heavy_tuples(spark):
    c = spark.createDataFrame([(1, 2), (1, 1), (2, 5), (2, -5), (3, 10**9)], "x int, __n bigint")
    assert got(c) == Counter({(1,): 3, (3,): 10**9})
    small = c.where("x < 3")
    assert sorted(r[0] for r in bag.to_expanded(small).collect()) == [1, 1, 1]


def test_substitution_is_simultaneous():
    t = Table("a", ("k",)).monus(Table("b", ("k",)))
    s = substitute(t, {"a": Table("b", ("k",)), "b": Table("a", ("k",))})
    assert (s.a.name, s.b.name) == ("b", "a")


def test_equal_names_are_refused():
    with pytest.raises(ValueError, match="both sides"):
        Table("a", ("k",)).product(Table("b", ("k",)))


def test_empty_operands_fold_away():
    none, t = Empty("k int"), Table("t", ("k",))
    assert simplify(t.plus(none)) is t or simplify(t.plus(none)) == t
    assert isinstance(simplify(none.product(Table("u", ("j",)))), Empty)
