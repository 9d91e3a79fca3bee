"""Brute-force model of the bag algebra: a bag is a Counter of tuples."""

from __future__ import annotations

import random
from collections import Counter
from collections.abc import Callable

from deferview.plans.expr import Const, Dedup, Empty, Filter, Monus, Plus, Product, Project, Rule, Table, Tree

Bag = Counter


def monus(a: Bag, b: Bag) -> Bag:
    return Counter({k: n - b[k] for k, n in a.items() if n > b[k]})


def holds(pred: str, env: dict) -> bool:
    """A predicate of random trees: SQL's null-safe equality, AND, or plain Python."""
    return all(eval(p.replace("`", "").replace("<=>", "==").replace(" = ", " == "), {}, env) for p in pred.split(" AND "))


def value(t: Tree, state: dict[str, Bag], memo: dict | None = None) -> Bag:
    """Value of a tree; a node that stands several times is evaluated once."""
    memo = {} if memo is None else memo
    if id(t) not in memo:
        memo[id(t)] = t, _value(t, lambda x: value(x, state, memo), state)
    return memo[id(t)][1]


def _value(t: Tree, of: Callable[[Tree], Bag], state: dict[str, Bag]) -> Bag:
    if isinstance(t, Empty):
        return Counter()
    if isinstance(t, Const):
        return Counter(t.rows)
    if isinstance(t, Table):
        return state[t.name]
    if isinstance(t, Filter):
        return Counter({k: n for k, n in of(t.of).items() if holds(t.pred, dict(zip(t.cols, k, strict=True)))})
    if isinstance(t, Project):
        out: Bag = Counter()
        for k, n in of(t.of).items():
            env = dict(zip(t.of.cols, k, strict=True))
            out[tuple(eval(e.replace("`", ""), {}, env) for _, e in t.items)] += n
        return out
    if isinstance(t, Dedup):
        return Counter(dict.fromkeys(of(t.of), 1))
    if isinstance(t, Plus):
        return of(t.a) + of(t.b)
    if isinstance(t, Monus):
        return monus(of(t.a), of(t.b))
    if isinstance(t, Rule):
        a, b = of(t.a), of(t.b)
        return {"min": a & b, "max": a | b, "wipe": Counter({k: n for k, n in a.items() if not b[k]})}[t.rule]
    if isinstance(t, Product):
        out = Counter()
        for k, n in of(t.a).items():
            for j, m in of(t.b).items():
                if t.on is None or holds(t.on, dict(zip(t.cols, k + j, strict=True))):
                    out[k + j] += n * m
        return out
    raise TypeError(t)


def random_bag(r: random.Random) -> Bag:
    return +Counter({(x,): r.randint(0, 3) for x in range(3)})


def random_tree(r: random.Random, depth: int, cases: int = 0) -> Tree:
    """Trees over R and S with every operator; with ``cases``, over as many pairs of tables at once, told apart by column c."""
    cols = ("c", "x") if cases else ("x",)
    if depth == 0 or r.random() < 0.15:
        rows = ((1,), (1,), (2,))
        const = Const(tuple((c, *x) for c in range(cases) for x in rows), "c int, x int") if cases else Const(rows, "x int")
        return r.choice([Table("R", cols), Table("S", cols), const])
    sub = lambda: random_tree(r, depth - 1, cases)
    kind = r.randrange(9)
    if kind == 0:
        return sub().where(f"x != {r.randint(0, 2)}")
    if kind == 1:
        return sub().project(*cols[:-1], ("x", r.choice(["x % 2", "x", "2 - x"])))
    if kind == 2:
        return sub().dedup()
    if kind == 3:
        return sub().plus(sub())
    if kind == 4:
        return sub().monus(sub())
    if kind == 5 and cases:
        return sub().join(sub().rename(c="d", x="y"), "c = d AND x != y").project("c", "x")
    if kind == 5:
        return sub().product(sub().rename(x="y")).where("x != y").project("x")
    if kind == 6:
        return sub().bag_min(sub())
    if kind == 7:
        return sub().bag_max(sub())
    return sub().wipe(sub())


def random_change(r: random.Random, state: dict[str, Bag]) -> dict[str, tuple[Bag, Bag]]:
    """Weakly minimal changes of some tables."""
    out = {}
    for n in r.choice([["R"], ["S"], ["R", "S"]]):
        drop = +Counter({k: r.randint(0, c) for k, c in state[n].items()})
        out[n] = (drop, random_bag(r))
    return out


def apply(state: dict[str, Bag], change: dict[str, tuple[Bag, Bag]]) -> dict[str, Bag]:
    return {n: monus(b, change[n][0]) + change[n][1] if n in change else b for n, b in state.items()}
