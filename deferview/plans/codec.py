"""Query trees and policies as plain data, so that a catalogue can be written down and read again."""

from __future__ import annotations

from dataclasses import asdict, fields, is_dataclass

from deferview import policy as policies
from deferview.plans import expr
from deferview.plans.expr import Const, Tree

_NODES = {c.__name__: c for c in (expr.Empty, expr.Const, expr.Table, expr.Filter, expr.Project, expr.Dedup, expr.Plus, expr.Monus, expr.Rule, expr.Product)}


def tree_to_data(t: Tree) -> dict:
    """Node type and fields; constants keep their rows."""
    out = {"node": type(t).__name__}
    for f in fields(t):
        x = getattr(t, f.name)
        out[f.name] = tree_to_data(x) if isinstance(x, Tree) else x
    return out


def _tuples(x: object) -> object:
    return tuple(map(_tuples, x)) if isinstance(x, (list, tuple)) else x


def tree_from_data(d: dict) -> Tree:
    kind = _NODES[d["node"]]
    return kind(**{k: tree_from_data(x) if isinstance(x, dict) else _tuples(x) for k, x in d.items() if k != "node"})


def constants_are_plain(t: Tree) -> bool:
    """Whether the constants of a tree survive being written as JSON."""
    plain = (str, int, float, bool, type(None))
    here = not isinstance(t, Const) or all(isinstance(x, plain) for row in t.rows for x in row)
    return here and all(constants_are_plain(k) for k in t.kids)


def policy_to_data(p: object) -> dict | None:
    """Name and fields; a policy that holds a function (a load probe) has to be given again after a restart."""
    if p is None or not is_dataclass(p) or any(callable(x) for x in vars(p).values()):
        return None
    return {"policy": type(p).__name__, **asdict(p)}


def policy_from_data(d: dict | None) -> object:
    return getattr(policies, d["policy"])(**{k: x for k, x in d.items() if k != "policy"}) if d else None
