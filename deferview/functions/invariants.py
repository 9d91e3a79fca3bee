"""The scenarios' invariants as functions of an engine; each is True where it holds."""

from __future__ import annotations

from deferview.engine import Engine
from deferview.operators import bag
from deferview.operators.change import log_is_weak, reader_with, rewind
from deferview.plans.expr import compile_tree


def holds(engine: Engine, view: str) -> bool:
    """Everything that the view's scenario promises between steps."""
    return all(engine.check(view).values())


def up_to_date(engine: Engine, view: str) -> bool:
    return bag.bag_equal(compile_tree(engine.views[view].tree, engine.reader(), engine.spark), engine.view_rows(view))


def log_is_minimal(engine: Engine, view: str) -> bool:
    return log_is_weak(engine.log_pairs(view), engine.reader())


def shows_propagated_state(engine: Engine, view: str) -> bool:
    """After a partial refresh: the view is the query in the state that the log goes back to."""
    logs = engine.log_pairs(view)
    then = compile_tree(rewind(engine.views[view].tree, list(logs)), reader_with(engine.reader(), logs), engine.spark)
    return bag.bag_equal(then, engine.view_rows(view))
