"""View definitions by SQL text, lowered from Spark's analyzed plan to query trees.

The plan is walked through the JVM objects behind a DataFrame, which are no stable
API; this file is the only one that does so.  Supported: project, filter, inner and
cross joins, DISTINCT, UNION ALL, EXCEPT [ALL], INTERSECT [ALL].
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from deferview.plans.expr import Dedup, Filter, Monus, Plus, Product, Project, Rule, Table, Tree


class UnsupportedView(ValueError):
    """A plan node outside the bag algebra."""


def _seq(s: object) -> list:
    return [s.apply(i) for i in range(s.size())]


def _name(attr: object) -> str:
    return f"{attr.name()}_{attr.exprId().id()}"


def _sql(expr: object, inputs: list) -> str:
    """SQL of an expression with its attributes under their unique names."""
    text = expr.sql()
    for a in sorted(inputs, key=lambda a: -len(a.sql())):
        text = re.sub(rf"(?<![\w.`]){re.escape(a.sql())}(?![\w.`])", f"\0{_name(a)}\0", text)
    return re.sub(r"\0([^\0]*)\0", r"`\1`", text)


def lower(spark: SparkSession, sql: str, tables: dict[str, DataFrame]) -> Tree:
    """Tree of a SELECT over the given base tables; the session's own views of these names are put back."""
    theirs = {t.name: spark.table(t.name) for t in spark.catalog.listTables() if t.isTemporary and t.name.lower() in {x.lower() for x in tables}}
    for name, df in tables.items():
        df.createOrReplaceTempView(name)
    try:
        df = spark.sql(sql)
    finally:
        for name in tables:
            spark.catalog.dropTempView(name)
        for name, df_ in theirs.items():
            df_.createOrReplaceTempView(name)
    plan = df._jdf.queryExecution().analyzed()
    tree = _lower(plan, tables)
    return Project(tree, tuple((c, f"`{_name(a)}`") for c, a in zip(df.columns, _seq(plan.output()), strict=True)))


def _aligned(tree: Tree, have: list, want: list) -> Tree:
    """Columns renamed by position, as set operators match them."""
    return Project(tree, tuple((_name(w), f"`{_name(h)}`") for h, w in zip(have, want, strict=True)))


def _lower(p: object, tables: dict[str, DataFrame]) -> Tree:
    kind = p.nodeName()
    kids = _seq(p.children())
    if kind == "SubqueryAlias":
        alias = {t.lower(): t for t in tables}.get(p.identifier().name().lower())
        if alias and kids[0].nodeName() == "View":
            return Project(Table(alias, tuple(tables[alias].columns)), tuple((_name(a), f"`{a.name()}`") for a in _seq(p.output())))
        return _lower(kids[0], tables)
    if kind == "View":
        return _lower(kids[0], tables)
    if kind == "Project":
        inputs = _seq(kids[0].output())
        items = []
        for e, out in zip(_seq(p.projectList()), _seq(p.output()), strict=True):
            body = e.child() if e.nodeName() == "Alias" else e
            items.append((_name(out), _sql(body, inputs)))
        return Project(_lower(kids[0], tables), tuple(items))
    if kind == "Filter":
        return Filter(_lower(kids[0], tables), _sql(p.condition(), _seq(kids[0].output())))
    if kind.startswith("Join"):
        if p.joinType().sql() not in ("INNER", "CROSS"):
            raise UnsupportedView(f"{p.joinType().sql()} join")
        a, b = (_lower(k, tables) for k in kids)
        both = _seq(kids[0].output()) + _seq(kids[1].output())
        return Product(a, b, _sql(p.condition().get(), both) if p.condition().isDefined() else None)
    if kind == "Distinct":
        return Dedup(_lower(kids[0], tables))
    if kind == "Union":
        out = _seq(p.output())
        parts = [_aligned(_lower(k, tables), _seq(k.output()), out) for k in kids]
        tree = parts[0]
        for x in parts[1:]:
            tree = Plus(tree, x)
        return tree
    if kind.startswith(("Except", "Intersect")):
        out = _seq(p.output())
        a, b = (_aligned(_lower(k, tables), _seq(k.output()), out) for k in kids)
        if kind.startswith("Except"):
            return Monus(a, b) if p.isAll() else Dedup(Rule("wipe", a, b))
        return Rule("min", a, b) if p.isAll() else Dedup(Rule("min", a, b))
    raise UnsupportedView(f"plan node {kind}")
