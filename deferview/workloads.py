"""Views and update workloads on the given tables.

Changes are cut out by predicates that any SQL engine can repeat.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deferview.engine import Engine
from deferview.operators.change import ChangeSet
from deferview.plans.expr import Const, Empty, Table, Tree

#: Columns of the given tables that views use.
COLUMNS = {
    "region": "r_regionkey r_name",
    "nation": "n_nationkey n_name n_regionkey",
    "customer": "c_custkey c_name c_nationkey c_acctbal c_mktsegment",
    "supplier": "s_suppkey s_name s_nationkey s_acctbal",
    "part": "p_partkey p_name p_brand p_type p_size p_retailprice",
    "orders": "o_orderkey o_custkey o_orderstatus o_totalprice o_orderdate o_orderpriority",
    "lineitem": "l_orderkey l_partkey l_suppkey l_linenumber l_quantity l_extendedprice l_discount l_tax l_returnflag l_linestatus l_shipdate",
    "events": "event_id ts user_id event_type value props",
    "documents": "doc_id text lang source n_chars",
    "labels": "doc_id quality toxic",
    "benchmark": "item_id text",
    "pages": "page_id url html",
    "embeddings": "vec_id embedding label",
    "conversations": "conv_id turn role text",
}


def t(name: str) -> Table:
    return Table(name, tuple(COLUMNS[name].split()))


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def w1() -> Tree:
    """Sales to high-value customers: customer, orders, lineitem."""
    sales = t("orders").join(t("lineitem"), "o_orderkey = l_orderkey")
    return t("customer").where("c_mktsegment = 'BUILDING'").join(sales, "c_custkey = o_custkey").where("l_quantity <> 0").project("c_custkey", "c_name", "c_mktsegment", "l_partkey", "l_quantity")


def w1e() -> Tree:
    """The same in two tables, with events as sales."""
    return t("customer").where("c_mktsegment = 'BUILDING'").join(t("events").where("value <> 0"), "c_custkey = user_id").project("c_custkey", "c_name", "c_mktsegment", "event_id", "value")


def w2() -> Tree:
    """A join projected to a few values: many duplicates."""
    return t("orders").join(t("events"), "o_custkey = user_id").project("o_orderpriority")


def w3() -> Tree:
    """Bag difference of nation keys."""
    return t("customer").project(("k", "c_nationkey")).monus(t("supplier").project(("k", "s_nationkey")))


def w4() -> Tree:
    return t("lineitem").project("l_returnflag", "l_linestatus", "l_quantity").dedup()


def w5() -> Tree:
    return t("customer").project(("k", "c_nationkey")).plus(t("supplier").project(("k", "s_nationkey")))


def w6() -> Tree:
    """Self-join: lineitems of one order from different suppliers."""
    a = t("lineitem").project("l_orderkey", "l_suppkey")
    b = t("lineitem").project(("r_orderkey", "l_orderkey"), ("r_suppkey", "l_suppkey"))
    return a.join(b, "l_orderkey = r_orderkey AND l_suppkey < r_suppkey").project("l_orderkey", "l_suppkey", "r_suppkey")


def w7() -> Tree:
    """Customer keys of orders, those with some pending early order wiped out."""
    return t("orders").project("o_custkey").wipe(t("orders").where("o_orderstatus = 'P' AND o_orderkey % 10 < 5").project("o_custkey"))


def w8(rule: str) -> Tree:
    a, b = t("orders").project(("k", "o_custkey")), t("events").project(("k", "user_id"))
    return a.bag_min(b) if rule == "min" else a.bag_max(b)


def w9() -> Tree:
    return t("lineitem").where("l_returnflag = 'R'").project("l_orderkey", "l_partkey", "l_quantity")


def w10() -> Tree:
    """Nested: dedup of (join monus filter), plus a constant."""
    buys = t("customer").join(t("events").where("event_type = 'purchase'"), "c_custkey = user_id").project(("k", "c_custkey"))
    errors = t("events").where("event_type = 'error'").project(("k", "user_id"))
    return buys.monus(errors).dedup().plus(Const(((-1,),), "k bigint"))


def w11() -> Tree:
    """Star over four tables."""
    place = t("nation").join(t("region"), "n_regionkey = r_regionkey")
    return t("lineitem").join(t("supplier").join(place, "s_nationkey = n_nationkey"), "l_suppkey = s_suppkey").project("l_orderkey", "l_partkey", "s_suppkey", "n_name", "r_name")


def w12() -> Tree:
    none = Empty("r_name string, n_name string")
    return t("region").product(t("nation")).project("r_name", "n_name").plus(none)


def w13() -> Tree:
    """Theta join: parts of one brand whose sizes differ by one or two."""
    a = t("part").project("p_partkey", "p_brand", "p_size")
    b = t("part").project(("q_partkey", "p_partkey"), ("q_brand", "p_brand"), ("q_size", "p_size"))
    return a.join(b, "p_brand = q_brand AND q_size - p_size BETWEEN 1 AND 2").project("p_partkey", "q_partkey")


def two_rules() -> Tree:
    """Two counting rules that share operands: the smaller counts of buyers, and the larger of those and errors."""
    buys = t("customer").where("c_custkey % 3 <> 0").project(("k", "c_custkey")).bag_min(t("events").project(("k", "user_id")))
    return buys.bag_max(t("events").where("event_type = 'error'").project(("k", "user_id")))


VIEWS = {"w1": w1, "w1e": w1e, "w2": w2, "w3": w3, "w4": w4, "w5": w5, "w6": w6, "w7": w7, "w9": w9, "w10": w10, "w11": w11, "w12": w12, "w13": w13}


def initial(spark: SparkSession, sf_dir: str, name: str, work: str) -> DataFrame:
    """A table before the workload."""
    df = load(spark, sf_dir, name)
    if work in ("T1", "T3", "T4", "T14") and name == "lineitem":
        return df.where("l_orderkey % 10 <> 7")
    if work == "T4" and name == "orders":
        return df.where("o_orderkey % 10 <> 7")
    if work == "T12" and name == "events":
        return df.where("ts < TIMESTAMP_NTZ '2024-01-25 00:00:00'")
    return df


def change(spark: SparkSession, sf_dir: str, work: str) -> ChangeSet:
    """The workload as one transaction."""
    get = lambda n: load(spark, sf_dir, n)
    if work == "T1":
        return ChangeSet.of("lineitem", put=get("lineitem").where("l_orderkey % 10 = 7"))
    if work == "T2":
        return ChangeSet.of("lineitem", dropped=get("lineitem").where("l_orderkey % 10 = 3"))
    if work == "T3":
        return ChangeSet.of("lineitem", get("lineitem").where("l_orderkey % 10 = 3"), get("lineitem").where("l_orderkey % 10 = 7"))
    if work == "T4":
        out = ChangeSet.of("lineitem", put=get("lineitem").where("l_orderkey % 10 = 7"))
        out = out.merge(ChangeSet.of("orders", put=get("orders").where("o_orderkey % 10 = 7")))
        return out.merge(ChangeSet.of("customer", dropped=get("customer").where("c_custkey % 25 = 4")))
    if work == "T5":
        moved = get("customer").where("c_custkey % 10 = 1")
        put = moved.selectExpr("-c_custkey AS s_suppkey", "c_name AS s_name", "c_nationkey AS s_nationkey", "c_acctbal AS s_acctbal")
        return ChangeSet.of("customer", dropped=moved).merge(ChangeSet.of("supplier", put=put))
    if work == "T9":
        return ChangeSet.from_assignment({"orders": t("orders").where("o_orderstatus <> 'P'")}, get)
    if work == "P13":
        p = get("part")
        return ChangeSet.of("part", p.where("p_partkey % 10 = 3"), p.where("p_partkey % 10 = 4").withColumn("p_partkey", F.col("p_partkey") + 1000000))
    if work == "T10":
        return ChangeSet.of("events", get("events").limit(0), get("events").limit(0))
    if work == "T11":
        twice = get("events").where("event_id % 10 = 4")
        return ChangeSet.of("events", put=twice.unionAll(twice))
    if work == "T14":
        return ChangeSet.of("lineitem", put=get("lineitem").where("l_orderkey % 10 = 7").withColumn("l_quantity", F.lit(0.0)))
    if work == "E3":
        return ChangeSet.of("events", get("events").where("event_id % 10 = 3"), get("events").where("event_id % 10 = 4").withColumn("event_id", F.col("event_id") + 1000000))
    raise KeyError(work)


def hourly(spark: SparkSession, sf_dir: str, hour: int, late: bool = False) -> ChangeSet:
    """One hour of day 25; the same hour of day 24 loses every tenth event.

    ``late``: events whose id is a multiple of 20 arrive an hour after they happened.
    """
    ev = load(spark, sf_dir, "events")
    day = ev.where("ts >= TIMESTAMP_NTZ '2024-01-25 00:00:00' AND ts < TIMESTAMP_NTZ '2024-01-26 00:00:00'")
    at = F.hour("ts") + (F.when(F.col("event_id") % 20 == 0, 1).otherwise(0) if late else F.lit(0))
    put = day.where(F.least(at, F.lit(23)) == hour)
    gone = ev.where(f"ts >= TIMESTAMP_NTZ '2024-01-24 00:00:00' AND ts < TIMESTAMP_NTZ '2024-01-25 00:00:00' AND hour(ts) = {hour} AND event_id % 10 = 3")
    return ChangeSet.of("events", gone, put)


def build(spark: SparkSession, sf_dir: str, root: str, view: Tree, work: str, **options: object) -> Engine:
    """An engine with the view's tables as they are before the workload."""
    engine = Engine(spark, root)
    for name in sorted({x for x in _tables(view)}):
        engine.register(name, initial(spark, sf_dir, name, work))
    engine.create_view("v", view, **options)
    return engine


def _tables(view: Tree) -> list[str]:
    from deferview.plans.expr import tables_of

    return tables_of(view)


def changed_reader(spark: SparkSession, sf_dir: str, work: str) -> tuple[object, object, ChangeSet]:
    """(reader before, reader after, change) of a workload, in memory."""
    from deferview.operators import bag
    from deferview.operators.change import apply_pair

    cs = change(spark, sf_dir, work)

    def before(name: str) -> DataFrame:
        return bag.counted(initial(spark, sf_dir, name, work))

    def after(name: str) -> DataFrame:
        return apply_pair(before(name), cs.parts[name]) if name in cs.parts else before(name)

    return before, after, cs
