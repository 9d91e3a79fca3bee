"""Cost and accuracy measures over an engine's records."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable
from functools import partial
from statistics import mean

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deferview.baselines import SuspendedTable, recompute
from deferview.engine import Engine, Metric
from deferview.operators import bag
from deferview.operators.change import Pair


def of_op(engine: Engine, *ops: str) -> list[Metric]:
    return [m for m in engine.metrics if m.op in ops]


def overhead(engine: Engine) -> dict[str, float]:
    """Per user transaction: milliseconds, and rows written beside the base change."""
    runs = of_op(engine, "execute")
    return {"ms": mean(m.ms_compute + m.ms_swap for m in runs), "aux_rows": mean(m.aux_rows for m in runs)} if runs else {"ms": 0.0, "aux_rows": 0.0}


def downtime(engine: Engine) -> dict[str, float]:
    """Of the last refresh: milliseconds computing and swapping, rows applied."""
    runs = of_op(engine, "refresh", "partial_refresh")[-1:]
    return {"ms_compute": runs[0].ms_compute, "ms_swap": runs[0].ms_swap, "rows": runs[0].rows_out} if runs else {"ms_compute": 0.0, "ms_swap": 0.0, "rows": 0}


def propagation(engine: Engine) -> dict[str, float]:
    """Per propagation: milliseconds outside any downtime, log rows read."""
    runs = of_op(engine, "propagate")
    return {"ms": mean(m.ms_compute + m.ms_swap for m in runs), "rows": mean(m.rows_in for m in runs)} if runs else {"ms": 0.0, "rows": 0.0}


def auxiliary(engine: Engine, view: str) -> dict[str, int]:
    """Rows and bytes of the view's log and waiting change."""
    v = engine.views[view]
    names = [engine._log(t, None if v.log_kind == "lazy" else view) for t in v.tables] if v.logs else []
    segs = [s for n in [*names, *(engine._wait(view, h) for h in engine.views[view].held)] for s in engine.snap.tables.get(n, [])]
    fs, path = engine.store._fs()
    return {"rows": sum(s.rows for s in segs), "bytes": sum(fs.getContentSummary(path(s.path)).getLength() for s in segs)}


def redundant_rows(p: Pair) -> int:
    """Copies that are both dropped and put."""
    return bag.by_rule("min", p.dropped, p.put).agg(F.coalesce(F.sum(bag.N), F.lit(0))).head()[0]


def wrong_tuples(engine: Engine, view: str) -> int:
    """Tuples whose count differs from recomputation; 0 after a refresh."""
    truth = recompute(engine.views[view].tree, engine.reader(), engine.spark)
    return bag.bag_diff(engine.view_rows(view), truth).count()


def work(spark: SparkSession, f: Callable[[], DataFrame]) -> tuple[int, int]:
    """Rows that the stages of a query read from files, and rows that they shuffle.

    Once there are more than spark.ui.retainedStages, Spark forgets skipped stages first:
    a stage that is missing counts as skipped, if all that have run are still there.
    """
    sc, group = spark.sparkContext, f"work-{uuid.uuid4().hex}"
    sc.setJobGroup(group, group)
    try:
        f().write.format("noop").mode("overwrite").save()
    finally:
        sc.setLocalProperty("spark.jobGroup.id", None)
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    store = sc._jsc.sc().statusStore()
    jobs = [store.job(j) for j in sc.statusTracker().getJobIdsForGroup(group)]
    ran = {s.stageId(): s for s in map(partial(_stage, store), {x for j in jobs for x in _each(j.stageIds())}) if s is not None and str(s.status()) == "COMPLETE"}
    if len(ran) < sum(j.numCompletedStages() for j in jobs):
        raise RuntimeError("Spark has forgotten stages of this query: raise spark.ui.retainedStages")
    return sum(s.inputRecords() for s in ran.values()), sum(s.shuffleWriteRecords() for s in ran.values())


def _each(seq: object) -> list:
    return [seq.apply(i) for i in range(seq.size())]


def _stage(store: object, stage: int) -> object | None:
    """What is known of a stage; None where it is forgotten."""
    try:
        return store.lastStageAttempt(stage)
    except Py4JJavaError as e:
        if e.java_exception.getClass().getName() != "java.util.NoSuchElementException":
            raise
        return None


def timed(f: Callable[[], object]) -> float:
    began = time.perf_counter()
    f()
    return 1000 * (time.perf_counter() - began)


def scan_slowdown(base: DataFrame, p: Pair) -> float:
    """Time of a scan through a suspended change over the time of a plain scan."""
    t = SuspendedTable(base)
    plain = timed(lambda: t.read().count())
    t.execute(p)
    return timed(lambda: t.read().count()) / plain
