"""Transactions that arrive as a stream of parquet files.

A feed has the base table's columns and ``op`` ('put' or 'drop').  One micro-batch is
one transaction; its id is kept in the engine's state, so a batch that is delivered
again changes nothing.  Maintenance follows arrival, so late rows are ordinary puts.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from deferview.engine import Engine
from deferview.operators.change import ChangeSet


def change_of(table: str, batch: DataFrame) -> ChangeSet:
    return ChangeSet.of(table, batch.where("op = 'drop'").drop("op"), batch.where("op = 'put'").drop("op"))


def handler(engine: Engine, table: str, after: Callable[[Engine, int], None] | None = None) -> Callable[[DataFrame, int], None]:
    def handle(batch: DataFrame, batch_id: int) -> None:
        seen = engine.snap.state.get("feed", {}).get(table, -1)
        if batch_id <= seen:
            return
        batch = batch.persist()
        try:
            seen_now = {"feed": {**engine.snap.state.get("feed", {}), table: batch_id}}
            engine.execute(change_of(table, batch), state=seen_now)  # a batch that fails stays unseen
        finally:
            batch.unpersist()
        if after is not None:
            after(engine, batch_id)

    return handle


def run_feed(spark: SparkSession, path: str, schema: str, engine: Engine, table: str, checkpoint: str, files_per_batch: int = 1, after: Callable[[Engine, int], None] | None = None) -> None:
    """Drain the feed's files, each micro-batch one transaction."""
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)
    query = rows.writeStream.foreachBatch(handler(engine, table, after)).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
