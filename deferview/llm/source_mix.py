"""Mixing sources to target weights by a low-discrepancy schedule, in SQL functions only.

1. ``targets``: each source's share of the mix by weight, stopped at ``repeat_cap``
   times its size, the excess reshared by weight.
2. ``goal_pieces``: each source's documents in a keyed-hash order, laid end to end
   and cut into blocks of ``block`` words; a piece is a document's part of a block.
   A source whose target exceeds its size is laid out again for the next epoch.
3. ``schedule``: slot i has the golden-ratio point frac(i * phi); the cumulative
   target shares map it to a source, and slots are ranked within their source.
4. ``mix``: the r-th slot of a source takes its r-th block.  Blocks are full up to the
   source's target; its last, partial block and the few that the schedule has no slot
   for come in slots after the scheduled ones, so every source takes its target to
   the word, however small it is beside a block.

A hot source may own most rows, so neither running sum nor rank is one window
over a source: both add a sum over hash buckets (or slot ranges) to a window inside
one bucket, whose rows are few.  Sources are ordered by ranges, so that
their number is no limit either.

Null or empty text: size 0, takes nothing.  Null source: a source of its own,
last.  Other columns are ignored.  Repeated rows are separate documents, laid side
by side; ties of the shuffled order go to the smaller id, then size.  A long document is
cut between blocks.  An empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from deferview.llm.common import WORD, discard, materialise, release

#: Fixed value: floor of 2**31 divided by the golden ratio, an odd number.
PHI31 = 1327217884 + 1
SPAN = 1 << 31
BLOCK = 4096  # words
#: The line of shares is cut into so many cells; a slot looks for its source in its cell.
CELLS = 4096


def running(rows: DataFrame, order: list[Column], sums: dict[str, str]) -> DataFrame:
    """Running sums (new name -> column) in the given order; equal keys share no order of their own.

    Ranges of the order are dealt to partitions; a window stays inside one, and one row
    for each partition carries what came before it.
    """
    dealt = materialise(rows.repartitionByRange(*order).withColumn("__part", F.spark_partition_id()), "dealt")
    inside = Window.partitionBy("__part").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    ahead = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
    per = dealt.groupBy("__part").agg(*[F.sum(c).alias(f"__{k}") for k, c in sums.items()])
    per = per.select(F.col("__part").alias("__of"), *[F.coalesce(F.sum(f"__{k}").over(ahead), F.lit(0)).alias(f"__{k}") for k in sums])
    out = dealt.join(F.broadcast(per), F.col("__part") == F.col("__of"))
    return out.select(*rows.columns, *[(F.sum(c).over(inside) + F.col(f"__{k}")).alias(k) for k, c in sums.items()])


def by_source() -> list[Column]:
    return [F.col("source").isNull(), F.col("source")]


def sizes(docs: DataFrame, seed: int = 7) -> DataFrame:
    """One row per document: size, and its place in the shuffled order of its source."""
    h = F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(F.col("doc_id").cast("string"), F.lit(""))))
    return docs.select("doc_id", "source", F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long").alias("size"), h.alias("h"))


def targets(sized: DataFrame, weights: tuple[int, ...] = (5, 2, 1), percent: int = 150, repeat_cap: int = 2) -> DataFrame:
    """source, source_size, place (in the order of sources), weight, target.  One small row per source.

    With caps sorted by cap per weight, the sources that stop are a prefix: source k
    stops if its cap is at most what is left, after the prefix, for its weight.
    """
    spark = sized.sparkSession
    pick = " ".join(f"WHEN {i} THEN {w}" for i, w in enumerate(weights))
    per = sized.groupBy("source").agg(F.sum("size").alias("source_size")).withColumn("one", F.lit(1))
    per = running(materialise(per, "sources"), by_source(), {"place": "one"})
    per = per.select("source", "source_size", "place", F.expr(f"CAST(CASE (place - 1) % {len(weights)} {pick} END AS bigint)").alias("weight")).withColumn("cap", repeat_cap * F.col("source_size"))
    order = [F.expr("cap / weight"), *by_source()]
    stops = running(materialise(per, "weights"), order, {"cap_upto": "cap", "weight_upto": "weight"})
    sql = f"""
        WITH c AS (SELECT {{stops}}.*, all_size, all_weight FROM {{stops}}, (SELECT sum(source_size) AS all_size, sum(weight) AS all_weight FROM {{per}})),
             f AS (SELECT *, cap * (all_weight - weight_upto + weight) * 100 <= ({percent} * all_size - 100 * (cap_upto - cap)) * weight AS full FROM c)
        SELECT * FROM f"""
    full = materialise(spark.sql(sql, stops=stops, per=per), "full")
    sql = f"""
        SELECT source, source_size, place, weight,
               CASE WHEN full THEN CAST(cap AS double)
                    ELSE CAST(weight AS double) * CAST({percent} * all_size - 100 * full_cap AS double) / CAST(100 * (all_weight - full_weight) AS double) END AS target
        FROM {{full}}, (SELECT sum(CASE WHEN full THEN cap ELSE 0 END) AS full_cap, sum(CASE WHEN full THEN weight ELSE 0 END) AS full_weight FROM {{full}})"""
    return spark.sql(sql, full=full)


def laid_out(sized: DataFrame, digits: int = 3) -> DataFrame:
    """Start of each document in its source's shuffled order, in words.

    ``digits`` hex digits of the hash name the bucket; rows of a bucket stay few
    (a 4096th of a source for 3).
    """
    sql = f"""
        WITH b AS (SELECT *, substr(h, 1, {digits}) AS bucket FROM {{sized}}),
             t AS (SELECT source, bucket, sum(size) AS n FROM b GROUP BY source, bucket),
             base AS (SELECT source AS s2, bucket AS b2, sum(n) OVER (PARTITION BY source ORDER BY bucket) - n AS before FROM t),
             inner_run AS (SELECT doc_id, source, size, bucket, sum(size) OVER (PARTITION BY source, bucket ORDER BY h, doc_id, size ROWS UNBOUNDED PRECEDING) - size AS inside FROM b)
        SELECT doc_id, source, size, before + inside AS start FROM inner_run JOIN base ON source <=> s2 AND bucket = b2"""
    return sized.sparkSession.sql(sql, sized=sized)


def goal_pieces(laid: DataFrame, tgt: DataFrame, block: int) -> DataFrame:
    """source, rank, doc_id, start, at, words: each document's part of each block.

    Block r of a source covers words [r * block, (r + 1) * block) of its epochs laid
    end to end, up to the source's ``goal`` in words: its last block may be partial.
    """
    sql = f"""
        WITH d AS (SELECT l.*, t.source_size, t.goal FROM {{laid}} l JOIN {{tgt}} t ON l.source <=> t.source WHERE size > 0 AND goal > 0),
             e AS (SELECT *, explode(sequence(0, (goal - 1) DIV source_size)) AS epoch FROM d),
             p AS (SELECT *, start + epoch * source_size AS lo, least(start + epoch * source_size + size, goal) AS hi FROM e WHERE start + epoch * source_size < goal),
             r AS (SELECT *, explode(sequence(lo DIV {block}, (hi - 1) DIV {block})) AS rank FROM p)
        SELECT source, rank, doc_id, start, greatest(lo, rank * {block}) - lo AS at,
               least(hi, (rank + 1) * {block}) - greatest(lo, rank * {block}) AS words FROM r"""
    return laid.sparkSession.sql(sql, laid=laid, tgt=tgt)


def slots_for(tgt: DataFrame, block: int) -> tuple[DataFrame, int]:
    """Cumulative shares of the sources on [0, 2**31), and the number of slots."""
    total = tgt.agg(F.sum("target")).head()[0] or 0.0
    upto = running(tgt, by_source(), {"upto": "target"})
    at = lambda x: F.expr(f"CAST(floor({SPAN} * least(1D, ({x}) / {total or 1.0!r}D)) AS bigint)")
    return upto.select("*", at("upto - target").alias("lo"), at("upto").alias("hi")), int(total // block) + (1 if total % block else 0)


def schedule(shares: DataFrame, n: int, chunk: int = 1 << 16) -> DataFrame:
    """slot, source, rank: which source each slot takes and its rank among that source's slots.

    A point finds its source among those of its cell.
    """
    spark, cell = shares.sparkSession, SPAN // CELLS
    slots = spark.range(n).selectExpr("id AS slot", f"id DIV {chunk} AS chunk", f"((id % {SPAN}) * {PHI31}) % {SPAN} AS point")
    cells = shares.where("lo < hi").selectExpr("source", "lo", "hi", f"explode(sequence(lo DIV {cell}, (hi - 1) DIV {cell})) AS cell")
    sql = f"""
        WITH s AS (SELECT slot, chunk, source FROM {{slots}} JOIN {{cells}} ON point DIV {cell} = cell AND lo <= point AND point < hi),
             t AS (SELECT source, chunk, count(*) AS n FROM s GROUP BY source, chunk),
             base AS (SELECT source AS s2, chunk AS c2, sum(n) OVER (PARTITION BY source ORDER BY chunk) - n AS before FROM t)
        SELECT slot, source, before + row_number() OVER (PARTITION BY source, chunk ORDER BY slot) - 1 AS rank
        FROM s JOIN base ON source <=> s2 AND chunk = c2"""
    return spark.sql(sql, slots=slots, cells=cells)


def with_goals(shares: DataFrame) -> DataFrame:
    """The sources with ``goal``, their target in whole words: a word at least where the source has any."""
    return shares.withColumn("goal", F.expr("CASE WHEN target > 0 THEN greatest(1, CAST(round(target) AS bigint)) ELSE 0L END"))


def late_slots(tgt: DataFrame, sched: DataFrame, block: int, n: int) -> DataFrame:
    """slot, source, rank of the blocks within the sources' goals that the schedule of ``n`` slots has no slot for.

    A partial block is one of them, never a scheduled slot: those are all full.  They
    come by rank, then by source; slots past the schedule are not dense.
    """
    per = sched.groupBy("source").agg(F.count(F.lit(1)).alias("n_scheduled")).withColumnRenamed("source", "s2")
    sql = f"""
        WITH k AS (SELECT source, goal, place, least(coalesce(n_scheduled, 0), goal DIV {block}) AS done FROM {{tgt}} LEFT JOIN {{per}} ON source <=> s2 WHERE goal > 0),
             r AS (SELECT source, place, explode(sequence(done, (goal - 1) DIV {block})) AS rank FROM k WHERE done * {block} < goal)
        SELECT {n} + rank * (SELECT count(*) FROM {{tgt}}) + place - 1 AS slot, source, rank FROM r"""
    return tgt.sparkSession.sql(sql, tgt=tgt, per=per)


def mix(docs: DataFrame, weights: tuple[int, ...] = (5, 2, 1), percent: int = 150, repeat_cap: int = 2, seed: int = 7, block: int = BLOCK) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(laid-out documents, targets with goals, pieces with the slots they fill).

    Pieces: slot, source, rank, doc_id, start, at, words.  Every source takes its whole
    target; scheduled slots past a source's last full block stay empty.
    """
    sized = materialise(sizes(docs, seed), "sizes")
    tgt = materialise(with_goals(targets(sized, weights, percent, repeat_cap)), "targets")
    laid = materialise(laid_out(sized), "laid")
    discard(sized)
    release(docs.sparkSession)
    shares, n = slots_for(tgt, block)
    sched = materialise(schedule(shares, n), "slots")
    release(docs.sparkSession)
    pieces = goal_pieces(laid, tgt, block)
    full = sched.join(tgt.select(F.col("source").alias("__s"), "goal"), F.col("source").eqNullSafe(F.col("__s"))).where(f"(rank + 1) * {block} <= goal").select("slot", "source", "rank")
    ranked = full.unionByName(late_slots(tgt, sched, block, n)).select("slot", F.col("source").alias("__s"), F.col("rank").alias("__r"))
    pieces = pieces.join(ranked, F.col("source").eqNullSafe(F.col("__s")) & (F.col("rank") == F.col("__r"))).drop("__s", "__r")
    return laid, tgt, pieces


def taken_words(docs: DataFrame, **options: object) -> DataFrame:
    """Per document: size, source_size, target of its source, and the words that ``mix`` takes; a source's add up to its target."""
    return _taken(*mix(docs, **options))


def _taken(laid: DataFrame, tgt: DataFrame, pieces: DataFrame) -> DataFrame:
    took = pieces.groupBy("source", "start").agg(F.sum("words").alias("__taken")).withColumnsRenamed({"source": "__s2", "start": "__at"})
    out = laid.join(tgt.select(F.col("source").alias("__s"), "source_size", "target"), F.col("source").eqNullSafe(F.col("__s")))
    out = out.join(took, F.col("source").eqNullSafe(F.col("__s2")) & (F.col("start") == F.col("__at")) & (F.col("size") > 0), "left")
    return out.select("doc_id", "source", "size", "source_size", "target", F.coalesce("__taken", F.lit(0)).alias("taken"))


def mixed_documents(docs: DataFrame, **options: object) -> DataFrame:
    """Whole rows of the mix: each as often as the mix takes its words, to the nearest whole.

    Rows meet their counts by id, source and size, nulls too; rows that share all three
    share out their counts, the first texts the larger ones.
    """
    key = ["doc_id", "source", "size"]
    took = taken_words(docs, **options).where("size > 0").withColumn("times", F.expr("CAST((2 * taken + size) DIV (2 * size) AS int)"))
    took = took.groupBy(*key).agg(F.sort_array(F.collect_list("times"), asc=False).alias("__times")).where("__times[0] > 0")
    took = materialise(took.select(*[F.col(c).alias(f"__{c}") for c in key], "__times"), "times").hint("merge")  # grows with the documents: never broadcast
    mine = {"doc_id": F.col("doc_id"), "source": F.col("source"), "size": F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long")}
    same = [c.eqNullSafe(F.col(f"__{k}")) for k, c in mine.items()]
    even, uneven = "__times[0] = element_at(__times, -1)", "__times[0] > element_at(__times, -1)"
    met = lambda which: docs.join(took.where(which), same[0] & same[1] & same[2])
    place = F.row_number().over(Window.partitionBy("__doc_id", "__source", "__size").orderBy("text"))
    shared = met(uneven).withColumn("__place", place).select(*docs.columns, F.expr("__times[__place - 1]").alias("__n"))
    rows = met(even).select(*docs.columns, F.expr("__times[0]").alias("__n")).unionByName(shared)
    return rows.select(*docs.columns, F.expr("explode(array_repeat(0, __n))").alias("__copy")).select(*docs.columns)
