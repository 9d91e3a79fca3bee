"""Exact Jaccard self-join of word shingles by a token-group matrix.

Every document's set holds the 64-bit hashes of its distinct five-word shingles.
Links (Jaccard >= 0.75) and their components are found in these steps:

1. Equal sets fall together: a *node* is one distinct set, however many copies it has.
2. Tokens are ordered once for all: rare ones by hash, the corpus' heavy hitters last.
   Two sets that link share a token among the first ``prefix`` of each, so only these
   are dealt out, and only tokens met by two nodes are kept (the *lists*).
3. Similar nodes are partitioned into groups: each node joins the node that leads most
   of its lists.  Members that link with their leader are *linked*, the others *loose*
   (texts that share a passage, say, and little else).
4. The token-group matrix holds, per token and group, that some member has the token
   in its prefix.  The row sum of a node's tokens bounds its overlap with each member;
   groups whose bound falls short stay closed.  Only the others are opened and their
   members compared, in blocks.  A loose node asks its own group too; for components
   linked members of one group are never compared with each other, so a group of
   thousands of near copies costs a comparison for each, not for each pair;
   ``jaccard_links``, which counts every link, compares them by blocks.
5. Components of all links give every document its class.

Nothing is sampled or capped: a hint that is missed (heavy hitters, leaders, bitmap)
costs time, never a link.

Null or empty text and text without words: empty set, linked with nothing.  Fewer
than five words: the whole sequence is the only shingle.  Repeated rows share a node.
Ties (leaders, heavy tokens, least ids) go to the smaller number.  Long texts are read
whole.  Columns other than doc_id and text are ignored.  An empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from deferview.llm import textkit as tk
from deferview.llm.common import discard, give_back, importable, lean, materialise, release, texts

WORDS = 5
#: Heavy hitters known to every task, at most; a token counts as one from HEAVY_LEAST in one task on.
HEAVY, HEAVY_LEAST = 100_000, 3
COUNTED = 1_000_000  # tokens of a task that are counted at once
BITMAP_BITS = 24
#: A token in more sets than 2**HOT is dealt out in chunks of about half as many.
HOT = 14
#: Sets of a group, and sets that ask it, in one comparison.
MEMBERS, ASKERS = 128, 256
#: Bytes of a comparison from which its worker returns memory afterwards; workers outlive tasks.
LARGE = 1 << 22


def shingle_sets(b: tk.Block) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(distinct shingle hashes of all rows, sorted in each row; row of each; set sizes)."""
    low, rows = tk.LOWER[b.data], len(b.offs) - 1
    s, e, row = tk.spans(low, b.offs, ~tk.SPACE[low])
    h = tk.span_hash(low, s, e)
    win = tk.chain(h, WORDS)
    at = np.flatnonzero(row[: len(win)] == row[WORDS - 1 :]) if len(win) else np.zeros(0, np.int64)
    tok, of = win[at], row[at]
    n = np.bincount(row, minlength=rows)
    start = np.cumsum(n) - n
    short = np.flatnonzero((n > 0) & (n < WORDS))
    if len(short):
        whole = [tk.chain(h[start[r] : start[r] + n[r]], int(n[r]))[0] + np.uint64(n[r]) for r in short]
        tok, of = np.r_[tok, np.array(whole, np.uint64)], np.r_[of, short]
    order = np.argsort(tok)
    small = of.astype(np.uint16 if rows < 1 << 16 else np.int64)
    order = order[np.argsort(small[order], kind="stable")]
    tok, of = tok[order], of[order]
    new = np.r_[True, (tok[1:] != tok[:-1]) | (of[1:] != of[:-1])] if len(tok) else np.zeros(0, bool)
    tok, of = tok[new], of[new]
    return tok, of, np.bincount(of, minlength=rows)


def set_keys(tok: np.ndarray, of: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two independent 64-bit digests of each row's set."""
    ends = np.cumsum(n)
    out = []
    for salt in (0x1234567, 0x89ABCDEF01):
        run = np.zeros(len(tok) + 1, np.uint64)
        np.cumsum(tk.mix(tok + np.uint64(salt)), out=run[1:])
        out.append(tk.mix(run[ends] - run[ends - n] + n.astype(np.uint64)).view(np.int64))
    return out[0], out[1]


def _signed(x: np.ndarray) -> pa.Array:
    return pa.array(np.ascontiguousarray(x).view(np.int64), pa.int64())


def members(docs: DataFrame) -> DataFrame:
    """doc_id, n, node, check of every row; and per task one row of heavy tokens (heavy, times)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        heavy: dict[int, int] = {}
        held: list[np.ndarray] = []

        def count() -> None:
            nonlocal heavy
            got, many = np.unique(np.concatenate(held), return_counts=True)
            held.clear()
            for t, c in zip(got[many >= 2].tolist(), many[many >= 2].tolist(), strict=True):
                heavy[t] = heavy.get(t, 0) + c
            if len(heavy) > 2 * HEAVY:  # keep the most frequent
                least = sorted(heavy.values(), reverse=True)[HEAVY]
                heavy = {t: c for t, c in heavy.items() if c > least}

        names = ["doc_id", "n", "node", "check", "heavy", "times"]
        for batch in batches:
            ids = batch.column("doc_id")
            for b in tk.blocks(batch.column("text")):
                tok, of, n = shingle_sets(b)
                node, check = set_keys(tok, of, n)
                none = pa.array(n == 0)
                rows = len(n)
                held.append(tok)
                if sum(map(len, held)) > COUNTED:
                    count()
                null = pa.nulls(rows, pa.list_(pa.int64()))
                yield pa.RecordBatch.from_arrays([ids.slice(b.first, rows), pa.array(n, pa.int64()), pa.compute.if_else(none, None, pa.array(node)), pa.compute.if_else(none, None, pa.array(check)), null, null], names=names)
        if held:
            count()
        top = [(t, c) for t, c in heavy.items() if c >= HEAVY_LEAST]
        if len(top) > HEAVY:
            top = sorted(top, key=lambda x: -x[1])[:HEAVY]
        if top:
            none = pa.nulls(1, pa.int64())
            t, c = np.array([x[0] for x in top], np.uint64).view(np.int64), np.array([x[1] for x in top], np.int64)
            yield pa.RecordBatch.from_arrays([none, none, none, none, pa.array([t], pa.list_(pa.int64())), pa.array([c], pa.list_(pa.int64()))], names=names)

    return texts(docs).mapInArrow(lean(run), "doc_id long, n long, node long, check long, heavy array<long>, times array<long>")


def heavy_order(found: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """(tokens sorted, rank of each: four times the binary logarithm of its count) of at most HEAVY heavy hitters."""
    pairs = found.where("heavy IS NOT NULL").select(F.explode(F.arrays_zip("heavy", "times")).alias("x")).groupBy(F.col("x.heavy").alias("t")).agg(F.sum("x.times").alias("c"))
    top = pairs.orderBy(F.desc("c"), "t").limit(HEAVY).toPandas()
    tok = top["t"].to_numpy(np.int64).view(np.uint64)
    order = np.argsort(tok)
    rank = np.clip(np.floor(4 * np.log2(np.maximum(top["c"].to_numpy(float), 1))), 1, 250).astype(np.uint64) if len(top) else np.zeros(0, np.uint64)
    return tok[order], rank[order]


def prefix_rows(docs: DataFrame, heavy: tuple[np.ndarray, np.ndarray]) -> DataFrame:
    """tok, node, n, pos: the first n - ceil(0.75 n) + 1 tokens of each node in the common order.

    ``chunk`` deals the rows of a hot token out; it is 0 for all others.
    """
    shared = docs.sparkSession.sparkContext.broadcast(heavy)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, ranks = shared.value
        seen: set[int] = set()
        for batch in batches:
            for b in tk.blocks(batch.column("text")):
                tok, of, n = shingle_sets(b)
                node, _ = set_keys(tok, of, n)
                fresh = np.zeros(len(n), bool)
                for r, x in enumerate(node.tolist()):
                    if n[r] and x not in seen:
                        seen.add(x)
                        fresh[r] = True
                rank = np.zeros(len(tok), np.uint64)
                if len(known):
                    at = np.minimum(np.searchsorted(known, tok), len(known) - 1)
                    hit = known[at] == tok
                    rank[hit] = ranks[at[hit]]
                order = np.argsort((rank << np.uint64(56)) | (tok >> np.uint64(8)), kind="stable")
                order = order[np.argsort(of[order].astype(np.uint16 if len(n) < 1 << 16 else np.int64), kind="stable")]
                pos = np.arange(len(tok)) - (np.cumsum(n) - n)[of]  # of is sorted, so the order inside a row is the rank's
                keep = (pos < (n + (-3 * n) // 4 + 1)[of]) & fresh[of]
                rows = of[keep]
                parts = np.uint64(1) << np.maximum(rank[order][keep].astype(np.int64) // 4 - HOT + 1, 0).astype(np.uint64)
                chunk = (tk.mix(node[rows].view(np.uint64)) & (parts - np.uint64(1))).astype(np.int32)
                got = [_signed(tok[order][keep]), pa.array(node[rows]), pa.array(n[rows].astype(np.int32)), pa.array(pos[keep].astype(np.int32)), pa.array(chunk), pa.array(parts > 1)]
                yield pa.RecordBatch.from_arrays(got, names=["tok", "node", "n", "pos", "chunk", "hot"])

    return docs.select(F.coalesce("text", F.lit("")).alias("text")).mapInArrow(lean(run), "tok long, node long, n int, pos int, chunk int, hot boolean")


def lists_of(rows: DataFrame) -> DataFrame:
    """Prefix rows of the tokens that two nodes share, with the leader of each list or chunk; one shuffle.

    A list is led by the node that has the fewest tokens before it: in a family of
    near copies that is the one with the fewest words of its own.
    """
    by = Window.partitionBy("tok", "chunk")
    met = rows.withColumns({"lo": F.min("node").over(by), "hi": F.max("node").over(by), "lead": F.min(F.struct("pos", "node")).over(by)}).where("hot OR lo <> hi")
    return met.groupBy("tok", "chunk", "node").agg(F.max("n").alias("n"), F.max("pos").alias("pos"), F.max("lead").alias("lead"), F.max("hot").alias("hot")).drop("chunk")


def leaders(lists: DataFrame) -> DataFrame:
    """tok, node, n, leader; the chunks of a hot token (of which there are HEAVY at most) share one."""
    hot = lists.where("hot").groupBy("tok").agg(F.min("lead").alias("first")).withColumnRenamed("tok", "t")
    led = lists.where("hot").join(F.broadcast(hot), F.col("tok") == F.col("t")).select("tok", "node", "n", F.col("first.node").alias("leader"))
    return lists.where("NOT hot").select("tok", "node", "n", F.col("lead.node").alias("leader")).unionByName(led)


def wanted_bitmap(nodes: DataFrame) -> np.ndarray:
    """A bitmap of 2**BITMAP_BITS bits with the nodes' bits set; its size never grows."""
    slot = F.shiftrightunsigned("node", 64 - BITMAP_BITS)
    words = nodes.select(F.shiftright(slot, 6).alias("w"), F.call_function("shiftleft", F.lit(1).cast("long"), F.col("node").bitwiseAND(0) + slot.bitwiseAND(63)).alias("b"))
    got = words.select("w", "b").groupBy("w").agg(F.bit_or("b").alias("b")).toPandas()
    out = np.zeros(1 << (BITMAP_BITS - 6), np.uint64)
    out[got["w"].to_numpy(np.int64)] = got["b"].to_numpy(np.int64).view(np.uint64)
    return out


def sets_of(docs: DataFrame, nodes: DataFrame) -> DataFrame:
    """node, n, toks (sorted hashes as bytes) of the given nodes, once each."""
    shared = docs.sparkSession.sparkContext.broadcast(wanted_bitmap(nodes))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = shared.value
        seen: set[int] = set()
        for batch in batches:
            for b in tk.blocks(batch.column("text")):
                tok, of, n = shingle_sets(b)
                node, _ = set_keys(tok, of, n)
                slot = node.view(np.uint64) >> np.uint64(64 - BITMAP_BITS)
                hit = (bits[slot >> np.uint64(6)] >> (slot & np.uint64(63))) & np.uint64(1)
                end, out = np.cumsum(n), []
                for r in np.flatnonzero((hit > 0) & (n > 0)):
                    x = int(node[r])
                    if x not in seen:
                        seen.add(x)
                        out.append((x, int(n[r]), tok[end[r] - n[r] : end[r]].tobytes()))
                yield pa.RecordBatch.from_arrays([pa.array([o[0] for o in out], pa.int64()), pa.array([o[1] for o in out], pa.int32()), pa.array([o[2] for o in out], pa.binary())], names=["node", "n", "toks"])

    got = docs.select(F.coalesce("text", F.lit("")).alias("text")).mapInArrow(lean(run), "node long, n int, toks binary")
    # copies in several tasks give the same row; the semi join drops what only shares a bit
    return got.join(nodes, "node", "left_semi").dropDuplicates(["node"])


def nodes_of(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct()


def same_enough(x: np.ndarray, y: np.ndarray, percent: int) -> bool:
    """Whether two sorted sets link."""
    if len(x) > len(y):
        x, y = y, x
    both = int((y[np.minimum(np.searchsorted(y, x), len(y) - 1)] == x).sum())
    return 100 * both >= percent * (len(x) + len(y) - both)


def pair_links(pairs: DataFrame, sets: DataFrame, percent: int = 75) -> DataFrame:
    """a, b: those of the pairs whose sets link, compared token by token."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            views = ([np.frombuffer(x.as_buffer(), np.uint64) for x in batch.column(c)] for c in ("ta", "tb"))
            keep = [same_enough(x, y, percent) for x, y in zip(*views, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b")], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    left = sets.select(F.col("node").alias("a"), F.col("toks").alias("ta"))
    right = sets.select(F.col("node").alias("b"), F.col("toks").alias("tb"))
    return pairs.select("a", "b").join(left, "a").join(right, "b").mapInArrow(lean(run), "a long, b long")


class Inverted:
    """The sets of a block, by token."""

    def __init__(self, block: pa.Table) -> None:
        sets = [np.frombuffer(x.as_buffer(), np.uint64) for x in block.column("toks")]
        self.node, self.size = block.column("node").to_numpy(), np.array([len(x) for x in sets])
        tok, of = np.concatenate(sets), np.repeat(np.arange(len(sets)), self.size)
        order = np.argsort(tok)
        self.tok, self.of = tok[order], of[order]

    def linking(self, x: np.ndarray, percent: int) -> np.ndarray:
        """Which of the sets link with ``x``."""
        lo, hi = np.searchsorted(self.tok, x, "left"), np.searchsorted(self.tok, x, "right")
        n = hi - lo
        at = np.repeat(lo - (np.cumsum(n) - n), n) + np.arange(n.sum())
        both = np.bincount(self.of[at], minlength=len(self.size))
        return 100 * both >= percent * (len(x) + self.size - both)


def group_links(asks: DataFrame, groups: DataFrame, sets: DataFrame, percent: int = 75) -> DataFrame:
    """a, b: links between asking nodes (node, g) and members (node, comp) of the groups they open.

    Groups and askers are dealt into blocks of about MEMBERS and ASKERS sets; each pair
    of blocks is one comparison of a few hundred sets, and only links come out.
    """
    shape = asks.groupBy("g").agg(F.count(F.lit(1)).alias("q")).join(groups.groupBy(F.col("comp").alias("g")).agg(F.count(F.lit(1)).alias("m")), "g")
    shape = shape.select("g", F.ceil(F.col("q") / ASKERS).cast("int").alias("nq"), F.ceil(F.col("m") / MEMBERS).cast("int").alias("nm"))
    block = lambda n: F.pmod(F.xxhash64("node"), F.col(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    fresh = lambda: sets.select(*[F.col(c).alias(c) for c in ("node", "toks")])
    left = groups.select("node", F.col("comp").alias("g")).join(shape, "g").select("node", "g", block("nm").alias("mb"), every("nq").alias("qb")).join(fresh(), "node").select("g", "mb", "qb", "node", "toks")
    right = asks.select("node", "g").join(shape, "g").select("node", "g", block("nq").alias("qb"), every("nm").alias("mb")).join(fresh(), "node").select("g", "mb", "qb", "node", "toks")

    def compare(mine: pa.Table, other: pa.Table) -> pa.Table:
        a, b = [], []
        if mine.num_rows and other.num_rows:
            held = Inverted(mine)
            for q, x in zip(other.column("node").to_pylist(), other.column("toks"), strict=True):
                hit = held.node[held.linking(np.frombuffer(x.as_buffer(), np.uint64), percent)]
                a += [q] * len(hit)
                b += hit.tolist()
            if mine.nbytes + other.nbytes > LARGE:
                del held
                give_back()
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return left.groupBy("g", "mb", "qb").cogroup(right.groupBy("g", "mb", "qb")).applyInArrow(compare, "a long, b long")


def components(links: DataFrame) -> DataFrame:
    """node, comp (its component's least node) of every node of a link.

    Large-star and small-star rounds; each is written, so lineage stays short.
    """
    edges = materialise(links.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "edges")
    mark = None
    while True:
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.explode(F.array(F.struct("u", "m"), F.struct(F.col("v").alias("u"), F.col("m")))).alias("x")).where("x.u <> x.m").select("x.u", F.col("x.m").alias("v")).distinct()
        new = materialise(small, "edges")
        discard(edges)
        edges = new
        release(edges.sparkSession)
        now = tuple(edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)"))).head())
        if now == mark:
            break
        mark = now
    pairs = edges.select(F.explode(F.array(F.struct(F.col("u").alias("node"), F.col("v").alias("comp")), F.struct(F.col("v").alias("node"), F.col("v").alias("comp")))).alias("x"))
    return pairs.select("x.node", "x.comp").distinct()


def star_pairs(lists: DataFrame) -> DataFrame:
    """a, b: each node with the node that leads most of its lists, if they may well link.

    Only a hint for grouping: a node that finds no leader here asks all groups later.
    """
    led = leaders(lists).where("node <> leader").groupBy("node", "leader").agg(F.count(F.lit(1)).alias("m"), F.max("n").alias("n"))
    best = led.groupBy("node").agg(F.max(F.struct("m", "leader")).alias("x"), F.max("n").alias("n"))
    return best.where("x.m >= 0.08 * n").select(F.col("node").alias("a"), F.col("x.leader").alias("b"))


def star_groups(pairs: DataFrame, stars: DataFrame) -> DataFrame:
    """node, comp, loose: the leader of a node, or the node if it leads and follows nobody; loose if they do not link.

    Nodes of one label that are not loose are connected, through the leader, wherever
    the leader itself is.
    """
    linked = stars.select("a", "b", F.lit(True).alias("linked"))
    own = pairs.join(linked, ["a", "b"], "left").select(F.col("a").alias("node"), F.col("b").alias("comp"), F.col("linked").isNull().alias("loose"))
    led = pairs.select(F.col("b").alias("node")).distinct().join(pairs.select(F.col("a").alias("node")), "node", "left_anti")
    return own.unionByName(led.select("node", F.col("node").alias("comp"), F.lit(False).alias("loose")))


def open_groups(lists: DataFrame, groups: DataFrame) -> DataFrame:
    """node, g, g_members, who: nodes and the groups that their bound in the matrix lets open.

    ``who`` is the member of a group of one, which need not be the node that names it.

    Linking sets of sizes p and q share at least r = 3 (p + q) / 7 tokens, so one that
    is among the first p - r + 1 of one and the first q - r + 1 of the other; with
    ``a`` = 7 pos - 4 n of a row that is a + 3 q <= 0 on either side.  A matrix entry
    keeps the least ``a`` and size of the group's members that have the token.

    Then the row sum over all tokens of a node's prefix bounds its overlap with each
    member; a group opens only if the bound reaches what a link needs for some size
    that the group has.

    A node asks the groups that are larger than its own (ties by id), so each pair of
    groups is met from one side; a loose node also asks its own, where it needs the
    tokens that another member has.

    Rows meet the matrix once, by token, where the sizes allow a link: what is left out
    belongs to no member that could link.  Whole prefixes are counted, because outside
    them two sets share less than 3/4 of the larger.
    """
    size = groups.groupBy("comp").agg(F.count(F.lit(1)).alias("members"))
    labelled = groups.join(size, "comp")
    rows = lists.select("tok", "node", "n", F.expr("7 * pos - 4 * n").alias("a")).join(labelled, "node", "left")
    rows = rows.withColumns({"comp": F.coalesce("comp", "node"), "members": F.coalesce("members", F.lit(1)), "loose": F.coalesce("loose", F.lit(False))})
    several = rows.groupBy("tok").agg(F.min("comp").alias("g0"), F.max("comp").alias("g1"), F.max("loose").alias("any")).where("g0 <> g1 OR any").select("tok")
    rows = materialise(rows.join(several, "tok", "left_semi"), "labelled")
    release(lists.sparkSession)
    kept = [F.max("members").alias("g_members"), F.count(F.lit(1)).alias("k"), F.min("n").alias("lo"), F.max("n").alias("hi"), F.min("a").alias("g_a"), F.max("node").alias("who")]
    matrix = rows.groupBy("tok", F.col("comp").alias("g")).agg(*kept)
    may_ask = "(members < g_members OR (members = g_members AND comp < g) OR (comp = g AND loose AND k > 1))"
    met = rows.join(matrix, "tok").where(f"{may_ask} AND 4 * hi >= 3 * n AND 3 * lo <= 4 * n")
    near = F.max(F.expr("g_a + 3 * n <= 0 AND a + 3 * lo <= 0")).alias("near")
    sums = met.groupBy("node", "g").agg(F.count(F.lit(1)).alias("m"), near, F.max("n").alias("n"), F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.max("g_members").alias("g_members"), F.max("who").alias("who"))
    need = lambda s: f"(3 * (n + {s}) / 7 - 0.75 * greatest(n, {s}))"
    sums = sums.where("near").withColumns({"s0": F.expr("greatest(lo, 0.75 * n)"), "s1": F.expr("least(hi, n / 0.75)")})
    asks = sums.where(f"s0 <= s1 + 1e-6 AND m + 1e-6 >= least({need('s0')}, {need('s1')})").select("node", "g", "g_members", "who")
    asks = materialise(asks, "asks")
    discard(rows)
    return asks


def group_counts(groups: DataFrame, sets: DataFrame, copies: DataFrame, percent: int = 75) -> DataFrame:
    """node, k: rows (``copies`` of nodes) that link with a node inside its own group, its own copies left out.

    A group is dealt into blocks of about MEMBERS sets, each compared with each.
    """
    shape = groups.groupBy("comp").agg(F.count(F.lit(1)).alias("m")).where("m > 1").select("comp", F.ceil(F.col("m") / MEMBERS).cast("int").alias("nb"))
    dealt = groups.join(shape, "comp").withColumn("own", F.pmod(F.xxhash64("node"), F.col("nb")).cast("int")).join(sets.select("node", "toks"), "node").join(copies, "node")
    dealt = materialise(dealt, "dealt")
    other = F.explode(F.sequence(F.lit(0), F.col("nb") - 1))
    left = dealt.select("comp", F.col("own").alias("mb"), other.alias("qb"), "node", "copies", "toks")
    right = dealt.select("comp", F.col("own").alias("qb"), other.alias("mb"), "node", "toks")

    def compare(mine: pa.Table, asking: pa.Table) -> pa.Table:
        out = np.zeros(asking.num_rows, np.int64)
        if mine.num_rows and asking.num_rows:
            held, weight = Inverted(mine), mine.column("copies").to_numpy()
            for i, (q, x) in enumerate(zip(asking.column("node").to_pylist(), asking.column("toks"), strict=True)):
                out[i] = weight[held.linking(np.frombuffer(x.as_buffer(), np.uint64), percent) & (held.node != q)].sum()
            if mine.nbytes + asking.nbytes > LARGE:
                del held
                give_back()
        return pa.table({"node": asking.column("node"), "k": pa.array(out)})

    by_block = left.groupBy("comp", "mb", "qb").cogroup(right.groupBy("comp", "mb", "qb")).applyInArrow(compare, "node long, k long")
    counts = materialise(by_block.groupBy("node").agg(F.sum("k").alias("k")), "inside")
    discard(dealt)
    return counts


def classes_of(docs: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
    """Rows (doc_id, n, node), nodes (node, rep, comp), links (a, b) and groups (node, comp, loose).

    The links are all of those between two groups, those of a group's members with its
    leader, and all of its loose members.
    """
    found = materialise(members(docs), "members")
    rows = found.where("n IS NOT NULL")
    lists = materialise(lists_of(prefix_rows(docs, heavy_order(found))), "lists")
    release(docs.sparkSession)
    pairs = materialise(star_pairs(lists), "pairs")
    sets = materialise(sets_of(docs, nodes_of(pairs)), "sets")
    release(docs.sparkSession)
    stars = materialise(pair_links(pairs, sets), "links")
    discard(sets)
    groups = materialise(star_groups(pairs, stars), "groups")
    discard(pairs)
    release(docs.sparkSession)
    asks = open_groups(lists, groups)
    discard(lists)
    release(docs.sparkSession)
    pairs = asks.where("g_members = 1").select(F.col("node").alias("a"), F.col("who").alias("b"))
    many = asks.where("g_members > 1")
    opened = groups.join(many.select(F.col("g").alias("comp")).distinct(), "comp", "left_semi").select("node", "comp")
    sets = materialise(sets_of(docs, nodes_of(pairs).union(many.select("node")).union(opened.select("node")).distinct()), "sets")
    release(docs.sparkSession)
    alone = materialise(pair_links(pairs, sets), "links")
    release(docs.sparkSession)
    links = materialise(stars.union(alone).union(group_links(many, opened, sets)).where("a <> b"), "links")
    for done in (sets, asks, stars, alone):
        discard(done)
    release(docs.sparkSession)
    comps = components(links)
    classes = rows.where("node IS NOT NULL").groupBy("node").agg(F.min("doc_id").alias("rep"), F.min("check").alias("c0"), F.max("check").alias("c1"))
    # two different sets with one 64-bit digest would be told apart by the second digest: stop, never merge
    classes = classes.select("node", F.when(F.col("c0") == F.col("c1"), F.col("rep")).otherwise(F.raise_error(F.lit("set digests collide")).cast("long")).alias("rep"))
    named = classes.join(comps, "node", "left").withColumn("comp", F.coalesce("comp", "node"))
    return rows, materialise(named, "named"), links, groups


def jaccard_components(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id of every row.

    component_id is the least doc_id of all rows reachable by links.
    """
    rows, named, links, groups = classes_of(docs)
    discard(links)
    discard(groups)
    return _with_components(rows, named).select("doc_id", "n_shingles", "component_id")


def jaccard_links(docs: DataFrame) -> DataFrame:
    """As ``jaccard_components``, with n_links: how many other rows a row links with, copies included."""
    rows, named, links, groups = classes_of(docs)
    copies = materialise(rows.where("node IS NOT NULL").groupBy("node").agg(F.count(F.lit(1)).alias("copies")), "copies")
    label = lambda c: groups.select(F.col("node").alias(c), F.col("comp").alias(f"g{c}"))
    pairs = links.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    pairs = pairs.join(label("a"), "a", "left").join(label("b"), "b", "left").where("coalesce(ga, a) <> coalesce(gb, b)")
    both = F.explode(F.array(F.struct(F.col("a").alias("of"), F.col("b").alias("node")), F.struct(F.col("b").alias("of"), F.col("a").alias("node"))))
    across = pairs.select(both.alias("x")).select("x.of", "x.node").join(copies, "node").groupBy(F.col("of").alias("node")).agg(F.sum("copies").alias("k"))
    sets = materialise(sets_of(docs, groups.select("node")), "sets")
    release(docs.sparkSession)
    inside = group_counts(groups, sets, copies)
    counted = copies.select("node", (F.col("copies") - 1).alias("k")).unionByName(across).unionByName(inside).groupBy("node").agg(F.sum("k").alias("n_links"))
    counted = materialise(counted, "counted").withColumnRenamed("node", "__of")
    for done in (sets, copies, links, groups, inside):
        discard(done)
    release(docs.sparkSession)
    out = _with_components(rows, named)
    return out.join(counted, F.col("node") == F.col("__of"), "left").select("doc_id", "n_shingles", "component_id", F.coalesce("n_links", F.lit(0)).alias("n_links"))


def _with_components(rows: DataFrame, named: DataFrame) -> DataFrame:
    least = named.groupBy("comp").agg(F.min("rep").alias("component_id"))
    ids = named.join(least, "comp").select(F.col("node").alias("__node"), "component_id")
    out = rows.join(ids, F.col("node") == F.col("__node"), "left")
    return out.select("doc_id", "node", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"))


def with_nodes(docs: DataFrame) -> DataFrame:
    """All columns and __node, the digest of the row's set (null: no words)."""
    importable(docs.sparkSession)
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for b in tk.blocks(pa.compute.fill_null(batch.column(at), "")):
                tok, of, n = shingle_sets(b)
                node, _ = set_keys(tok, of, n)
                part = batch.slice(b.first, len(n))
                yield pa.RecordBatch.from_arrays([*part.columns, pa.compute.if_else(pa.array(n == 0), None, pa.array(node))], names=[*batch.schema.names, "__node"])

    return docs.mapInArrow(lean(run), StructType([*docs.schema.fields, StructField("__node", LongType())]))


def one_row_per_class(docs: DataFrame) -> DataFrame:
    """One row of each class, that of the least id (rows without an id last), all columns.

    Rows with equal ids and sets: the least text.  Rows without words are in no class
    and all stay.
    """
    rows, named, _, _ = classes_of(docs)
    have = rows.where("node IS NOT NULL").groupBy("node", "doc_id").agg(F.count(F.lit(1)).alias("same"))
    best = have.join(named.select("node", "comp"), "node").groupBy("comp").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "node", "same")).alias("x"))
    keep = materialise(best.select(F.col("x.node").alias("__of"), F.col("x.doc_id").alias("__id"), F.col("x.same").alias("__same")), "keep").hint("merge")  # grows with the documents: never broadcast
    release(docs.sparkSession)
    met = with_nodes(docs).join(keep, (F.col("__node") == F.col("__of")) & F.col("doc_id").eqNullSafe(F.col("__id")), "left").where("__node IS NULL OR __of IS NOT NULL")
    met = materialise(met.drop("__of", "__id"), "kept")
    first = F.row_number().over(Window.partitionBy("__node").orderBy("text"))
    repeated = met.where("__same > 1").withColumn("__n", first).where("__n = 1")
    return met.where("__same IS NULL OR __same = 1").select(*docs.columns).unionByName(repeated.select(*docs.columns))
