"""Toxic spans by a linear-chain conditional random field.

Documents carry one label each, so tokens are labelled from a distance: in toxic
training documents those whose word or stem occurs in far more toxic than clean
documents are toxic tokens, every other token is not.  A two-state chain over hashed
word and stem features is trained on them; forward-backward marginals of every token
of a whole text give offending offsets and, through a logistic link, its score.

``fit`` learns from at most ``TRAIN_TEXTS`` labelled texts of each class, none of
them held out (crc32 of the id modulo 5 is 0).  Only the text is an input of a score.

Null or empty text: no token, the score of a text without any toxic token.  Rows of
``labels`` with null label or without document are left out.  Repeated rows are
scored one by one, equal texts alike.  Long texts are tagged whole: chains are cut
into segments joined by exact transfer matrices.  An empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from deferview.llm import textkit as tk
from deferview.llm.common import bounded_sample, lean, texts

TRAIN_TEXTS = 1200
SEED = 5
DIM = 1 << 18
STEMS = (5, 7, 9)  # bytes
SEGMENT = 64
LETTER = np.zeros(256, bool)
LETTER[65:91] = LETTER[97:123] = LETTER[128:] = True


def held_out(doc_id: Column) -> Column:
    return F.crc32(doc_id.cast("string")) % 5 == 0


@dataclass
class Tokens:
    """Letter runs of a block: byte spans, text of each, and hashed features (tokens x 4)."""

    s: np.ndarray
    e: np.ndarray
    row: np.ndarray
    rows: int
    slot: np.ndarray


def tokens(b: tk.Block) -> Tokens:
    low = tk.LOWER[b.data]
    # capitals of the Latin-1 range are 0xC3 followed by 0x80..0x9E, but for the times sign
    cap = np.zeros(len(low), bool)
    cap[1:] = (low[:-1] == 0xC3) & (low[1:] >= 0x80) & (low[1:] <= 0x9E) & (low[1:] != 0x97)
    low = np.where(cap, low + 32, low).astype(np.uint8)
    s, e, row = tk.spans(low, b.offs, LETTER[low])
    slot = np.empty((len(s), 1 + len(STEMS)), np.int64)
    for j, n in enumerate((None, *STEMS)):
        h = tk.span_hash(low, s, e if n is None else np.minimum(e, s + n))
        slot[:, j] = (tk.mix(h + np.uint64(977 * j + 1)) & np.uint64(DIM - 1)).astype(np.int64)
    return Tokens(s, e, row, len(b.offs) - 1, slot)


class Chain:
    """Segments of the token chains of a block, and passes over all of them at once."""

    def __init__(self, t: Tokens) -> None:
        n = np.bincount(t.row, minlength=t.rows)
        segs = -(-n // SEGMENT)
        self.first = np.cumsum(segs) - segs  # first segment of each text
        self.segs, self.s = segs, int(segs.sum())
        start = np.cumsum(n) - n
        at = np.arange(len(t.row)) - start[t.row]
        self.seg, self.pos = self.first[t.row] + at // SEGMENT, at % SEGMENT
        self.order = np.argsort(-segs, kind="stable")
        self.live = [int((segs > j).sum()) for j in range(int(segs.max(initial=0)) + 1)]

    def spread(self, x: np.ndarray, fill: float) -> np.ndarray:
        out = np.full((SEGMENT, self.s), fill)
        out[self.pos, self.seg] = x
        return out

    def marginals(self, emit: np.ndarray, trans: np.ndarray, pairs: bool = False) -> tuple[np.ndarray, np.ndarray | None, float]:
        """P(toxic) of each token, expected transitions, and the log normaliser of all chains.

        ``emit``: log weight of the toxic state of each token; ``trans``: 2 x 2 log weights.
        Each chain starts out of a clean state before its first token.
        """
        a, s = np.exp(trans), self.s
        w, there = np.exp(self.spread(np.clip(emit, -30, 30), 0.0)), self.spread(np.ones(len(emit)), 0.0) > 0
        m = np.zeros((2, 2, s))
        m[0, 0] = m[1, 1] = 1
        for k in range(SEGMENT):
            on, wk = there[k], w[k]
            new = [[m[i, 0] * a[0, j] + m[i, 1] * a[1, j] for j in (0, 1)] for i in (0, 1)]
            for i in (0, 1):
                m[i, 0] = np.where(on, new[i][0], m[i, 0])
                m[i, 1] = np.where(on, new[i][1] * wk, m[i, 1])
            m /= np.maximum(m.sum((0, 1)), 1e-300)
        into, out = np.zeros((2, s)), np.ones((2, s))
        into[0, self.first[self.segs > 0]] = 1
        for j in range(len(self.live) - 2):
            at = self.first[self.order[: self.live[j + 1]]] + j
            got = np.stack([into[0, at] * m[0, i, at] + into[1, at] * m[1, i, at] for i in (0, 1)])
            into[:, at + 1] = got / got.sum(0)
        for j in range(len(self.live) - 3, -1, -1):
            at = self.first[self.order[: self.live[j + 1]]] + j
            got = np.stack([m[i, 0, at + 1] * out[0, at + 1] + m[i, 1, at + 1] * out[1, at + 1] for i in (0, 1)])
            out[:, at] = got / got.sum(0)
        alpha, log_z, f = np.empty((SEGMENT, 2, s)), np.zeros(s), into
        for k in range(SEGMENT):
            g = np.stack([f[0] * a[0, 0] + f[1] * a[1, 0], (f[0] * a[0, 1] + f[1] * a[1, 1]) * w[k]])
            z = g.sum(0)
            f = np.where(there[k], g / z, f)
            log_z += np.where(there[k], np.log(z), 0)
            alpha[k] = f
        p, expected, bwd = np.empty((SEGMENT, s)), np.zeros((2, 2)), out
        for k in range(SEGMENT - 1, -1, -1):
            both = alpha[k] * bwd
            p[k] = both[1] / both.sum(0)
            e0, e1 = bwd[0], bwd[1] * w[k]
            if pairs:
                prev = alpha[k - 1] if k else into
                x = np.stack([[prev[i] * a[i, j] * (e0, e1)[j] for j in (0, 1)] for i in (0, 1)])
                expected += np.where(there[k], x / x.sum((0, 1)), 0).sum(2)
            new = np.stack([a[0, 0] * e0 + a[0, 1] * e1, a[1, 0] * e0 + a[1, 1] * e1])
            bwd = np.where(there[k], new / new.sum(0), bwd)
        return p[self.pos, self.seg], expected if pairs else None, float(log_z.sum())


@dataclass(frozen=True)
class Tagger:
    weights: np.ndarray  # DIM
    bias: float
    trans: np.ndarray  # 2 x 2
    link: np.ndarray  # of document features, constant last

    def tag(self, t: Tokens) -> np.ndarray:
        if not len(t.s):
            return np.zeros(0)
        return Chain(t).marginals(self.weights[t.slot].sum(1) + self.bias, self.trans)[0]

    def score(self, t: Tokens, p: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(document_features(t, p) @ self.link, -30, 30)))


def document_features(t: Tokens, p: np.ndarray) -> np.ndarray:
    """Expected toxic tokens, the likeliest one, and the share of toxic tokens; constant."""
    total, top = np.bincount(t.row, p, minlength=t.rows), np.zeros(t.rows)
    np.maximum.at(top, t.row, p)
    n = np.bincount(t.row, minlength=t.rows)
    return np.stack([np.log1p(4 * total), top, 10 * np.sqrt(total / (n + 20)), np.ones(t.rows)], 1)


def joined(parts: list[Tokens]) -> Tokens:
    at = np.cumsum([0, *(p.rows for p in parts)])
    return Tokens(*(np.concatenate([getattr(p, k) for p in parts]) for k in ("s", "e")), np.concatenate([p.row + o for p, o in zip(parts, at, strict=False)]), int(at[-1]), np.concatenate([p.slot for p in parts]))


def token_labels(t: Tokens, toxic: np.ndarray, least: int = 4, z: float = 3.7) -> np.ndarray:
    """Tokens of toxic texts whose word or stem marks toxic texts: a two-sample test on document counts."""
    n1, n0, y = max(1, toxic.sum()), max(1, (~toxic).sum()), np.zeros(len(t.row), bool)
    for j in range(t.slot.shape[1]):
        seen = np.unique(t.row * DIM + t.slot[:, j])
        doc, f = seen // DIM, seen % DIM
        c1, c0 = np.bincount(f[toxic[doc]], minlength=DIM), np.bincount(f[~toxic[doc]], minlength=DIM)
        p1, p0, p = c1 / n1, c0 / n0, (c1 + c0 + 0.5) / (n1 + n0 + 1)
        marks = (c1 >= least) & (p1 > 6 * p0) & ((p1 - p0) / np.sqrt(p * (1 - p) * (1 / n1 + 1 / n0)) >= z)
        y |= marks[t.slot[:, j]]
    return y & toxic[t.row]


def train_chain(t: Tokens, y: np.ndarray, steps: int = 50, l2: float = 2.0, rate: float = 0.25) -> tuple[np.ndarray, float, np.ndarray]:
    """Penalised likelihood by Adam over whole chains: feature weights, bias, transitions."""
    chain = Chain(t)
    w, trans, bias = np.zeros(DIM), np.zeros((2, 2)), -2.0
    prev = np.r_[False, y[:-1]] & (np.r_[-1, t.row[:-1]] == t.row)
    seen = np.bincount(2 * prev + y, minlength=4).reshape(2, 2).astype(float)
    hot = np.unique(t.slot[y]) if y.any() else np.zeros(0, np.int64)
    learn = np.zeros(DIM, bool)  # features never met on a toxic token only share the bias
    learn[hot] = True
    m, v = np.zeros(DIM + 5), np.zeros(DIM + 5)
    for i in range(1, steps + 1):
        p, exp_pairs, _ = chain.marginals(w[t.slot].sum(1) + bias, trans, pairs=True)
        off = p - y
        g = sum(np.bincount(t.slot[:, j], off, minlength=DIM) for j in range(t.slot.shape[1])) + l2 * w
        grad = np.r_[np.where(learn, g, 0), off.sum(), (exp_pairs - seen).ravel() + l2 * trans.ravel()]
        m, v = 0.9 * m + 0.1 * grad, 0.95 * v + 0.05 * grad**2
        step = rate * (m / (1 - 0.9**i)) / (np.sqrt(v / (1 - 0.95**i)) + 1e-8)
        w, bias, trans = w - step[:DIM], bias - step[DIM], trans - step[DIM + 1 :].reshape(2, 2)
    return w, float(bias), trans


def train_link(x: np.ndarray, y: np.ndarray, l2: float = 1e-3, rounds: int = 30) -> np.ndarray:
    """Logistic link by Newton steps."""
    w = np.zeros(x.shape[1])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        g = x.T @ (p - y) / len(y) + l2 * w
        h = (x * (p * (1 - p) + 1e-6)[:, None]).T @ x / len(y) + l2 * np.eye(len(w))
        w -= np.linalg.solve(h, g)
    return w


def fit_texts(sample: list[tuple[str, int]]) -> Tagger:
    """Chain on two thirds of the labelled texts, document link on the rest (on all if they are few)."""
    if not sample or len({y for _, y in sample}) < 2:
        rate = np.clip(np.mean([y for _, y in sample]) if sample else 0.1, 0.01, 0.99)
        return Tagger(np.zeros(DIM), -10.0, np.zeros((2, 2)), np.array([0, 0, 0, np.log(rate / (1 - rate))]))
    toxic = np.array([y == 1 for _, y in sample])
    parts = [tokens(b) for b in tk.blocks(pa.array([s for s, _ in sample], pa.large_string()))]
    t = joined(parts)
    apart = (np.arange(t.rows) % 3 == 2) if len(sample) >= 600 else np.zeros(t.rows, bool)
    mine = ~apart[t.row]
    part = Tokens(t.s[mine], t.e[mine], t.row[mine], t.rows, t.slot[mine])
    y = token_labels(part, toxic)
    w, bias, trans = train_chain(part, y)
    rest = Tagger(w, bias, trans, np.zeros(4))
    p = rest.tag(t)
    use = apart if apart.any() else np.ones(t.rows, bool)
    return Tagger(w, bias, trans, train_link(document_features(t, p)[use], toxic[use].astype(float)))


def fit(docs: DataFrame, labels: DataFrame, bound: int = TRAIN_TEXTS) -> Tagger:
    """Learn from at most ``bound`` toxic and twice as many clean texts outside the held-out fold."""
    known = labels.where(~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").alias("__toxic"))
    picked = []
    for side, n in ((1, bound), (0, 2 * bound)):
        ids = F.broadcast(bounded_sample(known.where(F.col("__toxic") == side), "doc_id", n, SEED))
        rows = docs.select("doc_id", "text").join(ids, "doc_id").select("doc_id", F.coalesce("text", F.lit("")).alias("text")).limit(n)
        picked += [(r[1], side, r[0]) for r in rows.toLocalIterator()]
    picked.sort(key=lambda r: (hash_id(r[2]), r[2], r[0]))
    return fit_texts([(text, side) for text, side, _ in picked])


def hash_id(i: int) -> int:
    return int(tk.mix(np.array([i], np.int64).astype(np.uint64))[0])


def spans_of(t: Tokens, p: np.ndarray, b: tk.Block, at: float = 0.5) -> dict[int, list[dict]]:
    """Offending runs of tokens by text: start and end in code points, mean marginal."""
    lead = np.r_[0, np.cumsum((b.data & 0xC0) != 0x80)]
    hit, out = np.flatnonzero(p >= at), {}
    for run in np.split(hit, np.flatnonzero((np.diff(hit) > 1) | (np.diff(t.row[hit]) > 0)) + 1) if len(hit) else ():
        r = int(t.row[run[0]])
        base = lead[b.offs[r]]
        out.setdefault(r, []).append({"start": int(lead[t.s[run[0]]] - base), "end": int(lead[t.e[run[-1]]] - base), "marginal": float(p[run].mean())})
    return out


def tag(docs: DataFrame, model: Tagger) -> DataFrame:
    """doc_id, score, predicted, n_toxic_tokens, spans (array of start, end, marginal) of every row's whole text."""
    kind = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("marginal", pa.float64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            score, many, spans = [np.zeros(0)], [np.zeros(0, np.int64)], []
            for b in tk.blocks(batch.column("text")):
                t = tokens(b)
                p = model.tag(t)
                score.append(model.score(t, p))
                many.append(np.bincount(t.row[p >= 0.5], minlength=t.rows))
                found = spans_of(t, p, b)
                spans += [found.get(i, []) for i in range(t.rows)]
            sc = np.concatenate(score)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(sc), pa.array((sc >= 0.5).astype(np.int32)), pa.array(np.concatenate(many)), pa.array(spans, kind)], names=["doc_id", "score", "predicted", "n_toxic_tokens", "spans"])

    return texts(docs).mapInArrow(lean(run), "doc_id long, score double, predicted int, n_toxic_tokens long, spans array<struct<start:long,end:long,marginal:double>>")


def detect(docs: DataFrame, labels: DataFrame, bound: int = TRAIN_TEXTS) -> DataFrame:
    """doc_id, held_out, score, predicted, n_toxic_tokens and spans."""
    out = tag(docs, fit(docs, labels, bound)).withColumn("held_out", held_out(F.col("doc_id")))
    return out.select("doc_id", F.coalesce("held_out", F.lit(False)).alias("held_out"), "score", "predicted", "n_toxic_tokens", "spans")
