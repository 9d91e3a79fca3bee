"""Quality classifier: a weak-label model and a hashed linear scorer.

``labellers`` looks at each whole text and lets nine overlapping heuristics vote
good, bad or nothing.  ``fit_weak_model`` estimates by expectation-maximisation how
each labeller votes on good and on bad texts, from exact counts of vote patterns
over the whole corpus (there are at most 3**9 patterns).  The posterior of a pattern
labels a bounded sample of texts, on which a logistic scorer over hashed byte and
shape trigrams is trained.  No human label is used.

Null or empty text: every labeller that can, votes bad; it is scored like the rest
and rejected.  Only doc_id and text are read.  Repeated rows are judged one by one,
equal texts alike.  An empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deferview.llm import textkit as tk
from deferview.llm.common import bounded_sample, give_back, importable, lean, texts

LABELLERS = ("symbols", "capitals", "bars", "repeats", "stutter", "shouting", "word_length", "sentences", "plain_words")
#: Texts that train the scorer, at most; statistics of the label model cover all texts.
TRAIN_TEXTS = 4000
DIM = 4096
SEED = 11
PART = 1 << 18  # bytes of texts in work at once
#: Trigrams added to each count's base: short texts then show little and follow the prior.
SHRINK = 200

_LUT = {
    "symbol": b"#*$%&<>^~|\\{}@=_+",
    "upper": bytes(range(65, 91)),
    "letter": bytes([*range(65, 91), *range(97, 123), *range(128, 256)]),
    "bar": b"|",
    "bang": b"!?",
    "stop": b".,;:!?",
}
_IS = {k: np.isin(np.arange(256), list(v)) for k, v in _LUT.items()}
#: Shape classes: lower, upper, beyond ASCII, digit, space, line end, then punctuation by itself in 10 groups.
_SHAPE = np.full(256, 15, np.uint8)
_SHAPE[97:123], _SHAPE[65:91], _SHAPE[128:], _SHAPE[48:58], _SHAPE[[32, 9]], _SHAPE[[10, 13]] = 0, 1, 2, 3, 4, 5
for _i, _group in enumerate((b".", b",", b"!", b"|", b"#", b"*", b"$&", b"%", b"'\"-()")):
    _SHAPE[list(_group)] = 6 + _i


def votes(b: tk.Block) -> np.ndarray:
    """rows x labellers; 1 good, -1 bad, 0 nothing."""
    rows = len(b.offs) - 1
    inside = ~tk.SPACE[b.data]
    s, e, row = tk.spans(b.data, b.offs, inside)
    n = np.bincount(row, minlength=rows)
    h = tk.span_hash(b.data, s, e)
    per = lambda x, of: np.divide(x, of, out=np.zeros(rows), where=of > 0)
    ink = tk.counts(inside, b.offs)
    of = {k: tk.counts(m[b.data], b.offs) for k, m in _IS.items()}
    win = tk.chain(h, 5)
    at = np.flatnonzero(row[: len(win)] == row[4:]) if len(win) else np.zeros(0, np.int64)
    many, _ = tk.first_seen(row[at], win[at], rows)
    again = per(np.bincount(row[at][many > 1], minlength=rows), np.maximum(n - 4, 1))
    same = np.flatnonzero((h[1:] == h[:-1]) & (row[1:] == row[:-1])) if len(h) else np.zeros(0, np.int64)
    stutter = per(np.bincount(row[same], minlength=rows), n)
    chars = per(tk.counts(inside & ((b.data & 0xC0) != 0x80), b.offs), n)
    # plain: letters all through, but for one closing mark
    run = np.r_[0, np.cumsum(_IS["letter"][b.data])]
    closed = _IS["stop"][b.data[e - 1]] if len(e) else np.zeros(0, bool)
    plain = np.bincount(row[(run[e] - run[s] == e - s - closed) & (e - s > closed)], minlength=rows)
    ends = np.bincount(row[_IS["stop"][b.data[e - 1]]], minlength=rows) if len(e) else np.zeros(rows)

    def by(x: np.ndarray, good: float, bad: float, known: np.ndarray) -> np.ndarray:
        return np.where(known, np.where(x <= good, 1, np.where(x >= bad, -1, 0)), 0)

    any_, long = n > 0, n >= 25
    v = np.stack(
        [
            by(per(of["symbol"], ink), 0.01, 0.08, any_),
            by(per(of["upper"], of["letter"]), 0.2, 0.45, of["letter"] > 0),
            by(per(of["bar"], n), 0.0, 0.15, any_),
            by(again, 0.1, 0.4, long),
            by(stutter, 0.05, 0.25, n >= 10),
            by(per(of["bang"], n), 0.05, 0.3, any_),
            by(np.abs(chars - 5.5), 2.5, 5.0, any_),
            by(-per(ends, n), -0.02, -0.004, n >= 60),
            by(-per(plain, n), -0.8, -0.6, any_),
        ],
        axis=1,
    )
    v[n == 0] = [-1, 0, -1, 0, 0, -1, -1, 0, -1]
    return v


def codes(v: np.ndarray) -> np.ndarray:
    return (v + 1) @ (3 ** np.arange(v.shape[1]))


@dataclass(frozen=True)
class WeakModel:
    """Share of good texts, and each labeller's chance of a good vote on bad and on good texts.

    The chance is of those where it votes; a labeller that is silent says nothing.
    """

    good: float
    chance: np.ndarray  # 2 x labellers

    def posterior(self, v: np.ndarray) -> np.ndarray:
        """P(good) of vote rows."""
        log = [np.log(p) + np.where(v > 0, np.log(c), np.where(v < 0, np.log1p(-c), 0.0)).sum(1) for p, c in zip((1 - self.good, self.good), self.chance, strict=True)]
        return 1 / (1 + np.exp(np.clip(log[0] - log[1], -500, 500)))

    @property
    def accuracy(self) -> np.ndarray:
        """Chance that a labeller is right where it votes."""
        return self.good * self.chance[1] + (1 - self.good) * (1 - self.chance[0])


def fit_weak_model(v: np.ndarray, n: np.ndarray, rounds: int = 100) -> WeakModel:
    """Expectation-maximisation over distinct vote rows ``v`` that occur ``n`` times.

    It starts with half its trust in any bad vote, because junk of one kind draws bad
    votes from one or two labellers only.
    """
    bad = (v < 0).any(1)
    p = np.where(bad, 0.1, 0.95)
    for _ in range(rounds):
        chance = np.stack([(((v > 0) * w).sum(0) + 0.5) / (((v != 0) * w).sum(0) + 1) for w in ((1 - p)[:, None] * n[:, None], p[:, None] * n[:, None])])
        good = float(((p * n).sum() + 1) / (n.sum() + 2))
        model = WeakModel(good, chance)
        new = model.posterior(v)
        if np.abs(new - p).max() < 1e-9:
            break
        p = new
    return model


def hashed(b: tk.Block) -> np.ndarray:
    """rows x (DIM + 1): root of the share of each hashed trigram, of bytes and of shapes,
    and of the words that repeat the word before them."""
    rows, half = len(b.offs) - 1, DIM // 2
    out = np.zeros((rows, DIM + 1), np.float32)
    if len(b.data) < 3:
        return out
    s, e, of = tk.spans(b.data, b.offs, ~tk.SPACE[b.data])
    h = tk.span_hash(b.data, s, e)
    same = np.flatnonzero((h[1:] == h[:-1]) & (of[1:] == of[:-1]))
    out[:, DIM] = np.sqrt(np.bincount(of[same], minlength=rows) / (np.bincount(of, minlength=rows) + 10))
    row = np.repeat(np.arange(rows), np.diff(b.offs))
    ok = row[2:] == row[:-2]
    for at, x in ((0, _SHAPE[b.data].astype(np.uint64)), (half, tk.LOWER[b.data].astype(np.uint64))):
        code = (x[:-2] << np.uint64(16)) | (x[1:-1] << np.uint64(8)) | x[2:]
        slot = ((code * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(32)) & np.uint64(half - 1)
        got = np.bincount((row[2:] * half + slot.astype(np.int64))[ok], minlength=rows * half).reshape(rows, half)
        out[:, at : at + half] = np.sqrt(got / (got.sum(1, keepdims=True) + SHRINK))
    return out


@dataclass(frozen=True)
class Scorer:
    weights: np.ndarray
    bias: float
    weak: WeakModel

    def __call__(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(x @ self.weights + self.bias, -30, 30)))


def train(x: np.ndarray, y: np.ndarray, steps: int = 300, l2: float = 1e-4, rate: float = 0.3) -> tuple[np.ndarray, float]:
    """Logistic weights for soft labels ``y``."""
    side = 1 / len(y)
    w, m, s = (np.zeros(x.shape[1] + 1) for _ in range(3))
    for t in range(1, steps + 1):
        g = side * (1 / (1 + np.exp(-np.clip(x @ w[:-1].astype(x.dtype) + w[-1], -30, 30))) - y)
        grad = np.r_[x.T @ g.astype(x.dtype) + l2 * w[:-1], g.sum()]
        m, s = 0.9 * m + 0.1 * grad, 0.99 * s + 0.01 * grad**2
        w -= rate * (m / (1 - 0.9**t)) / (np.sqrt(s / (1 - 0.99**t)) + 1e-8)
    return w[:-1].astype(np.float32), float(w[-1])


def vote_patterns(docs: DataFrame) -> DataFrame:
    """pattern, n over all rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = [codes(votes(b)) for b in tk.blocks(batch.column("text"))]
            kinds, n = np.unique(np.concatenate(got) if got else np.zeros(0, np.int64), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(kinds, pa.int64()), pa.array(n, pa.int64())], names=["pattern", "n"])

    importable(docs.sparkSession)
    return docs.select("text").mapInArrow(lean(run), "pattern long, n long").groupBy("pattern").agg(F.sum("n").alias("n"))


def labeller_report(docs: DataFrame) -> DataFrame:
    """labeller, accuracy (as estimated without labels), votes, of every labeller over all texts."""
    seen = vote_patterns(docs).collect()
    v = np.array([(r.pattern // 3 ** np.arange(len(LABELLERS))) % 3 - 1 for r in seen], np.int64).reshape(-1, len(LABELLERS))
    n = np.array([r.n for r in seen], np.int64)
    model = fit_weak_model(v, n)
    rows = [(name, float(a), int(((v[:, i] != 0) * n).sum())) for i, (name, a) in enumerate(zip(LABELLERS, model.accuracy, strict=True))]
    return docs.sparkSession.createDataFrame(rows, "labeller string, accuracy double, votes long")


def trained_on(picked: DataFrame, weak: WeakModel) -> DataFrame:
    """slots and values (hashed features that are not 0), y (posterior of the votes) of texts; bounded however long a text is."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for b in tk.blocks(batch.column("text"), PART, 256):
                x = hashed(b).astype(np.float16)
                slots = [np.flatnonzero(r).astype(np.int16) for r in x]
                cols = [pa.array([s.tobytes() for s in slots], pa.binary()), pa.array([r[s].tobytes() for r, s in zip(x, slots, strict=True)], pa.binary())]
                yield pa.RecordBatch.from_arrays([*cols, pa.array(weak.posterior(votes(b)))], names=["slots", "values", "y"])

    return picked.mapInArrow(lean(run), "slots binary, values binary, y double")


def fit(docs: DataFrame, bound: int = TRAIN_TEXTS) -> Scorer | None:
    """Label model over all texts, scorer on at most ``bound`` of them; None without texts."""
    seen = vote_patterns(docs).collect()
    if not seen:
        return None
    code, n = (np.array([r[i] for r in seen], np.int64) for i in (0, 1))
    v = (code[:, None] // 3 ** np.arange(len(LABELLERS))) % 3 - 1
    weak = fit_weak_model(v, n)
    ids = bounded_sample(docs.select("doc_id").where("doc_id IS NOT NULL"), "doc_id", bound, SEED).distinct()
    picked = docs.join(F.broadcast(ids), "doc_id", "left_semi").select("text").limit(bound)
    found = sorted(tuple(r) for r in trained_on(picked, weak).toLocalIterator())
    if not found:
        return Scorer(np.zeros(DIM + 1, np.float32), 0.0, weak)
    x, y = np.zeros((len(found), DIM + 1), np.float32), np.array([r[2] for r in found])
    for row, (slot, value, _) in zip(x, found, strict=True):
        row[np.frombuffer(slot, np.int16)] = np.frombuffer(value, np.float16)
    found.clear()
    w, bias = train(x, y)
    del x
    give_back()
    return Scorer(w, bias, weak)


def score(docs: DataFrame, model: Scorer | None, keep_at: float = 0.5) -> DataFrame:
    """doc_id, weak_label (posterior of the votes), score, kept."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            weak, got, empty = [], [], []
            for b in tk.blocks(batch.column("text"), PART, 256):
                weak.append(model.weak.posterior(votes(b)))
                got.append(model(hashed(b)))
                empty.append(np.diff(b.offs) == 0)
            weak, got, empty = (np.concatenate(x) if x else np.zeros(0) for x in (weak, got, empty))
            got = np.where(empty, 0.0, got.astype(np.float64))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(weak, pa.float64()), pa.array(got, pa.float64()), pa.array(got >= keep_at)], names=["doc_id", "weak_label", "score", "kept"])

    return texts(docs).mapInArrow(lean(run), "doc_id long, weak_label double, score double, kept boolean")


def classify(docs: DataFrame, bound: int = TRAIN_TEXTS) -> DataFrame:
    return score(docs, fit(docs, bound))


def keep_good(docs: DataFrame, bound: int = TRAIN_TEXTS, keep_at: float = 0.5) -> DataFrame:
    """The rows, all columns, whose text the scorer accepts; nothing is shuffled."""
    model = fit(docs, bound)
    names = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = [np.where(np.diff(b.offs) == 0, 0.0, model(hashed(b))) for b in tk.blocks(batch.column("text"), PART, 256)]
            yield batch.filter(pa.array((np.concatenate(got) if got else np.zeros(0)) >= keep_at))

    return docs.mapInArrow(lean(run), docs.schema).select(*names)
