"""SentencePiece merge-type encoding with seeded merge-dropout, and decoding.

The vocabulary of a byte-fallback merge model is read from its file (a parameter) on
the driver and broadcast.  A chunk (spaces and the word after them, or one line end)
is encoded with an agenda of candidate merges, best score first, leftmost on ties; each
candidate that comes up is skipped with the dropout rate as its chance.  No piece spans
two chunks, so at rate 0 the result is the model's own segmentation.  The chances are a
hash of seed, whole text and the chunk's place in it, so every occurrence of a word is
dropped on its own, while reruns agree.  They are drawn as *gaps*, how many candidates
come up before the next skip.

What needs no chances, a chunk's pieces without a skip and how many candidates come up
for them, is cached; an occurrence whose first gap is smaller runs its own agenda.  The
agendas of thousands of occurrences run side by side, one candidate of each in a step.

Null or empty text: no ids.  A literal U+2581 is written as bytes, so decoding never
takes it for a space.  Long texts are encoded whole; the chunk cache is bounded.
Repeated rows get equal ids; ties of the agenda go to the left.  Other columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import heapq
import re
from bisect import bisect_right
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cache
from itertools import repeat
from operator import add

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from deferview.llm.common import KEPT, lean, texts

SPACE = "▁"
LITERAL = "\ud800"  # stands for U+2581 in a text; no text holds a lone surrogate
CHUNK = re.compile(r"\n| *[^ \n]+| +")
CACHE = 1 << 17  # chunks kept by a worker
ROWS = 500  # documents that leave the worker together
SHORT, NEVER, BESIDE = 32, 1 << 30, 8192  # agendas side by side, of up to SHORT symbols
M32, M64 = 0xFFFFFFFF, (1 << 64) - 1
PLACE, AGAIN = 0x9E3779B97F4A7C15, 0xD1B54A32D192ED03  # odd steps of a key from chunk to chunk, and within one
MIX1, MIX2 = 0xBF58476D1CE4E5B9, 0x94D049BB133111EB


@dataclass(frozen=True)
class Pairs:
    """What two neighbouring symbols merge into: an open-addressing table of symbol pairs.

    Symbols are pieces and single characters of pieces; 0 is any other character.
    """

    char: np.ndarray  # symbol of each code point
    piece: np.ndarray  # id of each symbol, -1 if it is no piece
    keys: np.ndarray
    ranks: np.ndarray
    into: np.ndarray  # symbol that the pair makes
    made: np.ndarray  # symbol of each rank, -1 if several pieces share it

    def find(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Place of each pair in the table, -1 where it makes no piece."""
        key = a.astype(np.int64) * len(self.piece) + b
        at = _slot(key, len(self.keys))
        got = self.keys[at]
        out = np.where(got == key, at, -1)
        rest = np.flatnonzero((got != key) & (got >= 0))
        while len(rest):
            at[rest] = (at[rest] + 1) & (len(self.keys) - 1)
            got = self.keys[at[rest]]
            out[rest] = np.where(got == key[rest], at[rest], -1)
            rest = rest[(got != key[rest]) & (got >= 0)]
        return out

    def rank(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        at = self.find(a, b)
        return np.where(at < 0, NEVER, self.ranks[at])


def _slot(key: np.ndarray, size: int) -> np.ndarray:
    return ((key.astype(np.uint64) * np.uint64(PLACE)) >> np.uint64(65 - size.bit_length())).astype(np.int64)


def pair_table(ids: dict[str, int], ranks: dict[str, int]) -> Pairs:
    symbols = {x: k for k, x in enumerate(dict.fromkeys(["", *ids, *(c for p in ids for c in p)]))}
    found = [(symbols[p[:k]] * len(symbols) + symbols[p[k:]], r, symbols[p]) for p, r in ranks.items() for k in range(1, len(p)) if p[:k] in symbols and p[k:] in symbols]
    key, rank, into = (np.array([f[i] for f in found], kind) for i, kind in enumerate((np.int64, np.int32, np.int32)))
    size = 1 << (2 * len(key)).bit_length()
    keys, held, makes = np.full(size, -1, np.int64), np.zeros(size, np.int32), np.zeros(size, np.int32)
    at = _slot(key, size)
    while len(key):
        first = np.unique(at, return_index=True)[1]
        first = first[keys[at[first]] < 0]
        keys[at[first]], held[at[first]], makes[at[first]] = key[first], rank[first], into[first]
        left = np.ones(len(key), bool)
        left[first] = False
        key, rank, into, at = key[left], rank[left], into[left], (at[left] + 1) & (size - 1)
    char = np.zeros(0x110000, np.int32)
    for x, k in symbols.items():
        if len(x) == 1 and x != SPACE:
            char[ord(x)] = k
    char[ord(" ")] = symbols.get(SPACE, 0)
    made = np.zeros(len(ranks), np.int32)
    for p, r in ranks.items():
        made[r] = -1 if made[r] else symbols[p]
    return Pairs(char, np.array([ids.get(x, -1) for x in symbols], np.int32), keys, held, makes, made)


@dataclass(frozen=True)
class Pieces:
    """Ids and merge ranks of pieces (best score first), the ids of the 256 bytes, and what each id decodes to."""

    ids: dict[str, int]
    ranks: dict[str, int]
    byte_ids: tuple[int, ...]
    unknown: int
    blob: np.ndarray
    start: np.ndarray
    length: np.ndarray
    pairs: Pairs


def load(model_file: str) -> Pieces:
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=model_file)
    n = sp.get_piece_size()
    ids, scores, raw, byte_ids = {}, {}, [], [0] * 256
    for i in range(n):
        p = sp.id_to_piece(i)
        if sp.is_byte(i):
            byte_ids[int(p[3:5], 16)] = i
            raw.append(bytes([int(p[3:5], 16)]))
        elif sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i):
            raw.append(b"")
        else:
            ids[p], scores[p] = i, sp.get_score(i)
            raw.append(p.replace(SPACE, " ").encode())
    length = np.array([len(r) for r in raw], np.int64)
    order = {x: r for r, x in enumerate(sorted(set(scores.values()), reverse=True))}
    ranks = {p: order[x] for p, x in scores.items()}
    return Pieces(ids, ranks, tuple(byte_ids), sp.unk_id(), np.frombuffer(b"".join(raw), np.uint8), np.cumsum(length) - length, length, pair_table(ids, ranks))


@cache
def gap_steps(below: int) -> np.ndarray:
    """Ascending bounds of a 32-bit draw; a draw under k of them is a gap of k."""
    keep, out = 1 - below / (M32 + 1), []
    x = keep * (M32 + 1)
    while x >= 1:
        out.append(int(x))
        x *= keep
    return np.array(out[::-1], np.uint64)


@cache
def gap_list(below: int) -> list[int]:
    return gap_steps(below).tolist()


def nth_gap(keys: np.ndarray, n: np.ndarray | int, below: int) -> np.ndarray:
    """The n-th gap of every key; ``gaps`` draws the same."""
    n = np.atleast_1d(np.asarray(n, np.uint64))
    x = keys + (n >> np.uint64(1)) * np.uint64(AGAIN)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(MIX1)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(MIX2)
    x = x ^ (x >> np.uint64(31))
    steps = gap_steps(below)
    return len(steps) - np.searchsorted(steps, np.where(n & np.uint64(1), x & np.uint64(M32), x >> np.uint64(32)), "right")


def gaps(key: int, below: int) -> Iterator[int]:
    """How many candidates come up before each skip of one chunk, without end."""
    steps = gap_list(below)
    while True:
        x = ((key ^ (key >> 30)) * MIX1) & M64
        x = ((x ^ (x >> 27)) * MIX2) & M64
        x ^= x >> 31
        yield len(steps) - bisect_right(steps, x >> 32)
        yield len(steps) - bisect_right(steps, x & M32)
        key = (key + AGAIN) & M64


def merged_short(sym: list[str], ranks: dict[str, int], below: int, key: int) -> list[str]:
    """The agenda as a plain list: the best rank is looked for anew each time."""
    get = ranks.get
    draw = gaps(key, below) if below else None
    left = next(draw) if draw else NEVER
    todo = list(map(get, map(add, sym, sym[1:]), repeat(NEVER)))
    while todo:
        best = min(todo)
        if best == NEVER:
            break
        k = todo.index(best)
        if not left:
            todo[k] = NEVER
            left = next(draw)
            continue
        left -= 1
        sym[k] += sym[k + 1]
        del sym[k + 1], todo[k]
        if k < len(todo):
            todo[k] = get(sym[k] + sym[k + 1], NEVER)
        if k:
            todo[k - 1] = get(sym[k - 1] + sym[k], NEVER)
    return sym


def merged_long(sym: list[str], ranks: dict[str, int], below: int, key: int) -> list[str]:
    """The agenda as a heap, for chunks of any length."""
    n = len(sym)
    after, before, end = list(range(1, n + 1)), list(range(-1, n - 1)), list(range(1, n + 1))
    agenda: list[tuple[int, int, int, str]] = []
    draw = gaps(key, below) if below else None
    left = next(draw) if draw else NEVER

    def offer(i: int) -> None:
        j = after[i]
        if j < n and (r := ranks.get(both := sym[i] + sym[j])) is not None:
            heapq.heappush(agenda, (r, i, end[j], both))

    for i in range(n - 1):
        offer(i)
    while agenda:
        _, i, stop, both = heapq.heappop(agenda)
        j = after[i] if sym[i] else n
        if j >= n or end[j] != stop or sym[i] + sym[j] != both:
            continue
        if not left:
            left = next(draw)
            continue
        left -= 1
        sym[i], sym[j], end[i] = both, "", stop
        k = after[i] = after[j]
        if k < n:
            before[k] = i
        if before[i] >= 0:
            offer(before[i])
        offer(i)
    return [s for s in sym if s]


def encode_chunk(chunk: str, v: Pieces, below: int, key: int) -> list[int]:
    """Ids of one chunk; ``key`` seeds its gaps."""
    sym = list(chunk.replace(SPACE, LITERAL).replace(" ", SPACE))
    sym = merged_short(sym, v.ranks, below, key) if len(sym) <= SHORT else merged_long(sym, v.ranks, below, key)
    out = []
    for s in sym:
        if (got := v.ids.get(s)) is None:
            out += [v.byte_ids[b] for b in (SPACE if s == LITERAL else s).encode()]
        else:
            out.append(got)
    return out


def closed_up(x: np.ndarray, behind: np.ndarray) -> np.ndarray:
    """Rows with one place closed: what is behind it moves up."""
    out = x.copy()
    np.copyto(out[:, :-1], x[:, 1:], where=behind)
    return out


def merged_beside(sym: np.ndarray, n: np.ndarray, p: Pairs, keys: np.ndarray | None, below: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Agendas of many chunks (rows of symbols, ``n`` in each), a candidate of each in a step.

    Gives the rows' symbols, the place of each one's first character, how many are
    left, and how many candidates came up.
    """
    rows, width = sym.shape
    placed = bool((p.piece[sym] < 0).any())  # else no character is written as bytes, and places are not asked for
    place = np.tile(np.arange(width, dtype=np.int32), (rows, 1))
    out_sym, out_place, out_n, out_up = sym.copy(), place.copy(), n.copy(), np.zeros(rows, np.int64)
    todo = np.full((rows, width), NEVER, np.int32)
    at = np.arange(width - 1)[None, :] < (n - 1)[:, None]
    todo[:, :-1][at] = p.rank(sym[:, :-1][at], sym[:, 1:][at])
    who, up, drawn = np.arange(rows), np.zeros(rows, np.int64), np.ones(rows, np.int64)
    left = np.full(rows, NEVER, np.int64) if keys is None else nth_gap(keys, 0, below).astype(np.int64)
    cols = np.arange(width)[None, :]
    while len(who):
        k = todo.argmin(1)
        best = todo[np.arange(len(who)), k]
        done = best == NEVER
        if done.any():
            w = who[done]
            out_sym[w], out_place[w], out_n[w], out_up[w] = sym[done], place[done], n[done], up[done]
            on = ~done
            who, sym, place, n, todo, up, left, drawn, k, best = (x[on] for x in (who, sym, place, n, todo, up, left, drawn, k, best))
            if not len(who):
                break
        row = np.arange(len(who))
        skip = left == 0
        left = left - 1
        up = up + 1
        if skip.any():
            s = np.flatnonzero(skip)
            todo[s, k[s]] = NEVER
            left[s] = nth_gap(keys[who[s]], drawn[s], below)
            drawn[s] += 1
            m, km = np.flatnonzero(~skip), k[~skip]
        else:
            m, km = row, k
        if not len(m):
            continue
        behind = cols[:, :-1] > km[:, None]
        new, makes = closed_up(sym[m], behind), p.made[best[m]]
        if len(shared := np.flatnonzero(makes < 0)):
            makes[shared] = p.into[p.find(sym[m[shared], km[shared]], sym[m[shared], km[shared] + 1])]
        new[np.arange(len(m)), km] = makes
        sym[m] = new
        if placed:
            place[m] = closed_up(place[m], behind)
        ranks = closed_up(todo[m], behind)
        n[m] -= 1
        size = n[m]
        me = np.arange(len(m))
        ranks[me, km] = NEVER  # of the pair that is one symbol now; what was behind it has moved up
        r = np.flatnonzero(km < size - 1)
        ranks[r, km[r]] = p.rank(new[r, km[r]], new[r, km[r] + 1])
        r = np.flatnonzero(km > 0)
        ranks[r, km[r] - 1] = p.rank(new[r, km[r] - 1], new[r, km[r]])
        todo[m] = ranks
    return out_sym, out_place, out_n, out_up


class Encoder:
    """Encodes the texts of a batch; keeps what chunks give without a skip, and for how many candidates that holds."""

    def __init__(self, v: Pieces, rate: float, seed: int) -> None:
        self.v, self.below, self.seed = v, int(rate * (M32 + 1)), seed
        self.forget()

    def forget(self) -> None:
        self.known: dict[str, int] = {}
        self.up, self.at, self.n = (np.zeros(0, np.int64) for _ in range(3))
        self.flat = np.zeros(0, np.int32)

    def __call__(self, text: str) -> np.ndarray:
        return self.batch([text])[0]

    def doc_key(self, text: str) -> int:
        return int.from_bytes(hashlib.blake2b(text.encode(), digest_size=8, salt=(self.seed & M64).to_bytes(8, "little")).digest(), "little")

    def batch(self, batch: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts, and how many each has."""
        per = [CHUNK.findall(" " + t) if t else [] for t in batch]
        many = np.array([len(c) for c in per], np.int64)
        chunks = [c for p in per for c in p]
        first = np.cumsum(many) - many
        keys = np.repeat(np.array([self.doc_key(t) for t in batch], np.uint64), many)
        keys += (np.arange(len(chunks)) - np.repeat(first, many)).astype(np.uint64) * np.uint64(PLACE)
        ids, n = self.pieces(chunks, keys)
        ends = np.r_[0, np.cumsum(n)]
        return ids, ends[np.r_[first, len(chunks)][1:]] - ends[first]

    def pieces(self, chunks: list[str], keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all chunks, and how many each has."""
        if not chunks:
            return np.zeros(0, np.int32), np.zeros(0, np.int64)
        e = np.fromiter(map(self.known.get, chunks, repeat(-1)), np.int64, len(chunks))
        lost = np.flatnonzero(e < 0)
        # a chunk that stands once in a batch has its own agenda only
        new = [c for c, k in Counter(map(chunks.__getitem__, lost.tolist())).items() if k > 1 and len(c) <= SHORT]
        if new:
            if len(self.known) + len(new) > CACHE:
                self.forget()
                e[:], lost = -1, np.arange(len(chunks))
                new = [c for c, k in Counter(chunks).items() if k > 1 and len(c) <= SHORT]
            flat, n, up = self.run(new, None)
            self.known.update(zip(new, range(len(self.known), len(self.known) + len(new)), strict=True))
            self.at = np.r_[self.at, len(self.flat) + np.cumsum(n) - n]
            self.n, self.up, self.flat = np.r_[self.n, n], np.r_[self.up, up], np.r_[self.flat, flat]
            e[lost] = np.fromiter(map(self.known.get, map(chunks.__getitem__, lost.tolist()), repeat(-1)), np.int64, len(lost))
        own = e < 0
        if self.below and len(self.up):
            own |= nth_gap(keys, 0, self.below) < self.up[e]
        mine = np.flatnonzero(own)
        flat, n, _ = self.run(list(map(chunks.__getitem__, mine.tolist())), keys[mine] if self.below else None)
        many, at = (x[e] if len(x) else np.zeros(len(e), np.int64) for x in (self.n, self.at))
        many[mine], at[mine] = n, len(self.flat) + np.cumsum(n) - n
        source = np.r_[self.flat, flat]
        return source[np.repeat(at - (np.cumsum(many) - many), many) + np.arange(many.sum())], many

    def run(self, chunks: list[str], keys: np.ndarray | None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Ids of the chunks, how many each has, and how many candidates came up; without keys nothing is skipped."""
        v, size = self.v, np.fromiter(map(len, chunks), np.int64, len(chunks))
        n, up, parts, who = np.zeros(len(chunks), np.int64), np.full(len(chunks), NEVER, np.int64), [], []
        order = np.argsort(size, kind="stable")
        short = order[: np.searchsorted(size[order], SHORT, "right")]
        for part in (short[i : i + BESIDE] for i in range(0, len(short), BESIDE)):
            text = "".join([chunks[i] for i in part.tolist()])
            code = np.frombuffer(text.encode("utf-32-le"), np.uint32)
            width, row = int(size[part].max()) + 1, np.repeat(np.arange(len(part)), size[part])
            first = np.cumsum(size[part]) - size[part]
            sym = np.zeros((len(part), width), np.int32)
            sym[row, np.arange(len(code)) - first[row]] = v.pairs.char[code]
            sym, place, left, up[part] = merged_beside(sym, size[part], v.pairs, None if keys is None else keys[part], self.below)
            here = np.arange(width)[None, :] < left[:, None]
            got, of = v.pairs.piece[sym[here]], np.repeat(part, left)
            if (got < 0).any():  # characters written as bytes
                letters = code[(first[:, None] + place)[here]]
                as_bytes = [[v.byte_ids[b] for b in chr(c).encode()] if g < 0 else [g] for g, c in zip(got.tolist(), letters.tolist(), strict=True)]
                of = np.repeat(of, [len(x) for x in as_bytes])
                got = np.array([x for b in as_bytes for x in b], np.int32)
            n += np.bincount(of, minlength=len(n))
            parts.append(got)
            who.append(of)
        for i in order[len(short) :].tolist():
            got = encode_chunk(chunks[i], v, 0 if keys is None else self.below, 0 if keys is None else int(keys[i]))
            n[i] = len(got)
            parts.append(np.array(got, np.int32))
            who.append(np.full(len(got), i))
        if not parts:
            return np.zeros(0, np.int32), n, up
        # parts hold chunks by size; their ids go to where the chunks stand
        of, flat = np.concatenate(who), np.concatenate(parts).astype(np.int32)
        return flat[np.argsort(of, kind="stable")], n, up


_encoders: dict[tuple, Encoder] = KEPT.setdefault(__name__, {})


def encoder(v: Pieces, rate: float, seed: int) -> Encoder:
    """The worker's encoder for these settings; its bounded cache outlives a task."""
    key = (id(v), rate, seed)
    if key not in _encoders:
        _encoders.clear()
        _encoders[key] = Encoder(v, rate, seed)
    return _encoders[key]


def decode_bytes(ids: np.ndarray, v: Pieces) -> bytes:
    """What the ids spell, without the space that every encoding begins with."""
    length = v.length[ids]
    total = int(length.sum())
    at = np.repeat(v.start[ids] - (np.cumsum(length) - length), length) + np.arange(total)
    return v.blob[at].tobytes()[1:]


def default_model() -> str:
    from deferview import _tokenizer_assets

    return str(_tokenizer_assets.path("piece_bpe_32k.model"))


def encode(docs: DataFrame, rate: float = 0.1, seed: int = 1, model_file: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids, lossless (the ids decode to the very text) of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(load(model_file or default_model()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = shared.value
        enc = encoder(v, rate, seed)
        for batch in (b.slice(i, ROWS) for b in batches for i in range(0, b.num_rows, ROWS)):
            texts_ = batch.column("text").to_pylist()
            flat, n = enc.batch(texts_)
            ends = np.r_[0, np.cumsum(n)]
            same = [decode_bytes(flat[a:z], v) == t.encode() for a, z, t in zip(ends[:-1], ends[1:], texts_, strict=True)]
            flat, ends = pa.array(flat, pa.int32()), pa.array(ends.astype(np.int32))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n), pa.ListArray.from_arrays(ends, flat), pa.array(same, pa.bool_())], names=["doc_id", "n_tokens", "ids", "lossless"])

    return texts(docs).mapInArrow(lean(run), "doc_id long, n_tokens long, ids array<int>, lossless boolean")


def decode(encoded: DataFrame, model_file: str | None = None) -> DataFrame:
    """doc_id, text from doc_id, ids."""
    shared = encoded.sparkSession.sparkContext.broadcast(load(model_file or default_model()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = [decode_bytes(np.asarray(x.as_py() or [], np.int64), shared.value).decode() for x in batch.column("ids")]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(got, pa.string())], names=["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(lean(run), "doc_id long, text string")
