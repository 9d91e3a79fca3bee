"""Audio features of media columns: polyphase resampling, log-mel frames, energy segments.

``pack`` stores a byte payload losslessly as 8-bit mono PCM in a RIFF/WAVE
container and ``unpack`` reads the samples back.  ``clip_features`` resamples by 5/8
with one polyphase filter bank, takes overlapped windows, maps power spectra to mel
bands and cuts the clip into loud spans by hysteresis on the frame energy.
``media_features`` gives rows of fixed-shape tensors (``FRAMES`` x ``MELS``) with the
time span of each; ``as_tensor_array`` types them as Arrow fixed-shape tensors.
``media_table`` is what is stored of a document: its media file, its tensors as an Arrow
stream of the fixed-shape type, in half decibels, and its loud time spans.  ``digests``
stores that table, reads it back and gives one row per document.

Null text: as empty.  Empty text: 64 zero bytes of payload, a silent clip.  Long
texts: frames are made in blocks, so memory follows the payload only.  Repeated rows
and equal texts get equal values.  Other columns are ignored.  An empty table gives
no rows.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from deferview.llm.common import lean, materialise, texts

PAD = 64
RATE, UP, DOWN, TAPS = 16_000, 5, 8, 16
WIN, HOP, MELS, FRAMES = 256, 128, 24, 32
ON_DB, OFF_DB = 1.5, 0.5
STEP = 4096  # frames in work at once
ROWS = 500  # documents that leave the worker together


def pack(payload: bytes) -> bytes:
    """8-bit unsigned mono PCM; the payload's length is even, so no filler byte."""
    head = struct.pack("<4sI4s4sIHHIIHH4sI", b"RIFF", 36 + len(payload), b"WAVE", b"fmt ", 16, 1, 1, RATE, RATE, 1, 8, b"data", len(payload))
    return head + payload


def unpack(media: bytes) -> bytes:
    """The samples of the data chunk, chunks before it skipped."""
    if media[:4] != b"RIFF" or media[8:12] != b"WAVE":
        raise ValueError("not a RIFF/WAVE file")
    at = 12
    while at + 8 <= len(media):
        kind, size = struct.unpack_from("<4sI", media, at)
        if kind == b"data":
            return media[at + 8 : at + 8 + size]
        at += 8 + size + (size & 1)
    raise ValueError("no data chunk")


@cache
def polyphase_bank() -> np.ndarray:
    """(DOWN + TAPS - 1) x UP: column j gives the j-th of UP outputs of a block of DOWN inputs."""
    n = np.arange(UP * TAPS) - (UP * TAPS - 1) / 2
    h = np.sinc(n / max(UP, DOWN)) * np.hamming(len(n)) * UP / max(UP, DOWN)
    bank = np.zeros((DOWN + TAPS - 1, UP))
    for j in range(UP):
        phase, base = (j * DOWN) % UP, (j * DOWN) // UP
        for t in range(TAPS):
            bank[base + TAPS - 1 - t, j] += h[phase + t * UP]
    return bank


def resample(x: np.ndarray) -> np.ndarray:
    """x at RATE to RATE * UP / DOWN; as many blocks of UP as the input has of DOWN."""
    q = -(-len(x) // DOWN)
    padded = np.zeros(TAPS - 1 + q * DOWN)
    padded[TAPS - 1 : TAPS - 1 + len(x)] = x
    view = np.lib.stride_tricks.sliding_window_view(padded, DOWN + TAPS - 1)[::DOWN]
    return (view @ polyphase_bank()).ravel()


@cache
def mel_bank() -> np.ndarray:
    rate = RATE * UP / DOWN
    mel = lambda f: 2595 * np.log10(1 + f / 700)
    edges = 700 * (10 ** (np.linspace(mel(40), mel(rate / 2), MELS + 2) / 2595) - 1)
    f = np.fft.rfftfreq(WIN, 1 / rate)[:, None]
    lo, mid, hi = edges[:-2], edges[1:-1], edges[2:]
    return np.maximum(0, np.minimum((f - lo) / (mid - lo), (hi - f) / (hi - mid)))


def clip_features(samples: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(frames x MELS log-mel in dB as float32, loud spans as frame [from, to) pairs)."""
    y = resample((samples.astype(np.float64) - 128.0) / 128.0)
    n = max(1, -(-(len(y) - WIN) // HOP) + 1)
    padded = np.zeros((n - 1) * HOP + WIN)
    padded[: len(y)] = y[: len(padded)]
    view, out, energy, hann = np.lib.stride_tricks.sliding_window_view(padded, WIN)[::HOP], np.empty((n, MELS), np.float32), np.empty(n), np.hanning(WIN)
    for a in range(0, n, STEP):
        spec = np.fft.rfft(view[a : a + STEP] * hann)
        power = spec.real**2 + spec.imag**2
        out[a : a + STEP] = 10 * np.log10(power @ mel_bank() + 1e-10)
        energy[a : a + STEP] = 10 * np.log10(power[:, 2:].sum(1) + 1e-10)
    return out, loud_spans(energy)


def loud_spans(energy: np.ndarray) -> np.ndarray:
    """Runs above the lower threshold that somewhere exceed the upper one; both follow the median."""
    mid = np.median(energy)
    low = np.r_[False, energy > mid + OFF_DB, False]
    edge = np.flatnonzero(low[1:] != low[:-1]).reshape(-1, 2)
    upto = np.r_[0, np.cumsum(energy > mid + ON_DB)]
    return edge[upto[edge[:, 1]] > upto[edge[:, 0]]] if len(edge) else edge


def frame_seconds(frame: int) -> float:
    return frame * HOP / (RATE * UP / DOWN)


def padded_payload(text: str) -> tuple[int, bytes]:
    raw = text.encode("utf-8")
    return len(raw), raw.ljust(max(PAD, -(-len(raw) // PAD) * PAD), b"\0")


def _rows(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, str]]:
    for b in batches:
        yield from zip(b.column("doc_id").to_pylist(), b.column("text"), strict=True)


def media_features(docs: DataFrame) -> DataFrame:
    """doc_id, chunk, start_s, end_s, loud (share of the chunk's frames in loud spans), tensor."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for doc, text in _rows(batches):
            mel, spans = clip_features(np.frombuffer(unpack(pack(padded_payload(text.as_py())[1])), np.uint8))
            loud = np.zeros(len(mel))
            for a, z in spans:
                loud[a:z] = 1
            k = -(-len(mel) // FRAMES)
            whole = np.full((k * FRAMES, MELS), -100, np.float32)
            whole[: len(mel)] = mel
            flat = pa.array(whole.ravel())
            ends = [min(len(mel), (i + 1) * FRAMES) for i in range(k)]
            yield pa.RecordBatch.from_arrays(
                [pa.array([doc] * k, pa.int64()), pa.array(range(k), pa.int32()), pa.array([frame_seconds(i * FRAMES) for i in range(k)]), pa.array([frame_seconds(z) for z in ends]),
                 pa.array([float(loud[i * FRAMES : z].mean()) for i, z in enumerate(ends)]), pa.ListArray.from_arrays(pa.array(range(0, len(flat) + 1, FRAMES * MELS), pa.int32()), flat)],
                names=["doc_id", "chunk", "start_s", "end_s", "loud", "tensor"],
            )

    return texts(docs).mapInArrow(lean(run), "doc_id long, chunk int, start_s double, end_s double, loud double, tensor array<float>")


def as_tensor_array(tensor: pa.ChunkedArray | pa.Array) -> pa.ExtensionArray:
    """The tensor column of ``media_features`` as an Arrow fixed-shape tensor array."""
    tensor = tensor.combine_chunks() if isinstance(tensor, pa.ChunkedArray) else tensor
    kind = pa.fixed_shape_tensor(pa.float32(), (FRAMES, MELS), dim_names=("frame", "mel"))
    return pa.ExtensionArray.from_storage(kind, pa.FixedSizeListArray.from_arrays(tensor.flatten().cast(pa.float32()), FRAMES * MELS))


def tensor_bytes(mel: np.ndarray) -> bytes:
    """Frames as an Arrow stream of FRAMES x MELS tensors of half decibels; the last one is filled up."""
    k = -(-len(mel) // FRAMES)
    whole = np.full((k * FRAMES, MELS), -100, np.float16)
    whole[: len(mel)] = np.rint(mel * 2) / 2
    kind = pa.fixed_shape_tensor(pa.float16(), (FRAMES, MELS), dim_names=("frame", "mel"))
    tensors = pa.ExtensionArray.from_storage(kind, pa.FixedSizeListArray.from_arrays(pa.array(whole.ravel()), FRAMES * MELS))
    start = np.arange(k) * FRAMES
    spans = [pa.array([frame_seconds(int(i)) for i in x]) for x in (start, np.minimum(start + FRAMES, len(mel)))]
    sink = pa.BufferOutputStream()
    batch = pa.record_batch([*spans, tensors], names=["start_s", "end_s", "tensor"])
    with pa.ipc.new_stream(sink, batch.schema) as out:
        out.write_batch(batch)
    return sink.getvalue().to_pybytes()


def tensors_of(stored: bytes) -> pa.Table:
    """start_s, end_s, tensor of a stored stream."""
    return pa.ipc.open_stream(stored).read_all()


def media_table(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, media (a WAVE file), n_frames, tensors (an Arrow stream), loud (time spans)."""
    span = pa.list_(pa.struct([("start_s", pa.float64()), ("end_s", pa.float64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (b.slice(i, ROWS) for b in batches for i in range(0, b.num_rows, ROWS)):
            rows = []
            for text in b.column("text"):
                n, payload = padded_payload(text.as_py())
                media = pack(payload)
                mel, loud = clip_features(np.frombuffer(unpack(media), np.uint8))
                where = [{"start_s": frame_seconds(int(x)), "end_s": frame_seconds(int(z))} for x, z in loud]
                rows.append((n, media, len(mel), tensor_bytes(mel), where))
            kinds = (pa.int64(), pa.binary(), pa.int32(), pa.binary(), span)
            cols = [pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), *cols], names=["doc_id", "n_bytes", "media", "n_frames", "tensors", "loud"])

    return texts(docs).mapInArrow(lean(run), "doc_id long, n_bytes long, media binary, n_frames int, tensors binary, loud array<struct<start_s:double,end_s:double>>")


def feature_of(n_frames: int, stored: bytes, loud: list[dict]) -> str:
    """Shape, digest of the tensors, number and digest of the loud spans, mean of each band in half decibels."""
    table = tensors_of(stored)
    grid = np.concatenate([t.to_numpy_ndarray() for t in table.column("tensor").chunks]).reshape(-1, MELS)[:n_frames]
    grid = np.rint(grid.astype(np.float32) * 2).astype("<i2")
    spans = np.array([[x["start_s"], x["end_s"]] for x in loud], "<f8")
    where = hashlib.sha256(spans.tobytes()).hexdigest()[:8]
    return f"{n_frames}x{MELS}:{hashlib.sha256(grid.tobytes()).hexdigest()[:32]}:{len(spans)}@{where}:{','.join(str(int(v)) for v in grid.mean(0))}"


def digest_rows(stored: DataFrame) -> DataFrame:
    """The digest columns of a stored ``media_table``."""
    kinds = (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            got = []
            for media, frames, tensors, loud in zip(b.column("media"), b.column("n_frames"), b.column("tensors"), b.column("loud"), strict=True):
                media = media.as_py()
                back = unpack(media)
                feature = feature_of(frames.as_py(), tensors.as_py(), loud.as_py())
                got.append((len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-PAD:]), len(media), hashlib.sha256(media).hexdigest(), feature))
            cols = [pa.array([g[i] for g in got], k) for i, k in enumerate(kinds)]
            names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("n_bytes"), *cols], names=names)

    return stored.mapInArrow(
        lean(run), "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
    )


def digests(docs: DataFrame) -> DataFrame:
    """One row per document with its digest columns, from the stored media table."""
    return digest_rows(materialise(media_table(docs), "media", "zstd"))
