"""Media columns: bytes stored as 8-bit WAV audio, read back, and fingerprinted by pairs of spectral peaks.

A document's UTF-8 bytes are padded with bytes 0 to a positive multiple of BLOCK, written as mono 8-bit samples by the wave module and read
back from the stored bytes. Short-time Fourier transforms of the samples give the strongest bin of each of three frequency bands in each
frame; two peaks of one band a few frames apart make a fingerprint, and its frame is its time code.

Defined results: a null or empty text is BLOCK bytes 0, which has no peak and so no fingerprint. Rows are stored one by one, repeated or
not; equal texts give equal values. A null doc_id stays null. An empty table gives an empty result. Columns other than doc_id and text are ignored.
"""

from __future__ import annotations

import hashlib
import io
import wave
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from . import bytescan as bs
from .runtime import ship, with_columns
from .worker import tidy

BLOCK = 64
SAMPLE_RATE = 8000
FRAME = 512
HOP = 256
#: First bins of the three bands, and the end of the last.
BAND_EDGES = (2, 24, 80, FRAME // 2 + 1)
#: Frames between the two peaks of a pair.
GAPS = (1, 2, 4)
#: A peak is this many times the frame's mean magnitude.
PEAK = 2.0
#: Frames that are transformed at once.
FRAMES_AT_ONCE = 2048
_WINDOW = np.hanning(FRAME).astype(np.float32)


def padded(raw: bytes) -> bytes:
    return raw + bytes(-len(raw) % BLOCK if raw else BLOCK)


def store(payload: bytes) -> bytes:
    out = io.BytesIO()
    with wave.open(out, "wb") as w:
        w.setnchannels(1)
        w.setsampwidth(1)
        w.setframerate(SAMPLE_RATE)
        w.writeframes(payload)
    return out.getvalue()


def load(media: bytes) -> bytes:
    with wave.open(io.BytesIO(media), "rb") as w:
        return w.readframes(w.getnframes())


def peaks(payloads: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """The peak bin (0: none) of each band in each frame of all payloads, and how many frames each payload has."""
    frames = np.array([max(1, -(-(len(p) - FRAME) // HOP) + 1) for p in payloads], dtype=np.int64)
    room = (frames - 1) * HOP + FRAME
    start = np.concatenate([[0], np.cumsum(room)])
    samples = np.full(int(start[-1]), 128, dtype=np.uint8)
    for p, s in zip(payloads, start[:-1].tolist(), strict=True):
        samples[s : s + len(p)] = np.frombuffer(p, dtype=np.uint8)
    at = np.repeat(start[:-1], frames) + HOP * (np.arange(frames.sum()) - np.repeat(np.cumsum(frames) - frames, frames))
    views = np.lib.stride_tricks.sliding_window_view(samples, FRAME)
    out = np.zeros((len(at), len(BAND_EDGES) - 1), dtype=np.int64)
    for k in range(0, len(at), FRAMES_AT_ONCE):
        part = views[at[k : k + FRAMES_AT_ONCE]].astype(np.float32) - 128
        part -= part.mean(axis=1, keepdims=True)
        size = np.abs(np.fft.rfft(part * _WINDOW, axis=1))
        mean = size.mean(axis=1) * PEAK
        for b, (lo, hi) in enumerate(zip(BAND_EDGES[:-1], BAND_EDGES[1:], strict=True)):
            best = size[:, lo:hi].argmax(axis=1)
            top = size[np.arange(len(size)), lo + best]
            out[k : k + FRAMES_AT_ONCE, b] = np.where((top > mean) & (top > 1e-3), lo + best, 0)
    return out, frames


def fingerprints(bins: np.ndarray, frames: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(time codes, pair hashes) of each payload, in the order of time, gap and band."""
    end = 0
    for n in frames.tolist():
        own, end = bins[end : end + n], end + n
        times, codes = [np.zeros(0, dtype=np.int64)], [np.zeros(0, dtype=np.int64)]
        for g in GAPS:
            if n > g:
                a, b = own[:-g], own[g:]
                t, band = np.nonzero((a > 0) & (b > 0))
                times.append(t)
                codes.append((a[t, band] << 20) | (b[t, band] << 8) | (g << 2) | band)
        t, c = np.concatenate(times), np.concatenate(codes)
        order = np.argsort(t, kind="stable")
        yield t[order], c[order]


COLUMNS = [
    ("n_bytes", pa.int64()), ("payload_bytes", pa.int64()), ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()),
    ("times", pa.list_(pa.int32())), ("pairs", pa.list_(pa.int32())),
]
SCHEMA = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, times array<int>, pairs array<int>"


def _encode(with_media: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, data, offsets in bs.slices(batch.column(1), 1 << 20):
                raw = data.tobytes()
                size = np.diff(offsets)
                stored = [store(padded(raw[offsets[i] : offsets[i + 1]])) for i in range(b - a)]
                back = [load(m) for m in stored]
                times, pairs = zip(*((t.astype(np.int32), c.astype(np.int32)) for t, c in fingerprints(*peaks(back))), strict=True)
                values = [size, [len(p) for p in back], [hashlib.sha256(p).hexdigest() for p in back], [zlib.crc32(p[-BLOCK:]) for p in back], [len(m) for m in stored], [hashlib.sha256(m).hexdigest() for m in stored], list(times), list(pairs)]
                cols = [batch.column(0).slice(a, b - a), *(pa.array(v, type=t) for v, (_, t) in zip(values, COLUMNS, strict=True))]
                names = ["doc_id", *(n for n, _ in COLUMNS)]
                if with_media:
                    cols, names = [*cols, pa.array(stored, type=pa.binary())], [*names, "media"]
                yield pa.RecordBatch.from_arrays(cols, names)

    return run


def encode(docs: DataFrame, with_media: bool = False) -> DataFrame:
    """The stored form's measures and time-coded fingerprints of every document; ``with_media`` adds the WAV bytes themselves."""
    ship(docs.sparkSession)
    own = with_columns(docs, ["doc_id", "text"])
    return own.mapInArrow(tidy(_encode(with_media)), SCHEMA + ", media binary" * with_media)
