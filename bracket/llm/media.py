"""Texts as sound: WAV columns, short-time Fourier transforms, and fingerprints of spectral peaks in pairs.

A payload is written as 8-bit mono samples by the wave module and read back from the stored bytes. The samples are cut into
windowed frames; a frame's peaks are the bins that exceed their neighbours and are the strongest of their band; each
peak is paired with the peaks of the next frames, and a pair (bin, bin, frames between) with its time makes
a landmark. Landmarks are two arrays, times and codes.

Edge cases: a null text is empty, an empty one 64 zero bytes (silence, no landmarks); repeated rows stay; equal texts
give equal values; an empty table gives no rows; other columns are not read.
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

from bracket.session import ship

BLOCK = 64
RATE = 8000
FRAME, HOP = 256, 128
BANDS = 6
FAN = 2  # frames ahead that an anchor is paired with
SLICE = 4096  # frames transformed at once: bounds memory for very long texts


def payload(text: str | None) -> tuple[bytes, int]:
    """A text in UTF-8, padded to a positive multiple of BLOCK, and its length before."""
    data = (text or "").encode()
    return data + bytes(-len(data) % BLOCK or (0 if data else BLOCK)), len(data)


def to_wav(data: bytes) -> bytes:
    out = io.BytesIO()
    with wave.open(out, "wb") as w:
        w.setnchannels(1)
        w.setsampwidth(1)
        w.setframerate(RATE)
        w.writeframes(data)
    return out.getvalue()


def from_wav(stored: bytes) -> bytes:
    with wave.open(io.BytesIO(stored), "rb") as w:
        if (w.getnchannels(), w.getsampwidth()) != (1, 1):
            raise ValueError("not 8-bit mono")
        return w.readframes(w.getnframes())


WINDOW = np.hanning(FRAME).astype(np.float32)
EDGES = np.unique(np.geomspace(2, FRAME // 2, BANDS + 1).astype(int))


def spectrogram(samples: np.ndarray) -> np.ndarray:
    """Magnitudes, a row a frame; the last frame is filled up with silence."""
    n = max(1, -(-(len(samples) - FRAME) // HOP) + 1)
    padded = np.zeros((n - 1) * HOP + FRAME, dtype=np.float32)
    padded[: len(samples)] = samples
    frames = np.lib.stride_tricks.sliding_window_view(padded, FRAME)[::HOP]
    return np.abs(np.fft.rfft(frames * WINDOW, axis=1)).astype(np.float32)


def peaks(magnitude: np.ndarray) -> np.ndarray:
    """Per frame and band the strongest bin, or -1 where it doesn't exceed its neighbours or the frame's mean."""
    out = np.empty((len(magnitude), len(EDGES) - 1), dtype=np.int64)
    floor = magnitude.mean(axis=1)
    row = np.arange(len(magnitude))
    for k, (a, b) in enumerate(zip(EDGES, EDGES[1:], strict=False)):
        at = a + magnitude[:, a:b].argmax(axis=1)
        top = magnitude[row, at]
        ok = (top > floor) & (top > magnitude[row, at - 1]) & (top >= magnitude[row, np.minimum(at + 1, magnitude.shape[1] - 1)])
        out[:, k] = np.where(ok, at, -1)
    return out


def landmarks(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Times (frame numbers) and codes (bin << 16 | later bin << 4 | frames between) of all pairs, in order of time."""
    samples = np.frombuffer(data, dtype=np.uint8).astype(np.float32) - 128
    if not np.any(samples != -128):
        return np.zeros(0, dtype=np.int32), np.zeros(0, dtype=np.int32)
    parts, step = [], SLICE * HOP
    for k in range(0, len(samples), step):
        parts.append(peaks(spectrogram(samples[k : k + step + FRAME - HOP]))[:SLICE])
    found = np.concatenate(parts)
    times, codes = [], []
    for gap in range(1, FAN + 1):
        a, b = found[:-gap, :, None], found[gap:, None, :]
        t, i, j = np.nonzero((a >= 0) & (b >= 0))
        times.append(t)
        codes.append(a[t, i, 0] << 16 | b[t, 0, j] << 4 | gap)
    time, code = np.concatenate(times), np.concatenate(codes)
    order = np.lexsort((code, time))
    return time[order].astype(np.int32), code[order].astype(np.int32)


def media_columns(df: DataFrame, with_media: bool = True, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Per row: key, n_bytes and either the stored media with its landmark arrays or, without media, digests of what is read back. Row-local."""
    ship(df.sparkSession)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[list] = [[] for _ in range(8)]
            for t in batch.column(1).to_pylist():
                data, n = payload(t)
                media = to_wav(data)
                back = from_wav(media)
                time, code = landmarks(back)
                if with_media:
                    values = (n, media, time, code)
                else:
                    mark = hashlib.sha1(time.tobytes() + code.tobytes()).hexdigest()
                    values = (n, len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-BLOCK:]), len(media), hashlib.sha256(media).hexdigest(), f"{len(time)}:{mark}")
                for col, v in zip(out, values, strict=False):
                    col.append(v)
            kinds = [pa.int64(), pa.binary(), pa.list_(pa.int32()), pa.list_(pa.int32())] if with_media else [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(c, k) for c, k in zip(out, kinds, strict=False)]], names=names)

    names = [key, *(["n_bytes", "media", "times", "codes"] if with_media else ["n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"])]
    ddl = f"{key} long, n_bytes long, " + ("media binary, times array<int>, codes array<int>" if with_media else "payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")
    return df.select(key, text).mapInArrow(rows, ddl)
