"""Operator 5: media columns: WAV, short-time Fourier transforms, peak-pair fingerprints.

A payload is stored as the 8-bit samples of a mono WAV made by the wave module. The
stored table is read back; from the samples, windows of 256 every 128 are transformed,
the strongest bin of each of four bands that also tops its neighbours in time is a
peak, and pairs of peaks a few windows apart give hashes (bin, bin, distance) with the
first one's window as time code. Long media are transformed in blocks of windows that
overlap by their neighbours, so that memory is bounded and values don't change.

Nulls: a null text is an empty payload, padded to 64 zero bytes; a null doc_id stays.
Repeated rows give equal rows; an empty table none. Other columns are ignored.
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
from pyspark.sql import functions as F

from spectext.llm.common import staged, text_or_empty

RATE, WINDOW, HOP, PAD = 8000, 256, 128, 64
#: First bins of the four bands, and the end: fixed values.
BANDS = (2, 8, 24, 56, 129)
#: Windows transformed at once.
BLOCK = 4096
#: Windows between the peaks of a pair; within one window, a band goes with the next.
REACH = (0, 1, 2, 3)

STORED_SCHEMA = "doc_id long, n_bytes long, media binary"
FEATURE_SCHEMA = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, hashes array<int>, times array<int>"
NAMES = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256"]


def to_wav(payload: bytes) -> bytes:
    out = io.BytesIO()
    with wave.open(out, "wb") as f:
        f.setnchannels(1)
        f.setsampwidth(1)
        f.setframerate(RATE)
        f.writeframes(payload)
    return out.getvalue()


def from_wav(media: bytes) -> bytes:
    with wave.open(io.BytesIO(media), "rb") as f:
        return f.readframes(f.getnframes())


def padded(text: str) -> tuple[int, bytes]:
    """(bytes of the text, payload)."""
    data = text.encode("utf-8", "surrogatepass")
    return len(data), data + bytes(-len(data) % PAD or (0 if data else PAD))


def spectral_peaks(samples: bytes) -> np.ndarray:
    """Peak bins by window and band, -1 where a band has none."""
    x = (np.frombuffer(samples, np.uint8).astype(np.float32) - 128) / 128
    n = max(1, 1 + -(-(len(x) - WINDOW) // HOP)) if len(x) > WINDOW else 1
    x = np.pad(x, (0, (n - 1) * HOP + WINDOW - len(x)))
    frames = np.lib.stride_tricks.sliding_window_view(x, WINDOW)[::HOP]
    hann = np.hanning(WINDOW).astype(np.float32)
    out = np.full((n, len(BANDS) - 1), -1, dtype=np.int32)
    for at in range(0, n, BLOCK):
        lo, hi = max(0, at - 1), min(n, at + BLOCK + 1)
        power = np.abs(np.fft.rfft(frames[lo:hi] * hann, axis=1)).astype(np.float32)
        edge = np.zeros((1, power.shape[1]), np.float32)
        before = np.concatenate([edge, power[:-1]])
        after = np.concatenate([power[1:], edge])
        rows = np.arange(hi - lo)
        mine = slice(at - lo, at - lo + min(BLOCK, n - at))
        for band, (a, b) in enumerate(zip(BANDS, BANDS[1:], strict=False)):
            top = a + power[:, a:b].argmax(axis=1)
            value = power[rows, top]
            good = (value > 1e-3) & (value >= before[rows, top]) & (value > after[rows, top])
            out[at : at + BLOCK, band] = np.where(good, top, -1)[mine]
    return out


def pair_fingerprints(peaks: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hashes, times), ordered by time."""
    n, bands = peaks.shape
    hashes, times = [], []
    for ahead in REACH:
        if n <= ahead:
            continue
        for band in range(bands):
            first, second = peaks[: n - ahead, band], peaks[ahead:, (band + (ahead - 1 if ahead else 1)) % bands]
            t = np.flatnonzero((first >= 0) & (second >= 0))
            hashes.append((first[t] << 10) | (second[t] << 2) | ahead)
            times.append(t)
    if not hashes:
        return np.zeros(0, np.int32), np.zeros(0, np.int32)
    h, t = np.concatenate(hashes).astype(np.int32), np.concatenate(times).astype(np.int32)
    order = np.lexsort((h, t))
    return h[order], t[order]


def store_media(documents: DataFrame) -> DataFrame:
    """The stored table: doc_id, n_bytes, media (WAV)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            payloads = [padded(t.as_py()) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([n for n, _ in payloads], pa.int64()), pa.array([to_wav(p) for _, p in payloads], pa.binary())], names=["doc_id", "n_bytes", "media"])

    given = documents.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text"))
    return staged(given.mapInArrow(run, STORED_SCHEMA), "media")


def media_features(stored: DataFrame) -> DataFrame:
    """Checksums of the stored bytes and of the payload read from them, and time-coded hashes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows, hashes, times = [], [], []
            for media in batch.column(2):
                data = media.as_py()
                payload = from_wav(data)
                h, t = pair_fingerprints(spectral_peaks(payload))
                rows.append((len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-PAD:]), len(data), hashlib.sha256(data).hexdigest()))
                hashes.append(h)
                times.append(t)
            kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string()]
            found = [pa.array([r[k] for r in rows], kind) for k, kind in enumerate(kinds)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *found, pa.array(hashes, pa.list_(pa.int32())), pa.array(times, pa.list_(pa.int32()))], names=[*NAMES, "hashes", "times"])

    return stored.mapInArrow(run, FEATURE_SCHEMA)


def media_columns(documents: DataFrame) -> DataFrame:
    return media_features(store_media(documents))
