"""Media columns: texts stored as 8-bit WAV samples, and spectral landmarks of those samples.

`store` writes each text's payload as a WAV file held in a binary column, reads the stored file
back through the wave module and computes landmarks from what it read: short-time Fourier
transforms, the strongest local peaks of each frame, and pairs of peaks that lie close in time.
A pair is kept as a time (frame number of its first peak) and a code (both bins and the gap).
Everything is computed from one document alone, so equal texts give equal values.

Null text: an empty text.  An empty text has one padding block, a constant signal and no peaks.  Null id, rows that
repeat an id or a whole row: one result for each row.  Very long texts are read whole, one to a slice.  Ties of peaks go to
the lower bin.  Other columns are not read.  Empty table: no rows.
"""

from __future__ import annotations

import io
import wave

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import runtime
from .words import slices

BLOCK = 576
PAD = 255
RATE = 8000

SCHEMA = "doc_id long, n_bytes long, media binary, payload binary, times array<int>, codes array<int>"


def encode_wav(payload: bytes) -> bytes:
    """A mono file with one unsigned 8-bit sample for each byte."""
    out = io.BytesIO()
    with wave.open(out, "wb") as f:
        f.setnchannels(1)
        f.setsampwidth(1)
        f.setframerate(RATE)
        f.writeframes(payload)
    return out.getvalue()


def decode_wav(stored: bytes) -> bytes:
    with wave.open(io.BytesIO(stored), "rb") as f:
        if (f.getnchannels(), f.getsampwidth()) != (1, 1):
            raise ValueError("not a mono 8-bit file")
        return f.readframes(f.getnframes())


def pad(data: bytes, block: int = BLOCK) -> bytes:
    """Bytes 255 up to a positive multiple of the block."""
    size = max(block, -(-len(data) // block) * block)
    return data + bytes([PAD]) * (size - len(data))


def peaks(samples: np.ndarray, size: int = BLOCK, hop: int = BLOCK // 2, per_frame: int = 3, block: int = 512) -> tuple[np.ndarray, np.ndarray]:
    """Frame and bin of the strongest local maxima of each frame's magnitude spectrum."""
    if len(samples) < size:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    window = np.hanning(size).astype(np.float32)
    frames = np.lib.stride_tricks.sliding_window_view(samples, size)[::hop]
    at, bins = [], []
    for low in range(0, len(frames), block):
        part = frames[low : low + block].astype(np.float32)
        part -= part.mean(axis=1, keepdims=True)
        size_of = np.abs(np.fft.rfft(part * window, axis=1)).astype(np.float32)
        local = np.zeros_like(size_of)
        middle = size_of[:, 1:-1]
        top = (middle > size_of[:, :-2]) & (middle >= size_of[:, 2:]) & (middle > 1e-3)
        local[:, 1:-1] = np.where(top, middle, 0)
        best = np.argpartition(-local, per_frame, axis=1)[:, :per_frame]
        best.sort(axis=1)
        keep = np.take_along_axis(local, best, axis=1) > 0
        row, col = np.nonzero(keep)
        at.append(row + low)
        bins.append(best[row, col])
    return np.concatenate(at), np.concatenate(bins)


def landmarks(samples: np.ndarray, fan_out: int = 3, reach: int = 16) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of peaks as (time of the first, code of both bins and the gap in frames).

    Each peak is paired with the `fan_out` peaks that follow it, if within `reach` frames.
    """
    at, bins = peaks(samples)
    times, codes = [], []
    for step in range(1, fan_out + 1):
        gap = at[step:] - at[:-step]
        ok = gap <= reach
        times.append(at[:-step][ok])
        codes.append((bins[:-step][ok] << 15) | (bins[step:][ok] << 5) | gap[ok])
    time, code = np.concatenate(times), np.concatenate(codes)
    order = np.lexsort((code, time))
    return time[order].astype(np.int32), code[order].astype(np.int32)


def _store(batches):
    for whole in batches:
        for batch in slices(whole, "text", 4 << 20):
            columns: list[list] = [[] for _ in range(5)]
            for text in batch.column(1).to_pylist():
                data = (text or "").encode()
                media = encode_wav(pad(data))
                payload = decode_wav(media)
                time, code = landmarks(np.frombuffer(payload, np.uint8))
                for column, value in zip(columns, (len(data), media, payload, time, code), strict=True):
                    column.append(value)
            kinds = (pa.int64(), pa.binary(), pa.binary(), pa.list_(pa.int32()), pa.list_(pa.int32()))
            arrays = [batch.column(0), *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))]
            yield pa.RecordBatch.from_arrays(arrays, names=["doc_id", "n_bytes", "media", "payload", "times", "codes"])


def store(docs: DataFrame) -> DataFrame:
    """One media row for each document: the WAV file, what was read back from it, its landmarks."""
    return runtime.arrow_map(runtime.id_text(docs), _store, SCHEMA)


def op2_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Digests of `store` over all of documents.  feature: pairs and a hash of their times and codes."""
    m = store(runtime.documents(spark, sf_dir))
    joined = F.concat_ws(";", F.concat_ws(",", "times"), F.concat_ws(",", "codes"))
    return m.select(
        "doc_id",
        "n_bytes",
        F.length("payload").cast("long").alias("payload_bytes"),
        F.sha2("payload", 256).alias("payload_sha256"),
        F.crc32(F.substring("payload", -32, 32)).alias("tail_crc32"),
        F.length("media").cast("long").alias("media_bytes"),
        F.sha2("media", 256).alias("media_sha256"),
        F.concat_ws(":", F.size("times").cast("string"), F.sha2(joined, 256)).alias("feature"),
    )
