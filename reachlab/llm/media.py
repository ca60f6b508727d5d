"""Media columns: bytes kept as WAV samples, and spectral-peak pair fingerprints over them.

A value is stored as mono unsigned 8-bit WAV, written and read by the standard wave module, so the payload comes back
bit for bit. The fingerprint takes a short-time Fourier transform of the samples, frames of 576 that step by a quarter
of that. A peak is the strongest bin of a frequency band where it is stronger than its two neighbouring bins and not
exceeded in its band within two frames. Each peak is paired with all peaks of the next four frames. A pair is one 64-bit
integer: frame number in the upper half, (bin, bin, frame distance) in the lower one, in time order.
"""

from __future__ import annotations

import hashlib
import io
import wave
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import types as T

FRAME = 576
RATE = 8000
#: Frequency bands, as bins of a 576-sample frame (13.9 Hz each at 8 kHz).
BANDS = ((2, 24), (24, 80), (80, 289))
#: Samples from one frame to the next, frames on either side that a peak is compared with, and frames that a pair spans.
HOP, AROUND, REACH = FRAME // 4, 2, 4
FRAMES_AT_ONCE = 2048
_WINDOW = np.hanning(FRAME).astype(np.float32)

SCHEMA = T.StructType(
    [
        T.StructField("n_bytes", T.LongType()),
        T.StructField("payload_bytes", T.LongType()),
        T.StructField("payload_sha256", T.StringType()),
        T.StructField("tail_crc32", T.LongType()),
        T.StructField("media_bytes", T.LongType()),
        T.StructField("media_sha256", T.StringType()),
        T.StructField("n_frames", T.LongType()),
        T.StructField("fingerprint", T.ArrayType(T.LongType())),
    ]
)


def pad(raw: bytes, unit: int = FRAME) -> bytes:
    """Bytes 255 up to a positive multiple of the unit."""
    whole = max(unit, -(-len(raw) // unit) * unit)
    return raw + b"\xff" * (whole - len(raw))


def to_wav(payload: bytes, rate: int = RATE) -> bytes:
    out = io.BytesIO()
    with wave.open(out, "wb") as w:
        w.setnchannels(1)
        w.setsampwidth(1)
        w.setframerate(rate)
        w.writeframes(payload)
    return out.getvalue()


def from_wav(media: bytes) -> bytes:
    with wave.open(io.BytesIO(media), "rb") as w:
        return w.readframes(w.getnframes())


def peaks(samples: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of each frame (rows) and band (columns): the strongest bin, and whether it is a peak in frequency and time."""
    frames = np.lib.stride_tricks.sliding_window_view(samples, FRAME)[::HOP]
    bins = np.empty((len(frames), len(BANDS)), np.int64)
    loud = np.empty((len(frames), len(BANDS)), np.float32)
    sharp = np.empty((len(frames), len(BANDS)), bool)
    for at in range(0, len(frames), FRAMES_AT_ONCE):
        x = frames[at : at + FRAMES_AT_ONCE].astype(np.float32)
        x -= x.mean(axis=1, keepdims=True)
        power = np.fft.rfft(x * _WINDOW, axis=1)
        power = power.real**2 + power.imag**2
        rows, here = np.arange(len(x)), slice(at, at + len(x))
        for k, (low, high) in enumerate(BANDS):
            best = power[:, low:high].argmax(axis=1) + low
            bins[here, k], loud[here, k] = best, power[rows, best]
            after = np.minimum(best + 1, power.shape[1] - 1)
            sharp[here, k] = (power[rows, best] >= power[rows, best - 1]) & (power[rows, best] >= power[rows, after])
    kept = sharp & (loud > 1e-3)
    for d in range(1, min(AROUND, len(loud) - 1) + 1):
        kept[d:] &= loud[d:] > loud[:-d]  # of equals the first
        kept[:-d] &= loud[:-d] >= loud[d:]
    return bins, kept


def fingerprint(samples: np.ndarray) -> np.ndarray:
    """Time-coded peak pairs of unsigned 8-bit samples, whose number is a multiple of FRAME."""
    bins, kept = peaks(samples)
    frame, band = np.nonzero(kept)
    own = bins[frame, band]
    codes = []
    first = np.searchsorted(frame, np.arange(len(bins) + REACH + 2))
    for dt in range(1, REACH + 1):
        size = first[frame + dt + 1] - first[frame + dt]
        a = np.repeat(np.arange(len(frame)), size)
        b = np.arange(len(a)) - np.repeat(np.cumsum(size) - size, size) + first[frame + dt][a]
        codes.append(frame[a] << 32 | own[a] << 20 | own[b] << 8 | dt)
    return np.sort(np.concatenate(codes)) if codes else np.empty(0, np.int64)


def _describe(text: str | None) -> tuple:
    raw = (text or "").encode("utf-8", "surrogatepass")
    media = to_wav(pad(raw))
    payload = from_wav(media)
    found = fingerprint(np.frombuffer(payload, np.uint8))
    return (len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(media), hashlib.sha256(media).hexdigest(), (len(payload) - FRAME) // HOP + 1, found, media)


def media_columns(df: DataFrame, text_col: str = "text", keep: tuple[str, ...] = ("doc_id",), keep_media: bool = False) -> DataFrame:
    """One row per input row: the kept columns, sizes and digests of the stored media, and its fingerprint.

    Null text counts as empty; an empty payload is one unit of 255s, whose fingerprint is empty. Equal texts give equal
    values. With keep_media the WAV bytes follow in `media`. Only the text and the kept columns are read, so extra
    columns, also with names of the result, don't matter. Memory is bounded by one Arrow batch and its longest value.
    """
    schema = T.StructType([df.schema[c] for c in keep] + SCHEMA.fields + [T.StructField("media", T.BinaryType())] * keep_media)
    names = [f.name for f in SCHEMA.fields]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            rows = [_describe(x) for x in b.iloc[:, -1]]
            out = pd.DataFrame([r if keep_media else r[:-1] for r in rows], columns=names + ["media"] * keep_media)
            yield pd.concat([b.iloc[:, :-1].reset_index(drop=True), out], axis=1)

    return df.select(*keep, df[text_col].alias("__text")).mapInPandas(run, schema)
