"""Media columns: texts stored as 8-bit WAV, read back, and fingerprinted by pairs of spectral peaks."""

from __future__ import annotations

import hashlib
import io
import wave
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netquantiles.llm.base import text_batches

RATE, UNIT = 8000, 64
FRAME, HOP = 256, 128
#: Bins that part the spectrum into bands; each band of a frame offers its strongest bin as a peak.
BAND_EDGES = (1, 8, 20, 48, 129)
#: A peak pairs with up to FAN later ones at most REACH frames away.
FAN, REACH = 3, 31
BLOCK = 4096  # frames transformed at a time, so memory does not grow with a text


def to_wav(samples: bytes) -> bytes:
    out = io.BytesIO()
    with wave.open(out, "wb") as w:
        w.setnchannels(1)
        w.setsampwidth(1)
        w.setframerate(RATE)
        w.writeframes(samples)
    return out.getvalue()


def from_wav(stored: bytes) -> bytes:
    with wave.open(io.BytesIO(stored), "rb") as r:
        return r.readframes(r.getnframes())


def spectral_peaks(samples: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(frame, bin) of spectral peaks in order: a band's strongest bin, not weaker than it is one frame earlier or
    later, and above 1.5 times the frame's mean magnitude. Silence follows the last sample up to a whole frame."""
    signal = np.frombuffer(samples, np.uint8)
    n_frames = max(1, 1 - (FRAME - len(signal)) // HOP)  # the last frame may reach beyond the signal
    shape = np.hanning(FRAME).astype(np.float32)
    times, bins = [], []
    for start in range(0, n_frames, BLOCK):
        lo, hi = max(0, start - 1), min(n_frames, start + BLOCK + 1)  # one more frame on each side
        part = signal[lo * HOP : (hi - 1) * HOP + FRAME].astype(np.float32) - 128
        part = np.pad(part, (0, (hi - 1 - lo) * HOP + FRAME - len(part)))
        frames = np.lib.stride_tricks.sliding_window_view(part, FRAME)[::HOP]
        power = np.abs(np.fft.rfft(frames * shape, axis=1)).round(1)
        floor = power.mean(axis=1) * 1.5
        side = np.pad(power, ((1, 1), (0, 0)))
        rows = np.arange(len(power))
        for low, high in zip(BAND_EDGES, BAND_EDGES[1:]):
            best = power[:, low:high].argmax(axis=1) + low
            height = power[rows, best]
            peak = (height > floor) & (height >= side[rows, best]) & (height >= side[rows + 2, best])
            peak &= (rows + lo >= start) & (rows + lo < start + BLOCK)
            times.append(rows[peak] + lo)
            bins.append(best[peak])
    t, b = np.concatenate(times), np.concatenate(bins)
    order = np.lexsort((b, t))
    return t[order], b[order]


def fingerprints(samples: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Time-coded arrays: the frame of each anchor peak, and bin, partner's bin and distance packed in one int."""
    t, b = spectral_peaks(samples)
    times, codes = [], []
    for ahead in range(1, FAN + 1):
        if len(t) <= ahead:
            break
        gap = t[ahead:] - t[:-ahead]
        near = gap <= REACH
        times.append(t[:-ahead][near])
        codes.append((b[:-ahead][near] << 16) | (b[ahead:][near] << 8) | gap[near])
    if not times:
        return np.zeros(0, np.int32), np.zeros(0, np.int32)
    when, code = np.concatenate(times), np.concatenate(codes)
    order = np.lexsort((code, when))
    return when[order].astype(np.int32), code[order].astype(np.int32)


def media_row(text: str) -> dict:
    raw = text.encode()
    payload = raw + bytes(-len(raw) % UNIT if raw else UNIT)
    stored = to_wav(payload)
    back = from_wav(stored)
    times, codes = fingerprints(back)
    return {
        "n_bytes": len(raw),
        "payload_bytes": len(back),
        "payload_sha256": hashlib.sha256(back).hexdigest(),
        "tail_crc32": zlib.crc32(back[-UNIT:]),
        "media_bytes": len(stored),
        "media_sha256": hashlib.sha256(stored).hexdigest(),
        "media": stored,
        "fp_time": times,
        "fp_code": codes,
        "feature": f"{len(times)}:{hashlib.sha256(times.astype('<i4').tobytes() + codes.astype('<i4').tobytes()).hexdigest()}",
    }


FIELDS = {
    "n_bytes": (pa.int64(), "bigint"),
    "payload_bytes": (pa.int64(), "bigint"),
    "payload_sha256": (pa.string(), "string"),
    "tail_crc32": (pa.int64(), "bigint"),
    "media_bytes": (pa.int64(), "bigint"),
    "media_sha256": (pa.string(), "string"),
    "feature": (pa.string(), "string"),
    "media": (pa.binary(), "binary"),
    "fp_time": (pa.list_(pa.int32()), "array<int>"),
    "fp_code": (pa.list_(pa.int32()), "array<int>"),
}
REAL = ("media", "fp_time", "fp_code")


def media_columns(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", digest: bool = False) -> DataFrame:
    """Texts as WAV media with spectral fingerprints.

    Returns ``id_col``, sizes and digests, ``media`` (the WAV bytes: one channel, 8-bit samples) and the arrays
    ``fp_time`` and ``fp_code``; ``feature`` is their number and digest. With ``digest`` the bulky last three stay
    in the task. The payload is the text's UTF-8 with zero bytes up to a positive multiple of 64 (a null or empty
    text: 64 zeros); all figures come from the bytes read back. Equal texts give equal values. Rows keep their
    number; null ids stay null; other columns are left out. No shuffle; texts are transformed block by block.
    """
    names = [n for n in FIELDS if not (digest and n in REAL)]
    fields = pa.schema([pa.field("id", pa.int64()), *[pa.field(n, FIELDS[n][0]) for n in names]])

    def build(batches):
        for batch in batches:
            texts = batch.column(1).to_pylist()
            for lo, hi in text_batches(texts, 8_000_000):
                rows = [media_row(t or "") for t in texts[lo:hi]]
                columns = [pa.array([r[n] for r in rows], FIELDS[n][0]) for n in names]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), *columns], schema=fields)

    narrow = df.select(F.col(f"`{id_col}`").cast("long").alias("id"), F.col(f"`{text_col}`").cast("string").alias("text"))
    schema = "id bigint, " + ", ".join(f"{n} {FIELDS[n][1]}" for n in names)
    return narrow.mapInArrow(build, schema).withColumnRenamed("id", id_col)
