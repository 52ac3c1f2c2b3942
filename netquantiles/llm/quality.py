"""Quality rules: repetition and length rules, and zstandard compression bands."""

from __future__ import annotations

import math
from functools import lru_cache

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netquantiles.llm.base import SPACES

SYMBOLS = "#*$%&|<>"
WINDOW = 8
LEVEL = 3
#: From this many bytes on, the lowest and highest whole-text ratio (compressed / raw) that is kept.
#: Shorter texts have no band, as the frame header weighs too much in them. Texts of the kind seen in the training
#: labels as good lie between 0.34 and 0.83, nearer the middle the longer they are; repeated phrases fall below
#: 0.2, and base64 or encrypted bytes stay above 0.74 at any length.
BANDS = ((200, 0.25, 0.95), (500, 0.25, 0.82), (1000, 0.25, 0.74), (4000, 0.22, 0.72), (40_000, 0.17, 0.72))
#: Chunk length in bytes, the band of a full chunk, and the largest share of chunks outside it.
CHUNK, CHUNK_BAND, CHUNK_SHARE = 4096, (0.17, 0.74), 0.25
#: So many chunks may be outside at most, however long the text; the least chunk of shorter texts, each
#: the start of a band above.
MOST_BAD, SHORT_CHUNKS = 2, (1000, 500, 200)

FIELDS = {
    "n_words": pa.int64(),
    "word_chars": pa.int64(),
    "n_symbols": pa.int64(),
    "n_dup_lines": pa.int64(),
    "n_repeat_words": pa.int64(),
    "base_failed": pa.bool_(),
    "ratio": pa.float64(),
    "bad_chunks": pa.int64(),
    "n_chunks": pa.int64(),
    "kept": pa.bool_(),
}
DDL = "struct<" + ",".join(f"{n}:{ {'int64': 'bigint', 'bool': 'boolean', 'double': 'double'}[str(t)] }" for n, t in FIELDS.items()) + ">"


@lru_cache(maxsize=1)
def _compressor():
    return zstandard.ZstdCompressor(level=LEVEL)


def repeated_words(words: list[bytes], window: int = WINDOW) -> int:
    """Words that lie in a window of ``window`` words which the text holds twice or more."""
    n = len(words) - window + 1
    if n < 2:
        return 0
    codes = np.fromiter(map(hash, words), np.int64, len(words)).view(np.uint64)
    keys = np.zeros(n, np.uint64)
    for k in range(window):
        keys = keys * np.uint64(0x9E3779B97F4A7C15) + codes[k : k + n]
        keys ^= keys >> np.uint64(29)
    order = np.argsort(keys, kind="stable")
    same = keys[order[1:]] == keys[order[:-1]]
    if not same.any():
        return 0
    again = np.zeros(n, bool)
    again[order[1:][same]] = True
    again[order[:-1][same]] = True
    steps = np.zeros(len(words) + 1, np.int64)
    at = np.flatnonzero(again)
    np.add.at(steps, at, 1)
    np.add.at(steps, at + window, -1)
    return int((np.cumsum(steps)[:-1] > 0).sum())


def chunk_ranges(n: int) -> list[tuple[int, int]]:
    """The chunks of a text of ``n`` bytes, which cover it to its last byte.

    Long texts: full chunks and the rest; a rest too short for a band is read as the end of the last ``CHUNK`` bytes.
    Shorter ones: two or more like parts. Below 400 bytes the whole text is all there is to judge.
    """
    if n < CHUNK:
        parts = next((n // least for least in SHORT_CHUNKS if n >= 2 * least), 0)
        return [(i * n // parts, (i + 1) * n // parts) for i in range(parts)]
    ranges = [(i, i + CHUNK) for i in range(0, n - CHUNK + 1, CHUNK)]
    if rest := n % CHUNK:
        ranges.append((n - (rest if rest >= BANDS[0][0] else CHUNK), n))
    return ranges


def band(n: int) -> tuple[float, float]:
    """The lowest and highest ratio of ``n`` bytes that is kept."""
    return next(((low, high) for least, low, high in reversed(BANDS) if n >= least), (0.0, math.inf))


def compression_verdict(raw: bytes) -> tuple[float, int, int, bool]:
    """Whole-text ratio, chunks outside their band, chunks, and whether both stay within limits."""
    if not raw:
        return 0.0, 0, 0, True
    squeeze = _compressor().compress
    ratio = len(squeeze(raw)) / len(raw)
    low, high = band(len(raw))
    fits = low <= ratio <= high
    ranges, bad = chunk_ranges(len(raw)), 0
    for start, stop in ranges:
        low, high = CHUNK_BAND if stop - start == CHUNK else band(stop - start)
        bad += not low * (stop - start) <= len(squeeze(raw[start:stop])) <= high * (stop - start)
    return ratio, bad, len(ranges), fits and bad <= min(MOST_BAD, CHUNK_SHARE * len(ranges))


def judge(text: str) -> tuple:
    """One row of ``FIELDS`` for a text."""
    raw = text.encode()
    words = raw.split()  # bytes.split() parts exactly at SPACES
    seen, dup = set(), 0
    for line in text.split("\n"):
        if line in seen:
            dup += 1
        elif line.strip(SPACES):
            seen.add(line)
    repeats = repeated_words(words)
    failed = len(words) < 20 or 100 * repeats > 30 * len(words)
    ratio, bad, n_chunks, fits = compression_verdict(raw)
    word_chars = len(text) - sum(map(text.count, SPACES))
    return len(words), word_chars, sum(map(text.count, SYMBOLS)), dup, repeats, failed, ratio, bad, n_chunks, fits and not failed


def quality_rules(df: DataFrame, text_col: str = "text", out: str = "quality") -> DataFrame:
    """``df`` with a struct column of the base counts, the compression figures and the verdict ``kept``.

    ``base_failed``: fewer than 20 words, or over 30 % of the words in repeated 8-word windows. ``kept`` needs that
    to pass and the compression ratios to lie in the band of the text's length: low ratios mean repetition, high
    ones text that does not compress. Of any text the whole and its chunks up to the last byte are judged; a null or empty text has no words and
    fails. Rows keep their number and other columns; an older column named ``out`` is replaced. No shuffle.
    """

    @F.arrow_udf(DDL)
    def rules(texts: pa.Array) -> pa.Array:
        rows = [judge(t or "") for t in texts.to_pylist()]
        columns = list(zip(*rows)) if rows else [()] * len(FIELDS)
        return pa.StructArray.from_arrays([pa.array(c, t) for c, t in zip(columns, FIELDS.values())], names=list(FIELDS))

    return df.withColumn(out, rules(F.col(f"`{text_col}`").cast("string")))


def keep_good(df: DataFrame, text_col: str = "text") -> DataFrame:
    """The rows of ``df`` that the rules keep, with its own columns."""
    names = [f"`{c}`" for c in df.columns]
    packed = df.select(F.struct(*names).alias("row"), F.col(f"`{text_col}`").alias("text"))
    return quality_rules(packed).where("quality.kept").select("row.*")
