"""Token counts by prefix recurrence, and BPE encoding and decoding by pair occurrence index.

Both map Arrow batches of (id, text) straight off the scan: no shuffle, memory bounded by one batch plus a
bounded table of known pieces, and every task can be run again anywhere.
"""

from __future__ import annotations

import hashlib
from bisect import bisect_right
from itertools import accumulate

import numpy as np
from netquantiles import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netquantiles.llm import bpe
from netquantiles.llm.base import text_batches

DEFAULT_TOKENIZER = "byte_bpe_50k.json"


def tokenizer_spec(path: str | None = None) -> str:
    with open(path or _tokenizer_assets.path(DEFAULT_TOKENIZER), encoding="utf-8") as f:
        return f.read()


def _narrow(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return df.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text"))


#: Counts of a piece are kept as 16-bit numbers up to this length, and worked out anew beyond it.
LONG_PIECE = 65_535


def _known_counts(model: bpe.ByteBpe, piece: str, known: dict[str, bytes]) -> bytes:
    """Token counts of the code point prefixes of one piece, the empty one left out, as raw numbers."""
    counts = known.get(piece)
    if counts is None:
        if piece in model.special:
            ends, at = [0, 1], [1] * len(piece)
        else:
            ends, at = model.prefix_counts(piece.encode()), accumulate(len(c.encode()) for c in piece)
        wide = len(piece) > LONG_PIECE
        counts = np.array([ends[i] for i in at], np.int32 if wide else np.uint16).tobytes()
        if not wide:
            known[piece] = counts
    return counts


def piece_prefix_counts(model: bpe.ByteBpe, pieces: list[str], known: dict[str, bytes], base: int = 0) -> np.ndarray:
    """Exact token counts of every code point prefix of the joined pieces, the empty prefix first.

    A prefix ends inside some piece and counts the pieces before it and its part of this one. Two kinds of prefix are
    split otherwise: one that ends in a run of white space whose last blank belongs to the piece behind it, where the
    run so far is one piece, and one that ends inside a special string, whose head is ordinary text and joins what
    stands before it.
    """
    if not pieces:
        return np.array([base], np.int32)
    distinct = set(pieces)
    new = {p: _known_counts(model, p, known) for p in distinct.difference(known)}
    raw = list(map(known.get, pieces))
    if any(len(p) > LONG_PIECE for p in new):
        flat = np.concatenate([np.frombuffer(new[p], np.int32) if c is None else np.frombuffer(c, np.uint16) for p, c in zip(pieces, raw)]).astype(np.int32)
    else:
        flat = np.frombuffer(b"".join(raw), np.uint16).astype(np.int32)
    sizes = np.fromiter(map(len, pieces), np.int64, len(pieces))
    ends = np.concatenate([[0], np.cumsum(sizes)])
    before = base + np.concatenate([[0], np.cumsum(flat[ends[1:] - 1])])
    out = np.concatenate([[base], flat + np.repeat(before[:-1], sizes)]).astype(np.int32)
    blank = {p for p in distinct if p[-1] in bpe.WHITE_CHARS and not p.strip(bpe.WHITE_CHARS)}
    for i, p in enumerate(pieces[1:], 1) if blank else ():
        if p[0] in bpe.WHITE_CHARS and pieces[i - 1] in blank and p not in model.special:
            n = len(p) - len(p.lstrip(bpe.WHITE_CHARS))
            run = model.prefix_counts((pieces[i - 1] + p[:n]).encode())
            at = len(pieces[i - 1].encode()) + np.cumsum([len(c.encode()) for c in p[:n]])
            out[ends[i] + 1 : ends[i] + n + 1] = before[i - 1] + np.array(run)[at]
    for i, p in enumerate(pieces) if not distinct.isdisjoint(model.special) else ():
        if p in model.special:
            first = i
            while first > max(0, i - 2) and pieces[first - 1] not in model.special:
                first -= 1
            text = "".join(pieces[first:i])
            for n in range(1, len(p)):
                heads = model.encode_pieces(model.pieces(text + p[:n]))
                out[ends[i] + n] = before[first] + sum(map(len, heads))
    return out


def prefix_token_counts(
    df: DataFrame, id_col: str = "doc_id", text_col: str = "text", tokenizer_path: str | None = None, budget: int = 1024, store: bool = False
) -> DataFrame:
    """Exact token counts of whole texts and of their prefixes.

    Returns ``id_col``, ``n_bytes`` (UTF-8), ``n_tokens`` and ``fit_chars``: code points of the longest prefix
    within ``budget`` tokens. ``store=True`` adds ``prefix_counts``, an int array whose element i is the count of
    the first i code points (0 first), so any later truncation or budget question is a lookup (``tokens_of_prefix``,
    ``longest_prefix``). A null text counts as empty (0 tokens, ``prefix_counts`` [0]); a null id stays null; rows
    are neither merged nor dropped, and other columns of ``df`` are left out whatever their names.
    """
    spec = df.sparkSession.sparkContext.broadcast(tokenizer_spec(tokenizer_path))
    fields = [pa.field("id", pa.int64()), pa.field("n_bytes", pa.int64()), pa.field("n_tokens", pa.int64()), pa.field("fit_chars", pa.int64())]
    if store:
        fields.append(pa.field("prefix_counts", pa.list_(pa.int32())))
    schema = "id bigint, n_bytes bigint, n_tokens bigint, fit_chars bigint" + ", prefix_counts array<int>" * store

    def count(batches):
        model = bpe.load(spec.value)
        known, totals = model.prefixes, model.totals
        for batch in batches:
            texts = batch.column(1).to_pylist()
            for lo, hi in text_batches(texts):
                if len(totals) > bpe.MAX_PIECES:
                    totals.clear()
                if len(known) > bpe.MAX_PREFIXED:
                    known.clear()
                n_bytes, n_tokens, fit, stored = [], [], [], []
                for text in texts[lo:hi]:
                    text = text or ""
                    pieces = model.pieces(text)
                    n_bytes.append(len(text.encode()))
                    if store:
                        counts = piece_prefix_counts(model, pieces, known)
                        stored.append(counts)
                        n_tokens.append(int(counts[-1]))
                        fit.append(len(text) if n_tokens[-1] <= budget else int(np.flatnonzero(counts <= budget)[-1]))
                        continue
                    for piece in set(pieces).difference(totals):
                        counts = [0, 1] if piece in model.special else model.prefix_counts(piece.encode())
                        totals[piece] = counts[-1]
                    ends = list(accumulate(map(totals.__getitem__, pieces)))
                    total = ends[-1] if ends else 0
                    n_tokens.append(total)
                    if total <= budget:
                        fit.append(len(text))
                    else:
                        k = bisect_right(ends, budget)
                        first = max(0, k - 2)
                        near = piece_prefix_counts(model, pieces[first : k + 1], known, ends[first - 1] if first else 0)
                        fit.append(sum(map(len, pieces[:first])) + int(np.flatnonzero(near <= budget)[-1]))
                columns = [batch.column(0).slice(lo, hi - lo), pa.array(n_bytes, pa.int64()), pa.array(n_tokens, pa.int64()), pa.array(fit, pa.int64())]
                if store:
                    offsets = np.concatenate([[0], np.cumsum(list(map(len, stored)))]).astype(np.int32)
                    columns.append(pa.ListArray.from_arrays(offsets, np.concatenate(stored)))
                yield pa.RecordBatch.from_arrays(columns, schema=pa.schema(fields))

    narrow = _narrow(df, id_col, text_col).withColumn("id", F.col("id").cast("long"))
    return narrow.mapInArrow(count, schema).withColumnRenamed("id", id_col)


def tokens_of_prefix(prefix_counts, n_chars):
    """Tokens of the first ``n_chars`` code points, from stored counts (the whole text where it is shorter)."""
    return F.element_at(prefix_counts, F.least((F.lit(n_chars) + 1).cast("int"), F.size(prefix_counts)))


def longest_prefix(prefix_counts, budget):
    """Code points of the longest prefix within ``budget`` tokens, from stored counts."""
    return F.array_max(F.transform(prefix_counts, lambda c, i: F.when(c <= budget, i)))


def bpe_encode_decode(
    df: DataFrame, id_col: str = "doc_id", text_col: str = "text", tokenizer_path: str | None = None, digest: bool = False
) -> DataFrame:
    """Encode whole texts to token ids and decode the ids again.

    Returns ``id_col``, ``n_tokens``, ``ids`` (int array) and ``decoded``; with ``digest`` instead of the last two
    ``ids_sha256`` (of the decimal ids joined by commas) and ``decoded_sha256`` (of the decoded bytes), worked out
    where the ids are, so that only 64 characters leave the task. Null text: empty. Null ids and repeated rows stay
    as they are; other columns are left out whatever their names.
    """
    spec = df.sparkSession.sparkContext.broadcast(tokenizer_spec(tokenizer_path))
    values = [pa.field("ids_sha256", pa.string()), pa.field("decoded_sha256", pa.string())] if digest else [pa.field("ids", pa.list_(pa.int32())), pa.field("decoded", pa.string())]
    fields = pa.schema([pa.field("id", pa.int64()), pa.field("n_tokens", pa.int64()), *values])
    schema = "id bigint, n_tokens bigint, " + ("ids_sha256 string, decoded_sha256 string" if digest else "ids array<int>, decoded string")

    def encode(batches):
        model = bpe.load(spec.value)
        written, read_back = model.written, model.read_back
        for batch in batches:
            texts = batch.column(1).to_pylist()
            counts, first, second = [], [], []
            for lo, hi in text_batches(texts):
                if len(written) > bpe.MAX_PIECES:
                    written.clear()
                    read_back.clear()
                cut = [model.pieces(text or "") for text in texts[lo:hi]]
                new = list(set().union(*cut).difference(written))
                for piece, ids in zip(new, model.encode_pieces(new)):
                    written[piece] = ",".join(map(str, ids))
                    read_back[piece] = model.decode(ids)
                for pieces in cut:
                    decoded = b"".join(map(read_back.__getitem__, pieces))
                    joined = ",".join(map(written.__getitem__, pieces))
                    if digest:
                        counts.append(joined.count(",") + 1 if pieces else 0)
                        first.append(hashlib.sha256(joined.encode()).hexdigest())
                        second.append(hashlib.sha256(decoded.decode("utf-8", "replace").encode()).hexdigest())
                    else:
                        ids = list(map(int, joined.split(","))) if pieces else []
                        counts.append(len(ids))
                        first.append(ids)
                        second.append(decoded.decode("utf-8", "replace"))
            columns = [batch.column(0), pa.array(counts, pa.int64()), pa.array(first, fields[2].type), pa.array(second, fields[3].type)]
            yield pa.RecordBatch.from_arrays(columns, schema=fields)

    narrow = _narrow(df, id_col, text_col).withColumn("id", F.col("id").cast("long"))
    return narrow.mapInArrow(encode, schema).withColumnRenamed("id", id_col)
