"""Place values among sorted boundaries without a join: the map side of every "broadcast few, count many" step."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MAX_BOUNDARIES = 4_000_000


def piece_of(key, value, marks: dict):
    """The number of ``marks[key]`` (sorted, few) below a value, by binary search in an Arrow function."""
    sorted_marks = {k: np.asarray(v, float) for k, v in marks.items()}

    @F.arrow_udf("int")
    def place(keys: pa.Array, values: pa.Array) -> pa.Array:
        codes = keys.dictionary_encode()
        numbers, at = codes.indices.to_numpy(zero_copy_only=False), values.to_numpy(zero_copy_only=False)
        out = np.zeros(len(at), np.int32)
        for i, k in enumerate(codes.dictionary.to_pylist()):
            own = numbers == i
            out[own] = np.searchsorted(sorted_marks.get(k, np.zeros(0)), at[own], "left")
        return pa.array(out)

    return place(key, value)


def quantile_marks(rows: DataFrame, pieces: int, key: str = "grp") -> dict:
    """Approximate marks that cut each key's values into ``pieces`` of like size: one combining sketch aggregate,
    and pieces - 1 numbers a key on the driver."""
    cuts = F.percentile_approx("value", F.lit([i / pieces for i in range(1, pieces)]), F.lit(10 * pieces))
    return {r[key]: sorted(set(r["cuts"] or ())) for r in rows.groupBy(key).agg(cuts.alias("cuts")).collect()}


def gap_counts(rows: DataFrame, boundaries: dict, key: str = "grp") -> DataFrame:
    """(key, side, gap, n): how many values of each key lie in each gap of its boundaries.

    ``boundaries`` maps a key to a sorted array of values, its size checked here before the broadcast. Gap g of side
    "left" holds the values with g boundaries not above them, gap g of side "right" those with g boundaries below
    them; so cumulated counts are the ranks count(< b) and count(<= b) of all boundaries. Each task counts its
    rows before anything is shuffled: at most tasks x boundaries rows leave it.
    """
    total = sum(len(v) for v in boundaries.values())
    if total > MAX_BOUNDARIES:
        raise ValueError(f"{total} boundaries are too many to broadcast; use the window strategy")
    shared = rows.sparkSession.sparkContext.broadcast({k: np.asarray(v) for k, v in boundaries.items()})

    def count(batches):
        held: dict = {}
        for batch in batches:
            keys, values = batch.column(0), batch.column(1).to_numpy(zero_copy_only=False)
            codes = keys.dictionary_encode()
            numbers = codes.indices.to_numpy(zero_copy_only=False)
            for i, k in enumerate(codes.dictionary.to_pylist()):
                if k not in shared.value:
                    continue
                own, edges = values[numbers == i], shared.value[k]
                if k not in held:
                    held[k] = np.zeros((2, len(edges) + 1), np.int64)
                held[k][0] += np.bincount(np.searchsorted(edges, own, "right"), minlength=len(edges) + 1)
                held[k][1] += np.bincount(np.searchsorted(edges, own, "left"), minlength=len(edges) + 1)
        for k, counts in held.items():
            for side, row in zip(("left", "right"), counts):
                at = np.flatnonzero(row)
                yield pa.RecordBatch.from_arrays(
                    [pa.array([k] * len(at), keys.type), pa.array([side] * len(at)), pa.array(at, pa.int64()), pa.array(row[at], pa.int64())],
                    names=[key, "side", "gap", "n"],
                )

    kind = dict(rows.dtypes)[key]
    counted = rows.select(key, F.col("value").cast("double")).mapInArrow(count, f"{key} {kind}, side string, gap bigint, n bigint")
    return counted.groupBy(key, "side", "gap").agg(F.sum("n").alias("n"))


def boundary_ranks(counts: list, boundaries: dict, key: str = "grp") -> dict:
    """{key: (count(< b), count(<= b)) arrays} from collected rows of ``gap_counts``."""
    out = {k: (np.zeros(len(b) + 1, np.int64), np.zeros(len(b) + 1, np.int64)) for k, b in boundaries.items()}
    for r in counts:
        out[r[key]][0 if r["side"] == "left" else 1][r["gap"]] += r["n"]
    # gap g (side left) holds values with boundary g-1 <= value < boundary g
    return {k: (np.cumsum(left)[:-1], np.cumsum(right)[:-1]) for k, (left, right) in out.items()}


def entry_positions(rows: DataFrame, entries: list, key: str) -> list:
    """(key, value, tie, rank) of every entry (key, value, tie): the rows of its key before it by value, then tie.

    Entries are few (their number is checked by the caller) and broadcast. A task counts its rows in the gaps between
    them, where rows that share an entry's value, few or all of them, find their gap by tie; only sums of gaps leave it.
    """
    edges: dict = {}
    for k, value, tie in sorted(entries):
        edges.setdefault(k, []).append((value, tie))
    shared = rows.sparkSession.sparkContext.broadcast({k: (np.array([v for v, _ in e], float), np.array([t for _, t in e])) for k, e in edges.items()})

    def count(batches):
        held: dict = {}
        for batch in batches:
            codes = batch.column(0).dictionary_encode()
            numbers = codes.indices.to_numpy(zero_copy_only=False)
            values, ties = (batch.column(i).to_numpy(zero_copy_only=False) for i in (1, 2))
            for i, k in enumerate(codes.dictionary.to_pylist()):
                if k not in shared.value:
                    continue
                own = numbers == i
                x, t, (marks, mark_ties) = values[own], ties[own], shared.value[k]
                low, high = (np.searchsorted(marks, x, side) for side in ("left", "right"))
                gap = high.copy()
                same = np.flatnonzero(low < high)
                same = same[np.argsort(low[same], kind="stable")]
                for part in np.split(same, np.flatnonzero(np.diff(low[same])) + 1) if len(same) else ():
                    a, b = low[part[0]], high[part[0]]
                    gap[part] = a + np.searchsorted(mark_ties[a:b], t[part], "right")
                held[k] = held.get(k, 0) + np.bincount(gap, minlength=len(marks) + 1)
        for k, counts in held.items():
            at = np.flatnonzero(counts)
            yield pa.RecordBatch.from_arrays([pa.array([k] * len(at), pa.string()), pa.array(at, pa.int64()), pa.array(counts[at], pa.int64())], names=["k", "gap", "n"])

    counted = rows.select(F.col(key), F.col("value").cast("double"), "tie").mapInArrow(count, "k string, gap bigint, n bigint").groupBy("k", "gap").agg(F.sum("n").alias("n"))
    sums = {k: np.zeros(len(e) + 1, np.int64) for k, e in edges.items()}
    for r in counted.collect():
        sums[r["k"]][r["gap"]] = r["n"]
    return [(k, float(v), t, int(below)) for k, e in edges.items() for (v, t), below in zip(e, np.cumsum(sums[k]))]
