"""Digests of counts on dyadic ranges of an integer universe, merged up the tree."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netquantiles.operators.cost import Codec
from netquantiles.operators.network import Method

# Ranges are numbered as a binary heap: 1 is [0, u), 2i and 2i + 1 halve i, and u + v is the single value v.


def compress(ids: np.ndarray, counts: np.ndarray, u: int, cap: int) -> tuple[np.ndarray, np.ndarray]:
    """From the deepest level up, push both siblings into their parent where the three hold at most ``cap``."""
    level = u.bit_length() - 1
    order = np.argsort(ids)
    ids, counts = ids[order], counts[order]
    kept_ids, kept_counts = [], []
    carried_ids, carried = np.zeros(0, np.int64), np.zeros(0, np.int64)
    while level > 0:
        here = slice(np.searchsorted(ids, 1 << level), np.searchsorted(ids, 2 << level))
        both_ids, at = np.unique(np.concatenate([ids[here], carried_ids]), return_inverse=True)
        both = np.bincount(at, weights=np.concatenate([counts[here], carried]), minlength=len(both_ids)).astype(np.int64)
        ups, group = np.unique(both_ids >> 1, return_inverse=True)
        pair = np.bincount(group, weights=both, minlength=len(ups)).astype(np.int64)
        above = np.zeros(len(ups), np.int64)
        spot = np.searchsorted(ids, ups)
        there = (spot < len(ids)) & (ids[np.minimum(spot, len(ids) - 1)] == ups) if len(ids) else np.zeros(len(ups), bool)
        above[there] = counts[spot[there]]
        push = pair + above <= cap
        stay = ~push[group]
        kept_ids.append(both_ids[stay])
        kept_counts.append(both[stay])
        carried_ids, carried = ups[push], pair[push]
        level -= 1
    top = np.concatenate([ids[ids == 1], carried_ids])
    if len(top):
        kept_ids.append(np.array([1]))
        kept_counts.append(np.array([counts[ids == 1].sum() + carried.sum()]))
    return np.concatenate(kept_ids), np.concatenate(kept_counts)


class TrieDigest(Method):
    columns = ("value",)
    counted = True

    def __init__(self, eps: float, u: int, codec: Codec = Codec()):
        if u & (u - 1):
            raise ValueError("the universe must be a power of two")
        self.name, self.eps, self.u, self.codec = "trie_digest", eps, u, codec
        self.factor = max(1, math.ceil(math.log2(u) / eps))

    def own(self, grp, node, columns):
        clipped = np.clip(columns["value"].astype(np.int64), 0, self.u - 1)
        values, at = np.unique(clipped, return_inverse=True)
        counts = np.bincount(at, weights=columns.get("cnt"), minlength=len(values)).astype(np.int64)
        n = int(counts.sum())
        return (*compress(values + self.u, counts, self.u, n // self.factor), n)

    def join(self, grp, states, n_below):
        ids, at = np.unique(np.concatenate([s[0] for s in states]), return_inverse=True)
        counts = np.bincount(at, weights=np.concatenate([s[1] for s in states])).astype(np.int64)
        n = sum(s[2] for s in states)
        return (*compress(ids, counts, self.u, n // self.factor), n)

    def cost(self, state):
        return len(state[0]), self.codec.pairs(len(state[0]))

    def quantiles(self, state, percents=range(1, 100)) -> list[tuple[int, float]]:
        """Ranges by right end, narrow ones first; the answer is the right end where the count passes the target."""
        ids, counts, n = state
        shift = (self.u.bit_length() - 1) - np.floor(np.log2(ids)).astype(np.int64)
        right = ((ids + 1) << shift) - 1 - self.u
        order = np.lexsort((shift, right))
        run = np.cumsum(counts[order])
        at = np.minimum(np.searchsorted(run, [q * n // 100 for q in percents], "right"), len(run) - 1)
        return [(q, float(right[order][i])) for q, i in zip(percents, at)]


def trie_digest_agg(rows: DataFrame, eps: float, u: int, block: int = 4096) -> DataFrame:
    """(grp, lvl, pos, cnt): the digest of every group, the same as ``flat_digest`` gives, for large universes.

    Values are counted by built-ins; blocks of ``block`` neighbouring values are compressed each in a task of its own,
    and the roots of the blocks (at most u / block a group) with what the blocks keep (O(log u / eps)) in one a group.
    Values outside [0, u) count as its ends.
    """
    block = min(block, u)
    base, factor = (u // block).bit_length() - 1, max(1, math.ceil(math.log2(u) / eps))
    out = "grp string, lvl int, pos bigint, cnt bigint, cap bigint"

    def levels(ids):
        lvl = np.floor(np.log2(ids)).astype(np.int64)
        return lvl, ids - (1 << lvl)

    def packed(grp, lvl, pos, cnt, cap):
        n = len(pos)
        return pa.table({"grp": pa.array([grp] * n, pa.string()), "lvl": pa.array(lvl, pa.int32()), "pos": pa.array(pos, pa.int64()), "cnt": pa.array(cnt, pa.int64()), "cap": pa.array([cap] * n, pa.int64())})

    def of_block(table):
        grp, own, cap = table.column("grp")[0].as_py(), table.column("block")[0].as_py(), table.column("cap")[0].as_py()
        pos, cnt = (table.column(c).to_numpy() for c in ("pos", "cnt"))
        ids, counts = compress(pos - own * block + block, cnt, block, cap)
        lvl, at = levels(ids)
        return packed(grp, lvl + base, own * (1 << lvl) + at, counts, cap)

    def of_group(table):
        grp, cap = table.column("grp")[0].as_py(), table.column("cap")[0].as_py()
        lvl, pos, cnt = (table.column(c).to_numpy() for c in ("lvl", "pos", "cnt"))
        roots = lvl == base
        if not roots.any():
            return table
        ids, counts = compress(pos[roots] + (1 << base), cnt[roots], 1 << base, cap)
        up, at = levels(ids)
        return packed(grp, *(np.concatenate(x) for x in ((lvl[~roots], up), (pos[~roots], at), (cnt[~roots], counts))), cap)

    place = F.least(F.greatest(F.floor("value").cast("long"), F.lit(0)), F.lit(u - 1))
    counted = rows.groupBy("grp", place.alias("pos")).agg(F.count("*").alias("cnt"))
    caps = counted.groupBy("grp").agg(F.floor(F.sum("cnt") / factor).cast("long").alias("cap"))
    placed = counted.join(caps, "grp").withColumn("block", F.floor(F.col("pos") / block).cast("long"))
    low = placed.groupBy("grp", "block").applyInArrow(of_block, out)
    return low.groupBy("grp").applyInArrow(of_group, out).drop("cap")


def flat_digest(rows: DataFrame, eps: float, u: int) -> DataFrame:
    """(grp, lvl, pos, cnt): the digest of all rows as one plan, a sum and a join per level; for small universes."""
    levels = u.bit_length() - 1
    factor = max(1, math.ceil(math.log2(u) / eps))
    caps = rows.groupBy("grp").agg(F.floor(F.count("*") / factor).alias("cap"))
    current = rows.groupBy("grp", F.col("value").cast("long").alias("pos")).agg(F.count("*").alias("cnt"))
    kept = None
    for lvl in range(levels, 0, -1):
        pairs = current.groupBy("grp", F.shiftright("pos", 1).alias("up")).agg(F.sum("cnt").alias("both"))
        judged = current.withColumn("up", F.shiftright("pos", 1)).join(pairs, ["grp", "up"]).join(F.broadcast(caps), "grp")
        stay = judged.where("both > cap").select("grp", F.lit(lvl).alias("lvl"), "pos", "cnt")
        kept = stay if kept is None else kept.union(stay)
        current = pairs.join(F.broadcast(caps), "grp").where("both <= cap").select("grp", F.col("up").alias("pos"), F.col("both").alias("cnt"))
    return kept.union(current.select("grp", F.lit(0).alias("lvl"), "pos", "cnt"))
