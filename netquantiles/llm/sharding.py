"""Sharding over a consistent-hash ring with virtual nodes and bounded loads."""

from __future__ import annotations

import hashlib
from bisect import bisect_right
from collections import Counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from netquantiles.llm.base import checkpointed

#: Keys are gathered in this many arcs of the ring. The rows of an arc with over HOT times the mean load are numbered in
#: parts, so that no task holds many; only what no shard can hold is also placed in parts.
ARCS, HOT = 16384, 4


def ring_points(n_shards: int, virtual_nodes: int) -> list[tuple[int, int]]:
    """Sorted (position, shard) of all virtual nodes; a shard's points do not depend on the number of shards."""
    point = lambda s, v: int.from_bytes(hashlib.sha256(f"shard {s} node {v}".encode()).digest()[:8], "big")
    return sorted((point(s, v), s) for s in range(n_shards) for v in range(virtual_nodes))


def place_arcs(loads, n_shards: int, virtual_nodes: int, slack: float) -> dict[tuple[int, int], int]:
    """Shard of every (arc, part), given ((arc, part), load) pairs.

    Each goes to the first virtual node clockwise of its arc whose shard has room left under (1 + slack) times the
    mean load. Large ones come first, so that small ones fill what is left. Where no shard has room (one text may
    be larger than all the slack there is), the least loaded one takes it.
    """
    ring = ring_points(n_shards, virtual_nodes)
    positions = [p for p, _ in ring]
    capacity = (1 + slack) * sum(load for _, load in loads) / n_shards
    held = [0] * n_shards
    placed = {}
    for (arc, part), load in sorted(loads, key=lambda x: (-x[1], x[0])):
        at = bisect_right(positions, (2 * arc + 1) * (1 << 63) // ARCS)
        tried = set()
        for step in range(len(ring)):
            shard = ring[(at + step) % len(ring)][1]
            if shard in tried:
                continue
            tried.add(shard)
            if held[shard] + load <= capacity:
                break
            if len(tried) == n_shards:
                shard = min(range(n_shards), key=lambda s: (held[s], s))
                break
        held[shard] += load
        placed[arc, part] = shard
    return placed


def shard_documents(
    df: DataFrame, id_col: str = "doc_id", text_col: str = "text", n_shards: int = 16, virtual_nodes: int = 64, slack: float = 0.0005
) -> DataFrame:
    """Assign every row a shard of near equal bytes and a gapless slot in it.

    Returns ``id_col``, ``size`` (UTF-8 bytes of the text plus 1; null text: 1), ``text_crc32``, ``shard``, ``slot``.
    A row's key on the ring is its text, so equal texts lie on one arc and in one shard. Only a text whose copies alone
    are larger than a shard's share (a group of copies may hold a third of all rows) is cut into parts by id, which go
    on clockwise one by one; there are fewer such texts than shards. Groups just below a share may leave a shard no
    room for a second one; then the least loaded shard takes it whole. Null ids and repeated rows count like any others.

    What meets on the driver are sums of arcs and parts: ``ARCS`` of the former and at most as many of the latter
    plus ``2 * ARCS``, whatever the data; their places come back as a broadcast of that size. Slots are the place
    in the part plus the rows of the shard's earlier parts, so numbering is spread over all parts. Only a narrow
    projection without texts is shuffled.
    """
    spark = df.sparkSession
    raw = F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit("")).cast("binary")
    rows = checkpointed(
        df.select(
            F.col(f"`{id_col}`").alias("id"),
            (F.octet_length(raw) + F.lit(1)).cast("long").alias("size"),
            F.crc32(raw).alias("text_crc32"),
            F.xxhash64(raw).alias("key"),
        )
    ).withColumn("arc", F.pmod("key", F.lit(ARCS)).cast("int"))
    arcs = [(r["arc"], r["load"]) for r in rows.groupBy("arc").agg(F.sum("size").alias("load")).collect()]
    total = sum(load for _, load in arcs)
    mean, share = max(1, total // ARCS), total / n_shards
    ints = lambda *names: T.StructType([T.StructField(n, T.LongType(), False) for n in names])
    cuts = spark.createDataFrame([(arc, -(-load // mean)) for arc, load in arcs if load > HOT * mean], ints("arc", "n_parts"))
    full = spark.createDataFrame([(arc,) for arc, load in arcs if load > share], ints("arc"))
    heavy = rows.join(F.broadcast(full), "arc").groupBy("key").agg(F.sum("size").alias("load")).where(F.col("load") > share).collect()
    split = spark.createDataFrame([(r["key"], 1) for r in heavy], ints("key", "split"))
    spread = F.xxhash64(F.lit(5), F.coalesce(F.col("id").cast("string"), F.lit("")), "text_crc32")
    parted = (
        rows.join(F.broadcast(cuts), "arc", "left").join(F.broadcast(split), "key", "left")
        .withColumns({"part": F.coalesce(F.pmod(spread, F.col("n_parts")), F.lit(0)), "split": F.coalesce("split", F.lit(0))})
    )
    sums = parted.groupBy("arc", "split", "part").agg(F.sum("size").alias("load"), F.count("*").alias("n_rows")).collect()
    unit = lambda r: (r["arc"], r["part"] if r["split"] else -1)
    loads = Counter()
    for r in sums:
        loads[unit(r)] += r["load"]
    placed = place_arcs(list(loads.items()), n_shards, virtual_nodes, slack)
    places, filled = [], [0] * n_shards
    for r in sorted(sums, key=lambda r: (r["arc"], r["split"], r["part"])):
        shard = placed[unit(r)]
        places.append((r["arc"], r["split"], r["part"], shard, filled[shard]))
        filled[shard] += r["n_rows"]
    table = spark.createDataFrame(places, ints("arc", "split", "part", "shard", "first"))
    in_part = Window.partitionBy("arc", "split", "part").orderBy("id", "text_crc32", "size")
    return (
        parted.withColumn("place", F.row_number().over(in_part) - 1)
        .join(F.broadcast(table), ["arc", "split", "part"])
        .select(F.col("id").alias(id_col), "size", "text_crc32", F.col("shard").cast("int").alias("shard"), (F.col("first") + F.col("place")).cast("long").alias("slot"))
    )
