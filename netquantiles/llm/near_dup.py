"""Near-duplicate documents: fast similarity sketches, banding, exact verification, distributed components."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from netquantiles.llm.base import checkpointed, text_batches

#: Coordinates of a sketch; the first BANDS * ROWS of them form bands. Two sets with similarity 0.8 share no band
#: with probability (1 - 0.8^4)^32 < 5e-8.
SKETCH, BANDS, ROWS = 256, 32, 4
#: Candidates go to verification unless their sketches agree on fewer than this share less than the threshold:
#: agreement at similarity 0.8 has a standard deviation of 0.025 or less, so 0.14 is over five of them.
MARGIN = 0.14
SALTS = 16
BLOCK = 256
ROUNDS, ASKS = 2, 2

_U = np.uint64


def _mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (shifts and odd multipliers), in place."""
    x ^= x >> _U(33)
    x *= _U(0xFF51AFD7ED558CCD)
    x ^= x >> _U(33)
    x *= _U(0xC4CEB9FE1A85EC53)
    x ^= x >> _U(33)
    return x


def words_of(text: str) -> list[bytes]:
    """Words of the contract: bytes.lower() changes A-Z alone, bytes.split() parts at the six white-space bytes."""
    return text.encode().lower().split()


class WordCodes(dict):
    """64-bit codes of words, the same in every process; bounded by being emptied between slices of texts."""

    def __missing__(self, word: bytes) -> int:
        import xxhash

        code = self[word] = xxhash.xxh3_64_intdigest(word)
        return code


def shingle_codes(words: list[bytes], codes: WordCodes, width: int) -> np.ndarray:
    """Sorted distinct codes of the word shingles; fewer words than ``width`` make one shingle of all of them."""
    if not words:
        return np.zeros(0, np.uint64)
    word = np.fromiter(map(codes.__getitem__, words), np.uint64, len(words))
    span = min(width, len(words))
    n = len(words) - span + 1
    acc = np.full(n, span, np.uint64)
    for k in range(span):
        acc = _mix(acc * _U(0x9E3779B97F4A7C15) + word[k : k + n])
    return np.unique(acc)


def shingle_set(text: str, width: int) -> frozenset:
    """The exact shingle set of a text, each shingle joined by blanks."""
    words = words_of(text)  # without blanks inside, so a blank can join them
    if len(words) < width:
        return frozenset([b" ".join(words)]) if words else frozenset()
    return frozenset(map(b" ".join, zip(*[words[k:] for k in range(width)])))


def similarity_sketches(sets: list[np.ndarray], size: int = SKETCH) -> np.ndarray:
    """One row of ``size`` coordinates for each non-empty set of codes.

    In round i every element falls in a bin and bids (i, hash) for it; a bin holds its least bid. Rounds below
    ``size`` choose the bin by hash, later ones give round i the bin i - size, so each bin is filled at the end. A
    set leaves as soon as all of its bins are filled: no later bid can be lower.
    """
    out = np.full((len(sets), size), np.iinfo(np.uint64).max, np.uint64)
    flat = out.reshape(-1)
    active = np.arange(len(sets))
    for turn in range(2 * size):
        if not len(active):
            break
        elements = np.concatenate([sets[i] for i in active])
        owner = np.repeat(active, [len(sets[i]) for i in active])
        draw = _mix(elements + _U((turn + 1) * 0xD1B54A32D192ED03 & 0xFFFFFFFFFFFFFFFF))
        bins = (draw % _U(size)).astype(np.int64) if turn < size else turn - size
        np.minimum.at(flat, owner * size + bins, _U(turn << 48) | (draw >> _U(16)))
        active = active[(out[active] == np.iinfo(np.uint64).max).any(axis=1)]
    return out


def band_codes(sketches: np.ndarray) -> np.ndarray:
    acc = np.broadcast_to(np.arange(1, BANDS + 1, dtype=np.uint64), (len(sketches), BANDS)).copy()
    rows = sketches[:, : BANDS * ROWS].reshape(len(sketches), BANDS, ROWS)
    for k in range(ROWS):
        acc = _mix(acc * _U(0x9E3779B97F4A7C15) + rows[:, :, k])
    return acc.view(np.int64)


def sketch_documents(df: DataFrame, width: int) -> DataFrame:
    """(id, n_shingles, f1, f2, sketch, bands): set size, 128-bit digest of the set, one byte a coordinate, bands.

    Empty sets have null digests. ``df`` has columns id and text.
    """
    fields = pa.schema([("id", pa.int64()), ("n_shingles", pa.int64()), ("f1", pa.int64()), ("f2", pa.int64()), ("sketch", pa.binary()), ("bands", pa.list_(pa.int64()))])

    def sketch(batches):
        codes = WordCodes()
        for batch in batches:
            texts = batch.column(1).to_pylist()
            for lo, hi in text_batches(texts, 3_000_000):
                if len(codes) > 300_000:
                    codes.clear()
                sets = [shingle_codes(words_of(t or ""), codes, width) for t in texts[lo:hi]]
                full = [i for i, s in enumerate(sets) if len(s)]
                rows = similarity_sketches([sets[i] for i in full])
                bands, marks = band_codes(rows), (rows & _U(0xFF)).astype(np.uint8)
                f1, f2, sk, bd = ([None] * (hi - lo) for _ in range(4))
                for k, i in enumerate(full):
                    f1[i] = int(_mix(sets[i].copy()).sum().view(np.int64))
                    f2[i] = int(_mix(sets[i] * _U(0x9FB21C651E98DF25)).sum().view(np.int64))
                    sk[i], bd[i] = marks[k].tobytes(), bands[k]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(lo, hi - lo), pa.array([len(s) for s in sets], pa.int64()), pa.array(f1, pa.int64()),
                     pa.array(f2, pa.int64()), pa.array(sk, pa.binary()), pa.array(bd, pa.list_(pa.int64()))], schema=fields)

    return df.mapInArrow(sketch, "id bigint, n_shingles bigint, f1 bigint, f2 bigint, sketch binary, bands array<bigint>")


def _agreeing(low, high, n_low, n_high, threshold: int):
    """Which pairs of sketch rows may reach the threshold, by agreement and set sizes."""
    likely = (low == high).sum(axis=-1) >= (threshold / 100 - MARGIN) * low.shape[-1]
    return likely & (100 * np.minimum(n_low, n_high) >= threshold * np.maximum(n_low, n_high))


def confirmed(pairs: DataFrame, texts: DataFrame, width: int, threshold: int) -> DataFrame:
    """The pairs (a, b) whose full shingle sets reach the threshold."""

    def compare(batches):
        for batch in batches:
            keep, last, left = [], None, frozenset()
            for a, b in zip(batch.column("text_a").to_pylist(), batch.column("text_b").to_pylist()):
                if a != last:
                    last, left = a, shingle_set(a, width)
                right = shingle_set(b, width)
                shared = len(left & right)
                keep.append(100 * shared >= threshold * (len(left) + len(right) - shared))
            fit = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(fit), batch.column("b").filter(fit)], names=["a", "b"])

    side = lambda s: texts.select(F.col("id").alias(s), F.col("text").alias(f"text_{s}"))
    whole = pairs.join(side("b"), "b").join(side("a"), "a")
    return whole.select("a", "b", "text_a", "text_b").mapInArrow(compare, "a bigint, b bigint").distinct()


def verified(pairs: DataFrame, sketches: DataFrame, texts: DataFrame, width: int, threshold: int) -> DataFrame:
    """The pairs (a, b) that reach the threshold on their full sets.

    First sketches meet the pairs, and those too far apart go; then the whole texts of the others.
    """

    def likely(batches):
        for batch in batches:
            n = batch.num_rows
            if n:
                left, right = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint8).reshape(n, -1) for c in ("sketch_a", "sketch_b"))
                fit = _agreeing(left, right, batch.column("n_a").to_numpy(), batch.column("n_b").to_numpy(), threshold)
                yield pa.RecordBatch.from_arrays([batch.column("a").filter(pa.array(fit)), batch.column("b").filter(pa.array(fit))], names=["a", "b"])

    side = lambda df, s, *cols: df.select(F.col("id").alias(s), *[F.col(c).alias(f"{n}_{s}") for c, n in cols])
    seen = ("sketch", "sketch"), ("n_shingles", "n")
    met = pairs.join(side(sketches, "a", *seen), "a").join(side(sketches, "b", *seen), "b")
    near = met.mapInArrow(likely, "a bigint, b bigint")
    return confirmed(near, texts, width, threshold)


def components(edges: DataFrame) -> DataFrame:
    """(id, label) for every end of an edge (a, b): the least id reachable.

    Each round points every vertex at its least neighbour or itself, follows pointers to their roots, and draws the
    edges anew between roots. A round leaves at most half of the vertices that still have edges, so the number of
    rounds grows with the logarithm of the longest path. Only counts come to the driver.
    """
    edges = checkpointed(edges.select("a", "b").where("a != b").distinct())
    labels = None
    while not edges.isEmpty():
        both = edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("to")).withColumnRenamed("a", "v")
        point = checkpointed(least)
        while True:
            onward = point.select(F.col("v").alias("to"), F.col("to").alias("next"))
            further = checkpointed(point.join(onward, "to").select("v", F.col("next").alias("to"), (F.col("next") != F.col("to")).alias("moved")))
            settled = not further.where("moved").head(1)
            point = further.select("v", "to")
            if settled:
                break
        if labels is None:
            labels = point.select(F.col("v").alias("id"), F.col("to").alias("label"))
        else:
            renamed = point.select(F.col("v").alias("label"), "to")
            labels = labels.join(renamed, "label", "left").select("id", F.coalesce("to", "label").alias("label"))
        labels = checkpointed(labels)
        roots = lambda c: point.select(F.col("v").alias(c), F.col("to").alias(f"to_{c}"))
        edges = checkpointed(
            edges.join(roots("a"), "a").join(roots("b"), "b").where("to_a != to_b")
            .select(F.least("to_a", "to_b").alias("a"), F.greatest("to_a", "to_b").alias("b")).distinct()
        )
    return labels if labels is not None else edges.select(F.col("a").alias("id"), F.col("b").alias("label"))


def _salted_join(rows: DataFrame, keys: DataFrame, on: list[str]) -> DataFrame:
    """``rows`` with the one row per key of ``keys``, each key over SALTS tasks."""
    copies = keys.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return rows.withColumn("salt", F.pmod(F.xxhash64("id"), F.lit(SALTS)).cast("int")).join(copies, [*on, "salt"]).drop("salt")


def _open_buckets(members: DataFrame, labels: DataFrame) -> DataFrame:
    """Members (id, bucket) of buckets that hold two components or more, with their label."""
    labelled = members.join(labels, "id", "left").withColumn("label", F.coalesce("label", "id"))
    split = labelled.groupBy("bucket").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).where("lo < hi").select("bucket")
    return _salted_join(labelled, split, ["bucket"])


def _nearest_pairs(opened: DataFrame, sketches: DataFrame, threshold: int) -> DataFrame:
    """Likely pairs (a, b) of different components in open buckets: members and their nearest ones by sketch.

    A member asks in ASKS of its buckets. A bucket's members meet block by block: every block of about BLOCK of them
    is gathered once for each block of its bucket, and one task compares two blocks.
    """
    turn = F.row_number().over(Window.partitionBy("id").orderBy("bucket"))
    asking = opened.withColumn("asks", turn <= ASKS)
    sized = asking.groupBy("bucket").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("blocks"), F.max("asks").alias("any")).where("any").drop("any")
    placed = _salted_join(asking, sized, ["bucket"]).withColumn("block", F.pmod(F.xxhash64("id", "bucket"), F.col("blocks")).cast("int"))
    met = placed.join(sketches, "id")
    pair = F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda o: F.struct(F.least("block", o).alias("i"), F.greatest("block", o).alias("j")))
    dealt = met.withColumn("pair", F.explode(pair)).select("bucket", "pair.i", "pair.j", "block", "id", "label", "asks", "sketch", "n_shingles")

    def compare(table: pa.Table) -> pa.Table:
        i, j = table.column("i")[0].as_py(), table.column("j")[0].as_py()
        block, ids, label, n, asks = (table.column(c).to_numpy() for c in ("block", "id", "label", "n_shingles", "asks"))
        marks = np.frombuffer(b"".join(table.column("sketch").to_pylist()), np.uint8).reshape(len(ids), -1)
        found = []
        for own, other in ((i, j), (j, i))[: 1 + (i != j)]:
            there = np.flatnonzero(block == other)
            for x in np.flatnonzero((block == own) & asks):
                others = there[(ids[there] != ids[x]) & (label[there] != label[x])]
                hit = others[_agreeing(marks[others], marks[x], n[others], n[x], threshold)]
                if len(hit):
                    nearest = hit[(marks[hit] == marks[x]).sum(axis=1).argmax()]
                    found.append((min(ids[nearest], ids[x]), max(ids[nearest], ids[x])))
        return pa.table({"a": pa.array([a for a, _ in found], pa.int64()), "b": pa.array([b for _, b in found], pa.int64())})

    return dealt.groupBy("bucket", "i", "j").applyInArrow(compare, "a bigint, b bigint").distinct()


def _remaining_links(opened: DataFrame, sketches: DataFrame, texts: DataFrame, width: int, threshold: int) -> DataFrame:
    """Every link (a, b) between different components that an open bucket holds, on full sets.

    Members whose open buckets hang together form a cluster, dealt into blocks of about BLOCK; the members of a
    cluster's largest component get blocks of their own, which need not meet one another. Two blocks meet in one
    task with their texts: each text is copied once for each block it meets, not once for each pair, and only true
    links leave the task.
    """
    firsts = opened.groupBy("bucket").agg(F.min("id").alias("first"))
    ties = _salted_join(opened, firsts, ["bucket"]).select(F.col("first").alias("a"), F.col("id").alias("b"))
    clusters = components(ties).withColumnRenamed("label", "cluster")
    member = opened.select("id", "label").distinct().join(clusters, "id")
    sizes = member.groupBy("cluster", "label").agg(F.count("*").alias("n"))
    whole = sizes.groupBy("cluster").agg(F.max(F.struct("n", "label")).alias("top"), F.sum("n").alias("m"))
    large = F.col("top.n") >= BLOCK
    plan = whole.select(
        "cluster", F.when(large, F.col("top.label")).alias("main"), F.when(large, F.ceil(F.col("top.n") / BLOCK)).otherwise(F.lit(0)).cast("int").alias("mains"),
        F.ceil((F.col("m") - F.when(large, F.col("top.n")).otherwise(F.lit(0))) / BLOCK).cast("int").alias("others"),
    ).where("others > 0")
    placed = _salted_join(member, plan, ["cluster"]).withColumn("in_main", F.coalesce(F.col("label") == F.col("main"), F.lit(False)))
    key = F.xxhash64("id", F.lit(17))
    block = F.when(F.col("in_main"), -1 - F.pmod(key, F.greatest("mains", F.lit(1)))).otherwise(F.pmod(key, F.col("others"))).cast("int")
    meets = F.sequence(F.when(F.col("in_main"), F.lit(0)).otherwise(-F.col("mains")), F.col("others") - 1)
    dealt = (
        placed.withColumn("block", block).join(sketches.select("id", "sketch", "n_shingles"), "id").join(texts, "id")
        .withColumn("other", F.explode(meets))
        .select("cluster", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "block", "id", "label", "sketch", "n_shingles", "text")
    )

    def compare(table: pa.Table) -> pa.Table:
        i, j = table.column("i")[0].as_py(), table.column("j")[0].as_py()
        block, ids, label, n = (table.column(c).to_numpy() for c in ("block", "id", "label", "n_shingles"))
        marks = np.frombuffer(b"".join(table.column("sketch").to_pylist()), np.uint8).reshape(len(ids), -1)
        text, sets, a, b = table.column("text"), {}, [], []
        there = np.flatnonzero(block == j)

        def shingles(x):
            if x not in sets:
                sets[x] = shingle_set(text[x].as_py(), width)
            return sets[x]

        for x in np.flatnonzero(block == i):
            others = there[(ids[there] > ids[x] if i == j else ids[there] != ids[x]) & (label[there] != label[x])]
            for y in others[_agreeing(marks[others], marks[x], n[others], n[x], threshold)]:
                shared = len(shingles(x) & shingles(y))
                if 100 * shared >= threshold * (len(sets[x]) + len(sets[y]) - shared):
                    a.append(min(ids[x], ids[y]))
                    b.append(max(ids[x], ids[y]))
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return dealt.groupBy("cluster", "i", "j").applyInArrow(compare, "a bigint, b bigint").distinct()


def near_duplicates(
    df: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 5, threshold: int = 80, fold: bool = True
) -> DataFrame:
    """Components of documents linked by word shingle similarity of ``threshold`` percent or more.

    Returns ``id_col``, ``n_shingles``, ``component_id`` (least id reachable) and ``kept`` (whether that is the own
    id), one row per row of ``df``. An empty or null text has no shingles, no links, and stays. Rows of one id are
    one document of the graph; a row with a null id is linked with nothing, has a null component and stays.

    1. Texts become sketches in one pass off the scan; documents with equal digests of their sets fold into their
       least id, so a group of copies of any size costs one row from here on. Each fold is confirmed on full sets; if
       a digest ever deceives, all is done anew without folding.
    2. Bands are shuffled as (bucket, id). Each document is verified against the bucket minimum it meets in most
       bands, which joins most of a group of near copies by one pair a member.
    3. Members of components that still meet in a bucket are verified against their nearest one there, round by
       round while that joins any.
    4. What components then still meet is compared in full: all pairs of different components in blocks, by sketch
       and then on full sets, with no cap. So a link is lost only if the sketches miss it (see BANDS and MARGIN).

    Texts are shuffled once, to leave those of documents that share a bucket; verification moves only these.
    """
    docs = df.select(F.col(f"`{id_col}`").cast("long").alias("id"), F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit("")).alias("text"))
    sketched = checkpointed(sketch_documents(docs, width))
    able = sketched.where("id is not null and f1 is not null")
    equal = able.groupBy("f1", "f2").agg(F.min("id").alias("rep"), F.count("*").alias("n")).where("n > 1").drop("n")
    copies = checkpointed(_salted_join(able.select("id", "f1", "f2"), equal, ["f1", "f2"]).where("id != rep").where(F.lit(fold)))
    bucketed = able.join(copies, ["id", "f1", "f2"], "left_anti").select("id", F.explode("bands").alias("bucket"))
    leaders = bucketed.groupBy("bucket").agg(F.min("id").alias("lead"), F.max("id").alias("last")).where("lead < last").select("bucket", "lead")
    members = checkpointed(_salted_join(bucketed, leaders, ["bucket"]))
    near_ids = members.select("id").distinct()
    folded = copies.select(F.col("rep").alias("a"), F.col("id").alias("b")).distinct()
    held = near_ids.union(folded.select("a")).union(folded.select("b")).distinct()
    sketches = checkpointed(able.join(near_ids, "id", "left_semi").select("id", "sketch", "n_shingles").dropDuplicates(["id", "sketch"]))
    texts = checkpointed(docs.join(held, "id", "left_semi"))
    if not folded.exceptAll(confirmed(folded, texts, width, threshold)).isEmpty():
        return near_duplicates(df, id_col, text_col, width, threshold, fold=False)
    tried = checkpointed(
        members.where("lead < id").groupBy("id", "lead").agg(F.count("*").alias("n"))
        .groupBy("id").agg(F.min_by("lead", F.struct(-F.col("n"), F.col("lead"))).alias("a")).select("a", F.col("id").alias("b"))
    )
    confirm = lambda pairs: checkpointed(verified(pairs, sketches, texts, width, threshold))
    links, members = confirm(tried), members.select("id", "bucket")
    labels = components(links)
    for _ in range(ROUNDS):
        opened = checkpointed(_open_buckets(members, labels))
        pairs = checkpointed(_nearest_pairs(opened, sketches, threshold).join(tried, ["a", "b"], "left_anti"))
        found, tried = confirm(pairs), checkpointed(tried.union(pairs))
        if found.isEmpty():
            break
        links = links.union(found)
        labels = components(links)
    opened = checkpointed(_open_buckets(members, labels))
    rest = checkpointed(_remaining_links(opened, sketches, texts, width, threshold))
    if not rest.isEmpty():
        labels = components(links.union(rest))
    moved = labels.select(F.col("id").alias("rep"), "label")
    by_copy = copies.select("id", "rep").join(moved, "rep", "left").select("id", F.coalesce("label", "rep").alias("label"))
    both = labels.select("id", "label").union(by_copy).groupBy("id").agg(F.min("label").alias("label"))
    done = sketched.select("id", "n_shingles").join(both, "id", "left")
    component = F.when(F.col("n_shingles") > 0, F.coalesce("label", "id")).otherwise(F.col("id"))
    return done.select(F.col("id").alias(id_col), "n_shingles", component.alias("component_id"), F.coalesce(component == F.col("id"), F.lit(True)).alias("kept"))


def drop_near_duplicates(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """The rows of ``df`` whose document leads its component, with their own columns."""
    lost = near_duplicates(df, id_col, text_col, **options).where("not kept").select(F.col(id_col).alias("lost")).distinct()
    return df.join(lost, df[id_col] == lost["lost"], "left_anti")
