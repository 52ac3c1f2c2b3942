"""Toxicity scores from two class-conditional Kneser-Ney models of word pairs with shared backoff counts.

Of either class, ordinary and toxic, a model gives the probability of every word after the word before it:

* pairs: the distinct words before a pair, less a discount, backed off to
* words: the distinct words before a word, less a discount, backed off to
* counts that both classes share: in how many of the two classes a word is found, less a discount, which leaves the
  rest to words that neither has seen. How this rest is spelled out is the same for both and cancels.

All counts are of distinct neighbours, so copies of a text, however many, weigh like one. Where ordinary texts are far
more than toxic ones, they are counted in several groups, and the counts are the means over these. A word or pair that a class
has seen no more often than the discount costs both classes the same. The figure of a text is the difference of its
log likelihoods under both models over its length, both in distinct pairs of neighbours, so a passage that a text
repeats counts once. It is given in two parts that sum to it, what pairs say within ``COMMON`` nats (which also holds
what the text's language and matter alone say) and what they say beyond; ``fit_logistic`` weighs both into a score.
"""

from __future__ import annotations

import hashlib
import math
import re
import struct
import sys
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netquantiles.llm.base import checkpointed, text_batches

PAIR_DISCOUNT, WORD_DISCOUNT, SHARED_DISCOUNT = 2, 2, 0.5
#: Added to the backoff of every word before a pair, as if so much had been seen that tells nothing.
LEAN = 20.0
#: Nats that a pair of common words may well differ by between the classes.
COMMON = 2.0
#: Labels that are broadcast to the scan of the documents.
MAX_BROADCAST = 5_000_000
_WORD = re.compile(r"[^\W\d_]+")
#: The same for texts below U+0100, where a small character class is three times as fast.
_LATIN_WORD = re.compile("[" + "".join(c for c in map(chr, range(256)) if _WORD.match(c)) + "]+")


def words_of(text: str) -> list[str]:
    text = text.lower()
    try:
        text.encode("latin-1")
    except UnicodeEncodeError:
        return _WORD.findall(text)
    return _LATIN_WORD.findall(text)


class TwoClassModel:
    """Both classes' probabilities, from counts above the discounts and the sums of all.

    ``words``: {word: (ordinary, toxic)}, the distinct words before it. ``pairs``: {(before, word): (ordinary, toxic)},
    the distinct words before the pair. ``befores``: {before: (total, total, lost, lost)}, the counts of all pairs
    after it and what the discount takes of them. Only words and pairs above the discount in one class need to be
    listed, and what stands before such pairs. ``sums``: ``total`` and ``lost`` of the words, each of both classes,
    ``held``, the number of words over the classes that hold them, and ``kinds``, of distinct words.
    """

    def __init__(self, words: dict, pairs: dict, befores: dict, sums: dict):
        self.words, self.pairs, self.befores, self.sums = words, pairs, befores, sums
        self.share = [sums["lost"][y] / sums["total"][y] if sums["total"][y] else 1.0 for y in (0, 1)]

    def shared(self, word: str | None, classes: int | None = None) -> float:
        """Backoff that both classes share: of a word that ``classes`` of them hold, or of all unseen words together."""
        held = self.sums["held"]
        if classes is None:
            classes = sum(n > 0 for n in self.words.get(word, ()))
        if not held:
            return 1.0
        return ((classes - SHARED_DISCOUNT) if classes else SHARED_DISCOUNT * self.sums["kinds"]) / held

    def word(self, word: str | None, y: int, classes: int | None = None) -> float:
        """Probability of a word in class ``y`` whatever stands before it."""
        seen = max(0, self.words.get(word, (0, 0))[y] - WORD_DISCOUNT) / max(1, self.sums["total"][y])
        return seen + self.share[y] * self.shared(word, classes)

    def left(self, before: str, y: int) -> float:
        """What the pairs of class ``y`` after a word leave to single words."""
        total, lost = (self.befores[before][i + y] for i in (0, 2)) if before in self.befores else (0, 0)
        return (lost + LEAN) / (total + LEAN)

    def pair(self, before: str, word: str | None, y: int, classes: int | None = None) -> float:
        """Probability of a word in class ``y`` after the word before it."""
        total = self.befores[before][y] if before in self.befores else 0
        seen = max(0, self.pairs.get((before, word), (0, 0))[y] - PAIR_DISCOUNT) / (total + LEAN)
        return seen + self.left(before, y) * self.word(word, y, classes)

    def ratios(self) -> Ratios:
        """The logarithms that scoring needs."""
        rare = math.log(self.share[1] / self.share[0])
        alone = {w: math.log(self.word(w, 1) / self.word(w, 0)) - rare for w in self.words}
        after = {b: math.log(self.left(b, 1) / self.left(b, 0)) for b in self.befores}
        joint = {(b, w): math.log(self.pair(b, w, 1) / self.pair(b, w, 0)) - rare - alone.get(w, 0.0) - after[b] for b, w in self.pairs}
        return Ratios(alone, after, joint)


@dataclass(frozen=True)
class Ratios:
    """Log likelihood ratios, toxic over ordinary: of a word beyond that of any rare word, of what a word before leaves
    to it, and what a pair adds to both."""

    alone: dict
    after: dict
    joint: dict

    def evidence(self, text: str) -> tuple[float, float]:
        """The ratio of a text's distinct pairs of neighbours over their number, within and beyond ``COMMON`` nats."""
        words = words_of(text)
        if not words:
            return 0.0, 0.0
        alone, after, joint = self.alone.get, self.after.get, self.joint.get
        found = np.array([alone(p[1], 0.0) + after(p[0], 0.0) + joint(p, 0.0) for p in set(zip(["", *words], words))])
        found.sort()  # sets have an order of their own in every process; sums must not
        common = found.clip(-COMMON, COMMON)
        return float(common.mean()), float((found - common).mean())

    def evidences(self, texts: list) -> np.ndarray:
        """``evidence`` of every text, one row each."""
        return np.array([self.evidence(t or "") for t in texts], float).reshape(-1, 2)


def fit_logistic(evidence, labels, weights, ridge: float = 0.01) -> tuple[float, ...]:
    """Slope of each column of evidence, then intercept, of a weighted logistic curve, by Newton steps."""
    x = np.column_stack([np.asarray(evidence, float), np.ones(len(labels))])
    y, w, beta = np.asarray(labels, float), np.asarray(weights, float), np.zeros(x.shape[1])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        slope = x.T @ (w * (y - p)) - ridge * beta
        curve = (x * (w * p * (1 - p))[:, None]).T @ x + ridge * np.eye(len(beta))
        step = np.linalg.solve(curve, slope)
        beta += step
        if abs(step).max() < 1e-9:
            break
    return tuple(map(float, beta))


def labelled(docs: DataFrame, labels: DataFrame) -> tuple[DataFrame, int, int]:
    """(id, text, y) of every document with a label, of several labels of an id the largest; how many there are; and
    into how many groups the ordinary ones are dealt so that each has about twice as many as are toxic: counts of
    distinct neighbours compare well only between classes of like size.

    Up to ``MAX_BROADCAST`` labels go to the scan of the documents, more are joined by a shuffle.
    """
    known = labels.where("y in (0, 1) and id is not null").groupBy("id").agg(F.max("y").cast("int").alias("y"))
    ordinary, toxic = known.agg(F.count_if(F.col("y") == 0), F.count_if(F.col("y") == 1)).first()
    met = docs.join(F.broadcast(known) if ordinary + toxic <= MAX_BROADCAST else known, "id")
    return met, ordinary + toxic, min(1 << 15, max(1, round(ordinary / (2 * toxic)))) if toxic else 1


def neighbour_counts(taught: DataFrame, groups: int = 1, bins: int = 16) -> DataFrame:
    """(before, word, c0, c1, k0): by class, the distinct words before each pair of neighbours; "" stands before the
    first word, twice. Ordinary texts are dealt into ``groups`` by hash, so that copies stay together; c0 is the sum of
    the groups' counts, k0 the number of groups that hold the pair.

    A batch sends its distinct triples with their part (0 for toxic texts, 1 + group) in as many compressed blobs as
    there are ``bins`` of pairs; one task a bin brings those of all batches together.
    """

    def triples_of(texts, parts):
        number: dict = {"": 0}
        codes, lengths = [], []
        for text in texts:
            words = words_of(text or "")
            codes += [0, 0, *[number.setdefault(w, len(number)) for w in words]]
            lengths.append(len(words) + 2)
        at, lengths = np.array(codes, np.int64), np.array(lengths)
        within = np.arange(len(at)) - np.repeat(np.cumsum(lengths) - lengths, lengths)
        i = np.flatnonzero(within >= 2)
        hashes = np.array([int.from_bytes(hashlib.blake2b(w.encode("utf-8", "surrogatepass"), digest_size=7).digest(), "big") for w in number], np.uint64)
        names = np.array(list(number), object)
        place = (hashes[at[i - 1]] * np.uint64(0x9E3779B97F4A7C15) ^ hashes[at[i]] * np.uint64(0xC2B2AE3D27D4EB4F)) >> np.uint64(16)
        return names, _distinct((place % np.uint64(bins)).astype(np.int64), at[i - 1], at[i], np.repeat(parts, lengths)[i], at[i - 2])

    def blobs(batches):
        for batch in batches:
            texts, parts = batch.column(0).to_pylist(), batch.column(1).to_numpy()
            for start, end in text_batches(texts, 8_000_000):
                names, (place, *columns) = triples_of(texts[start:end], parts[start:end])
                edges = np.flatnonzero(np.diff(place, prepend=-1))
                packed = []
                for low, high in zip(edges, [*edges[1:], len(place)]):
                    before, word, part, first = (c[low:high] for c in columns)
                    used, local = np.unique(np.concatenate([before, word, first]), return_inverse=True)
                    whole = np.concatenate([local.astype(np.int32), part.astype(np.int32)]).tobytes()
                    packed.append(zlib.compress(struct.pack("<q", high - low) + whole + "\n".join(names[used]).encode("utf-8", "surrogatepass"), 3))
                yield pa.RecordBatch.from_arrays([pa.array(place[edges], pa.int64()), pa.array(packed, pa.binary())], names=["bin", "blob"])

    def counts(table: pa.Table) -> pa.Table:
        number: dict = {}
        found = []
        for blob in table.column("blob").to_pylist():
            raw = zlib.decompress(blob)
            n = struct.unpack_from("<q", raw)[0]
            codes = np.frombuffer(raw, np.int32, 4 * n, 8)
            known = np.array([number.setdefault(w, len(number)) for w in raw[8 + 16 * n :].decode("utf-8", "surrogatepass").split("\n")], np.int32)
            before, word, first = known[codes[: 3 * n]].reshape(3, n)
            found.append((before, word, codes[3 * n :], first))
        before, word, part, first = _distinct(*map(np.concatenate, zip(*found)))
        pair = np.append(True, (np.diff(before) != 0) | (np.diff(word) != 0))
        at, new = np.flatnonzero(pair), pair | np.append(True, np.diff(part) != 0)
        names, toxic, sums = pa.array(list(number), pa.string()), part == 0, lambda x: pa.array(np.add.reduceat(x.astype(np.int64), at))
        return pa.table({"before": names.take(pa.array(before[at])), "word": names.take(pa.array(word[at])), "c0": sums(~toxic), "c1": sums(toxic), "k0": sums(new & ~toxic)})

    group = F.pmod(F.xxhash64(F.lit(5), F.coalesce("text", F.lit(""))), F.lit(groups)) + 1
    held = taught.select("text", F.when(F.col("y") == 1, 0).otherwise(group).cast("long").alias("part"))
    met = held.mapInArrow(blobs, "bin bigint, blob binary").groupBy("bin")
    return met.applyInArrow(counts, "before string, word string, c0 bigint, c1 bigint, k0 bigint")


def _distinct(*columns: np.ndarray) -> list[np.ndarray]:
    """The distinct rows of equally long columns, in order of the first column, then the second and so on."""
    order = np.lexsort(columns[::-1])
    columns = [c[order] for c in columns]
    new = np.zeros(len(order), bool)
    new[:1] = True
    for c in columns:
        new[1:] |= np.diff(c) != 0
    return [c[new] for c in columns]


def fit_model(pairs: DataFrame, groups: int = 1) -> TwoClassModel:
    """The model of a table of ``neighbour_counts``; ordinary counts are means over the groups. Only counts above the
    discounts come to the driver. Sums are of whole numbers, so they do not depend on order."""
    column = lambda c: [sys.intern(x) for x in c.to_pylist()] if pa.types.is_string(c.type) else c.to_pylist()  # noqa: E731 (a word is held once)
    rows = lambda df: zip(*map(column, df.toArrow().columns))
    share = lambda c: [x / groups if i % 2 == 0 else x for i, x in enumerate(c)]
    totals = [F.sum("c0"), F.sum("c1")]
    lost = lambda discount: [F.sum(F.least(F.col("c0"), F.lit(discount * groups))), F.sum(F.least(F.col("c1"), F.lit(discount)))]
    above = lambda discount: (F.col("c0") > discount * groups) | (F.col("c1") > discount)
    kinds = pairs.groupBy("word").agg(F.sum("k0").alias("c0"), F.count_if(F.col("c1") > 0).alias("c1"))
    words = {w: tuple(share(c)) for w, *c in rows(kinds.where(above(WORD_DISCOUNT)))}
    twice = {(b, w): tuple(share(c)) for b, w, *c in rows(pairs.where(above(PAIR_DISCOUNT)).select("before", "word", "c0", "c1"))}
    whole = pairs.groupBy("before").agg(*totals, *lost(PAIR_DISCOUNT), F.bool_or(above(PAIR_DISCOUNT)).alias("listed"))
    befores = {b: tuple(share(c)) for b, *c in rows(whole.where("listed").drop("listed"))}
    s = kinds.agg(*totals, *lost(WORD_DISCOUNT), F.count_if(F.col("c0") > 0), F.count_if(F.col("c1") > 0), F.count("*")).first()
    n = [x or 0 for x in s]
    return TwoClassModel(words, twice, befores, {"total": share(n[:2]), "lost": share(n[2:4]), "held": n[4] + n[5], "kinds": n[6]})


def fit_toxicity(docs: DataFrame, labels: DataFrame):
    """(ratios, curve) from labelled rows: ``docs`` (id, text), ``labels`` (id, y).

    Every labelled document is read. Three in four texts, by hash, so that copies stay together, fit the counts; the
    others fit the curve (slopes, then intercept). Where the latter lack a class the curve is flat at the share of toxic
    rows, one added to either class.
    """
    text = F.coalesce("text", F.lit(""))
    taught, number, groups = labelled(docs, labels)
    bins = max(docs.sparkSession.sparkContext.defaultParallelism, number // 2000)
    taught = taught.withColumn("fold", F.pmod(F.xxhash64(F.lit(3), text), F.lit(4)))
    ratios = fit_model(checkpointed(neighbour_counts(taught.where("fold != 0"), groups, bins)), groups).ratios()
    shared = docs.sparkSession.sparkContext.broadcast(ratios)

    def score(batches):
        for batch in batches:
            values = shared.value.evidences(batch.column("text").to_pylist())
            yield pa.RecordBatch.from_arrays([pa.array(values[:, 0]), pa.array(values[:, 1]), batch.column("y")], names=["common", "strong", "y"])

    rest = taught.where("fold = 0").select("text", "y").mapInArrow(score, "common double, strong double, y int").toArrow()
    columns = np.array([rest.column(c).to_numpy() for c in ("common", "strong", "y")], float)
    columns = columns[:, np.lexsort(columns)]  # rows come in any order; sums must not depend on it
    y = columns[2]
    if 0 < y.sum() < len(y):
        return shared, fit_logistic(columns[:2].T, y, np.ones(len(y)))
    return shared, (0.0, 0.0, math.log((y.sum() + 1) / ((1 - y).sum() + 1)))


def toxicity_scores(
    df: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", threshold: float = 0.3
) -> DataFrame:
    """Score every text of ``df`` for toxicity as ``labels`` marks it.

    Returns ``id_col``, ``held_out`` (crc32 of the id as text leaves 2 modulo 4: such labels are never read),
    ``score`` in 0 to 1 and ``predicted`` (score >= threshold). A null or empty text has no evidence and gets the
    curve's score at 0. Labels other than 0 and 1 and null ids teach nothing; a null id is not held out. Rows
    keep their number; other columns are left out whatever their names. Scoring runs off the scan without a shuffle.
    """
    rest = lambda c: F.crc32(c.cast("string").cast("binary")) % 4
    docs = df.select(F.col(f"`{id_col}`").cast("long").alias("id"), F.col(f"`{text_col}`").cast("string").alias("text"))
    taught = labels.select(F.col(f"`{id_col}`").cast("long").alias("id"), F.col(f"`{label_col}`").alias("y")).where(rest(F.col("id")) != 2)
    ratios, curve = fit_toxicity(docs, taught)

    def score(batches):
        for batch in batches:
            x = ratios.value.evidences(batch.column(1).to_pylist())
            p = 1 / (1 + np.exp(-np.clip(x @ np.array(curve[:2]) + curve[2], -30, 30)))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(p.round(9), pa.float64())], names=["id", "score"])

    scored = docs.mapInArrow(score, "id bigint, score double")
    return scored.select(
        F.col("id").alias(id_col), F.coalesce(rest(F.col("id")) == 2, F.lit(False)).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted")
    )
