"""Line de-duplication with DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netquantiles.llm.base import LOWER, SPACES, UPPER

SALTS = 32


def line_key(line):
    """A line without ``SPACES`` at both ends, A-Z lower-cased."""
    return F.translate(F.btrim(line, F.lit(SPACES)), UPPER, LOWER)


def drop_common_lines(
    df: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = 20, min_docs: int = 3
) -> DataFrame:
    """Drop lines that many documents share, keeping them in the document with the largest id.

    Returns all columns of ``df`` with ``text_col`` replaced, plus a struct ``line_dedup`` of ``n_lines``,
    ``n_dropped`` and ``kept`` (the new text; also where the old one was null, as an empty line). A key is compared
    by two independently seeded 64-bit hashes. Documents are counted by distinct id: repeated rows of one id are
    one document and lose the same lines. A row with a null id counts for no key and loses no line.

    The keys that leave the scan are 28 bytes a line, counted in two combining steps; the few common ones go back
    over ``SALTS`` copies, so a line that a third of all documents hold is spread. Texts are shuffled once, to
    meet the positions that their own document loses.
    """
    names = [c for c in df.columns if c != "line_dedup"]
    text = F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit(""))
    version = F.xxhash64(text)  # with the id: the same row again, or another text under the same id
    lines = (
        df.where(F.col(f"`{id_col}`").isNotNull())
        .select(F.col(f"`{id_col}`").alias("id"), version.alias("version"), F.posexplode(F.split(text, "\n", -1)).alias("pos", "line"))
        .select("id", "version", "pos", line_key(F.col("line")).alias("key"))
        .where(F.char_length("key") >= min_chars)
        .select("id", "version", "pos", F.xxhash64("key").alias("h1"), F.xxhash64(F.lit(11), "key").alias("h2"))
    )
    common = (
        lines.groupBy("h1", "h2")
        .agg(F.count_distinct("id").alias("n_docs"), F.max("id").alias("keeper"))
        .where(F.col("n_docs") >= min_docs)
        .select("h1", "h2", "keeper", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    )
    lost = (
        lines.withColumn("salt", F.pmod(F.xxhash64("id", "pos"), F.lit(SALTS)).cast("int"))
        .join(common, ["h1", "h2", "salt"])
        .where(F.col("id") < F.col("keeper"))
        .groupBy(F.col("id").alias("lost_id"), F.col("version").alias("lost_version"))
        .agg(F.collect_list("pos").alias("lost"))
    )
    row = F.struct(*[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(names)])
    docs = df.select(row.alias("row"), F.col(f"`{id_col}`").alias("id"), version.alias("version"))
    joined = docs.join(lost, (docs["id"] == lost["lost_id"]) & (docs["version"] == lost["lost_version"]), "left")
    cut = joined.select("row", "lost", F.split(F.coalesce(F.col(f"row.c{names.index(text_col)}").cast("string"), F.lit("")), "\n", -1).alias("lines"))
    places = F.sequence(F.lit(0), F.size("lines") - 1)
    stay = F.when(F.col("lost").isNull(), places).otherwise(F.array_except(places, F.col("lost")))
    done = cut.select("row", "lines", stay.alias("stay")).select(
        "row",
        F.struct(
            F.size("lines").cast("long").alias("n_lines"),
            (F.size("lines") - F.size("stay")).cast("long").alias("n_dropped"),
            F.array_join(F.transform("stay", lambda i: F.get("lines", i)), "\n").alias("kept"),
        ).alias("line_dedup"),
    )
    out = [F.col("line_dedup.kept" if c == text_col else f"row.c{i}").alias(c) for i, c in enumerate(names)]
    return done.select(*out, "line_dedup")
