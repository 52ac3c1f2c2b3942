"""Helpers shared by the text operators."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed value: the six ASCII white-space characters of the contracts, [\x20\x09-\x0D].
SPACES = " \t\n\x0b\f\r"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = UPPER.lower()
DOCUMENT_COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def spread(table: DataFrame) -> DataFrame:
    """A table as read, dealt anew only if its files give fewer tasks than there are cores: one small file would
    otherwise keep one core busy. Large tables, which have many splits, stay as they are."""
    cores = table.sparkSession.sparkContext.defaultParallelism
    return table.repartition(cores) if table.rdd.getNumPartitions() < cores else table


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share: the session's ``spark.checkpoint.dir``. A temporary one stands in only
    where a local session names none, as in tests: on a cluster other machines would not see it."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if named is None:
        if spark.sparkContext.master.partition("[")[0] != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        named = tempfile.mkdtemp(prefix="nq-checkpoint-")
        spark.sparkContext.setCheckpointDir(named)
    return named.rstrip("/")


def checkpointed(df: DataFrame) -> DataFrame:
    """Cut the lineage by a table in the shared folder; a lost executor costs no earlier step.

    Unlike a checkpointed RDD, which hands its plan's inferred constraints on (in loops over joins they multiply),
    a table that is read again starts afresh, compressed and by column. It lies below the application's id.
    """
    spark = df.sparkSession
    place = f"{shared_folder(spark)}/nq-{spark.sparkContext.applicationId}/{uuid.uuid4().hex}"
    df.write.parquet(place)
    return spark.read.schema(df.schema).parquet(place)


def clear_tables(spark: SparkSession) -> bool:
    """Delete the tables that ``checkpointed`` has written for this application; call it when no result of theirs is
    needed any more. Returns whether there were any."""
    context = spark.sparkContext
    path = context._jvm.org.apache.hadoop.fs.Path(f"{shared_folder(spark)}/nq-{context.applicationId}")
    return bool(path.getFileSystem(context._jsc.hadoopConfiguration()).delete(path, True))


def word_count(text):
    """Number of maximal runs of characters other than ``SPACES``; null counts as no word."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def text_batches(values, max_chars: int = 2_000_000):
    """Cut a list of texts into slices of about ``max_chars`` characters, at least one text each."""
    start, held = 0, 0
    for i, value in enumerate(values):
        held += len(value or "")
        if held >= max_chars:
            yield start, i + 1
            start, held = i + 1, 0
    if start < len(values):
        yield start, len(values)
