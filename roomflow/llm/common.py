"""Shared helpers: staged tables in the cluster's shared folder and column plumbing."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Deleting these gives the words of `[^\x20\x09-\x0D]+`.
BLANKS = " \t\n\x0b\x0c\r"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def shared_dir(spark: SparkSession) -> str:
    """The folder named in spark.checkpoint.dir. Where it is unset, a local session gets a
    temporary folder; a cluster, whose machines would not share one, is refused."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not named:
        if not re.fullmatch(r"local(\[.*\])?", sc.master):
            raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="checkpoints-"))
        named = sc.getCheckpointDir()
    return named.rstrip("/")


def new_folder(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def staged(df: DataFrame, name: str) -> DataFrame:
    """Write `df` once to the shared folder and read it back: the lineage ends there, and a lost
    executor costs no recomputation."""
    path = new_folder(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


BROADCAST_BYTES = 32 << 20


def at_hand(df: DataFrame, most: int = BROADCAST_BYTES) -> DataFrame:
    """A copy on every executor if the (staged) table is at most that large, else left to a
    shuffled join. One pass measures it: strings and binaries by their length, other columns as 8
    bytes, 16 bytes of overhead a row and each text."""
    size = F.lit(16)
    for f in df.schema:
        long = f.dataType.typeName() in ("string", "binary")
        size = size + (F.coalesce(F.octet_length(f.name), F.lit(0)) + 16 if long else F.lit(8))
    took = df.agg(F.sum(size.cast("long"))).first()[0]
    return F.broadcast(df) if (took or 0) <= most else df


def shuffle_parts(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def ascii_lower(c: Column) -> Column:
    """Lower-cases A-Z only."""
    return F.translate(c, UPPER, LOWER)


def word_count(text: Column) -> Column:
    """Number of `[^\\x20\\x09-\\x0D]+` in the text; a null text has none."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def small_batches(df: DataFrame) -> DataFrame:
    """Has Spark hand texts to Python in Arrow batches of about 8 MB (a runtime setting that has
    no effect on results), so that a worker's memory does not depend on the length of texts."""
    df.sparkSession.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(8 << 20))
    return df


def text_slices(batches, rows: int = 256, most_chars: int = 4 << 20):
    """Splits Arrow batches so that Python holds few texts at a time: yields RecordBatches of at
    most `rows` rows and, unless one row is longer, about `most_chars` bytes."""
    for batch in batches:
        if not batch.num_rows:
            continue
        step = max(1, min(rows, int(most_chars / (batch.nbytes / batch.num_rows + 1))))
        for i in range(0, batch.num_rows, step):
            yield batch.slice(i, step)
