"""Helpers shared by the operators of this folder: tables, written intermediates, safe columns."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The white space that separates words everywhere in this folder: space and the five ASCII controls from tab to carriage return.
WORD_GAP = r"[\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder in spark.checkpoint.dir, which every executor sees. Where a session on one machine (a test) has
    none, a temporary one is made and becomes the checkpoint folder; on a cluster that is an error."""
    set_by_cluster = spark.conf.get("spark.checkpoint.dir", None)
    if set_by_cluster:
        return set_by_cluster.rstrip("/")
    current = spark.sparkContext.getCheckpointDir()
    if current:
        return current.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    own = tempfile.mkdtemp(prefix="condensa-llm-")
    atexit.register(shutil.rmtree, own, ignore_errors=True)
    spark.sparkContext.setCheckpointDir(own)
    return f"file://{own}"


def new_path(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"


#: Spark's own switch: with it a statement's shuffle files go when it ends.
SHUFFLES_GO = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def written(df: DataFrame, label: str) -> DataFrame:
    """``df`` as a Parquet table in the shared folder: lineage ends here, a lost executor costs only the
    tasks that read it, and a join of two such tables has plain exchanges that adaptive execution can split. Its shuffle files,
    which nothing reads again, are removed once it is written."""
    spark = df.sparkSession
    path, before = new_path(spark, label), spark.conf.get(SHUFFLES_GO, None)
    spark.conf.set(SHUFFLES_GO, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(SHUFFLES_GO, before) if before else spark.conf.unset(SHUFFLES_GO)
    return spark.read.schema(df.schema).parquet(path)


#: Bits of a sieve for each value, and the power of two of bits that no sieve exceeds (8 MB); PART is that of one aggregated bitmap.
SIEVE_SHARE, SIEVE_MOST, PART = 16, 26, 15


def sieve(values: DataFrame) -> Callable[[str], Column]:
    """A test of a column against the single column of ``values`` (written, of the same type): true for all of them and for few
    others, at the most one in SIEVE_SHARE as long as there is room. What it lets through is joined as before, so results stay
    exact; what it doesn't needs no exchange. Bits are set in Spark; the driver gets bitmaps of bounded size. The test is Spark's
    own expression over one row of words: a Python worker for it would stand, in each task, beside that of the stage's operator."""
    spark = values.sparkSession
    bits = 1 << min(SIEVE_MOST, max(PART, (SIEVE_SHARE * values.count()).bit_length()))
    place = lambda c: F.pmod(F.xxhash64(c), F.lit(bits).cast("long"))
    slots = values.select(place(values.columns[0]).alias("slot"))
    parts = slots.groupBy(F.shiftright("slot", PART).alias("part")).agg(F.bitmap_construct_agg(F.col("slot").bitwiseAND(F.lit((1 << PART) - 1))).alias("marks")).collect()
    marks = np.zeros((bits >> PART, 1 << PART - 3), np.uint8)
    for x in parts:
        marks[x["part"]] = np.frombuffer(x["marks"], np.uint8)
    words = pa.array(marks.ravel().view("<i8"))
    row = spark.createDataFrame(pa.table({"words": pa.ListArray.from_arrays(pa.array([0, len(words)], pa.int32()), words)}))

    def passes(slot: Column) -> Column:
        return F.getbit(F.get(row.scalar(), F.shiftright(slot, 6).cast("int")), slot.bitwiseAND(F.lit(63)).cast("int")) == 1

    return lambda c: passes(place(c))


def words_of(text) -> "F.Column":
    """Words of a text column (null or blank: an empty array)."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), WORD_GAP, -1), "")
