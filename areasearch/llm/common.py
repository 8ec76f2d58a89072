"""Shared helpers: tables cut from their lineage, words, and stable arithmetic."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed value: the class of characters between words, as a regular expression of Java and Python.
SPACE = r"[\x20\x09-\x0D]"
WORD = r"[^\x20\x09-\x0D]+"
#: Used only where the session names no folder, as in tests.
OWN_DIR = "/tmp/checkpoints/areasearch"


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, as the session names it."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        spark.sparkContext.setCheckpointDir(OWN_DIR)
        named = spark.sparkContext.getCheckpointDir()
    return named.rstrip("/")


#: Rows of an Arrow batch between the engine and its Python workers, where whole texts are sent.
BATCH_ROWS = 500


def lean_batches(spark: SparkSession) -> None:
    """From now on few rows to an Arrow batch: texts in transit, which live outside the heap, stay small."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(key)) <= BATCH_ROWS:
        spark.conf.set(key, str(BATCH_ROWS))


def cut(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` once as Parquet in the shared folder and read it again.

    Ends the lineage, keeps columns prunable, and survives lost executors. The folder belongs to the run; whoever
    owns ``spark.checkpoint.dir`` empties it.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    lean_batches(spark)
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def documents(spark: SparkSession, sf_dir: str, table: str = "documents") -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name), F.lit(""))


def word_count(name: str = "text") -> Column:
    """Number of words of a text; 0 for null."""
    return F.coalesce(F.regexp_count(F.col(name), F.lit(WORD)), F.lit(0)).cast("long")


def fresh(df: DataFrame, *stems: str) -> list[str]:
    """Column names that start with ``stems`` and clash with none of ``df``."""
    taken = {c.lower() for c in df.columns}
    out = []
    for stem in stems:
        name = f"__{stem}"
        while name in taken:
            name += "_"
        taken.add(name)
        out.append(name)
    return out


#: Least and most bits of a map of hashed ids, 64 to a row: what is broadcast has at most MOST_BITS / 64 rows.
LEAST_BITS, MOST_BITS = 1 << 20, 1 << 26


def _bit(spot: Column) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), (spot % 64).cast("int"))


def id_map(ids: DataFrame, name: str = "doc_id") -> tuple[DataFrame, int]:
    """(part, mask) of the hashed ``name`` of ``ids``, written, and its number of bits: sixteen an id, within the bounds."""
    bits = LEAST_BITS
    wanted = 16 * ids.count()
    while bits < min(wanted, MOST_BITS):
        bits *= 2
    spots = ids.select(F.pmod(F.xxhash64(name), F.lit(bits)).alias("spot")).groupBy(F.floor(F.col("spot") / 64).cast("long").alias("part"))
    return cut(spots.agg(F.bit_or(_bit(F.col("spot"))).alias("mask")), "map"), bits


def marked_by(docs: DataFrame, mapped: tuple[DataFrame, int], name: str, id_name: str = "doc_id") -> DataFrame:
    """``docs`` with a flag that is off only where the row's id is surely not among the mapped ids. Beyond MOST_BITS / 16
    ids the map refuses fewer and fewer rows: more is shuffled then, and nothing is lost."""
    table, bits = mapped
    at, part, mask = fresh(docs, "at", "part", "mask")
    own = docs.withColumn(at, F.pmod(F.xxhash64(id_name), F.lit(bits))).withColumn(part, F.floor(F.col(at) / 64).cast("long"))
    found = own.join(F.broadcast(table.toDF(part, mask)), part, "left")
    return found.withColumn(name, F.coalesce(F.col(mask).bitwiseAND(_bit(F.col(at))) != 0, F.lit(False))).drop(at, part, mask)
