"""The partition-aware inverted index: posting lists kept as one row per term, cell and daily segment.

A stored index is a folder of batches and a manifest that names those that count. A batch is written whole, then named, so
a failed or repeated append changes nothing, and readers never see half of one.
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.text import terms
from ..functions.time import minute_of_week
from ..sources.scratch import cut
from .partition import GRID

BUCKETS = 16
#: Schemas of the stored tables, so that a folder without files is an empty table.
STORED = {
    "postings": "term string, cell int, seg int, seqs array<int>, mows array<int>, n int, t_min int, t_max int, tbucket int",
    "cell_stats": "cell int, n_posts long",
    "term_stats": "term string, df long, n_cells long",
    "posts": "post_id long, cell int, seg int, seq int, mow int, x int, y int, ts timestamp_ntz, month int",
}


@dataclass
class Index:
    """``postings`` (term, cell, seg, seqs, mows, n, t_min, t_max), ``cell_stats`` (cell, n_posts), ``term_stats``
    (term, df, n_cells), ``posts`` (post_id, cell, seg, seq, mow, x, y, ts)."""

    postings: DataFrame
    cell_stats: DataFrame
    term_stats: DataFrame
    posts: DataFrame


def segment(ts):
    """Days since 1970; posts without a time are in segment 0."""
    return F.coalesce(F.unix_date(ts.cast("date")), F.lit(0))


def number_posts(posts: DataFrame, partition=GRID) -> DataFrame:
    """``posts`` with cell, seg, seq (from 1 inside cell and segment, by time and id) and mow, the minute of the week.

    The segment is part of the window's key, so a busy cell is numbered day by day.
    """
    placed = partition.assign(posts).where("cell is not null").withColumn("seg", segment(F.col("ts")))
    own = Window.partitionBy("cell", "seg").orderBy("ts", "post_id")
    return placed.withColumn("seq", F.row_number().over(own)).withColumn("mow", F.coalesce(minute_of_week(F.col("ts")), F.lit(-1)))


def cell_counts(posts: DataFrame, partition=GRID) -> DataFrame:
    return partition.assign(posts.select("x", "y")).where("cell is not null").groupBy("cell").agg(F.count(F.lit(1)).alias("n_posts"))


def build_postings(numbered: DataFrame) -> DataFrame:
    """One row per term, cell and segment: the cluster of a posting list, sorted by number. Carries integers only."""
    wide = numbered.select("cell", "seg", "seq", "mow", F.explode(terms(F.col("content"))).alias("term"))
    return clusters_of(wide.groupBy("term", "cell", "seg").agg(F.array_sort(F.collect_list(F.struct("seq", "mow"))).alias("own")))


def clusters_of(lists: DataFrame) -> DataFrame:
    """Stored form of (term, cell, seg, own), where ``own`` are the sorted (seq, mow) of a cluster."""
    return lists.select(
        "term",
        "cell",
        "seg",
        F.col("own.seq").alias("seqs"),
        F.col("own.mow").alias("mows"),
        F.size("own").alias("n"),
        F.array_min("own.mow").alias("t_min"),
        F.array_max("own.mow").alias("t_max"),
    )


def stats_of(postings: DataFrame) -> DataFrame:
    return postings.groupBy("term").agg(F.sum("n").alias("df"), F.count_distinct("cell").alias("n_cells"))


def build_index(posts: DataFrame, partition=GRID, keep: bool = False) -> Index:
    """The index of ``posts``; ``keep`` writes the numbered posts first, for an index that is going to be stored."""
    numbered = number_posts(posts, partition)
    return index_of(cut(numbered, "numbered") if keep else numbered)


def index_of(numbered: DataFrame) -> Index:
    postings = build_postings(numbered)
    cells = numbered.groupBy("cell").agg(F.count(F.lit(1)).alias("n_posts"))
    return Index(postings, cells, stats_of(postings), numbered.select("post_id", "cell", "seg", "seq", "mow", "x", "y", "ts"))


def bucket_of(term):
    return F.pmod(F.xxhash64(term), F.lit(BUCKETS)).cast("int")


def write_index(index: Index, path: str, mode: str = "overwrite", batch: str | None = None) -> None:
    """Postings by term bucket, sorted by term and cell, so a lookup reads few row groups of one bucket; posts by thirty
    days, sorted by segment and cell. Both are dealt by ranges, so a stop word or a busy month is many files.

    ``overwrite`` leaves the new batch alone in the manifest, ``append`` adds it.
    """
    batch = batch or uuid.uuid4().hex
    spark = index.postings.sparkSession
    laid = index.postings.withColumn("tbucket", bucket_of(F.col("term")))
    at = {name: f"{path}/{name}/batch={batch}" for name in STORED}
    key = ["tbucket", "term", "cell", "seg"]
    laid.repartitionByRange(*key).sortWithinPartitions(*key).write.mode("overwrite").partitionBy("tbucket").parquet(at["postings"])
    months = index.posts.withColumn("month", F.floor(F.col("seg") / 30).cast("int"))
    key = ["seg", "cell", "seq"]
    months.repartitionByRange(*key).sortWithinPartitions(*key).write.mode("overwrite").partitionBy("month").parquet(at["posts"])
    # statistics come from what is written, by the few columns they need
    spark.read.schema(STORED["posts"]).parquet(at["posts"]).groupBy("cell").agg(F.count(F.lit(1)).alias("n_posts")).write.mode("overwrite").parquet(at["cell_stats"])
    stats_of(spark.read.schema(STORED["postings"]).parquet(at["postings"])).write.mode("overwrite").parquet(at["term_stats"])
    spark.createDataFrame([(batch,)], "batch string").coalesce(1).write.mode(mode).parquet(f"{path}/manifest")


def batches_of(spark: SparkSession, path: str) -> list[str]:
    """Batches that count, one small row each."""
    return sorted({r.batch for r in spark.read.schema("batch string").parquet(f"{path}/manifest").collect()})


def stored(spark: SparkSession, path: str, name: str) -> DataFrame:
    found = [f"{path}/{name}/batch={b}" for b in batches_of(spark, path)]
    schema = STORED[name]
    return spark.read.schema(schema).option("basePath", f"{path}/{name}").parquet(*found).drop("batch") if found else spark.createDataFrame([], schema)


def read_index(spark: SparkSession, path: str) -> Index:
    """The counted batches as one index. A term's cells are counted once a batch until the index is compacted."""
    cells = stored(spark, path, "cell_stats").groupBy("cell").agg(F.sum("n_posts").alias("n_posts"))
    words = stored(spark, path, "term_stats").groupBy("term").agg(F.sum("df").alias("df"), F.sum("n_cells").alias("n_cells"))
    return Index(stored(spark, path, "postings"), cells, words, stored(spark, path, "posts"))


def append_segment(spark: SparkSession, path: str, posts: DataFrame, batch: str | None = None, partition=GRID) -> None:
    """Add posts of any days. Posts that are there already, by id and day, are left as they are; late posts of a stored day
    are numbered after those of their cell and day. A ``batch`` that the manifest names is not added again."""
    if batch is not None and batch in batches_of(spark, path):
        return
    there = stored(spark, path, "posts")
    dated = posts.withColumn("seg", segment(F.col("ts")))
    fresh = dated.join(there.select("seg", "post_id"), ["seg", "post_id"], "left_anti").drop("seg")
    new = number_posts(fresh, partition)
    days = F.broadcast(new.select("seg").distinct())  # days of one batch
    taken = there.join(days, "seg", "left_semi").groupBy("cell", "seg").agg(F.max("seq").alias("taken"))
    numbered = cut(new.join(taken, ["cell", "seg"], "left").withColumn("seq", F.col("seq") + F.coalesce("taken", F.lit(0))).drop("taken"), "numbered")
    write_index(index_of(numbered), path, "append", batch)


def compact(spark: SparkSession, path: str, target: str) -> None:
    """The same index in one batch and one row per term, cell and day, after appends have cut it into many."""
    index = read_index(spark, path)
    lists = index.postings.groupBy("term", "cell", "seg").agg(F.array_sort(F.flatten(F.collect_list(F.arrays_zip("seqs", "mows")))).alias("own"))
    merged = lists.withColumn("own", F.transform("own", lambda p: F.struct(p["seqs"].alias("seq"), p["mows"].alias("mow"))))
    write_index(Index(clusters_of(merged), index.cell_stats, index.term_stats, index.posts.drop("month")), target)
