"""What makes a cell or area relevant: frequent terms and a sample of its relevant posts."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import terms


def term_histogram(hits: DataFrame, cells: DataFrame, top: int = 10) -> DataFrame:
    """(cell, term, n): the most frequent terms of the relevant posts of each cell, ties by term. ``hits`` has cell."""
    own = hits.join(F.broadcast(cells.select("cell")), "cell").select("cell", F.explode(terms(F.col("content"))).alias("term"))
    counts = own.groupBy("cell", "term").agg(F.count(F.lit(1)).alias("n"))
    place = F.row_number().over(Window.partitionBy("cell").orderBy(F.desc("n"), "term"))
    return counts.withColumn("place", place).where(F.col("place") <= top).drop("place")


def associated_terms(hits: DataFrame, query_terms, top: int = 10) -> DataFrame:
    """(term, n) of terms that occur with the query's, which are left out."""
    counts = hits.select(F.explode(terms(F.col("content"))).alias("term")).where(~F.col("term").isin(list(query_terms))).groupBy("term").agg(F.count(F.lit(1)).alias("n"))
    return counts.orderBy(F.desc("n"), "term").limit(top)


def post_sample(hits: DataFrame, cells: DataFrame, count: int = 5, seed: int = 0) -> DataFrame:
    """(cell, post_id): ``count`` relevant posts of each cell, the same ones each time."""
    own = hits.join(F.broadcast(cells.select("cell")), "cell")
    mark = (F.col("post_id") % 1_000_003 * 7919 + seed) % 1_000_003
    place = F.row_number().over(Window.partitionBy("cell").orderBy(mark, "post_id"))
    return own.withColumn("place", place).where(F.col("place") <= count).select("cell", "post_id")
