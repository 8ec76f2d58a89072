"""What the two-step search is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import terms, tokens
from ..model import Query
from .partition import GRID
from .retrieve import relevant_posts


def naive_cells(posts: DataFrame, query: Query, partition=GRID) -> DataFrame:
    """Every post is parsed and tested: (cell, k)."""
    return relevant_posts(partition.assign(posts), query).where("cell is not null").groupBy("cell").agg(F.count(F.lit(1)).alias("k"))


def plain_postings(posts: DataFrame) -> DataFrame:
    """Inverted index without places: (term, post_id)."""
    return posts.select(F.explode(terms(F.col("content"))).alias("term"), "post_id")


def plain_index_cells(postings: DataFrame, posts: DataFrame, wanted, partition=GRID) -> DataFrame:
    """Ids from the lists, then a lookup of each post's place, then counts: (cell, k)."""
    ids = postings.where(F.col("term").isin(list(wanted))).groupBy("post_id").agg(F.count_distinct("term").alias("m")).where(F.col("m") == len(set(wanted)))
    return partition.assign(posts.select("post_id", "x", "y")).where("cell is not null").join(ids, "post_id").groupBy("cell").agg(F.count(F.lit(1)).alias("k"))


def top_posts(posts: DataFrame, wanted, k: int = 10) -> DataFrame:
    """Web search's answer, documents by term frequency: (post_id, tf), ties by id."""
    tf = F.size(F.filter(tokens(F.col("content")), lambda t: t.isin(list(wanted))))
    return posts.select("post_id", tf.alias("tf")).where("tf > 0").orderBy(F.desc("tf"), "post_id").limit(k)


def heat_map(posts: DataFrame, partition=GRID) -> DataFrame:
    """Cells by activity alone: (cell, n)."""
    return partition.assign(posts.select("x", "y")).where("cell is not null").groupBy("cell").agg(F.count(F.lit(1)).alias("n"))


def poi_search(poi: DataFrame, wanted) -> DataFrame:
    """Ordinary map search: named points whose name holds all words."""
    found = terms(F.col("name"))
    out = poi
    for t in wanted:
        out = out.where(F.array_contains(found, t))
    return out.select("poi_id", "name", "x", "y")
