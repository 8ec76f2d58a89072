"""Lookups and intersections of posting lists, and the retrieval of relevant posts without an index."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import contains_all, terms
from ..functions.time import in_window
from ..model import Query, Region, TimeWindow
from .index import Index, bucket_of


def within(posts: DataFrame, region: Region | None) -> DataFrame:
    if region is None:
        return posts
    x, y = F.col("x"), F.col("y")
    return posts.where((x >= region.x0) & (x < region.x1) & (y >= region.y0) & (y < region.y1))


def relevant_posts(posts: DataFrame, query: Query) -> DataFrame:
    """Posts that hold every keyword at a time inside the window; without keywords the time alone decides."""
    kept = within(posts, query.region).where(in_window(F.col("ts"), query.window))
    return kept.where(contains_all(terms(F.col("content")), query.terms)) if query.terms else kept


def lookup(index: Index, term: str, window: TimeWindow | None = None) -> DataFrame:
    """The posting list of a term, one row per cluster. Clusters outside the window's minutes are not unpacked."""
    rows = index.postings.where(F.col("term") == term)
    if "tbucket" in index.postings.columns:
        rows = rows.where(F.col("tbucket") == bucket_of(F.lit(term))).drop("tbucket")
    return filter_window(rows, window)


def filter_window(rows: DataFrame, window: TimeWindow | None) -> DataFrame:
    """Clusters cut down to the posts inside the window; empty ones go."""
    if window is None:
        return rows
    ranges = window.minutes()
    if ranges is None:
        raise ValueError("an index of minutes of the week serves weekly windows; dates select segments")
    reach = reduce(lambda a, b: a | b, ((F.col("t_min") < hi) & (F.col("t_max") >= lo) for lo, hi in ranges))
    inside = lambda p: reduce(lambda a, b: a | b, ((p["mows"] >= lo) & (p["mows"] < hi) for lo, hi in ranges))
    kept = rows.where(reach).withColumn("own", F.filter(F.arrays_zip("seqs", "mows"), inside))
    return (
        kept.withColumns({"seqs": F.col("own.seqs"), "mows": F.col("own.mows"), "n": F.size("own"), "t_min": F.array_min("own.mows"), "t_max": F.array_max("own.mows")})
        .drop("own")
        .where("n > 0")
    )


def order_terms(index: Index, terms_: tuple[str, ...]) -> list[str]:
    """Rarest first; empty if a term is nowhere. One small read of the statistics."""
    found = {r.term: r.df for r in index.term_stats.where(F.col("term").isin(list(terms_))).select("term", "df").collect()}
    return sorted(terms_, key=lambda t: (found[t], t)) if len(found) == len(terms_) else []


def intersect_terms(index: Index, wanted: tuple[str, ...], method: str = "skip", window: TimeWindow | None = None) -> DataFrame:
    """(cell, seg, seq) of posts that hold all terms.

    ``merge`` joins the unpacked lists number by number; ``skip`` first joins clusters of equal cell and segment, so
    clusters that another list has nothing in are never unpacked; ``group`` counts the terms of each post.
    """
    ordered = order_terms(index, wanted)
    if not ordered:
        return index.posts.where(F.lit(False)).select("cell", "seg", "seq")
    lists = [lookup(index, t, window) for t in ordered]
    if method == "merge":
        unpacked = [rows.select("cell", "seg", F.explode("seqs").alias("seq")) for rows in lists]
        return reduce(lambda a, b: a.join(b, ["cell", "seg", "seq"]), unpacked)
    if method == "skip":
        first = lists[0].select("cell", "seg", "seqs")
        for rows in lists[1:]:
            other = rows.select("cell", "seg", F.col("seqs").alias("others"))
            first = first.join(other, ["cell", "seg"]).withColumn("seqs", F.array_intersect("seqs", "others")).drop("others").where(F.size("seqs") > 0)
        return first.select("cell", "seg", F.explode("seqs").alias("seq"))
    if method == "group":
        rows = filter_window(index.postings.where(F.col("term").isin(list(ordered))), window).select("term", "cell", "seg", F.explode("seqs").alias("seq"))
        return rows.groupBy("cell", "seg", "seq").agg(F.count_distinct("term").alias("terms")).where(F.col("terms") == len(ordered)).drop("terms")
    raise ValueError("method is merge, skip or group")


def cell_counts_of(index: Index, query: Query, method: str = "skip") -> DataFrame:
    """(cell, k): relevant posts per cell from the index. One term needs only the sizes of its clusters."""
    if not query.terms:
        return index.posts.where(in_window(F.col("ts"), query.window)).groupBy("cell").agg(F.count(F.lit(1)).alias("k"))
    if len(query.terms) == 1:
        return lookup(index, query.terms[0], query.window).groupBy("cell").agg(F.sum("n").alias("k"))
    return intersect_terms(index, query.terms, method, query.window).groupBy("cell").agg(F.count(F.lit(1)).alias("k"))


def total_relevant(counts: DataFrame) -> DataFrame:
    return counts.agg(F.coalesce(F.sum("k"), F.lit(0)).alias("total"))


def post_ids(index: Index, found: DataFrame) -> DataFrame:
    return index.posts.select("post_id", "cell", "seg", "seq").join(found, ["cell", "seg", "seq"]).select("post_id")
