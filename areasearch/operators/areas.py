"""Search in two steps: ranked cells, then areas wrapped around the clusters of their posts."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import point_in_convex, rect_ring, to_wkt
from ..functions.scores import score
from ..functions.text import contains_all, terms
from ..functions.time import in_window
from ..model import Query
from .cluster import clusters, eps_from_density, sample_cells
from .partition import GRID
from .ranking import drop_sparse, keep_mass, merge_cells, scored, top_cells, with_totals
from .retrieve import relevant_posts, within


def is_relevant(query: Query):
    """Whether a post (content, ts) holds all keywords at a time inside the window."""
    hit = in_window(F.col("ts"), query.window)
    return hit & contains_all(terms(F.col("content")), query.terms) if query.terms else hit


def counted_posts(posts: DataFrame, query: Query) -> DataFrame:
    """The posts that a query's denominators count: those of its region, and of its window if it says so."""
    base = within(posts, query.region)
    return base.where(in_window(F.col("ts"), query.window)) if query.denominator == "window" else base


def scan_cells(posts: DataFrame, query: Query, partition=GRID) -> DataFrame:
    """(cell, k, n) of all cells with posts, relevant ones and all counted in one pass; only counts are shuffled. Posts
    outside the partition are in no cell."""
    placed = partition.assign(counted_posts(posts, query)).where(F.col("cell").isNotNull())
    return placed.groupBy("cell").agg(F.count_if(is_relevant(query)).alias("k"), F.count(F.lit(1)).alias("n"))


def ranked_cells(cells: DataFrame, query: Query) -> DataFrame:
    """(cell, k, n, score, running) of (cell, k, n): threshold, best k, then the mass rule."""
    own = scored(with_totals(cells), query.measure).select("cell", "k", "n", "score", "tie")
    return keep_mass(top_cells(drop_sparse(own, query.min_relevant), query.k), query.mass).drop("tie")


def search_cells(posts: DataFrame, query: Query, partition=GRID) -> DataFrame:
    return ranked_cells(scan_cells(posts, query, partition), query)


def search_batch(posts: DataFrame, queries: dict[str, Query], measures, partition=GRID) -> DataFrame:
    """(query_id, measure, cell, k, n, score) of step one for many queries and measures in one pass over the posts.

    Every post names the queries it is relevant for; counts per query and cell are combined before they are shuffled. The
    queries share k, mass and threshold; regions and window denominators are for single searches. Others raise ValueError.
    """
    one = next(iter(queries.values()))
    if any((q.k, q.mass, q.min_relevant) != (one.k, one.mass, one.min_relevant) or q.region or q.denominator != "all" for q in queries.values()):
        raise ValueError("the queries of a batch share k, mass and threshold, and have no region and no window denominator")
    found = F.array(*(F.when(_hit(q), F.lit(name)) for name, q in queries.items()))
    placed = partition.assign(posts.select("x", "y", "ts", terms(F.col("content")).alias("terms"))).where(F.col("cell").isNotNull()).select("cell", F.array_compact(found).alias("names"))
    counts = placed.groupBy("cell", "names").agg(F.count(F.lit(1)).alias("m"))
    everything = Window.partitionBy()
    stats = counts.groupBy("cell").agg(F.sum("m").alias("n")).withColumn("total", F.sum("n").over(everything))
    hits = counts.select("cell", F.explode("names").alias("query_id"), "m").groupBy("query_id", "cell").agg(F.sum("m").alias("k"))
    cells = hits.withColumn("tot", F.sum("k").over(Window.partitionBy("query_id"))).join(stats, "cell").where(F.col("k") >= one.min_relevant)
    ranked = None
    for m in measures:
        own = scored(cells, m).select("query_id", F.lit(m).alias("measure"), "cell", "k", "n", "score", "tie")
        ranked = own if ranked is None else ranked.unionByName(own)
    group = Window.partitionBy("query_id", "measure")
    line = group.orderBy(F.col("score").desc(), F.col("tie").desc(), "cell")
    best = ranked.withColumn("place", F.row_number().over(line)).where(F.col("place") <= one.k)
    ahead = F.coalesce(F.sum("score").over(line.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    summed = best.withColumns({"ahead": ahead, "whole": F.sum("score").over(group)})
    return summed.where(F.col("ahead") < one.mass * F.col("whole") - 1e-12).drop("place", "tie", "ahead", "whole")


def _hit(query: Query):
    """Relevance of a post whose terms are there."""
    return contains_all(F.col("terms"), query.terms) & in_window(F.col("ts"), query.window)


def grouped_points(posts: DataFrame, cells: DataFrame, query: Query, partition=GRID) -> DataFrame:
    """(group_id, post_id, x, y, cell, eps) of the posts to cluster, as many of a cell as the query's cap allows."""
    return sample_cells(all_grouped_points(posts, cells, query, partition), query.cell_cap)


def all_grouped_points(posts: DataFrame, cells: DataFrame, query: Query, partition=GRID) -> DataFrame:
    """``grouped_points`` without a cap. ``cells`` is bounded by k and broadcast."""
    groups = merge_cells(cells, query.neighbours, partition.columns).join(cells.select("cell", "n"), "cell")
    eps = eps_from_density(groups, query.eps_rule, float(partition.width * partition.height))
    wanted = F.broadcast(groups.select("cell", "group_id").join(eps, "group_id"))
    source = relevant_posts(posts, query) if query.points == "relevant" else posts
    return partition.assign(source).select("post_id", "x", "y", "cell").join(wanted, "cell")


def search_areas(posts: DataFrame, query: Query, partition=GRID, cells: DataFrame | None = None) -> DataFrame:
    """(area_id, group_id, posts, k, n, area2, score, ring, wkt), best first.

    An area's score uses its own counts: posts of the candidate cells that lie inside its hull.
    """
    from ..sources.scratch import cut

    cells = cut(cells if cells is not None else search_cells(posts, query, partition), "cells")
    found = cut(clusters(grouped_points(posts, cells, query, partition), query.min_points), "clusters")
    areas = drop_small(found, query.min_area).withColumn("area_id", F.row_number().over(Window.orderBy("group_id", "cluster_id")))
    return score_areas(areas, posts, cells, query, partition)


def drop_small(areas: DataFrame, min_area: float) -> DataFrame:
    return areas.where(F.col("area2") >= 2 * min_area)


def score_areas(areas: DataFrame, posts: DataFrame, cells: DataFrame, query: Query, partition=GRID) -> DataFrame:
    """``areas`` with their own counts and score. Posts are counted where they lie, as often as they stand in ``posts``, out of
    those that the query's region and denominator ask for."""
    axis = lambda a: F.transform("ring", lambda p: p[a])
    boxed = areas.select("area_id", "ring", "group_id", *(f(axis(a)).alias(f"{n}_{a}") for a in ("x", "y") for n, f in (("low", F.array_min), ("high", F.array_max))))
    near = F.broadcast(boxed.join(merge_cells(cells, query.neighbours, partition.columns), "group_id").drop("group_id"))
    in_box = F.col("x").between(F.col("low_x"), F.col("high_x")) & F.col("y").between(F.col("low_y"), F.col("high_y"))
    base = counted_posts(posts, query)
    inside = partition.assign(base).join(near, "cell").where(in_box).where(point_in_convex(F.col("ring"), F.col("x"), F.col("y")))
    counted = inside.groupBy("area_id").agg(F.count_if(is_relevant(query)).alias("k"), F.count(F.lit(1)).alias("n"))
    totals = partition.assign(base).where(F.col("cell").isNotNull()).agg(F.count_if(is_relevant(query)).alias("tot"), F.count(F.lit(1)).alias("total"))
    own = areas.join(counted, "area_id", "left").na.fill(0, ["k", "n"]).crossJoin(F.broadcast(totals))
    k, n, tot, N = (F.col(c).cast("double") for c in ("k", "n", "tot", "total"))
    return own.select("area_id", "group_id", "posts", "k", "n", "area2", score(query.measure, k, n, tot, N).alias("score"), "ring", to_wkt(F.col("ring")).alias("wkt")).orderBy(F.col("score").desc(), F.col("k").desc(), "area_id")


def rectangle_counts(posts: DataFrame, rectangles: DataFrame, query: Query, partition=GRID) -> DataFrame:
    """(query_id, k, n) of the posts inside rectangles, found by the cells a rectangle touches, then by its half planes."""
    columns, w, h = partition.columns, partition.width, partition.height
    xs = F.sequence(F.floor(F.col("x0") / w), F.floor((F.col("x1") - 1) / w))
    ys = F.sequence(F.floor(F.col("y0") / h), F.floor((F.col("y1") - 1) / h))
    cells = rectangles.withColumn("cx", F.explode(xs)).withColumn("cy", F.explode(ys)).withColumn("cell", (F.col("cy") * columns + F.col("cx") + 1).cast("int"))
    ring = rect_ring(F.col("x0"), F.col("y0"), F.col("x1") - 1, F.col("y1") - 1)
    near = F.broadcast(cells.select("query_id", "cell", ring.alias("ring")))
    inside = partition.assign(counted_posts(posts, query)).join(near, "cell").where(point_in_convex(F.col("ring"), F.col("x"), F.col("y")))
    return inside.groupBy("query_id").agg(F.count_if(is_relevant(query)).alias("k"), F.count(F.lit(1)).alias("n"))
