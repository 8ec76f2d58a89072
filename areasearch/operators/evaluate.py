"""Accuracy and cost measures. Shares come with their integer parts, which compare exactly."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import cell_rect, convex_intersects, rect_overlap, rect_ring


def marked_cells(results: DataFrame, gold: DataFrame, width: int = 3000, columns: int = 100) -> DataFrame:
    """``results`` (query_id, measure, cell, ...) with right: the cell shares inner points with a polygon of its query.

    The annotated boxes, a table made by hand, are broadcast one row per query; results are read once.
    """
    sides = ("x0", "y0", "x1", "y1")
    boxes = gold.groupBy(F.col("query_id").alias("__q")).agg(F.collect_list(F.struct(*sides)).alias("__boxes"))
    box = cell_rect(F.col("cell"), width, width, columns)
    hit = F.exists("__boxes", lambda b: rect_overlap(box, {c: b[c] for c in sides}))
    joined = results.join(F.broadcast(boxes), F.col("query_id") == F.col("__q"), "left")
    return joined.withColumn("right", F.coalesce(hit, F.lit(False))).drop("__q", "__boxes")


def precision(marked: DataFrame) -> DataFrame:
    """(query_id, measure, hits, returned, precision)."""
    sums = marked.groupBy("query_id", "measure").agg(F.count_if("right").alias("hits"), F.count(F.lit(1)).alias("returned"))
    return sums.withColumn("precision", F.col("hits") / F.col("returned"))


def precision_at(marked: DataFrame, k: int) -> DataFrame:
    place = F.row_number().over(Window.partitionBy("query_id", "measure").orderBy(F.desc("score"), "cell"))
    return precision(marked.withColumn("place", place).where(F.col("place") <= k))


def lenient_precision(points: DataFrame, gold: DataFrame) -> DataFrame:
    """``points``: query_id, x, y, relevant. 1 if a relevant point is inside a polygon of its query, else 0."""
    g = gold.select(F.col("query_id").alias("__q"), "x0", "y0", "x1", "y1")
    inside = (F.col("query_id") == F.col("__q")) & (F.col("x") >= F.col("x0")) & (F.col("x") < F.col("x1")) & (F.col("y") >= F.col("y0")) & (F.col("y") < F.col("y1"))
    return points.join(F.broadcast(g), inside, "left").groupBy("query_id").agg(F.max(F.when(F.col("__q").isNotNull() & F.col("relevant"), 1).otherwise(0)).alias("hits"))


def judged_precision(results: DataFrame, judgments: DataFrame) -> DataFrame:
    """``judgments``: query_id, cell, relevant; results without a judgment count as not relevant."""
    joined = results.join(judgments, ["query_id", "cell"], "left").withColumn("right", F.coalesce("relevant", F.lit(False)))
    return precision(joined)


def average_table(per_query: DataFrame) -> DataFrame:
    """(query_id, one column per measure) and the measures' averages in a last row."""
    from ..model import MEASURES
    from ..sources.scratch import cut

    per_query = cut(per_query, "per-query")
    wide = per_query.groupBy("query_id").pivot("measure", list(MEASURES)).agg(F.round(F.avg("precision"), 9))
    mean = per_query.groupBy().pivot("measure", list(MEASURES)).agg(F.round(F.avg("precision"), 9)).select(F.lit("average").alias("query_id"), *MEASURES)
    return wide.select("query_id", *MEASURES).unionByName(mean)


def recall(results: DataFrame, gold: DataFrame, width: int = 3000, columns: int = 100) -> DataFrame:
    """(query_id, measure, hits, planted): polygons that a returned cell overlaps."""
    box = cell_rect(F.col("cell"), width, width, columns)
    g = gold.select(F.col("query_id").alias("__q"), "poly_id", *(F.col(c).alias(f"__{c}") for c in ("x0", "y0", "x1", "y1")))
    hit = (F.col("query_id") == F.col("__q")) & rect_overlap(box, {c: F.col(f"__{c}") for c in ("x0", "y0", "x1", "y1")})
    found = results.join(F.broadcast(g), hit).groupBy("query_id", "measure").agg(F.count_distinct("poly_id").alias("hits"))
    planted = gold.groupBy("query_id").agg(F.count(F.lit(1)).alias("planted"))
    asked = results.select("query_id", "measure").distinct().join(planted, "query_id")
    return asked.join(found, ["query_id", "measure"], "left").na.fill(0, ["hits"])


def area_precision(areas: DataFrame, gold: DataFrame) -> DataFrame:
    """Precision of convex areas (query_id, measure, ring) against rectangles, by separating axes."""
    ring = rect_ring(F.col("x0"), F.col("y0"), F.col("x1"), F.col("y1"))
    g = gold.select(F.col("query_id").alias("__q"), ring.alias("__ring"))
    numbered = areas.withColumn("__n", F.row_number().over(Window.partitionBy("query_id", "measure").orderBy(F.desc("score"), "area_id")))
    hit = numbered.join(F.broadcast(g), (F.col("query_id") == F.col("__q")) & convex_intersects(F.col("ring"), F.col("__ring")), "left_semi")
    marked = numbered.select("query_id", "measure", "__n").join(hit.select("query_id", "measure", "__n", F.lit(True).alias("right")), ["query_id", "measure", "__n"], "left").na.fill(False, ["right"])
    return precision(marked)


def overlap(cells: DataFrame) -> DataFrame:
    """(pair, common, only_left, only_right) for each two measures of ``cells`` (measure, cell)."""
    a, b = cells.select(F.col("measure").alias("m1"), "cell"), cells.select(F.col("measure").alias("m2"), "cell")
    sizes = cells.groupBy("measure").agg(F.count(F.lit(1)).alias("n"))
    common = a.join(b, "cell").where("m1 < m2").groupBy("m1", "m2").agg(F.count(F.lit(1)).alias("common"))
    pairs = sizes.toDF("m1", "n1").join(sizes.toDF("m2", "n2"), F.col("m1") < F.col("m2")).join(common, ["m1", "m2"], "left").na.fill(0, ["common"])
    return pairs.select(F.concat_ws("-", "m1", "m2").alias("pair"), "common", (F.col("n1") - F.col("common")).alias("only_left"), (F.col("n2") - F.col("common")).alias("only_right"))
