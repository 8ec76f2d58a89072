"""Step one after counting: scores per cell, best cells, noise and mass rules, groups of adjacent cells."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.scores import bt_of, log_p_value, rank_key, score


def cells_of(counts: DataFrame, cell_stats: DataFrame) -> DataFrame:
    """(cell, k, n) of all cells with posts from relevant counts (cell, k) and an index's statistics."""
    return cell_stats.select("cell", F.col("n_posts").alias("n")).join(counts, "cell", "left").select("cell", F.coalesce("k", F.lit(0)).alias("k"), "n")


def with_totals(cells: DataFrame) -> DataFrame:
    """(cell, k, n, tot, total) of the cells with relevant posts; the sums run over all cells given, one row each."""
    everything = Window.partitionBy()
    return cells.withColumns({"tot": F.sum("k").over(everything), "total": F.sum("n").over(everything)}).where(F.col("k") > 0)


def scored(totalled: DataFrame, measure: str) -> DataFrame:
    """``totalled`` with score, and tie, which orders cells of equal score: -ln p-value for the binomial score (rounded to
    nine digits, as it is 1 in busy cells), else 0."""
    k, n, tot, N = (F.col(c).cast("double") for c in ("k", "n", "tot", "total"))
    if measure != "bt":
        return totalled.withColumns({"score": score(measure, k, n, tot, N), "tie": F.lit(0.0)})
    tested = totalled.withColumn("log_p", log_p_value(k, n, tot, N))
    return tested.withColumns({"score": bt_of(F.col("log_p")), "tie": rank_key(F.col("log_p"))}).drop("log_p")


def drop_sparse(cells: DataFrame, min_relevant: int = 5) -> DataFrame:
    return cells.where(F.col("k") >= min_relevant)


def top_cells(cells: DataFrame, k: int) -> DataFrame:
    """Best cells, ties as ``scored`` orders them, then the smaller cell; a bounded heap per task."""
    return cells.orderBy(F.col("score").desc(), F.col("tie").desc(), "cell").limit(k)


def keep_mass(top: DataFrame, fraction: float = 0.8, by: str | None = None) -> DataFrame:
    """The fewest best cells whose scores reach ``fraction`` of the sum over ``top``, with that running sum; ``by`` keeps
    queries of a batch apart. ``top`` is bounded by its k, so one task is enough."""
    group = Window.partitionBy(*([by] if by else []))
    line = group.orderBy(F.col("score").desc(), *([F.col("tie").desc()] if "tie" in top.columns else []), "cell")
    upto = line.rowsBetween(Window.unboundedPreceding, 0)
    before = line.rowsBetween(Window.unboundedPreceding, -1)
    summed = top.withColumns({"running": F.sum("score").over(upto), "ahead": F.coalesce(F.sum("score").over(before), F.lit(0.0)), "whole": F.sum("score").over(group)})
    return summed.where(F.col("ahead") < fraction * F.col("whole") - 1e-12).drop("ahead", "whole")


def merge_cells(cells: DataFrame, neighbours: int = 8, columns: int = 100, by: str | None = None) -> DataFrame:
    """(cell, group_id) with the least cell of each group of adjacent cells; ``by`` keeps queries of a batch apart.

    The cells of one query are at most its k.
    """
    steps = [(dx, dy) for dx in (-1, 0, 1) for dy in (-1, 0, 1) if (dx or dy) and (neighbours == 8 or not (dx and dy))]
    key = by or "__one"

    def run(own: pd.DataFrame) -> pd.DataFrame:
        left, label = set(own["cell"].tolist()), {}
        for start in sorted(left):
            if start in label:
                continue
            open_cells, label[start] = [start], start
            while open_cells:
                c = open_cells.pop()
                x, y = (c - 1) % columns, (c - 1) // columns
                for dx, dy in steps:
                    if 0 <= x + dx < columns and y + dy >= 0 and (d := (y + dy) * columns + x + dx + 1) in left and d not in label:
                        label[d] = start
                        open_cells.append(d)
        out = pd.DataFrame({"cell": list(label), "group_id": list(label.values())})
        return out.assign(**{key: own[key].iloc[0]})[[key, "cell", "group_id"]]

    keyed = cells if by else cells.withColumn(key, F.lit(0))
    kind = dict(keyed.dtypes)[key]
    merged = keyed.select(key, "cell").groupBy(key).applyInPandas(run, f"{key} {kind}, cell int, group_id int")
    return merged if by else merged.drop(key)


def adjacent_pairs(cells: DataFrame, columns: int = 100) -> DataFrame:
    """(cell, other) of adjacent cells as an equi-join: each cell lists its eight neighbours."""
    around = F.array(*(F.struct(F.lit(dx).alias("dx"), F.lit(dy).alias("dy")) for dx in (-1, 0, 1) for dy in (-1, 0, 1) if dx or dy))
    listed = cells.select("cell", F.explode(around).alias("d"))
    x = (F.col("cell") - 1) % columns + F.col("d.dx")
    inside = listed.where((x >= 0) & (x < columns)).select("cell", (F.col("cell") + F.col("d.dy") * columns + F.col("d.dx")).alias("other"))
    return inside.join(cells.select(F.col("cell").alias("other")), "other").select("cell", "other")
