"""Density clustering of the posts of a cell group, its hierarchy, and the choice of a level."""

from __future__ import annotations

import heapq
import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import hull, ring_area

LEVELS = 8


class Buckets:
    """Points hashed to squares of side eps, so a neighbourhood is looked for in nine of them."""

    def __init__(self, points: np.ndarray, eps: float) -> None:
        self.points, self.eps = points, eps
        keys = np.floor(points / eps).astype(np.int64)
        self.keys = keys
        self.cells: dict[tuple[int, int], np.ndarray] = {}
        if len(points):
            order = np.lexsort((keys[:, 1], keys[:, 0]))
            new = np.flatnonzero(np.r_[True, (np.diff(keys[order], axis=0) != 0).any(axis=1)])
            for own in np.split(order, new[1:]):
                self.cells[tuple(keys[own[0]])] = own

    def near(self, i: int) -> tuple[np.ndarray, np.ndarray]:
        """Points within eps of point i, itself included, and their distances."""
        cx, cy = self.keys[i]
        found = [self.cells[c] for dx in (-1, 0, 1) for dy in (-1, 0, 1) if (c := (cx + dx, cy + dy)) in self.cells]
        who = np.concatenate(found)
        far = np.hypot(*(self.points[who] - self.points[i]).T)
        close = far <= self.eps
        return who[close], far[close]


def optics(points: np.ndarray, min_points: int, eps: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Order of the points, and per point reachability and core distance (inf where there is none).

    A point is core if ``min_points`` points, itself included, are within eps. From a core point the walk goes on to the
    point that is reached most closely; ties go to the smaller index.
    """
    n = len(points)
    reach, core = np.full(n, np.inf), np.full(n, np.inf)
    grid = Buckets(np.asarray(points, dtype=np.float64), max(eps, 1e-9))
    done, order = np.zeros(n, dtype=bool), []
    for start in range(n):
        if done[start]:
            continue
        heap = [(math.inf, start)]
        while heap:
            at, i = heapq.heappop(heap)
            if done[i] or at > reach[i]:
                continue
            done[i] = True
            order.append(i)
            who, far = grid.near(i)
            if len(who) < min_points:
                continue
            core[i] = np.partition(far, min_points - 1)[min_points - 1]
            open_ones = ~done[who]
            for j, d in zip(who[open_ones].tolist(), np.maximum(far[open_ones], core[i]).tolist()):
                if d < reach[j]:
                    reach[j] = d
                    heapq.heappush(heap, (d, j))
    return np.array(order, dtype=np.int64), reach, core


def cut_levels(reach_in_order: np.ndarray, levels: list[float], min_points: int) -> list[list[tuple[int, int]]]:
    """Per level the clusters as (begin, end) in the order: runs reached within the level, with the point before them."""
    out = []
    for level in levels:
        runs, begin = [], None
        for i, r in enumerate(reach_in_order):
            if r <= level:
                begin = max(i - 1, 0) if begin is None else begin
            else:
                if begin is not None and i - begin >= min_points:
                    runs.append((begin, i))
                begin = None
        if begin is not None and len(reach_in_order) - begin >= min_points:
            runs.append((begin, len(reach_in_order)))
        out.append(runs)
    return out


def level_values(reach: np.ndarray, count: int = LEVELS) -> list[float]:
    """Thresholds at even quantiles of the finite reachabilities, the widest last."""
    finite = reach[np.isfinite(reach)]
    return np.unique(np.quantile(finite, np.linspace(1 / count, 1, count))).tolist() if len(finite) else []


def level_score(messages: int, area: float, clusters: int) -> float:
    return messages / (max(area, 1.0) * (1 + math.log(clusters))) if clusters else -1.0


def best_level(points: np.ndarray, order: np.ndarray, reach: np.ndarray, min_points: int) -> tuple[int, list[np.ndarray]]:
    """Index of the level with the best score, and the members of its clusters; -1 and none without clusters.

    Clusters of one level never overlap, so a branch of the hierarchy gives one cluster at most.
    """
    levels = level_values(reach)
    best, chosen, at = -1.0, [], -1
    for i, runs in enumerate(cut_levels(reach[order], levels, min_points)):
        members = [order[a:b] for a, b in runs]
        own = level_score(sum(map(len, members)), sum(ring_area(hull(points[m])) for m in members), len(members))
        if own > best:
            best, chosen, at = own, members, i
    return at, chosen


def eps_from_density(cells: DataFrame, rule: str = "spacing", cell_area: float = 3000.0 * 3000.0) -> DataFrame:
    """(group_id, eps) from the densest cell of each group; ``cells`` has group_id and n.

    ``spacing``: the root of the area per post, a length. ``literal``: the root of the posts per area.
    """
    densest = cells.groupBy("group_id").agg(F.max("n").cast("double").alias("n"))
    eps = F.sqrt(F.lit(cell_area) / F.col("n")) if rule == "spacing" else F.sqrt(F.col("n") / F.lit(cell_area))
    return densest.select("group_id", eps.alias("eps"))


def sample_cells(posts: DataFrame, cap: int, seed: int = 0) -> DataFrame:
    """At most ``cap`` posts of each cell, the same ones each time: those that come first in a hash order."""
    mark = (F.col("post_id") % 1_000_003 * 7919 + seed) % 1_000_003
    own = Window.partitionBy("cell").orderBy(mark, "post_id")
    return posts.withColumn("__nth", F.row_number().over(own)).where(F.col("__nth") <= cap).drop("__nth")


def _by_group(points: DataFrame, fn, schema: str) -> DataFrame:
    """``points`` has group_id, post_id, x, y, eps; the caller has bounded a group by k cells times the cell cap."""
    return points.select("group_id", "post_id", "x", "y", "eps").groupBy("group_id").applyInPandas(fn, schema)


def reachability(points: DataFrame, min_points: int = 4) -> DataFrame:
    """(group_id, post_id, position, reach, core_distance) in the order of the walk; null where there is none."""

    def run(own: pd.DataFrame) -> pd.DataFrame:
        own = own.sort_values("post_id", ignore_index=True)
        order, reach, core = optics(own[["x", "y"]].to_numpy(np.float64), min_points, float(own["eps"].iloc[0]))
        out = own.iloc[order][["group_id", "post_id"]].reset_index(drop=True)
        none = lambda v: [None if not math.isfinite(z) else float(z) for z in v]
        return out.assign(position=np.arange(len(order)), reach=none(reach[order]), core_distance=none(core[order]))

    return _by_group(points, run, "group_id int, post_id long, position int, reach double, core_distance double")


def core_distances(points: DataFrame, min_points: int = 4) -> DataFrame:
    """(group_id, post_id, core_distance) of every core point, of groups of any size.

    Posts of one place share their distance, so places meet, with the number of their posts, by squares of side eps: one
    side lists nine squares. A place is done once the posts up to some distance are ``min_points``.
    """
    key = ("group_id", "x", "y")
    places = points.groupBy(*key).agg(F.count(F.lit(1)).alias("posts"), F.first("eps").alias("eps"))
    square = lambda c: F.floor(F.col(c) / F.col("eps"))
    steps = F.array(*(F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in (-1, 0, 1) for j in (-1, 0, 1)))
    sparse = places.where(F.col("posts") < min_points).withColumn("s", F.explode(steps)).withColumns({"bx": square("x") + F.col("s.i"), "by": square("y") + F.col("s.j")})
    other = places.select("group_id", F.col("x").alias("ox"), F.col("y").alias("oy"), F.col("posts").alias("more"), square("x").alias("bx"), square("y").alias("by"))
    dx, dy = (F.col("x") - F.col("ox")).cast("double"), (F.col("y") - F.col("oy")).cast("double")
    near = sparse.join(other, ["group_id", "bx", "by"]).withColumn("far", F.sqrt(dx * dx + dy * dy)).where(F.col("far") <= F.col("eps"))
    upto = near.withColumn("upto", F.sum("more").over(Window.partitionBy(*key).orderBy("far")))
    reached = upto.where(F.col("upto") >= min_points).groupBy(*key).agg(F.min("far").alias("core_distance"))
    equal = places.where(F.col("posts") >= min_points).select(*key, F.lit(0.0).alias("core_distance"))
    return points.join(reached.unionByName(equal), list(key)).select("group_id", "post_id", "core_distance")


def runs_at(walk: DataFrame, level: float, min_points: int = 4) -> DataFrame:
    """Clusters at one level on a written walk, by windows: (group_id, cluster, posts). Gaps are points not reached within
    the level; each begins a new run."""
    line = Window.partitionBy("group_id").orderBy("position")
    gap = F.coalesce(F.col("reach") > level, F.lit(True)).cast("int")
    runs = walk.withColumn("cluster", F.sum(gap).over(line.rowsBetween(Window.unboundedPreceding, 0)))
    return runs.groupBy("group_id", "cluster").agg(F.count(F.lit(1)).alias("posts")).where(F.col("posts") >= min_points)


def objective(found: DataFrame) -> DataFrame:
    """(group_id, level, clusters, posts, area, value): what ``level_score`` gave the chosen level of each group."""
    summed = found.groupBy("group_id", "level").agg(F.count(F.lit(1)).alias("clusters"), F.sum("posts").alias("posts"), (F.sum("area2") / 2).alias("area"))
    return summed.withColumn("value", F.col("posts") / (F.greatest("area", F.lit(1.0)) * (1 + F.log("clusters"))))


def clusters(points: DataFrame, min_points: int = 4) -> DataFrame:
    """(group_id, level, cluster_id, posts, area2, ring): the clusters of each group's best level with their hulls."""
    schema = "group_id int, level int, cluster_id int, posts long, area2 long, ring array<struct<x:double,y:double>>"

    def run(own: pd.DataFrame) -> pd.DataFrame:
        own = own.sort_values("post_id", ignore_index=True)
        xy = own[["x", "y"]].to_numpy(np.float64)
        order, reach, _ = optics(xy, min_points, float(own["eps"].iloc[0]))
        level, members = best_level(xy, order, reach, min_points)
        rows = []
        for i, m in enumerate(members):
            ring = hull(xy[m])
            rows.append((int(own["group_id"].iloc[0]), level, i, len(m), int(round(2 * ring_area(ring))), [{"x": float(x), "y": float(y)} for x, y in ring]))
        return pd.DataFrame(rows, columns=["group_id", "level", "cluster_id", "posts", "area2", "ring"])

    return _by_group(points, run, schema)
