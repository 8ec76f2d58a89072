"""Plane geometry: native expressions for rectangles and convex rings, kernels for hulls and general rings.

A ring is an array of structs (x, y), counter-clockwise, without repeating its first point.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

RING = T.ArrayType(T.StructType([T.StructField("x", T.DoubleType()), T.StructField("y", T.DoubleType())]))


def cell_rect(cell: Column, width: int = 3000, height: int = 3000, columns: int = 100) -> dict[str, Column]:
    col, row = (cell - 1) % columns, F.floor((cell - 1) / columns)
    return {"x0": (col * width).cast("int"), "y0": (row * height).cast("int"), "x1": ((col + 1) * width).cast("int"), "y1": ((row + 1) * height).cast("int")}


def rect_overlap(a: dict[str, Column], b: dict[str, Column]) -> Column:
    """Half-open boxes that share inner points."""
    return (a["x0"] < b["x1"]) & (b["x0"] < a["x1"]) & (a["y0"] < b["y1"]) & (b["y0"] < a["y1"])


def orientation(a: Column, b: Column, x: Column, y: Column) -> Column:
    """Twice the signed area of a, b and (x, y): positive on the left of a to b."""
    return (b["x"] - a["x"]) * (y - a["y"]) - (b["y"] - a["y"]) * (x - a["x"])


def edges(ring: Column) -> Column:
    """Array of structs (a, b), each point with its follower."""
    follower = F.concat(F.slice(ring, 2, F.greatest(F.size(ring) - 1, F.lit(0))), F.slice(ring, 1, 1))
    return F.zip_with(ring, follower, lambda a, b: F.struct(a.alias("a"), b.alias("b")))


def point_in_convex(ring: Column, x: Column, y: Column) -> Column:
    """On or inside a convex ring: on no edge's right."""
    return F.forall(edges(ring), lambda e: orientation(e["a"], e["b"], x, y) >= 0)


def twice_area(ring: Column) -> Column:
    """Twice the signed area by the cross products of the edges."""
    return F.aggregate(edges(ring), F.lit(0.0), lambda s, e: s + (e["a"]["x"] * e["b"]["y"] - e["b"]["x"] * e["a"]["y"]))


def perimeter(ring: Column) -> Column:
    return F.aggregate(edges(ring), F.lit(0.0), lambda s, e: s + F.hypot(e["b"]["x"] - e["a"]["x"], e["b"]["y"] - e["a"]["y"]))


def centroid(ring: Column) -> Column:
    """Centre of mass of a ring with area, else the mean of its points. Moments are taken about the first point, as those
    about a far origin lose a small ring's digits."""
    start = F.get(ring, F.lit(0))
    own = F.transform(ring, lambda p: F.struct((p["x"] - start["x"]).alias("x"), (p["y"] - start["y"]).alias("y")))

    def part(axis: str) -> Column:
        moment = F.aggregate(edges(own), F.lit(0.0), lambda s, e: s + (e["a"][axis] + e["b"][axis]) * (e["a"]["x"] * e["b"]["y"] - e["b"]["x"] * e["a"]["y"]))
        mean = F.aggregate(ring, F.lit(0.0), lambda s, p: s + p[axis]) / F.size(ring)
        return F.when(twice_area(own) == 0, mean).otherwise(start[axis] + moment / (3 * F.when(twice_area(own) == 0, F.lit(1.0)).otherwise(twice_area(own))))

    return F.struct(part("x").alias("x"), part("y").alias("y"))


def rect_ring(x0: Column, y0: Column, x1: Column, y1: Column) -> Column:
    point = lambda x, y: F.struct(x.cast("double").alias("x"), y.cast("double").alias("y"))
    return F.array(point(x0, y0), point(x1, y0), point(x1, y1), point(x0, y1))


def to_wkt(ring: Column) -> Column:
    text = F.transform(F.concat(ring, F.slice(ring, 1, 1)), lambda p: F.concat_ws(" ", p["x"].cast("string"), p["y"].cast("string")))
    return F.concat(F.lit("POLYGON(("), F.array_join(text, ", "), F.lit("))"))


def convex_intersects(r: Column, s: Column) -> Column:
    """Convex rings that share a point: no edge of either has the whole of the other strictly on its right."""
    def apart(one: Column, two: Column) -> Column:
        return F.exists(edges(one), lambda e: F.forall(two, lambda p: orientation(e["a"], e["b"], p["x"], p["y"]) < 0))

    return ~apart(r, s) & ~apart(s, r)


def hull(points: np.ndarray) -> np.ndarray:
    """Convex hull, counter-clockwise from the lowest point, without points on its edges.

    Points are swept by angle around the lowest one; a point that makes the ring turn right is taken back.
    """
    points = np.unique(np.asarray(points, dtype=np.float64), axis=0)
    if len(points) < 3:
        return points
    pivot = points[np.lexsort((points[:, 0], points[:, 1]))[0]]
    rest = points[(points != pivot).any(axis=1)]
    away = rest - pivot
    rest = rest[np.lexsort(((away**2).sum(axis=1), np.arctan2(away[:, 1], away[:, 0])))]
    ring = [pivot]
    for p in rest:
        while len(ring) > 1 and _turn(ring[-2], ring[-1], p) <= 0:
            ring.pop()
        ring.append(p)
    while len(ring) > 2 and _turn(ring[-2], ring[-1], pivot) <= 0:
        ring.pop()
    return np.array(ring)


def _turn(a, b, c) -> float:
    return (b[0] - a[0]) * (c[1] - a[1]) - (b[1] - a[1]) * (c[0] - a[0])


def ring_area(ring: np.ndarray) -> float:
    if len(ring) < 3:
        return 0.0
    x, y = ring[:, 0], ring[:, 1]
    return abs(float(np.dot(x, np.roll(y, -1)) - np.dot(y, np.roll(x, -1)))) / 2


def rings_intersect(r: np.ndarray, s: np.ndarray) -> bool:
    """General rings that share a point: an edge of one meets an edge of the other, or one holds the other."""
    for i in range(len(r)):
        for j in range(len(s)):
            if _cross(r[i], r[(i + 1) % len(r)], s[j], s[(j + 1) % len(s)]):
                return True
    return bool(len(s) and _holds(r, s[0])) or bool(len(r) and _holds(s, r[0]))


def _cross(a, b, c, d) -> bool:
    t = [_turn(a, b, c), _turn(a, b, d), _turn(c, d, a), _turn(c, d, b)]
    if t[0] * t[1] < 0 and t[2] * t[3] < 0:
        return True
    between = lambda p, q, r: min(p[0], q[0]) <= r[0] <= max(p[0], q[0]) and min(p[1], q[1]) <= r[1] <= max(p[1], q[1])
    return any(z == 0 and between(*e) for z, e in zip(t, ((a, b, c), (a, b, d), (c, d, a), (c, d, b))))


def _holds(ring, p) -> bool:
    inside = False
    for i in range(len(ring)):
        a, b = ring[i], ring[(i + 1) % len(ring)]
        if (a[1] > p[1]) != (b[1] > p[1]) and p[0] < (b[0] - a[0]) * (p[1] - a[1]) / (b[1] - a[1]) + a[0]:
            inside = not inside
    return inside


@F.pandas_udf(RING)
def hull_of(points: pd.Series) -> pd.Series:
    """Hull of an array of structs (x, y)."""
    return points.map(lambda ps: [{"x": float(x), "y": float(y)} for x, y in hull(np.array([(p["x"], p["y"]) for p in ps]).reshape(-1, 2))])


@F.pandas_udf(T.BooleanType())
def polygons_intersect(r: pd.Series, s: pd.Series) -> pd.Series:
    array = lambda ring: np.array([(p["x"], p["y"]) for p in ring]).reshape(-1, 2)
    return pd.Series([rings_intersect(array(a), array(b)) for a, b in zip(r, s)])


@F.pandas_udf(T.DoubleType())
def hull_area_of(x: pd.Series, y: pd.Series) -> float:
    """Area of the hull of a group's points, as an aggregate."""
    return ring_area(hull(np.column_stack((x, y))))
