"""Partitions of the space: every one adds a part id to posts with native expressions or one small join."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..model import WORLD, Region


@dataclass(frozen=True)
class GridPartition:
    """Equal cells numbered from 1 at the bottom left, row by row, to the top right."""

    region: Region = WORLD
    width: int = 3000
    height: int = 3000

    @property
    def columns(self) -> int:
        return -(-(self.region.x1 - self.region.x0) // self.width)

    def inside(self, x: Column, y: Column) -> Column:
        r = self.region
        return (x >= r.x0) & (x < r.x1) & (y >= r.y0) & (y < r.y1)

    def cell(self, x: Column, y: Column) -> Column:
        """The cell's number; null for a point outside the region or without coordinates."""
        row = F.floor((y - self.region.y0) / self.height)
        col = F.floor((x - self.region.x0) / self.width)
        return F.when(self.inside(x, y), (row * self.columns + col + 1).cast("int"))

    def assign(self, df: DataFrame, name: str = "cell") -> DataFrame:
        return df.withColumn(name, self.cell(F.col("x"), F.col("y")))

    def outside(self, df: DataFrame) -> DataFrame:
        """(n): how many posts are in no cell."""
        return df.agg(F.count_if(~F.coalesce(self.inside(F.col("x"), F.col("y")), F.lit(False))).alias("n"))


GRID = GridPartition()


@dataclass(frozen=True)
class QuadKeyPartition:
    """Square tiles of a quad tree at one level; the id interleaves the bits of column and row."""

    level: int = 4
    bits: int = 19

    def assign(self, df: DataFrame, name: str = "part_id") -> DataFrame:
        shift = self.bits - self.level
        tx, ty = F.shiftright("x", shift), F.shiftright("y", shift)
        key = F.lit(0)
        for i in range(self.level):
            key = key + F.shiftleft(F.shiftright(tx, i).bitwiseAND(F.lit(1)), 2 * i) + F.shiftleft(F.shiftright(ty, i).bitwiseAND(F.lit(1)), 2 * i + 1)
        return df.withColumn(name, key.cast("long"))


@dataclass(frozen=True)
class EquiDepthPartition:
    """Vertical strips of near equal numbers of posts, cut at values of x, so one value never stands in two strips."""

    parts: int = 8

    def strips(self, df: DataFrame) -> DataFrame:
        """(x, strip): one row per distinct x, whose number the region's width bounds."""
        counts = df.groupBy("x").agg(F.count(F.lit(1)).alias("n"))
        before = Window.orderBy("x").rowsBetween(Window.unboundedPreceding, -1)
        total = Window.partitionBy()
        ahead = F.coalesce(F.sum("n").over(before), F.lit(0))
        return counts.select(F.col("x").alias("strip_x"), F.floor(ahead * self.parts / F.sum("n").over(total)).cast("long").alias("strip"))

    def assign(self, df: DataFrame, name: str = "part_id") -> DataFrame:
        return df.join(self.strips(df).withColumnRenamed("strip", name), F.col("x") == F.col("strip_x")).drop("strip_x")


@dataclass(frozen=True)
class NamedPartition:
    """Named regions that are unions of coarse squares: ``table`` has square and part_id; ``side`` is theirs."""

    table: DataFrame
    side: int = 60_000
    columns: int = 5

    def assign(self, df: DataFrame) -> DataFrame:
        square = (F.floor(F.col("y") / self.side) * self.columns + F.floor(F.col("x") / self.side)).cast("int")
        return df.withColumn("square", square).join(self.table, "square").drop("square")
