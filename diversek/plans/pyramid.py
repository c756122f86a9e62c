"""The cell pyramid: nested grids over a point set, the level that suits a query, and the boxes and heads of it.

It stands in for the cited index structures on a cluster; ratios are kept, their worst-case times are not claimed.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import PointSpec
from ..operators.shared import cut, scratch

XY = PointSpec()


@dataclass
class Level:
    level: int
    side: float
    cells: int


def level_counts(points: DataFrame, top_side: float, levels: int, ps: PointSpec = XY) -> list[Level]:
    """Non-empty cells of each level, side top_side / 2^level, in one pass: the finest cells are counted once and rolled
    up to coarser ones, never point by point."""
    finest = top_side / 2 ** (levels - 1)
    cells = points.select(*(F.floor(F.col(c) / F.lit(finest)).alias(f"c{q}") for q, c in enumerate(ps.coords))).distinct()
    counts = []
    for lv in range(levels):
        shift = levels - 1 - lv
        keys = [F.shiftright(F.col(f"c{q}"), shift) for q in range(ps.d)]
        counts.append(F.approx_count_distinct(F.xxhash64(*keys), 0.02).alias(f"n{lv}"))
    guess = cells.agg(*counts).first()
    return [Level(lv, top_side / 2**lv, int(guess[f"n{lv}"])) for lv in range(levels)]


def exact_cells(points: DataFrame, side: float, ps: PointSpec = XY) -> int:
    return points.select(*(F.floor(F.col(c) / F.lit(side)) for c in ps.coords)).distinct().count()


def choose_side(points: DataFrame, k: int, eps: float, ps: PointSpec = XY, levels: int = 24, box_factor: float = 1.0) -> tuple[float, float]:
    """(side, lower bound of the k-center radius). More than k 2^d non-empty cells of side L force two points of one
    parity class and one centre to lie L apart, so the radius is L / 2 at least; the side is then the first halving whose
    cells have the diameter eps / 4 times that bound. 0 where there are too few distinct places for any level. A
    box_factor above 1 coarsens the cells knowingly, without the guarantee."""
    spans = points.agg(*(F.max(F.abs(c)).alias(c) for c in ps.coords)).first()
    extent = max([abs(spans[c] or 0.0) for c in ps.coords], default=0.0)
    if not extent:
        return 0.0, 0.0
    top = 2.0 ** math.ceil(math.log2(2 * extent))
    most = k * 2**ps.d
    found = level_counts(points, top, levels, ps)
    start = next((lv.level for lv in found if lv.cells > most * 0.9), levels - 1)
    level = start
    # the guess is checked exactly, at one level and its neighbours
    while level < levels and exact_cells(points, top / 2**level, ps) <= most:
        level += 1
    while 0 < level < levels and exact_cells(points, top / 2 ** (level - 1), ps) > most:
        level -= 1
    if level >= levels:
        return 0.0, 0.0
    bound = top / 2**level / 2
    side = top / 2**level
    while math.sqrt(ps.d) * side > eps / 4 * bound * box_factor:
        side /= 2
    return side, bound


def range_boxes(points: DataFrame, box: list[tuple[float, float]] | None, k: int, eps: float, ps: PointSpec = XY, **options) -> tuple[DataFrame, float, float]:
    """Non-empty cells (c0.., cnt) of the points of the box, their side and the radius bound."""
    inside = points.filter(ps.within(box)) if box else points
    side, bound = choose_side(inside, k, eps, ps, **options)
    keyed = inside.select(*((F.floor(F.col(c) / F.lit(side)) if side else F.col(c)).alias(f"c{q}") for q, c in enumerate(ps.coords)))
    return keyed.groupBy(*(f"c{q}" for q in range(ps.d))).agg(F.count("*").alias("cnt")), side, bound


def heads(points: DataFrame, side: float, k: int, ps: PointSpec = XY, by: tuple[str, ...] = ()) -> DataFrame:
    """The k heaviest points of every cell, by a window whose limit is applied before the shuffle."""
    cells = [F.floor(F.col(c) / F.lit(side)) if side else F.col(c) for c in ps.coords]
    rows = points.select(*by, *ps.columns, *(c.alias(f"c{q}") for q, c in enumerate(cells)))
    nth = F.row_number().over(Window.partitionBy(*by, *(f"c{q}" for q in range(ps.d))).orderBy(F.desc(ps.weight), F.asc(ps.id)))
    return rows.withColumn("_n", nth).filter(F.col("_n") <= k).drop("_n")


class CellPyramid:
    """An index of a point set: for every level a table of cells with count and heaviest point, coarser levels made from
    finer ones; points clustered by their finest cell so that a range reads few row groups."""

    def __init__(self, spark, path: str, top_side: float, levels: int, ps: PointSpec):
        self.spark, self.path, self.top_side, self.levels, self.ps = spark, path, top_side, levels, ps

    @classmethod
    def build(cls, points: DataFrame, levels: int = 8, ps: PointSpec = XY, path: str | None = None) -> CellPyramid:
        spark = points.sparkSession
        spans = points.agg(*(F.max(F.abs(c)).alias(c) for c in ps.coords)).first()
        top = 2.0 ** math.ceil(math.log2(2 * max([abs(spans[c] or 1.0) for c in ps.coords] + [1.0])))
        own = cls(spark, path or scratch(spark, "pyramid"), top, levels, ps)
        finest = top / 2 ** (levels - 1)
        keys = [f"c{q}" for q in range(ps.d)]
        rows = points.select(*ps.columns, *(F.floor(F.col(c) / F.lit(finest)).alias(k) for k, c in zip(keys, ps.coords, strict=True)))
        rows.repartitionByRange(*keys).sortWithinPartitions(*keys).write.mode("overwrite").parquet(f"{own.path}/points")
        head = F.max(F.struct(F.col(ps.weight).alias("w"), (-F.col(ps.id)).alias("n"), *(F.col(c) for c in ps.coords)))
        level = own.points().groupBy(*keys).agg(F.count("*").alias("cnt"), head.alias("head"))
        for lv in range(levels - 1, -1, -1):
            level.withColumn("level", F.lit(lv)).write.mode("append").partitionBy("level").parquet(f"{own.path}/cells")
            if lv:
                finer = own.cells(lv)
                level = finer.groupBy(*(F.floor(F.col(k) / 2).cast("bigint").alias(k) for k in keys)).agg(F.sum("cnt").alias("cnt"), F.max("head").alias("head"))
        return own

    def points(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/points")

    def cells(self, level: int) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/cells").filter(F.col("level") == level).drop("level")

    def side(self, level: int) -> float:
        return self.top_side / 2**level

    def range_max(self, box: list[tuple[float, float]], level: int) -> DataFrame:
        """The heaviest point of the box: heads of the cells inside, and the points of those on the border."""
        keys, side = [f"c{q}" for q in range(self.ps.d)], self.side(level)
        within, touched = F.lit(True), F.lit(True)
        for k, (lo, hi) in zip(keys, box, strict=True):
            within = within & (F.col(k) * side >= lo) & ((F.col(k) + 1) * side <= hi)
            touched = touched & (F.col(k) >= math.floor(lo / side)) & (F.col(k) <= math.floor(hi / side))
        inner = self.cells(level).filter(within).select("head")
        shift = 2 ** (self.levels - 1 - level)
        coarse = [F.floor(F.col(k) / shift).cast("bigint").alias(k) for k in keys]
        border = self.points().select(*self.ps.columns, *coarse).filter(touched & ~within & self.ps.within(box))
        outer = border.select(F.struct(F.col(self.ps.weight).alias("w"), (-F.col(self.ps.id)).alias("n"), *(F.col(c) for c in self.ps.coords)).alias("head"))
        best = inner.unionByName(outer).agg(F.max("head").alias("h")).filter("h is not null")
        return best.select((-F.col("h.n")).alias(self.ps.id), *(F.col(f"h.{c}").alias(c) for c in self.ps.coords), F.col("h.w").alias(self.ps.weight))


__all__ = ["CellPyramid", "choose_side", "cut", "heads", "range_boxes"]
