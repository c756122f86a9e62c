"""Objectives, accuracy and cost measures of selections (frames of points, by optional grouping columns)."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .geometry import PointSpec

XY = PointSpec()


def pair_distances(sel: DataFrame, ps: PointSpec = XY, by: tuple[str, ...] = ()) -> DataFrame:
    """by, i, j, dist of every unordered pair (i < j) of a selection."""
    a, b = sel.alias("a"), sel.alias("b")
    same = F.lit(True)
    for c in by:
        same = same & (F.col(f"a.{c}") == F.col(f"b.{c}"))
    joined = a.join(b, same & (F.col(f"a.{ps.id}") < F.col(f"b.{ps.id}")))
    return joined.select(*(F.col(f"a.{c}").alias(c) for c in by), F.col(f"a.{ps.id}").alias("i"), F.col(f"b.{ps.id}").alias("j"), F.sqrt(ps.dist2("a", "b")).alias("dist"))


def summary(sel: DataFrame, ps: PointSpec = XY, lam: float = 0.0, by: tuple[str, ...] = ()) -> DataFrame:
    """by, size, sum_dist, min_dist (0 for one point), sum_w, min_w, msd (distances + lam * weights), mmd, by pairs i < j."""
    own = sel.groupBy(*by).agg(F.count("*").alias("size"), F.sum(ps.weight).alias("sum_w"), F.min(ps.weight).alias("min_w"))
    far = pair_distances(sel, ps, by).groupBy(*by).agg(F.sum("dist").alias("sum_dist"), F.min("dist").alias("min_dist"))
    joined = own.join(far, list(by), "left") if by else own.crossJoin(far)
    joined = joined.withColumns({c: F.coalesce(c, F.lit(0.0)) for c in ("sum_dist", "min_dist")})
    return joined.select(*by, "size", "sum_dist", "min_dist", "sum_w", "min_w", (F.col("sum_dist") + F.lit(lam) * F.col("sum_w")).alias("msd"), (F.col("min_dist") + F.lit(lam) * F.col("min_w")).alias("mmd"))


def msd_utility(sel: DataFrame, ps: PointSpec = XY, lam: float = 0.0, by: tuple[str, ...] = ()) -> DataFrame:
    return summary(sel, ps, lam, by).select(*by, "msd")


def mmd_utility(sel: DataFrame, ps: PointSpec = XY, lam: float = 0.0, by: tuple[str, ...] = ()) -> DataFrame:
    return summary(sel, ps, lam, by).select(*by, "mmd")


def closest_pair(points: DataFrame, side: float, ps: PointSpec = XY) -> DataFrame:
    """min_dist over a large set: points meet those of their own and the neighbouring cells of the side only.

    side must be at least the answer (any known pair's distance is); null where no pair is that close."""
    cells = points.select(*ps.columns, *(F.floor(F.col(c) / F.lit(float(side))).alias(f"c{k}") for k, c in enumerate(ps.coords)))
    near = cells
    for k in range(ps.d):
        near = near.withColumn(f"c{k}", F.explode(F.array(*(F.col(f"c{k}") + s for s in (-1, 0, 1)))))
    keys = [F.col(f"a.c{k}") == F.col(f"b.c{k}") for k in range(ps.d)]
    joined = cells.alias("a").join(near.alias("b"), [*keys, F.col(f"a.{ps.id}") < F.col(f"b.{ps.id}")])
    return joined.select(ps.dist2("a", "b").alias("d2")).filter(F.col("d2") <= float(side) ** 2).agg(F.sqrt(F.min("d2")).alias("min_dist"))


def cover_radius(points: DataFrame, sel: DataFrame, ps: PointSpec = XY) -> DataFrame:
    """cover_radius: the farthest point's distance to its nearest selected one. One pass and one maximum; the selection's
    rows, k at most, stand in the plan."""
    chosen = [r.asDict() for r in sel.select(*ps.coords).collect()]  # k rows
    near = [ps.dist2_to(c) for c in chosen] or [F.lit(None).cast("double")]
    return points.agg(F.sqrt(F.max(F.least(*near) if len(near) > 1 else near[0])).alias("cover_radius"))


def is_packing(points: DataFrame, sel: DataFrame, r: float, eps: float, ps: PointSpec = XY) -> DataFrame:
    """cover_radius, min_dist, packing: covers within (1 + eps) r and keeps r apart."""
    both = cover_radius(points, sel, ps).crossJoin(summary(sel, ps).select("min_dist"))
    return both.withColumn("packing", (F.col("cover_radius") <= (1 + eps) * r) & (F.col("min_dist") >= r))


def is_diverse(sel: DataFrame, k: int, delta: float, ps: PointSpec = XY) -> DataFrame:
    """size, min_dist, diverse: at most k points, all at least delta apart."""
    return summary(sel, ps).select("size", "min_dist", ((F.col("size") <= k) & ((F.col("size") < 2) | (F.col("min_dist") >= delta))).alias("diverse"))


def overshoot(sel: DataFrame, box: list[tuple[float, float]], ps: PointSpec = XY) -> DataFrame:
    """overshoot: how far the selection reaches out of the box on any side of any axis."""
    out = [F.max(F.greatest(F.lit(lo) - F.col(c), F.col(c) - F.lit(hi), F.lit(0.0))) for c, (lo, hi) in zip(ps.coords, box, strict=True)]
    return sel.agg((F.greatest(*out) if len(out) > 1 else out[0]).alias("overshoot"))


def total_weight(sel: DataFrame, ps: PointSpec = XY, by: tuple[str, ...] = ()) -> DataFrame:
    return summary(sel, ps, 0.0, by).select(*by, F.col("sum_w").alias("total_weight"))


def size_ratio(sel: DataFrame, k: int) -> DataFrame:
    return sel.agg((F.count("*") / F.lit(k)).alias("size_ratio"))


def approx_ratio(value: DataFrame, best: DataFrame, name: str) -> DataFrame:
    """ratio of a one-row measure to the optimum's."""
    return value.select(F.col(name).alias("got")).crossJoin(best.select(F.col(name).alias("best"))).select("got", "best", (F.col("got") / F.col("best")).alias("ratio"))


def box_properties(points: DataFrame, cells: DataFrame, side: float, origin: list[float], ps: PointSpec = XY) -> DataFrame:
    """cells, uncovered (points in no cell), least_count, diameter of a cell set (columns c0.., cnt)."""
    placed = points.select(*(F.floor((F.col(c) - F.lit(o)) / F.lit(side)).alias(f"c{k}") for k, (c, o) in enumerate(zip(ps.coords, origin, strict=True))))
    keys = [f"c{k}" for k in range(ps.d)]
    lost = placed.join(cells.select(*keys), keys, "left_anti").agg(F.count("*").alias("uncovered"))
    return cells.agg(F.count("*").alias("cells"), F.min("cnt").alias("least_count")).crossJoin(lost).withColumn("diameter", F.lit(side * math.sqrt(ps.d)))


def pair_gain(dist: Column, wa: Column, wb: Column, lam: float, k: int) -> Column:
    """The pair metric: distance and each point's weight shared over its k - 1 pairs."""
    return dist + F.lit(lam / (k - 1)) * (wa + wb)


def net_gain(projection: Column, wa: Column, wb: Column, lam: float, k: int) -> Column:
    """The pair metric with the largest projection on a net in the distance's place."""
    return pair_gain(projection, wa, wb, lam, k)


def net_distance(a: list[Column], b: list[Column], net: np.ndarray) -> Column:
    """The largest projection of the difference on a direction of the net."""
    shares = []
    for u in net:
        share = F.lit(0.0)
        for x, y, t in zip(a, b, u, strict=True):
            share = share + (x - y) * F.lit(float(t))
        shares.append(share)
    return F.greatest(*shares)


def negative_type_form(distances: np.ndarray, x: np.ndarray) -> float:
    """The quadratic form of a distance matrix at x made zero-sum; never positive for a metric of negative type."""
    x = x - x.mean()
    return float(x @ distances @ x)
