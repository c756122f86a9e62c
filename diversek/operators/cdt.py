"""Constrained-diversity top-k: greedy, by pages, by rounds, by cells, and plain top-k with its pages."""

from __future__ import annotations

import math
from itertools import product

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import PointSpec, cells_of_ball
from .solve import heaviest, picks

XY = PointSpec()


def topk_range(points: DataFrame, k: int, ps: PointSpec = XY, box: list[tuple[float, float]] | None = None) -> DataFrame:
    """The k heaviest points of the box."""
    return heaviest(points.filter(ps.within(box)) if box else points, ps, k)


def report_page(points: DataFrame, n: int, ps: PointSpec = XY, box: list[tuple[float, float]] | None = None, after: tuple[float, int] | None = None) -> DataFrame:
    """The next n points of the box by weight, behind the last one's weight and id."""
    rows = points.filter(ps.within(box)) if box else points
    if after:
        w, i = after
        rows = rows.filter((F.col(ps.weight) < w) | ((F.col(ps.weight) == w) & (F.col(ps.id) > i)))
    return heaviest(rows, ps, n)


def _close(d2: Column, delta: float, boundary: str) -> Column:
    return d2 < F.lit(delta * delta) if boundary == "open" else d2 <= F.lit(delta * delta)


def greedy_local(ids: np.ndarray, x: np.ndarray, w: np.ndarray, k: int, delta: float, boundary: str = "open") -> list[int]:
    out: list[int] = []
    left = np.lexsort((ids, -w))
    while len(left) and len(out) < k:
        out.append(int(left[0]))
        left = left[1:]
        d2 = ((x[left] - x[out[-1]]) ** 2).sum(axis=1)
        left = left[d2 > delta * delta if boundary == "closed" else d2 >= delta * delta]
    return out


def cdt_greedy(points: DataFrame, k: int, delta: float, ps: PointSpec = XY, boundary: str = "open", page: int | None = None) -> DataFrame:
    """The heaviest point, without what lies within delta of it, and so on, at most k times.

    A page of the heaviest points that no pick rules out is worked through at a time; the next one begins behind its
    last key, so the picks are those of the plain greedy. Each page is one TopK pass; the picks stand in its filter."""
    page = page or 16 * k
    chosen: list[dict] = []
    last = None
    while len(chosen) < k:
        rows = points
        for c in chosen:
            rows = rows.filter(~_close(ps.dist2_to(c), delta, boundary) & (F.col(ps.id) != c[ps.id]))
        got = [r.asDict() for r in report_page(rows.select(*ps.columns), page, ps, after=last).collect()]  # a page
        if not got:
            break
        ids, x, w = np.array([g[ps.id] for g in got]), np.array([[g[c] for c in ps.coords] for g in got], float), np.array([g[ps.weight] for g in got], float)
        chosen += [got[i] for i in greedy_local(ids, x, w, k - len(chosen), delta, boundary)]
        last = (float(w[-1]), int(ids[-1]))
        if len(got) < page:
            break
    kinds = dict(points.dtypes)
    return points.sparkSession.createDataFrame([(r + 1, *(c[q] for q in ps.columns)) for r, c in enumerate(chosen)], ", ".join(["rank int", *(f"{q} {kinds[q]}" for q in ps.columns)]))


def cdt_greedy_rounds(points: DataFrame, k: int, delta: float, ps: PointSpec = XY) -> DataFrame:
    """The same picks for a large k, by rounds over cells of a diameter below delta, each of which holds one pick at most.

    A cell's head is its heaviest undecided point. A head that no head of the cells within reach outweighs is a pick, and
    what lies within delta of it falls; the heaviest of all is always one, so every round decides something. Only heads
    meet their neighbours, never points, so a dense cell costs one aggregation. Once there are k picks, points lighter
    than the k-th can neither be picked nor outweigh one that can, and are left out; it ends when none is undecided."""
    order = Window.orderBy(F.desc(ps.weight), F.asc(ps.id))
    if delta <= 0:
        return heaviest(points, ps, k).withColumn("rank", F.row_number().over(order)).select("rank", *ps.columns)
    spark = points.sparkSession
    from .shared import cut

    side = delta / math.sqrt(ps.d) * (1 - 1e-12)
    keys, steps = [f"c{q}" for q in range(ps.d)], range(-math.floor(delta / side) - 1, math.floor(delta / side) + 2)
    # cells with a gap of delta or more hold nothing within delta
    near_cells = [o for o in product(steps, repeat=ps.d) if sum((max(0, abs(s) - 1) * side) ** 2 for s in o) < delta * delta]
    offsets = F.array(*(F.struct(*(F.lit(s).alias(f"o{q}") for q, s in enumerate(o))) for o in near_cells))

    def around(rows: DataFrame) -> DataFrame:
        return rows.withColumn("o", F.explode(offsets)).withColumns({c: F.col(c) + F.col(f"o.o{q}") for q, c in enumerate(keys)}).drop("o")

    open_, kept = points.select(*ps.columns, *(F.floor(F.col(c) / F.lit(side)).alias(f"c{q}") for q, c in enumerate(ps.coords))), None
    while True:
        head = F.max(F.struct(F.col(ps.weight).alias("w"), (-F.col(ps.id)).alias("n"), *(F.col(c) for c in ps.coords))).alias("h")
        heads = cut(open_.groupBy(*keys).agg(head), "heads")
        if not heads.take(1):
            break
        strongest = around(heads).groupBy(*keys).agg(F.max(F.struct("h.w", "h.n")).alias("m"))
        lead = heads.join(strongest, keys).filter((F.col("m.w") == F.col("h.w")) & (F.col("m.n") == F.col("h.n")))
        lead = cut(lead.select((-F.col("h.n")).alias(ps.id), *(F.col(f"h.{c}").alias(c) for c in ps.coords), F.col("h.w").alias(ps.weight), *keys), "lead")
        kept = lead if kept is None else kept.unionByName(lead)
        last = heaviest(kept, ps, k).agg(F.count("*").alias("n"), F.min(F.struct(F.col(ps.weight).alias("w"), (-F.col(ps.id)).alias("n"))).alias("last")).first()
        same = [F.col(f"a.{c}") == F.col(f"b.{c}") for c in keys]
        rows = open_
        if last["n"] >= k:
            w, n = last["last"]["w"], last["last"]["n"]
            rows = rows.filter((F.col(ps.weight) > w) | ((F.col(ps.weight) == w) & (-F.col(ps.id) > n)))
        open_ = cut(rows.alias("a").join(around(lead).alias("b"), [*same, _close(ps.dist2("a", "b"), delta, "open")], "left_anti"), "open")
    if kept is None:
        return spark.createDataFrame([], "rank int, " + ", ".join(f"{q} {dict(points.dtypes)[q]}" for q in ps.columns))
    return heaviest(kept.select(*ps.columns), ps, k).withColumn("rank", F.row_number().over(order)).select("rank", *ps.columns)


def reach(eps: float, d: int) -> int:
    """How many cells of side eps delta / sqrt(d) a closed ball of radius delta can meet, at most."""
    return (math.floor(2 * math.sqrt(d) / eps) + 2) ** d


def cell_heads(points: DataFrame, side: float, ps: PointSpec = XY, by: tuple[str, ...] = ()) -> DataFrame:
    from .mmd import h1

    return h1(points, side, ps, by)


def soft_rounds(ids: np.ndarray, x: np.ndarray, w: np.ndarray, k: int, delta: float, side: float) -> list[int]:
    """Greedy on cell heads: a pick takes away every cell that meets its closed delta-ball, as a whole."""
    dead: set[tuple] = set()
    out: list[int] = []
    order = np.lexsort((ids, -w))
    cells, heads = np.unique(np.floor(x[order] / side).astype(np.int64), axis=0, return_index=True)
    for at in np.argsort(heads).tolist():
        if len(out) == k:
            break
        if tuple(cells[at].tolist()) in dead:
            continue
        i = int(order[heads[at]])
        out.append(i)
        dead |= cells_of_ball(tuple(x[i]), delta, side)
    return out


def cdt_soft(points: DataFrame, k: int, delta: float, eps: float, ps: PointSpec = XY, trim: bool = True, by: tuple[str, ...] = (), box: list[tuple[float, float]] | None = None) -> DataFrame:
    """Greedy with a soft radius: what goes with a pick lies between its balls of delta and (1 + eps) delta.

    Cells of diameter eps delta die as a whole, so only their heaviest points count; before the k-th pick at most
    (k - 1) reach cells are dead, so the (k - 1) reach + 1 heaviest heads give the same picks as all of them. One
    combining shuffle and a TopK, whatever the number of points."""
    side = eps * delta / math.sqrt(ps.d)
    rows = points.filter(ps.within(box)) if box else points
    heads = cell_heads(rows, side, ps, by).select(*by, *ps.columns)
    if trim:
        heads = heaviest(heads, ps, (k - 1) * reach(eps, ps.d) + 1, by)
    return picks(heads, ps, lambda i, x, w: soft_rounds(i, x, w, k, delta, side), by)


