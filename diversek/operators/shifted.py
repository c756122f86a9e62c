"""Shifted grids and tables of best sets by size: the (1 - eps) methods for constrained-diversity top-k.

All lengths are in units of delta. Grid i of r = ceil(d / eps) per axis has cells of side r that begin at i modulo r;
points within one unit of a cell's lower borders are left out, so the kept sets of different cells are more than one
unit apart. Cells are half-open, so in one dimension every point is left out of exactly one grid.

A table of sizes is a list of (weight, picks) whose entry j is the best set of at most j points; tables of parts that
lie apart merge by the best split of every size.
"""

from __future__ import annotations

import math
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import PointSpec, direction_net
from .baselines import exact_cdt_1d
from .shared import cut
from .solve import heaviest

XY = PointSpec()
Table = list[tuple[float, tuple[int, ...]]]


def grids(eps: float, d: int) -> int:
    """Grids per axis."""
    return math.ceil((1 if d == 1 else d) / eps - 1e-12)


def shift_explode(points: DataFrame, eps: float, delta: float, ps: PointSpec = XY) -> DataFrame:
    """A row for each point and grid in which it is kept: g0.. (the grid's shift), c0.. (the cell), point."""
    r = grids(eps, ps.d)
    out = points.select(*ps.columns)
    for q, c in enumerate(ps.coords):
        scaled = F.col(c) / F.lit(float(delta))
        out = out.withColumn(f"g{q}", F.explode(F.sequence(F.lit(0), F.lit(r - 1))))
        out = out.withColumn(f"c{q}", F.floor((scaled - F.col(f"g{q}")) / F.lit(float(r))).cast("bigint"))
        out = out.filter(scaled - (F.col(f"g{q}") + F.col(f"c{q}") * r) >= 1.0)
    return out


def merge(a: Table, b: Table, k: int) -> Table:
    """Best sets of each size from two parts that lie apart."""
    out: Table = []
    for j in range(min(k, len(a) + len(b) - 2) + 1):
        best = None
        for s in range(max(0, j - len(a) + 1), min(j, len(b) - 1) + 1):
            value = a[j - s][0] + b[s][0]
            if best is None or value > best[0]:
                best = (value, a[j - s][1] + b[s][1])
        out.append(best)
    return out


EMPTY: Table = [(0.0, ())]


def merge_all(tables: list[Table], k: int) -> Table:
    tables = list(tables) or [EMPTY]
    while len(tables) > 1:
        tables = [merge(tables[i], tables[i + 1], k) if i + 1 < len(tables) else tables[i] for i in range(0, len(tables), 2)]
    return tables[0]


def cell_table(ids: np.ndarray, x: np.ndarray, w: np.ndarray, k: int, delta: float = 1.0, most_points: int = 400, on_overflow: str = "exact") -> Table:
    """The table of one cell: a sweep on a line, branch and bound in more dimensions. on_overflow="greedy" takes the greedy
    sets, which are not optimal, for a cell of more than most_points points."""
    if x.shape[1] == 1:
        return _sweep(ids, x[:, 0], w, k, delta)
    if len(ids) > most_points and on_overflow == "greedy":
        from .cdt import greedy_local

        s = greedy_local(ids, x, w, k, delta)
        return [(float(w[s[:j]].sum()), tuple(int(ids[i]) for i in s[:j])) for j in range(len(s) + 1)]
    order = np.lexsort((ids, -w))
    ids, x, w = ids[order], x[order], w[order]
    best: Table = [(0.0, ())]
    net = direction_net(x.shape[1], 0.02)
    along = x @ net[: len(net) // 2].T

    def extend(chosen: list[int], value: float, free: np.ndarray) -> None:
        j = len(chosen)
        while len(best) <= j:
            best.append(best[-1])
        if value > best[j][0]:
            for t in range(j, len(best)):
                if value > best[t][0]:
                    best[t] = (value, tuple(int(ids[i]) for i in chosen))
        if j == k or not len(free):
            return
        # one more at most where all that are left lie closer than delta: no direction of the net shows it much shorter
        more = k - j if j + 1 < k and np.ptp(along[free], axis=0).max() * 1.03 >= delta else 1
        for at, i in enumerate(free):
            # the heaviest from here on bound what any size can still reach; those behind reach less
            gain = np.cumsum(w[free[at : at + more]])
            if all(len(best) > j + t + 1 and value + g <= best[j + t + 1][0] for t, g in enumerate(gain)):
                return
            rest = free[at + 1 :]
            extend([*chosen, i], value + w[i], rest[((x[rest] - x[i]) ** 2).sum(axis=1) >= delta * delta])

    extend([], 0.0, np.arange(len(ids)))
    return best


def _sweep(ids: np.ndarray, x: np.ndarray, w: np.ndarray, k: int, delta: float) -> Table:
    """On a line: tables[i] is the table of the first i points; each point is taken behind those delta before it."""
    order = np.lexsort((ids, x))
    ids, x, w = ids[order].tolist(), x[order].tolist(), w[order].tolist()
    tables: list[Table] = [EMPTY]
    back = 0
    for i in range(len(ids)):
        while back < i and x[i] - x[back] >= delta:
            back += 1
        prior, last = tables[back], tables[-1]
        out = [last[0]]
        for j in range(1, min(k, len(prior)) + 1):
            with_ = (prior[j - 1][0] + w[i], (*prior[j - 1][1], ids[i]))
            out.append(with_ if j >= len(last) or with_[0] > last[j][0] else last[j])
        out += last[len(out) :]
        tables.append(out)
    return tables[-1]


TBL = "array<struct<wt:double,picks:array<bigint>>>"


def rows_of(table: Table) -> list[dict]:
    return [{"wt": float(v), "picks": list(p)} for v, p in table]


def table_of(rows) -> Table:
    return [(float(r["wt"]), tuple(int(p) for p in r["picks"])) for r in rows]


def contenders(placed: DataFrame, k: int, delta: float, ps: PointSpec, keys: list[str], most_points: int = 400) -> DataFrame:
    """What a best set of at most k points of a group can hold: of a place its heaviest point, and of groups of more than
    most_points points those that are heavy enough.

    The best sets of each size among the 16 k heaviest points, the outermost ones and the heads of a group's smaller cells
    bound the optimum from below, the weights of the heaviest points bound what can stand beside a point: a point that is
    too light to reach the one with the other is in no optimal set. All that could be, equal ones too, are kept."""
    columns, coords = [*keys, *ps.columns], list(ps.coords)
    head = F.max(F.struct(F.col(ps.weight).alias("w"), (-F.col(ps.id)).alias("n"), *(F.col(c).alias(f"x{q}") for q, c in enumerate(coords)))).alias("h")
    point = [(-F.col("h.n")).alias(ps.id), *(F.col(f"h.x{q}").alias(c) for q, c in enumerate(coords)), F.col("h.w").alias(ps.weight)]
    if delta > 0:
        placed = cut(placed.groupBy(*keys, *coords).agg(head).select(*keys, *point), "placed")
    rows = placed.join(placed.groupBy(*keys).agg(F.count("*").alias("_n")).filter(F.col("_n") > most_points).drop("_n"), keys).select(*columns)
    small = [F.floor(F.col(c) / F.lit(delta / 2)).alias(f"_s{q}") for q, c in enumerate(coords)]
    some = rows.select(*columns, *small).groupBy(*keys, *(f"_s{q}" for q in range(ps.d))).agg(head).select(*keys, *point)
    ends = []
    for u in direction_net(ps.d, 0.1):
        far = sum((F.col(c) * F.lit(float(u[q])) for q, c in enumerate(coords)), F.lit(0.0))
        ends.append(F.max_by(F.struct(*ps.columns), F.struct(far.alias("f"), F.col(ps.weight), -F.col(ps.id))))
    outer = rows.groupBy(*keys).agg(F.array(*ends).alias("e")).select(*keys, F.explode("e").alias("e")).select(*keys, *(F.col(f"e.{c}").alias(c) for c in ps.columns))
    some = some.unionByName(outer).unionByName(heaviest(rows, ps, 16 * k, tuple(keys)).select(*columns)).dropDuplicates([*keys, ps.id])

    def least(pdf: pd.DataFrame) -> pd.DataFrame:
        w = pdf[ps.weight].to_numpy(float)
        table = cell_table(pdf[ps.id].to_numpy(), pdf[coords].to_numpy(float), w, k, delta)
        beside = np.concatenate([[0.0], np.cumsum(np.sort(w)[::-1])])
        floor = min(table[min(j, len(table) - 1)][0] - beside[min(j - 1, len(w))] for j in range(1, k + 1))
        return pd.DataFrame([{**{q: pdf[q].iloc[0] for q in keys}, "_least": floor - 1e-9 * beside[-1]}])

    kinds = dict(placed.dtypes)
    floors = some.groupBy(*keys).applyInPandas(least, ", ".join(f"{q} {kinds[q]}" for q in keys) + ", _least double")
    return placed.join(floors, keys, "left").filter(F.col("_least").isNull() | (F.col(ps.weight) >= F.col("_least"))).select(*columns)


def cell_tables(placed: DataFrame, k: int, delta: float, ps: PointSpec, keys: list[str], **options) -> DataFrame:
    """keys and tbl for each group of placed points; groups are single cells, in more dimensions without the points that
    no best set can hold."""
    coords = list(ps.coords)
    if ps.d > 1 and options.get("on_overflow") != "greedy":
        placed = contenders(placed, k, delta, ps, keys)

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        table = cell_table(pdf[ps.id].to_numpy(), pdf[coords].to_numpy(float), pdf[ps.weight].to_numpy(float), k, delta, **options)
        return pd.DataFrame([{**{q: pdf[q].iloc[0] for q in keys}, "tbl": rows_of(table)}])

    kinds = dict(placed.dtypes)
    return placed.groupBy(*keys).applyInPandas(run, ", ".join(f"{q} {kinds[q]}" for q in keys) + f", tbl {TBL}")


def merged_tables(tables: DataFrame, k: int, by: list[str], order: str | None = None, fan: int = 64) -> DataFrame:
    """by and tbl: the tables of each group merged, as a tree of at most fan tables a task."""
    kinds = dict(tables.dtypes)
    shape = ", ".join([*(f"{q} {kinds[q]}" for q in by)])

    def run(extra: list[str]) -> Callable:
        def merge_group(pdf: pd.DataFrame) -> pd.DataFrame:
            pdf = pdf.sort_values(order) if order else pdf
            table = merge_all([table_of(t) for t in pdf["tbl"]], k)
            return pd.DataFrame([{**{q: pdf[q].iloc[0] for q in [*by, *extra]}, "tbl": rows_of(table)}])

        return merge_group

    # a first level of hashed parts keeps every task small; tables of parts that lie apart merge in any order
    parts = tables.withColumn("part", F.pmod(F.xxhash64(*[c for c in tables.columns if c != "tbl"]), F.lit(fan)).cast("int"))
    first = parts.groupBy(*by, "part").applyInPandas(run(["part"]), (shape + ", " if shape else "") + f"part int, tbl {TBL}")
    return (first.groupBy(*by) if by else first.withColumn("_all", F.lit(0)).groupBy("_all")).applyInPandas(run([]), (shape + ", " if shape else "") + f"tbl {TBL}")


def cdt_shift_offline(points: DataFrame, k: int, delta: float, eps: float, ps: PointSpec, **options) -> DataFrame:
    """At least 1 - eps of the optimum: every grid solved cell by cell and merged, the best grid wins. grid.., weight, picks."""
    grid = [f"g{q}" for q in range(ps.d)]
    cells = [f"c{q}" for q in range(ps.d)]
    placed = shift_explode(points, eps, delta, ps)
    tables = cell_tables(placed, k, delta, ps, [*grid, *cells], **options)
    whole = merged_tables(tables, k, grid)
    best = F.element_at("tbl", -1)
    return whole.select(*grid, best["wt"].alias("weight"), best["picks"].alias("picks")).orderBy(F.desc("weight"), *grid).limit(1)


def weights_merged(a: str, b: str, k: int):
    """Weights of the merged table as a column expression over two arrays of weights by size: no Python at all."""
    size = F.sequence(F.lit(0), F.lit(k))
    at = lambda c, i: F.element_at(F.col(c), F.least(i, F.size(c) - 1).cast("int") + 1)
    return F.transform(size, lambda j: F.array_max(F.transform(F.sequence(F.lit(0), j), lambda s: at(a, j - s) + at(b, s))))


__all__ = ["cell_table", "cdt_shift_offline", "exact_cdt_1d", "merge", "merge_all", "merged_tables", "shift_explode", "weights_merged"]
