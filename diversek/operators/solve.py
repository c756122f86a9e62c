"""Running a sequential method on bounded candidates: one task for each query, never on unreduced data."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import PointSpec

#: Candidates that one task may hold; a plan that would exceed it raises instead of losing its guarantee.
MOST_CANDIDATES = 1_000_000


def picks(candidates: DataFrame, ps: PointSpec, choose: Callable[[np.ndarray, np.ndarray, np.ndarray], list[int]], by: tuple[str, ...] = ()) -> DataFrame:
    """by, rank (from 1) and the points that choose(ids, locations, weights) returns, as positions, for each group."""
    coords, most = list(ps.coords), MOST_CANDIDATES

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        if len(pdf) > most:
            raise ValueError(f"{len(pdf)} candidates in one task; reduce them first (most: {most})")
        pdf = pdf.sort_values(ps.id, kind="stable", ignore_index=True)
        chosen = choose(pdf[ps.id].to_numpy(), pdf[coords].to_numpy(float), pdf[ps.weight].to_numpy(float))
        out = pdf.iloc[list(chosen)][[*by, ps.id, *coords, ps.weight]].copy()
        out.insert(len(by), "rank", np.arange(1, len(out) + 1, dtype=np.int32))
        return out

    kinds = dict(candidates.dtypes)
    shape = ", ".join([*(f"{c} {kinds[c]}" for c in by), "rank int", *(f"{c} {kinds[c]}" for c in ps.columns)])
    rows = candidates.select(*by, *ps.columns)
    return (rows.groupBy(*by) if by else rows.withColumn("_all", F.lit(0)).groupBy("_all")).applyInPandas(run, shape)


def heaviest(points: DataFrame, ps: PointSpec, k: int, by: tuple[str, ...] = ()) -> DataFrame:
    """The k heaviest points, ties by id: a TopK alone, a limited window for each group."""
    order = [F.desc(ps.weight), F.asc(ps.id)]
    if not by:
        return points.orderBy(*order).limit(k)
    nth = F.row_number().over(Window.partitionBy(*by).orderBy(*order))
    return points.withColumn("_nth", nth).filter(F.col("_nth") <= k).drop("_nth")


def outer_band(ids: np.ndarray, x: np.ndarray, w: np.ndarray, most: int) -> np.ndarray:
    """Positions, by falling weight, of the points that have fewer than `most` heavier ones (ties: lower ids) in one of the
    quadrants around them.

    Any other point lies in the hull of heavier points, one of each quadrant, and still does when most - 1 points are taken
    away. So a function that is convex in place and does not fall with weight, such as a sum of distances to some points
    or a projection, is never greater there than at the best of what is left: methods that take such a maximum again and
    again, with fewer than `most` points taken away, need the band only."""
    order = np.lexsort((ids, -w))
    d = x.shape[1]
    kept, corners = np.zeros(0, int), np.array(list(np.ndindex(*[2] * d)))
    for at in range(0, len(order), 512):
        block = order[at : at + 512]
        counts, left = np.zeros((len(block), len(corners)), np.int64), np.arange(len(block))
        # the points of the block itself come last: those before each in order
        for some, own in [*((kept[f : f + 1024], False) for f in range(0, len(kept), 1024)), (block, True)]:
            if not len(left):
                break
            sides = [[x[some, q][None] <= x[block[left], q][:, None], x[some, q][None] >= x[block[left], q][:, None]] for q in range(d)]
            before = np.arange(len(some))[None] < left[:, None] if own else True
            for c, corner in enumerate(corners):
                here = sides[0][corner[0]] & before
                for q in range(1, d):
                    here = here & sides[q][corner[q]]
                counts[left, c] += here.sum(axis=1)
            left = left[counts[left].min(axis=1) < most]
        kept = np.concatenate([kept, block[left]])
    return kept


def outer_points(points: DataFrame, ps: PointSpec, most: int) -> DataFrame:
    """outer_band() of all points: each task's own while it reads, then that of what the tasks kept."""
    coords, names = list(ps.coords), ps.columns

    def cut(rows: pa.Table) -> pa.Table:
        x = np.stack([rows.column(c).to_numpy().astype(float) for c in coords], axis=1)
        return rows.take(pa.array(outer_band(rows.column(ps.id).to_numpy(), x, rows.column(ps.weight).to_numpy().astype(float), most)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept, fresh = None, []
        for batch in batches:
            fresh.append(pa.Table.from_batches([batch]))
            if sum(t.num_rows for t in fresh) >= max(50_000, kept.num_rows if kept else 0):
                kept, fresh = cut(pa.concat_tables([*([kept] if kept else []), *fresh])), []
        rest = [*([kept] if kept else []), *fresh]
        if rest:
            yield from cut(pa.concat_tables(rest)).to_batches()

    kinds = dict(points.dtypes)
    shape = ", ".join(f"{n} {kinds[n]}" for n in names)
    return points.select(*names).mapInArrow(run, shape).repartition(1).mapInArrow(run, shape)
