"""Range queries: batches of boxes against points, each reduced to bounded candidates and solved in its own task."""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.geometry import PointSpec, direction_net
from ..operators import cdt, mmd, msd
from ..operators.solve import heaviest, picks
from . import pyramid

XY = PointSpec()


@dataclass(frozen=True)
class Query:
    qid: int
    box: tuple[tuple[float, float], ...]


def batch(spark: SparkSession, queries: list[Query], ps: PointSpec = XY) -> DataFrame:
    """qid, lo0, hi0, ..: a batch is made by the driver, so it is small and may be broadcast."""
    shape = "qid int, " + ", ".join(f"lo{q} double, hi{q} double" for q in range(ps.d))
    return spark.createDataFrame([(q.qid, *(float(e) for side in q.box for e in side)) for q in queries], shape)


class RangeIndex:
    """A point set stored for ranges: a folder for each cell of a coarse grid, sorted by place within it, so that a batch
    of boxes opens the folders that they touch and no others. Hot cells are several files."""

    def __init__(self, spark: SparkSession, path: str, ps: PointSpec = XY):
        self.spark, self.path, self.ps = spark, path, ps
        grid = spark.read.parquet(f"{path}/grid").first()  # one row
        self.ticks, self.low, self.width = grid["ticks"], list(grid["low"]), list(grid["width"])

    @classmethod
    def build(cls, points: DataFrame, folders: int = 256, ps: PointSpec = XY, path: str | None = None) -> RangeIndex:
        spark, path = points.sparkSession, path or pyramid.scratch(points.sparkSession, "ranges")
        ends = points.agg(*(f(c).alias(f"{n}{q}") for q, c in enumerate(ps.coords) for f, n in ((F.min, "a"), (F.max, "b")))).first()
        ticks = max(1, int(folders ** (1 / ps.d)))
        low = [float(ends[f"a{q}"] or 0.0) for q in range(ps.d)]
        width = [max((float(ends[f"b{q}"] or 0.0) - low[q]) / ticks, 1e-9) for q in range(ps.d)]
        spark.createDataFrame([(ticks, low, width)], "ticks int, low array<double>, width array<double>").write.mode("overwrite").parquet(f"{path}/grid")
        part = F.lit(0)
        for q, c in enumerate(ps.coords):
            part = part + F.least(F.lit(ticks - 1), F.floor((F.col(c) - F.lit(low[q])) / F.lit(width[q])).cast("int")) * F.lit(ticks**q)
        rows = points.select(*ps.columns, part.cast("int").alias("part"))
        # by range, so that a cell with a third of all points is cut by place and not one task's
        rows.repartitionByRange("part", *ps.coords).sortWithinPartitions("part", *ps.coords).write.mode("overwrite").partitionBy("part").parquet(f"{path}/points")
        return cls(spark, path, ps)

    def touched(self, box: tuple[tuple[float, float], ...]) -> list[int]:
        """The folders whose cells meet the box."""
        out = [0]
        for q, (lo, hi) in enumerate(box):
            at = [min(self.ticks - 1, math.floor((e - self.low[q]) / self.width[q])) for e in (lo, hi)]
            out = [p + t * self.ticks**q for p in out for t in range(max(0, at[0]), at[1] + 1)]
        return out

    def inside(self, queries: list[Query]) -> DataFrame:
        """qid and point for every query's box: folders meet the boxes that touch them, the exact test follows."""
        ps, parts = self.ps, {q.qid: self.touched(q.box) for q in queries}
        shape = "qid int, part int, " + ", ".join(f"lo{q} double, hi{q} double" for q in range(ps.d))
        boxes = self.spark.createDataFrame([(q.qid, p, *(float(e) for side in q.box for e in side)) for q in queries for p in parts[q.qid]], shape)
        kinds = ", ".join(f"{c} {'bigint' if c == ps.id else 'double'}" for c in ps.columns)
        rows = self.spark.read.schema(f"{kinds}, part int").parquet(f"{self.path}/points").filter(F.col("part").isin(sorted({p for own in parts.values() for p in own})))
        joined = rows.join(F.broadcast(boxes), "part")
        for q, c in enumerate(ps.coords):
            joined = joined.filter((F.col(c) >= F.col(f"lo{q}")) & (F.col(c) <= F.col(f"hi{q}")))
        return joined.select("qid", *ps.columns)


def in_ranges(points: DataFrame | RangeIndex, queries: list[Query], ps: PointSpec = XY, grid: int = 32) -> DataFrame:
    """qid and point for every query's box, by an index, or without: the boxes' common hull is filtered at the scan,
    boxes meet points by an equal-key join on coarse strips of the first axis, and the exact test follows."""
    if isinstance(points, RangeIndex):
        return points.inside(queries)
    hull = [(min(q.box[a][0] for q in queries), max(q.box[a][1] for q in queries)) for a in range(ps.d)]
    width = max((hull[0][1] - hull[0][0]) / grid, 1e-9)
    strip = F.floor((F.col(ps.coords[0]) - F.lit(hull[0][0])) / F.lit(width))
    boxes = batch(points.sparkSession, queries, ps)
    lo, hi = (F.floor((F.col(f"{e}0") - F.lit(hull[0][0])) / F.lit(width)) for e in ("lo", "hi"))
    keyed = boxes.withColumn("strip", F.explode(F.sequence(lo.cast("bigint"), F.greatest(lo, hi).cast("bigint"))))
    rows = points.filter(ps.within(hull)).select(*ps.columns).withColumn("strip", strip)
    joined = rows.join(F.broadcast(keyed), "strip")
    for q, c in enumerate(ps.coords):
        joined = joined.filter((F.col(c) >= F.col(f"lo{q}")) & (F.col(c) <= F.col(f"hi{q}")))
    return joined.select("qid", *ps.columns)


def choose_sides(inside: DataFrame, k: int, eps: float, ps: PointSpec = XY, levels: int = 24) -> dict[int, tuple[float, float]]:
    """For each query's points (qid and point): the side of its cells and the lower bound of its k-center radius, as
    pyramid.choose_side() finds them for one set. One row for each query comes back.

    The levels' cells of all queries are estimated in one pass; each query's level is then counted exactly, and again
    one level finer for those whose estimate was too high."""
    spans = inside.agg(*(F.max(F.abs(c)).alias(c) for c in ps.coords)).first()
    extent = max([abs(spans[c] or 0.0) for c in ps.coords], default=0.0)
    if not extent:
        return {r["qid"]: (0.0, 0.0) for r in inside.select("qid").distinct().collect()}
    top, most = 2.0 ** math.ceil(math.log2(2 * extent)), k * 2**ps.d
    finest = [F.floor(F.col(c) / F.lit(top / 2 ** (levels - 1))).alias(f"c{q}") for q, c in enumerate(ps.coords)]
    cells = inside.select("qid", *finest).distinct()
    guess = cells.groupBy("qid").agg(*(F.approx_count_distinct(F.xxhash64(*(F.shiftright(F.col(f"c{q}"), levels - 1 - lv) for q in range(ps.d))), 0.05).alias(f"n{lv}") for lv in range(levels)))
    level = {r["qid"]: next((lv for lv in range(levels) if r[f"n{lv}"] > most * 0.9), levels) for r in guess.collect()}
    open_ = [q for q, lv in level.items() if lv < levels]
    while open_:
        sides = inside.sparkSession.createDataFrame([(q, top / 2 ** level[q]) for q in open_], "qid int, side double")
        own = inside.join(F.broadcast(sides), "qid").select("qid", *(F.floor(F.col(c) / F.col("side")) for c in ps.coords)).distinct()
        counts = {r["qid"]: r["count"] for r in own.groupBy("qid").count().collect()}
        open_ = [q for q in open_ if counts.get(q, 0) <= most]
        for q in open_:
            level[q] += 1
        open_ = [q for q in open_ if level[q] < levels]
    out = {}
    for q, lv in level.items():
        if lv >= levels:
            out[q] = (0.0, 0.0)
            continue
        side, bound = top / 2**lv, top / 2**lv / 2
        while math.sqrt(ps.d) * side > eps / 4 * bound:
            side /= 2
        out[q] = (side, bound)
    return out


def cell_heads(inside: DataFrame, sides: dict[int, tuple[float, float]], k: int, ps: PointSpec = XY) -> DataFrame:
    """qid and the k heaviest points of every cell of the query's own side; of every place where that is 0."""
    table = F.broadcast(inside.sparkSession.createDataFrame([(q, s) for q, (s, _) in sides.items()], "qid int, side double"))
    cells = [F.when(F.col("side") > 0, F.floor(F.col(c) / F.col("side")).cast("double")).otherwise(F.col(c)).alias(f"c{q}") for q, c in enumerate(ps.coords)]
    rows, keys = inside.join(table, "qid").select("qid", *ps.columns, *cells), ["qid", *(f"c{q}" for q in range(ps.d))]
    if k == 1:
        head = F.max(F.struct(F.col(ps.weight).alias("w"), (-F.col(ps.id)).alias("n"), *(F.col(c) for c in ps.coords))).alias("h")
        return rows.groupBy(*keys).agg(head).select("qid", (-F.col("h.n")).alias(ps.id), *(F.col(f"h.{c}").alias(c) for c in ps.coords), F.col("h.w").alias(ps.weight))
    return heaviest(rows, ps, k, tuple(keys)).select("qid", *ps.columns)


def msd_range(points: DataFrame | RangeIndex, queries: list[Query], k: int, lam: float, eps: float, ps: PointSpec = XY, refine: str | None = None) -> DataFrame:
    """qid, rank, point: MSD answers of at least 0.5 - eps; refine="swap" goes on with exchanges on the candidates and on
    the k heaviest points of every cell, whose side is each query's own."""
    inside, net = in_ranges(points, queries, ps), direction_net(ps.d, eps)
    found = msd.candidates(inside, k, lam, eps, ps, by=("qid",))
    if refine == "swap":
        heads = cell_heads(inside, choose_sides(inside, k, eps, ps), k, ps)
        found = found.unionByName(heads).dropDuplicates(["qid", ps.id])
        return picks(found, ps, lambda i, x, w: msd.swap_search(i, x, w, k, lam, eps, msd.greedy_pairs_net(i, x, w, k, lam, net)), ("qid",))
    return picks(found, ps, lambda i, x, w: msd.greedy_pairs_net(i, x, w, k, lam, net), ("qid",))


def msd_boxes(points: DataFrame, k: int, lam: float, eps: float, ps: PointSpec = XY, box: list[tuple[float, float]] | None = None) -> DataFrame:
    """MSD on the pyramid's boxes: at most k heads of each box are ever moved."""
    inside = points.filter(ps.within(box)) if box else points
    side, _ = pyramid.choose_side(inside, k, eps, ps)
    return picks(pyramid.heads(inside, side, k, ps), ps, lambda i, x, w: msd.snapped(i, x, w, k, lam, eps, side, np.zeros(ps.d)))


def mmd_range(points: DataFrame | RangeIndex, queries: list[Query], k: int, lam: float, eps: float, ps: PointSpec = XY) -> DataFrame:
    """qid, rank, point: MMD answers of at least 0.5 - eps, from each box's cell heads, for cells of the box's own k-center
    radius, and its k heaviest points. Half of eps goes to the cells, half to the structure."""
    inside = in_ranges(points, queries, ps)
    heads = cell_heads(inside, choose_sides(inside, k, eps, ps), 1, ps)
    found = heads.unionByName(heaviest(inside, ps, k, ("qid",)).select("qid", *ps.columns)).dropDuplicates(["qid", ps.id])
    return picks(found, ps, lambda i, x, w: mmd.best_of_stream(i, x, w, k, lam, eps / 2), ("qid",))


def cdt_range(points: DataFrame | RangeIndex, queries: list[Query], k: int, delta: float, eps: float = 0.3, ps: PointSpec = XY, method: str = "soft") -> DataFrame:
    """qid, rank, point. method "soft": cell heads; "greedy": the plain greedy, by pages of each box's heaviest points."""
    if method == "soft":
        return cdt.cdt_soft(in_ranges(points, queries, ps), k, delta, eps, ps, by=("qid",))
    return greedy_ranges(points, queries, k, delta, ps)


def box_pages(points: DataFrame | RangeIndex, queries: list[Query], n: int, ps: PointSpec = XY, chosen: dict[int, list[dict]] | None = None, delta: float = 0.0) -> DataFrame:
    """qid and the n heaviest points of every query's box (ties: lower ids) that lie delta or more from its chosen ones.

    Tasks compare points with the boxes while they read and keep n a box: a point is not copied for each box it is in."""
    columns, kinds = ps.columns, ", ".join(f"{c} {'bigint' if c == ps.id else 'double'}" for c in ps.columns)
    boxes = [(q.qid, q.box, (chosen or {}).get(q.qid, [])) for q in queries]
    if isinstance(points, RangeIndex):
        parts = sorted({p for q in queries for p in points.touched(q.box)})
        rows = points.spark.read.schema(f"{kinds}, part int").parquet(f"{points.path}/points").filter(F.col("part").isin(parts))
    else:
        rows = points.filter(ps.within([(min(q.box[a][0] for q in queries), max(q.box[a][1] for q in queries)) for a in range(ps.d)]))

    def best(rows: pd.DataFrame) -> tuple[pd.DataFrame, list[np.ndarray]]:
        """The rows in order of weight, and each box's first n of them."""
        rows = rows.sort_values([ps.weight, ps.id], ascending=[False, True], ignore_index=True)
        ids, x, own = rows[ps.id].to_numpy(), rows[list(ps.coords)].to_numpy(float).T, []
        for _, box, picked in boxes:
            inside = np.ones(len(rows), bool)
            for q, (lo, hi) in enumerate(box):
                inside &= (x[q] >= lo) & (x[q] <= hi)
            for p in picked:
                inside &= (sum((x[q] - p[c]) ** 2 for q, c in enumerate(ps.coords)) >= delta * delta) & (ids != p[ps.id])
            own.append(np.flatnonzero(inside)[:n])
        return rows, own

    def heaviest_of(batches):
        held: list[pd.DataFrame] = []
        for b in batches:
            held.append(b)
            if sum(map(len, held)) >= 100_000 and len(held) > 1:
                rows, own = best(pd.concat(held))
                held = [rows.iloc[np.unique(np.concatenate(own))]]
        if held:
            rows, own = best(pd.concat(held))
            for (qid, *_), at in zip(boxes, own, strict=True):
                if len(at):
                    yield rows.iloc[at][columns].assign(qid=np.int32(qid))[["qid", *columns]]

    found = rows.select(*(F.col(c).cast("bigint" if c == ps.id else "double").alias(c) for c in columns)).mapInPandas(heaviest_of, f"qid int, {kinds}")
    return heaviest(found, ps, n, ("qid",))


def greedy_ranges(points: DataFrame | RangeIndex, queries: list[Query], k: int, delta: float, ps: PointSpec = XY, page: int | None = None) -> DataFrame:
    """qid, rank, point: the plain greedy in every box. A page of each box's heaviest points that no pick rules out is
    worked through at a time; boxes whose page was full before k picks were found get another."""
    page, open_, chosen = page or 16 * k, list(queries), {q.qid: [] for q in queries}
    while open_ and k > 0:
        pages: dict[int, list[dict]] = {}
        for r in box_pages(points, open_, page, ps, chosen, delta).collect():  # a page for each box
            pages.setdefault(r["qid"], []).append(r.asDict())
        for qid, got in pages.items():
            ids, x, w = np.array([g[ps.id] for g in got]), np.array([[g[c] for c in ps.coords] for g in got], float), np.array([g[ps.weight] for g in got], float)
            chosen[qid] += [got[i] for i in cdt.greedy_local(ids, x, w, k - len(chosen[qid]), delta)]
        open_ = [q for q in open_ if len(pages.get(q.qid, [])) == page and len(chosen[q.qid]) < k]
    spark = points.spark if isinstance(points, RangeIndex) else points.sparkSession
    rows = [(qid, r + 1, *(p[c] for c in ps.columns)) for qid, own in chosen.items() for r, p in enumerate(own)]
    return spark.createDataFrame(rows, "qid int, rank int, " + ", ".join(f"{c} {'bigint' if c == ps.id else 'double'}" for c in ps.columns))


def topk_ranges(points: DataFrame | RangeIndex, queries: list[Query], k: int, ps: PointSpec = XY) -> DataFrame:
    nth = F.row_number().over(Window.partitionBy("qid").orderBy(F.desc(ps.weight), F.asc(ps.id)))
    return heaviest(in_ranges(points, queries, ps), ps, k, ("qid",)).withColumn("rank", nth).select("qid", "rank", *ps.columns)


class DirectionIndex:
    """For a fixed eps: for every direction the points that can be among the k_max best scores for some weight factor.

    Scores grow with projection and weight, so a point with k_max others at least as far and as heavy never counts; the
    rest, the k_max-skyband of (projection, weight), is stored, a folder for each direction."""

    def __init__(self, spark, path: str, eps: float, k_max: int, ps: PointSpec):
        self.spark, self.path, self.eps, self.k_max, self.ps = spark, path, eps, k_max, ps

    @classmethod
    def build(cls, points: DataFrame, eps: float, k_max: int, ps: PointSpec = XY, path: str | None = None) -> DirectionIndex:
        spark = points.sparkSession
        own = cls(spark, path or pyramid.scratch(spark, "directions"), eps, k_max, ps)
        dot = F.lit(0.0)
        for q, c in enumerate(ps.coords):
            dot = dot + F.col(c) * F.col(f"u{q}")
        rows = points.select(*ps.columns).crossJoin(F.broadcast(msd.net_frame(spark, ps.d, eps))).withColumn("proj", dot).select("uid", *ps.columns, "proj")

        def band(pdf):
            # by projection down; a point stays while fewer than k_max before it are at least as heavy
            pdf = pdf.sort_values(["proj", ps.weight, ps.id], ascending=[False, False, True])
            keep, top = [], []
            import bisect

            for w in pdf[ps.weight]:
                heavier = len(top) - bisect.bisect_left(top, w)
                keep.append(heavier < k_max)
                bisect.insort(top, w)
                if len(top) > k_max:
                    top.pop(0)
            return pdf[keep]

        # each task thins its own rows first; what is left of all tasks is thinned again for each direction
        kinds = dict(rows.dtypes)
        shape = ", ".join(f"{c} {kinds[c]}" for c in rows.columns)

        def thinned(batches):
            import pandas as pd

            kept = None
            for batch in batches:
                if len(batch):
                    kept = batch if kept is None else pd.concat([kept, batch])
                    kept = pd.concat([band(g) for _, g in kept.groupby("uid")])
            if kept is not None:
                yield kept

        first = rows.mapInPandas(thinned, shape)
        first.groupBy("uid").applyInPandas(band, shape).write.mode("overwrite").partitionBy("uid").parquet(own.path)
        return own

    def topk(self, k: int, lam: float) -> DataFrame:
        """uid, rank and point: the k best scores of every direction."""
        if k > self.k_max:
            raise ValueError("k is above the index's k_max")
        score = F.col("proj") + F.lit(msd.share(lam, k)) * F.col(self.ps.weight)
        nth = F.row_number().over(Window.partitionBy("uid").orderBy(F.desc("score"), F.asc(self.ps.id)))
        return self.spark.read.parquet(self.path).withColumn("score", score).withColumn("rank", nth).filter(F.col("rank") <= k)

    def query(self, k: int, lam: float) -> DataFrame:
        net = direction_net(self.ps.d, self.eps)
        found = self.topk(k, lam).select(*self.ps.columns).dropDuplicates([self.ps.id])
        return picks(found, self.ps, lambda i, x, w: msd.greedy_pairs_net(i, x, w, k, lam, net))
