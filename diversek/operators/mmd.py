"""Max-min diversification: by decreasing weight into the insertion structure, on all points or on a coreset."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import PointSpec
from .baselines import farthest_first_order
from .remote_edge import RemoteEdge
from .shared import cut
from .solve import heaviest, picks

XY = PointSpec()


#: Points that are taken in at a time where the points do not all go into one task.
PAGE = 100_000


class BestOfStream:
    """Points by falling weight go into the insertion structure; the best solution of all prefixes is kept, for each of
    some weight factors: the structure hangs on none of them.

    Weights go down, so the prefix's own solution is worth its closest pair and lam times its least weight. Equal locations
    count once, by their heaviest point; the k heaviest points themselves are a candidate with whatever closest pair they
    have. Points that the packings cover change nothing and are passed over."""

    def __init__(self, first: tuple[np.ndarray, np.ndarray, np.ndarray], k: int, lams: tuple[float, ...], eps: float, select: str = "measured"):
        """first: ids, locations and weights of the k heaviest points, in order."""
        self.k, self.lams, self.select, self.edge, self.at = k, lams, select, RemoteEdge(k, eps / 5), {}
        _, x, w = first
        pair = float(np.sqrt(((x[:, None] - x[None]) ** 2).sum(axis=2))[np.triu_indices(len(x), 1)].min())
        self.best = {lam: (pair + lam * float(w.min()), list(zip(*(c.tolist() for c in first), strict=True))) for lam in lams}

    def take(self, ids: np.ndarray, x: np.ndarray, w: np.ndarray) -> None:
        """The next points in order, each of another location than all before."""
        at, step = 0, 64
        while at < len(ids):
            some = np.flatnonzero(self.edge.open_to(x[at : at + step]))
            if not len(some):
                at, step = at + step, min(4 * step, 4096)
                continue
            i, step = at + int(some[0]), 64
            self._insert(int(ids[i]), x[i], float(w[i]))
            at = i + 1

    def _insert(self, pid: int, p: np.ndarray, weight: float) -> None:
        edge = self.edge
        self.at[edge.seen] = (pid, p.tolist(), weight)
        changed = edge.insert(p)
        for gone in self.at.keys() - edge.points.keys():
            del self.at[gone]
        if not changed:
            return
        for numbers, pair in edge.solutions() if self.select == "utility" else [edge.solution(self.select)]:
            if len(numbers) < self.k:
                continue
            least = min(self.at[n][2] for n in numbers)
            for lam in self.lams:
                if pair + lam * least > self.best[lam][0]:
                    self.best[lam] = (pair + lam * least, [self.at[n] for n in numbers])


def best_of_stream(ids: np.ndarray, x: np.ndarray, w: np.ndarray, k: int, lam: float, eps: float, select: str = "measured") -> list[int]:
    """Positions of k points, the best of all prefixes by falling weight."""
    return best_of_streams(ids, x, w, k, (lam,), eps, select)[lam]


def best_of_streams(ids: np.ndarray, x: np.ndarray, w: np.ndarray, k: int, lams: tuple[float, ...], eps: float, select: str = "measured") -> dict[float, list[int]]:
    """best_of_stream() for each weight factor, by one structure."""
    order = np.lexsort((ids, -w))
    if len(order) <= k or k < 2:
        return {lam: order[: max(k, 0)].tolist() for lam in lams}
    stream = BestOfStream((order[:k], x[order[:k]], w[order[:k]]), k, lams, eps, select)
    places = order[np.sort(np.unique(x[order] + 0.0, axis=0, return_index=True)[1])]
    stream.take(places, x[places], w[places])
    return {lam: [i for i, *_ in chosen] for lam, (_, chosen) in stream.best.items()}


class Pages:
    """Points of any number for streams of at most k picks: the k heaviest, a stored table of the locations' heaviest points,
    and its first page."""

    def __init__(self, points: DataFrame, k: int, ps: PointSpec = XY, page: int | None = None):
        self.ps, self.page, self.order = ps, page or PAGE, [F.desc(ps.weight), F.asc(ps.id)]
        points = cut(points.select(*ps.columns), "points")
        self.kinds = dict(points.dtypes)
        self.heaviest = self._arrays(points.orderBy(*self.order).limit(max(k, 0)))  # k rows
        self.places = cut(h1_places(points, ps), "places")
        self.first = self.read(self.places)

    def _arrays(self, rows: DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        got = rows.select(*self.ps.columns).toPandas()
        return got[self.ps.id].to_numpy(), got[list(self.ps.coords)].to_numpy(float), got[self.ps.weight].to_numpy(float)

    def read(self, rows: DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """A page."""
        return self._arrays(rows.orderBy(*self.order).limit(self.page))

    def behind(self, w: float, i: int, itself: bool = False) -> DataFrame:
        """The locations after a point in order."""
        same = F.col(self.ps.id) >= i if itself else F.col(self.ps.id) > i
        return self.places.filter((F.col(self.ps.weight) < w) | ((F.col(self.ps.weight) == w) & same))


def stream_pages(pages: Pages, k: int, lams: tuple[float, ...], eps: float, select: str = "measured") -> dict[float, list[tuple]]:
    """best_of_streams() of any number of points, as id, location and weight: the heaviest page goes into the structure;
    then a pass finds the next point that its packings do not cover, and the page that begins there follows. A pass
    compares points with a few k for each radius, and what the packings cover is never moved."""
    ps, columns, coords = pages.ps, pages.ps.columns, list(pages.ps.coords)
    first = tuple(c[: max(k, 0)] for c in pages.heaviest)
    if len(first[0]) < k or k < 2:
        return {lam: list(zip(*(c.tolist() for c in first), strict=True)) for lam in lams}
    stream = BestOfStream(first, k, lams, eps, select)

    def uncovered(batches):
        """Each task's first point that would change the structure."""
        best = None
        for b in batches:
            x = b[coords].to_numpy(float)
            able = np.concatenate([edge.open_to(x[at : at + 4096]) for at in range(0, len(x), 4096)]) if len(x) else np.zeros(0, bool)
            some = b[able] if best is None else pd.concat([best, b[able]])
            best = some.sort_values([ps.weight, ps.id], ascending=[False, True]).head(1)
        if best is not None and len(best):
            yield best[columns]

    shape, rows = ", ".join(f"{c} {pages.kinds[c]}" for c in columns), pages.first
    while True:
        stream.take(*rows)
        if len(rows[0]) < pages.page:
            break
        edge = stream.edge
        following = pages.behind(float(rows[2][-1]), int(rows[0][-1])).mapInPandas(uncovered, shape).orderBy(*pages.order).limit(1).collect()  # one row
        if not following:
            break
        rows = pages.read(pages.behind(following[0][ps.weight], following[0][ps.id], itself=True))
    return {lam: chosen for lam, (_, chosen) in stream.best.items()}


def h1_places(points: DataFrame, ps: PointSpec) -> DataFrame:
    """The heaviest point of every location."""
    head = F.max(F.struct(F.col(ps.weight).alias("w"), (-F.col(ps.id)).alias("n"))).alias("h")
    return points.groupBy(*ps.coords).agg(head).select((-F.col("h.n")).alias(ps.id), *ps.coords, F.col("h.w").alias(ps.weight))


def h1(points: DataFrame, side: float, ps: PointSpec = XY, by: tuple[str, ...] = ()) -> DataFrame:
    """The heaviest point of every cell: c0.. and the point. Combined before the shuffle."""
    cells = [F.floor(F.col(c) / F.lit(float(side))).alias(f"c{q}") for q, c in enumerate(ps.coords)]
    head = F.max(F.struct(F.col(ps.weight).alias("w"), (-F.col(ps.id)).alias("n"), *(F.col(c) for c in ps.coords))).alias("h")
    grouped = points.select(*by, *ps.columns, *cells).groupBy(*by, *(f"c{q}" for q in range(ps.d))).agg(head)
    return grouped.select(*by, *(f"c{q}" for q in range(ps.d)), (-F.col("h.n")).alias(ps.id), *(F.col(f"h.{c}").alias(c) for c in ps.coords), F.col("h.w").alias(ps.weight))


def coreset(points: DataFrame, k: int, side: float, ps: PointSpec = XY, by: tuple[str, ...] = ()) -> DataFrame:
    heads = h1(points, side, ps, by).select(*by, *ps.columns)
    return heads.unionByName(heaviest(points.select(*by, *ps.columns), ps, k, by)).dropDuplicates([*by, ps.id])


def coreset_side(radius: float, eps: float, d: int, factor: float = 4.0) -> float:
    """The cell side for which a factor-approximate k-center radius gives cells of the diameter that is allowed."""
    return eps * radius / (4 * factor * d**0.5)


def mmd_offline(points: DataFrame, k: int, lam: float, eps: float, ps: PointSpec = XY, mode: str = "coreset", side: float | None = None, select: str = "measured", by: tuple[str, ...] = ()) -> DataFrame:
    """At least 0.5 - eps of the best closest pair and least weight. mode "stream" takes all points by falling weight, of
    groups in one task each (of a bounded number); "coreset" the heaviest of each cell and the k heaviest, for cells of the given side, which is that of
    the grid's bound of the k-center radius otherwise; half of eps goes to the cells then."""
    if not 0 < eps < 0.5:
        raise ValueError("eps must lie in (0, 0.5)")
    if mode == "coreset":
        if side is None:
            from ..plans.pyramid import choose_side

            side, _ = choose_side(points, k, eps, ps)
        points, eps = coreset(points, k, side, ps, by) if side > 0 else points, eps / 2
    elif not by:
        found, kinds = stream_pages(Pages(points, k, ps), k, (lam,), eps, select)[lam], dict(points.dtypes)
        rows = [(r + 1, *(float(v) if kinds[c] in ("double", "float") else int(v) for c, v in zip(ps.columns, (i, *x, w), strict=True))) for r, (i, x, w) in enumerate(found)]
        return points.sparkSession.createDataFrame(rows, ", ".join(["rank int", *(f"{c} {kinds[c]}" for c in ps.columns)]))
    return picks(points, ps, lambda i, x, w: best_of_stream(i, x, w, k, lam, eps, select), by)


def remote_edge(points: DataFrame, k: int, eps: float, ps: PointSpec = XY, **options) -> DataFrame:
    return mmd_offline(points, k, 0.0, eps, ps, **options)


def two_round_radius(points: DataFrame, k: int, ps: PointSpec = XY) -> float:
    """A k-center radius within a factor of 4: farthest-first in every task, then on the tasks' centres; what each task
    left uncovered is added. One number comes back."""
    coords = list(ps.coords)

    def own(batches):
        import pandas as pd

        # a task's locations as plain arrays, as many as its split of the input has
        x = [b[coords].to_numpy(float) for b in batches if len(b)]
        if x:
            x = np.concatenate(x)
            chosen, radius = farthest_first_order(np.arange(len(x)), x, k)
            yield pd.DataFrame(x[chosen], columns=coords).assign(left=radius)

    centres = points.select(*(F.col(c).cast("double").alias(c) for c in coords)).mapInPandas(own, ", ".join(f"{c} double" for c in coords) + ", left double")

    def final(pdf):
        import pandas as pd

        pdf = pdf.sort_values(coords, ignore_index=True)
        _, radius = farthest_first_order(np.arange(len(pdf)), pdf[coords].to_numpy(float), k)
        return pd.DataFrame({"radius": [radius + pdf["left"].max()]})

    return centres.withColumn("_all", F.lit(0)).groupBy("_all").applyInPandas(final, "radius double").first()[0]


def prefix_order(ids: np.ndarray, x: np.ndarray, w: np.ndarray, k: int, lam: float) -> list[int]:
    """The baseline: farthest-first from the heaviest on, on every prefix of the points by weight; the best of all."""
    order = np.lexsort((ids, -w))
    best, value = order[:k].tolist(), -1.0
    for t in range(k, len(order) + 1):
        own = order[:t]
        chosen, _ = farthest_first_order(ids[own], x[own], k, start=0)
        s = own[chosen]
        d = np.sqrt(((x[s][:, None] - x[s][None]) ** 2).sum(axis=2))
        got = (float(d[np.triu_indices(k, 1)].min()) if k > 1 else 0.0) + lam * float(w[s].min())
        if got > value:
            best, value = s.tolist(), got
    return best


def mmd_prefix(points: DataFrame, k: int, lam: float, ps: PointSpec = XY) -> DataFrame:
    """The baseline on every prefix, in one task: its work is the square of the points."""
    return picks(points, ps, lambda i, x, w: prefix_order(i, x, w, k, lam))


def prefix_weights(points: DataFrame, ps: PointSpec = XY) -> DataFrame:
    """Each point with the least weight of the prefix that it closes."""
    order = Window.orderBy(F.desc(ps.weight), F.asc(ps.id)).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return points.withColumn("prefix_min_w", F.min(ps.weight).over(order))
