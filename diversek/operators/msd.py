"""Max-sum diversification: directions, per-direction candidates, greedy pairs, and swaps."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import PointSpec, direction_net
from .solve import heaviest, outer_points, picks

XY = PointSpec()


def net_frame(spark, d: int, eps: float) -> DataFrame:
    """uid, opp, u0..: the direction net as a table; its size hangs on d and eps alone."""
    net = direction_net(d, eps)
    rows = [(r, (r + len(net) // 2) % len(net), *map(float, u)) for r, u in enumerate(net)]
    return spark.createDataFrame(rows, "uid int, opp int, " + ", ".join(f"u{k} double" for k in range(d)))


def share(lam: float, k: int) -> float:
    return lam / (k - 1) if k > 1 else lam


def direction_topk(points: DataFrame, k: int, lam: float, eps: float, ps: PointSpec = XY, engine: str = "sql", by: tuple[str, ...] = ()) -> DataFrame:
    """by, uid, rank and the k points of highest score in each direction.

    engine "sql": a window whose limit is applied before the shuffle. "arrow": each task keeps the k best of every
    direction while it reads, which needs no sort of all points' scores; for large inputs and large k."""
    net = direction_net(ps.d, eps)
    c = share(lam, k)
    score = F.lit(c) * F.col(ps.weight)
    for q in range(ps.d):
        score = score + F.col(ps.coords[q]) * F.col(f"u{q}")
    units = F.broadcast(net_frame(points.sparkSession, ps.d, eps))
    if engine == "arrow":
        points = _partial_topk(points, net, k, c, ps, by)
    scored = points.select(*by, *ps.columns).crossJoin(units).withColumn("score", score)
    nth = F.row_number().over(Window.partitionBy(*by, "uid").orderBy(F.desc("score"), F.asc(ps.id)))
    return scored.withColumn("rank", nth).filter(F.col("rank") <= k).select(*by, "uid", "rank", *ps.columns, "score")


def _partial_topk(points: DataFrame, net: np.ndarray, k: int, c: float, ps: PointSpec, by: tuple[str, ...]) -> DataFrame:
    """The points that are among a task's k best in some direction (of a group)."""
    names = [*by, *ps.columns]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept: pa.Table | None = None
        for batch in batches:
            whole = pa.Table.from_batches([batch])
            kept = pa.concat_tables([kept, whole]) if kept is not None else whole
            if kept.num_rows < 50_000:
                continue
            kept = cut(kept)
        if kept is not None:
            yield from cut(kept).to_batches()

    def cut(rows: pa.Table) -> pa.Table:
        ids = rows.column(ps.id).to_numpy()
        weight = rows.column(ps.weight).to_numpy()
        x = np.stack([rows.column(q).to_numpy() for q in ps.coords])
        group = np.zeros(len(ids), np.int64)
        for q in by:
            group = group * 1_000_003 + np.unique(rows.column(q).to_numpy(zero_copy_only=False), return_inverse=True)[1]
        keep = np.zeros(len(ids), bool)
        for u in net:
            score = c * weight
            for q in range(len(u)):
                score = score + x[q] * u[q]
            order = np.lexsort((ids, -score, group))
            first = np.concatenate([[True], group[order][1:] != group[order][:-1]]) if len(order) else np.zeros(0, bool)
            place = np.arange(len(order))
            keep[order[place - np.maximum.accumulate(np.where(first, place, 0)) < k]] = True
        return rows.filter(pa.array(keep))

    kinds = dict(points.dtypes)
    return points.select(*names).mapInArrow(run, ", ".join(f"{n} {kinds[n]}" for n in names))


def greedy_pairs_net(ids: np.ndarray, x: np.ndarray, w: np.ndarray, k: int, lam: float, net: np.ndarray) -> list[int]:
    """Positions of k points, by rounds of the pair of greatest joint score over all couples of opposite directions.

    The scores of a couple's two ends are sorted once; each round looks past the dead ones. If one point leads both
    ends, the better of the two ways to take a second one counts. An odd k ends with the heaviest point that is left."""
    n = len(ids)
    by_weight = sorted(range(n), key=lambda i: (-w[i], ids[i]))
    if n < k or k < 2:
        return by_weight[: max(k, 0)]
    c, half = share(lam, k), len(net) // 2
    score = []
    for u in net:
        s = c * w
        for q in range(x.shape[1]):
            s = s + x[:, q] * u[q]
        score.append(s)
    order = [np.lexsort((ids, -s)) for s in score]
    alive, at, out = np.ones(n, bool), [0] * len(net), []

    def two(r: int) -> list[int]:
        while not alive[order[r][at[r]]]:
            at[r] += 1
        found, p = [], at[r]
        while len(found) < 2 and p < n:
            if alive[order[r][p]]:
                found.append(int(order[r][p]))
            p += 1
        return found

    while k - len(out) >= 2:
        best = None
        for u in range(half):
            up, down = two(u), two(u + half)
            a, b = up[0], down[0]
            if a == b:
                if score[u][a] + score[u + half][down[1]] >= score[u + half][b] + score[u][up[1]]:
                    b = down[1]
                else:
                    a = up[1]
            total = score[u][a] + score[u + half][b]
            if best is None or total > best[0]:
                best = (total, a, b)
        out += best[1:]
        alive[list(best[1:])] = False
    if len(out) < k:
        out.append(next(i for i in by_weight if alive[i]))
    return out


def candidates(points: DataFrame, k: int, lam: float, eps: float, ps: PointSpec = XY, engine: str = "sql", by: tuple[str, ...] = ()) -> DataFrame:
    """What the greedy rounds can ever look at: the k best of every direction and the k heaviest."""
    top = direction_topk(points, k, lam, eps, ps, engine, by).select(*by, *ps.columns)
    return top.unionByName(heaviest(points.select(*by, *ps.columns), ps, k, by)).dropDuplicates([*by, ps.id])


def msd_offline(points: DataFrame, k: int, lam: float, eps: float, ps: PointSpec = XY, engine: str = "sql", by: tuple[str, ...] = ()) -> DataFrame:
    """At least 0.5 - eps of the best sum of distances and weights; one pass and one task on (r + 1) k rows."""
    if not 0 < eps < 0.5:
        raise ValueError("eps must lie in (0, 0.5)")
    net = direction_net(ps.d, eps)
    return picks(candidates(points, k, lam, eps, ps, engine, by), ps, lambda i, x, w: greedy_pairs_net(i, x, w, k, lam, net), by)


def remote_clique(points: DataFrame, k: int, eps: float, ps: PointSpec = XY) -> DataFrame:
    return msd_offline(points, k, 0.0, eps, ps)


def snapped(ids: np.ndarray, x: np.ndarray, w: np.ndarray, k: int, lam: float, eps: float, side: float, origin: np.ndarray) -> list[int]:
    """The greedy rounds with every point at the centre of its box: within a box only weight decides, so the k
    heaviest of each are enough; the positions returned are those of the points themselves."""
    cell = np.floor((x - origin) / side)
    centre = origin + (cell + 0.5) * side if side > 0 else x
    order = np.lexsort((ids, -w))
    seen: dict[tuple, int] = {}
    keep = []
    for i in order.tolist():
        box = tuple(cell[i]) if side > 0 else tuple(x[i])
        if seen.setdefault(box, 0) < k:
            seen[box] += 1
            keep.append(i)
    keep = np.array(sorted(keep), int)
    return keep[greedy_pairs_net(ids[keep], centre[keep], w[keep], k, lam, direction_net(x.shape[1], eps / 4))].tolist() if len(keep) else []



def swap_search(ids: np.ndarray, x: np.ndarray, w: np.ndarray, k: int, lam: float, eps: float = 0.1, start: list[int] | None = None, rule: str = "rounds", distance=None) -> list[int]:
    """Best single exchanges under the pair metric, from a given set or the farthest-pair greedy one.

    rule "rounds": at most k ln(2 / eps) exchanges; "exhaust": until none improves. The kept sums of gains make a round
    cost one column for the point that left and one for the point that came."""
    n = len(ids)
    if n <= k or k < 1:
        return sorted(range(n), key=lambda i: (-w[i], ids[i]))[: max(k, 0)]
    if k == 1:
        return [min(range(n), key=lambda i: (-w[i], ids[i]))]
    far = distance or (lambda i: np.sqrt(((x - x[i]) ** 2).sum(axis=1)))
    c = share(lam, k)

    def gain(i: int) -> np.ndarray:
        g = far(i) + c * (w + w[i])
        g[i] = 0.0
        return g

    chosen = list(start) if start is not None else [min(range(n), key=lambda i: (-w[i], ids[i]))]
    columns = {i: gain(i) for i in chosen}
    total = sum(columns.values())
    while len(chosen) < k:  # the insertion greedy: the point of greatest gain to those chosen
        free = np.setdiff1d(np.arange(n), chosen)
        top = free[total[free] == total[free].max()]
        best = top[ids[top].argmin()]
        columns[int(best)] = gain(int(best))
        total = total + columns[int(best)]
        chosen.append(int(best))
    most = math.ceil(k * math.log(2 / eps)) if rule == "rounds" else 10_000
    for _ in range(most):
        outside = np.ones(n, bool)
        outside[chosen] = False
        free, best = np.flatnonzero(outside), (1e-12, None, None)
        for q in chosen:
            change = total[free] - columns[q][free] - total[q]
            top = np.flatnonzero(change == change.max())
            p = int(top[ids[free[top]].argmin()])
            if change[p] > best[0]:
                best = (float(change[p]), int(free[p]), q)
        if best[1] is None:
            break
        _, p, q = best
        columns[p] = gain(p)
        total = total + columns[p] - columns.pop(q)
        chosen[chosen.index(q)] = p
    return chosen


def msd_local_search(points: DataFrame, k: int, lam: float, eps: float = 0.1, ps: PointSpec = XY, rule: str = "rounds", by: tuple[str, ...] = ()) -> DataFrame:
    """Swap search over all points, in one task: of one set in up to three dimensions only the outer points go there, which
    all starts and exchanges come from; groups, and points of more dimensions, go as a whole and must be bounded."""
    if not by and ps.d <= 3:
        points = outer_points(points, ps, k + 1)
    return picks(points, ps, lambda i, x, w: swap_search(i, x, w, k, lam, eps, rule=rule), by)


def msd_swap_rounds(points: DataFrame, k: int, lam: float, eps: float = 0.1, ps: PointSpec = XY, start: DataFrame | None = None) -> DataFrame:
    """Swap search over a set of any size: each round is one pass that compares all points with the k chosen ones, held
    in the plan as literals, and brings back the best exchange, one row. It ends when none improves, or after
    k ln(2 / eps) exchanges. start: the k points to begin with, those of the direction net by default."""
    start = [r.asDict() for r in (msd_offline(points, k, lam, min(eps, 0.4), ps) if start is None else start).select(*ps.columns).collect()]  # k rows
    c, coords = share(lam, k), ps.coords

    def far(a: dict, b: dict) -> float:
        return math.sqrt(sum((a[q] - b[q]) ** 2 for q in coords))

    for _ in range(math.ceil(k * math.log(2 / eps))):
        if len(start) < k or k < 2:
            break
        own = {s[ps.id]: sum(far(s, t) + c * (s[ps.weight] + t[ps.weight]) for t in start if t is not s) for s in start}
        gains = [F.sqrt(ps.dist2_to(s)) + F.lit(c) * (F.col(ps.weight) + F.lit(float(s[ps.weight]))) for s in start]
        with_gains = points.filter(~F.col(ps.id).isin([s[ps.id] for s in start])).select(*ps.columns, *(g.alias(f"_g{q}") for q, g in enumerate(gains)))
        total = sum((F.col(f"_g{q}") for q in range(1, k)), F.col("_g0"))
        changes = F.array(*(F.struct((total - F.col(f"_g{q}") - F.lit(own[s[ps.id]])).alias("change"), F.lit(-q).alias("out")) for q, s in enumerate(start)))
        best = with_gains.select(*ps.columns, F.array_max(changes).alias("b")).agg(F.max_by(F.struct(*ps.columns, "b"), F.struct("b.change", -F.col(ps.id))).alias("r")).first()["r"]
        if best is None or best["b"]["change"] <= 1e-12:
            break
        start[-best["b"]["out"]] = {q: best[q] for q in ps.columns}
    rows = [(r + 1, *(s[q] for q in ps.columns)) for r, s in enumerate(start)]
    kinds = dict(points.dtypes)
    return points.sparkSession.createDataFrame(rows, ", ".join(["rank int", *(f"{q} {kinds[q]}" for q in ps.columns)]))
