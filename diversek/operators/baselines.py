"""The baselines: farthest-first, insertion greedy, farthest pairs, random sets, and exact solvers for small inputs."""

from __future__ import annotations

import math
from bisect import bisect, insort
from collections.abc import Callable
from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import PointSpec
from .shared import cut
from .solve import heaviest, picks

XY = PointSpec()


def farthest_first_order(ids: np.ndarray, x: np.ndarray, k: int, start: int | None = None) -> tuple[list[int], float]:
    """Positions of k points, each the farthest from those before it (ties to lower ids), and the radius they cover."""
    first = int(np.argmin(ids)) if start is None else start
    chosen, near = [first], np.sqrt(((x - x[first]) ** 2).sum(axis=1))
    while len(chosen) < min(k, len(ids)):
        free = near.copy()
        free[chosen] = -1
        far = np.flatnonzero(free == free.max())
        best = int(far[np.argmin(ids[far])])
        chosen.append(best)
        near = np.minimum(near, np.sqrt(((x - x[best]) ** 2).sum(axis=1)))
    return chosen, float(near.max()) if len(near) else 0.0


def farthest_first_passes(points: DataFrame, k: int, ps: PointSpec = XY) -> list[dict]:
    """The picks of farthest_first_order() among any number of points: for each a pass, of which a row a task comes back."""
    first = points.orderBy(ps.id).limit(1).select(*ps.columns).collect()
    chosen, coords, kinds = [r.asDict() for r in first], list(ps.coords), dict(points.dtypes)
    shape = ", ".join(f"{c} {kinds[c]}" for c in ps.columns) + ", _near double"
    while chosen and len(chosen) < k:
        gone, places = np.array([c[ps.id] for c in chosen]), np.array([[c[q] for q in coords] for c in chosen], float)

        def farthest(batches, gone=gone, places=places):
            best = None
            for b in batches:
                b = b[~b[ps.id].isin(gone)]
                if not len(b):
                    continue
                x, near = b[coords].to_numpy(float), math.inf
                for p in places:
                    near = np.minimum(near, np.sqrt(((x - p) ** 2).sum(axis=1)))
                top = b.assign(_near=near)[near == near.max()].nsmallest(1, ps.id)
                best = top if best is None else pd.concat([best, top]).sort_values(["_near", ps.id], ascending=[False, True]).head(1)
            if best is not None:
                yield best

        found = [r.asDict() for r in points.select(*ps.columns).mapInPandas(farthest, shape).collect()]
        if not found:
            break
        top = max(found, key=lambda r: (r["_near"], -r[ps.id]))
        chosen.append({c: top[c] for c in ps.columns})
    return chosen


def _grown(points: DataFrame, k: int, ps: PointSpec, first: dict, score) -> DataFrame:
    """k picks, one pass each: every pass compares all points with the picks so far, which stand in the plan."""
    chosen = [first]
    while len(chosen) < k:
        free = points.filter(~F.col(ps.id).isin([c[ps.id] for c in chosen]))
        row = free.agg(F.max_by(F.struct(*ps.columns), F.struct(score(chosen).alias("s"), (-F.col(ps.id)).alias("n"))).alias("b")).first()["b"]
        if row is None:
            break
        chosen.append(row.asDict())
    kinds = dict(points.dtypes)
    return points.sparkSession.createDataFrame([(r + 1, *(c[q] for q in ps.columns)) for r, c in enumerate(chosen)], ", ".join(["rank int", *(f"{q} {kinds[q]}" for q in ps.columns)]))


def farthest_first(points: DataFrame, k: int, ps: PointSpec = XY) -> DataFrame:
    """From the least id on, the point farthest from the picks: k passes of one comparison a pick."""
    first = points.orderBy(ps.id).limit(1).first()
    return points.select(F.lit(1).alias("rank"), *ps.columns).limit(0) if first is None else _grown(points, k, ps, first.asDict(), lambda chosen: F.least(*(ps.dist2_to(c) for c in chosen)) if len(chosen) > 1 else ps.dist2_to(chosen[0]))


def greedy_insert(points: DataFrame, k: int, lam: float = 0.0, ps: PointSpec = XY) -> DataFrame:
    """From the heaviest point on, the one with the greatest sum of distances to the picks and shared weight."""
    first = heaviest(points, ps, 1).first()
    c = lam / (k - 1) if k > 1 else 0.0

    def score(chosen):
        total = F.lit(c * len(chosen)) * F.col(ps.weight)
        for p in chosen:
            total = total + F.sqrt(ps.dist2_to(p))
        return total

    return points.select(F.lit(1).alias("rank"), *ps.columns).limit(0) if first is None else _grown(points, k, ps, first.asDict(), score)


def blocks_of(points: DataFrame, ps: PointSpec, rows: int, by: list[str]) -> DataFrame:
    """Every couple of blocks (i <= j) with the points of both: the columns of by, i, j, side (0 or 1) and the point.

    Each point goes to as many couples as there are blocks, about the root of all couples."""
    count = max(1, -(-points.count() // rows))
    own = F.pmod(F.xxhash64(ps.id), F.lit(count)).cast("int")
    dealt = points.select(*by, *ps.columns).withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(count - 1))))
    sides = F.when(F.col("own") == F.col("other"), F.array(F.lit(0))).otherwise(F.array((F.col("own") > F.col("other")).cast("int")))
    return dealt.withColumns({"i": F.least("own", "other"), "j": F.greatest("own", "other"), "side": F.explode(sides)}).drop("own", "other")


def best_pair(points: DataFrame, value: Callable[[np.ndarray, np.ndarray, np.ndarray], np.ndarray], ps: PointSpec = XY, rows: int = 4096) -> dict | None:
    """The pair of greatest value(d2, wa, wb) (ties to lower ids; -inf: no pair), one task for each couple of blocks:
    a, b (points, a's id the lower), value; None if there is no pair."""
    coords = list(ps.coords)

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(ps.id, ignore_index=True)
        single = pdf["i"].iloc[0] == pdf["j"].iloc[0]
        left, right = (pdf, pdf) if single else (pdf[pdf["side"] == 0], pdf[pdf["side"] == 1])
        x, w, n = left[coords].to_numpy(float), left[ps.weight].to_numpy(float), left[ps.id].to_numpy()
        y, v, m = right[coords].to_numpy(float), right[ps.weight].to_numpy(float), right[ps.id].to_numpy()
        if not len(n) or not len(m):
            return pd.DataFrame([], columns=["value", "a", "b"])

        def most(own, weight, others, other_weight):
            """What a point can reach at most: the farthest corner of the others' box, their greatest weight."""
            corner = np.maximum(np.abs(own - others.min(axis=0)), np.abs(own - others.max(axis=0)))
            return value((corner**2).sum(axis=1) * (1 + 1e-12), weight, np.full(len(own), other_weight.max()))

        reach, back = most(x, w, y, v), most(y, v, x, w)
        order, best = np.argsort(-reach, kind="stable"), (-math.inf, 0, 0)
        for at in range(0, len(n), 256):
            # the points of the greatest reach come first; what cannot reach the best pair so far is passed over
            part = order[at : at + 256]
            part, able = part[reach[part] >= best[0]], np.flatnonzero(back >= best[0])
            if not len(part) or not len(able):
                break
            d2 = sum((x[part, q][:, None] - y[able, q][None]) ** 2 for q in range(x.shape[1]))
            got = value(d2, w[part][:, None], v[able][None])
            if single:
                got = np.where(n[part][:, None] != m[able][None], got, -math.inf)
            top = got.max(initial=-math.inf)
            if top == -math.inf:
                continue
            r, c = np.nonzero(got == top)
            a, b = np.minimum(n[part][r], m[able][c]), np.maximum(n[part][r], m[able][c])
            first = int(np.lexsort((b, a))[0])
            best = max(best, (float(top), -int(a[first]), -int(b[first])))
        return pd.DataFrame([{"value": best[0], "a": -best[1], "b": -best[2]}] if best[0] > -math.inf else [], columns=["value", "a", "b"])

    kind = dict(points.dtypes)[ps.id]
    found = blocks_of(points, ps, rows, []).groupBy("i", "j").applyInPandas(run, f"value double, a {kind}, b {kind}")
    top = found.agg(F.max(F.struct("value", (-F.col("a")).alias("a"), (-F.col("b")).alias("b"))).alias("m")).first()["m"]
    if top is None:
        return None
    both = {r[ps.id]: r.asDict() for r in points.filter(F.col(ps.id).isin([-top["a"], -top["b"]])).select(*ps.columns).collect()}  # two rows
    return {"a": both[-top["a"]], "b": both[-top["b"]], "value": top["value"]}


def greedy_pairs(points: DataFrame, k: int, lam: float, ps: PointSpec = XY) -> DataFrame:
    """Rounds of the exact farthest pair under the pair metric; a round is one pass over the couples of blocks.

    The baseline's work is the square of the points, whoever does it; no task holds more than two blocks."""
    c, chosen = lam / max(1, k - 1), []
    points = cut(points.select(*ps.columns), "pairs")  # the rounds look at them again and again
    while len(chosen) + 2 <= k:
        left = points.filter(~F.col(ps.id).isin([p[ps.id] for p in chosen])) if chosen else points
        pair = best_pair(left, lambda d2, wa, wb: np.sqrt(d2) + c * (wa + wb), ps)
        if pair is None:
            break
        chosen += [pair["a"], pair["b"]]
    if len(chosen) < k:
        left = points.filter(~F.col(ps.id).isin([p[ps.id] for p in chosen])) if chosen else points
        last = heaviest(left, ps, 1).first()
        chosen += [last.asDict()] if last else []
    kinds = dict(points.dtypes)
    return points.sparkSession.createDataFrame([(r + 1, *(p[q] for q in ps.columns)) for r, p in enumerate(chosen)], ", ".join(["rank int", *(f"{q} {kinds[q]}" for q in ps.columns)]))


def random_k(points: DataFrame, k: int, seed: int = 7, ps: PointSpec = XY) -> DataFrame:
    """k points by a hash of id and seed: the same rows for the same seed."""
    return points.orderBy(F.xxhash64(F.col(ps.id), F.lit(seed)), ps.id).limit(k)


def exact(ids: np.ndarray, x: np.ndarray, w: np.ndarray, k: int, kind: str, lam: float = 0.0, delta: float = 0.0) -> tuple[float, list[int]]:
    """The optimum by enumeration, for small sets. kind: "msd", "mmd" (exactly k) or "cdt" (at most k)."""
    d = np.sqrt(((x[:, None] - x[None]) ** 2).sum(axis=2))
    best = (-1.0, [])
    for size in range(1, k + 1) if kind == "cdt" else [min(k, len(ids))]:
        for s in combinations(range(len(ids)), size):
            pairs = d[np.ix_(s, s)][np.triu_indices(size, 1)]
            if kind == "cdt":
                if size > 1 and pairs.min() < delta:
                    continue
                value = float(w[list(s)].sum())
            elif kind == "msd":
                value = float(pairs.sum() + lam * w[list(s)].sum())
            else:
                value = float((pairs.min() if size > 1 else 0.0) + lam * w[list(s)].min())
            if value > best[0]:
                best = (value, list(s))
    return best


def exact_three_1d(ids: np.ndarray, x: np.ndarray, w: np.ndarray, kind: str, lam: float) -> tuple[float, list[int]]:
    """The optimum of three points on a line, "msd" or "mmd", among any number of them.

    The sum of the three distances is twice the outer one, so max-sum is one pass in order of place. For max-min the
    points come by falling weight: the last one has the least weight, and the outermost two with the point nearest to
    their middle are the farthest apart of those that came."""
    if len(ids) < 3:
        return exact(ids, x[:, None], w, 3, kind, lam)
    if kind == "msd":
        best = [(0.0, ()), (-math.inf, ()), (-math.inf, ()), (-math.inf, ())]
        for i in np.lexsort((ids, x)).tolist():
            for j, side in ((3, 2.0), (2, 0.0), (1, -2.0)):
                best[j] = max(best[j], (best[j - 1][0] + side * x[i] + lam * w[i], (*best[j - 1][1], i)), key=lambda e: e[0])
        return float(best[3][0]), list(best[3][1])
    places: list[tuple[float, int]] = []
    top = (-math.inf, [])
    for i in np.lexsort((ids, -w)).tolist():
        insort(places, (float(x[i]), i))
        if len(places) < 3:
            continue
        (low, a), (high, b) = places[0], places[-1]
        at = bisect(places, ((low + high) / 2, -1), 1, len(places) - 1)
        gap, mid = max((min(p - low, high - p), m) for p, m in places[max(1, at - 1) : min(len(places) - 1, at + 1)])
        if gap + lam * w[i] > top[0]:
            top = (float(gap + lam * w[i]), [a, mid, b])
    return top


def exact_cdt_1d(ids: np.ndarray, x: np.ndarray, w: np.ndarray, k: int, delta: float) -> tuple[float, list[int]]:
    """The optimum on a line: sorted points, best[j] over those that end at or before each, a step back of delta."""
    order = np.lexsort((ids, x))
    xs, ws = x[order], w[order]
    back = np.searchsorted(xs, xs - delta, "right")
    # floats: a neighbour at exactly delta counts as apart
    back = np.array([next((b for b in range(min(len(xs), int(p) + 1), 0, -1) if xs[i] - xs[b - 1] >= delta and b - 1 < i), 0) for i, p in enumerate(back)], int)
    value, take = np.zeros((k + 1, len(xs) + 1)), np.zeros((k + 1, len(xs) + 1), bool)
    for j in range(1, k + 1):
        for i in range(1, len(xs) + 1):
            with_ = value[j - 1, back[i - 1]] + ws[i - 1]
            take[j, i] = with_ > value[j, i - 1]
            value[j, i] = max(value[j, i - 1], with_)
    out, j, i = [], k, len(xs)
    while j and i:
        if take[j, i]:
            out.append(int(order[i - 1]))
            i, j = back[i - 1], j - 1
        else:
            i -= 1
    return float(value[k, len(xs)]), out[::-1]


def exact_pairs(points: DataFrame, lam: float, ps: PointSpec = XY, kind: str = "msd", delta: float = 0.0) -> DataFrame:
    """The exact pair (k = 2), one task for each couple of blocks: i, j, value."""
    value = {
        "msd": lambda d2, wa, wb: np.sqrt(d2) + lam * (wa + wb),
        "mmd": lambda d2, wa, wb: np.sqrt(d2) + lam * np.minimum(wa, wb),
        "cdt": lambda d2, wa, wb: np.where(d2 >= delta * delta, wa + wb, -math.inf),
    }[kind]
    pair = best_pair(cut(points.select(*ps.columns), "pairs"), value, ps)
    kind = dict(points.dtypes)[ps.id]
    return points.sparkSession.createDataFrame([(pair["a"][ps.id], pair["b"][ps.id], pair["value"])] if pair else [], f"i {kind}, j {kind}, value double")
