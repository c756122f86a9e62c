"""Which method and engine a query takes: the choices above Catalyst, made from counts and parameters."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.geometry import PointSpec
from ..operators import baselines, cdt, mmd, msd
from . import pyramid, ranges

LOCAL_CAP = 20_000
WINDOW_LIMIT = 1000
XY = PointSpec()


@dataclass(frozen=True)
class DiversePlan:
    method: str
    engine: str
    guarantee: str


def choose(problem: str, n: int, d: int, k: int, lam: float = 1.0, delta: float = 0.0, eps: float = 0.2, metric: str = "l2") -> DiversePlan:
    """problem: "msd", "mmd" or "cdt"; n: points in the range."""
    if k < 1 or eps <= 0 or lam < 0 or delta < 0:
        raise ValueError("k is 1 at least, eps positive, lam and delta not negative")
    if problem == "cdt":
        if delta == 0 or k == 1:
            return DiversePlan("topk", "sql", "exact")
        return DiversePlan("cdt_greedy", "sql", "0.5^O(d)") if k <= 64 and n <= LOCAL_CAP else DiversePlan("cdt_soft", "cells", "0.5^O(d), soft delta")
    if k == 1:
        return DiversePlan("topk", "sql", "exact")
    if metric != "l2" or d > 4:
        return DiversePlan("swap" if problem == "msd" else "farthest_first", "local" if n <= LOCAL_CAP else "rounds", "metric only")
    if problem == "msd":
        return DiversePlan("msd_offline", "sql" if k <= WINDOW_LIMIT and n <= 10_000_000 else "arrow", "0.5 - eps")
    # cells of the bound are used however many they are: the coreset is then as large as the points
    return DiversePlan("mmd_offline", "stream" if n <= LOCAL_CAP else "coreset", "0.5 - eps")


def diverse(points: DataFrame, problem: str, k: int, lam: float = 1.0, delta: float = 0.0, eps: float = 0.2, ps: PointSpec = XY, box: list[tuple[float, float]] | None = None) -> DataFrame:
    """rank and points by the chosen method, with its name and guarantee."""
    rows = points.filter(ps.within(box)) if box else points
    plan = choose(problem, rows.count(), ps.d, k, lam, delta, eps)
    if plan.method == "topk":
        from pyspark.sql import Window

        out = cdt.topk_range(rows, k, ps).withColumn("rank", F.row_number().over(Window.orderBy(F.desc(ps.weight), ps.id))).select("rank", *ps.columns)
    elif plan.method == "cdt_greedy":
        out = cdt.cdt_greedy(rows, k, delta, ps)
    elif plan.method == "cdt_soft":
        out = cdt.cdt_soft(rows, k, delta, eps, ps)
    elif plan.method == "msd_offline":
        out = msd.msd_offline(rows, k, lam, min(eps, 0.49), ps, plan.engine)
    elif plan.method == "swap":
        # a direction net is for few dimensions: the rounds begin with the insertion greedy, as the local search does
        out = msd.msd_local_search(rows, k, lam, eps, ps) if plan.engine == "local" else msd.msd_swap_rounds(rows, k, lam, eps, ps, baselines.greedy_insert(rows, k, lam, ps))
    elif plan.method == "farthest_first":
        out = baselines.farthest_first(rows, k, ps)
    elif plan.method != "mmd_offline":
        raise ValueError(f"no way to run {plan.method}")
    else:
        out = mmd.mmd_offline(rows, k, lam, min(eps, 0.49), ps, "stream" if plan.engine == "stream" else "coreset")
    return out.withColumn("method", F.lit(plan.method)).withColumn("guarantee", F.lit(plan.guarantee))


def diverse_sql(spark: SparkSession, statement: str, problem: str, k: int, ps: PointSpec = XY, **options) -> DataFrame:
    """diverse() for the points that a SELECT gives; its columns are those of ps, validated as point sets are."""
    from ..sources.points import points_from

    rows = spark.sql(statement)
    found = points_from(rows, ps.id, [F.col(c) for c in ps.coords], F.col(ps.weight))
    return diverse(found, problem, k, ps=PointSpec(tuple(f"x{q}" for q in range(ps.d))), **options)


__all__ = ["DiversePlan", "choose", "diverse", "diverse_sql", "pyramid", "ranges"]
