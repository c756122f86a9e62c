"""The SQL surface: functions, aggregates and table functions that can be registered in a session."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from . import geometry


def l2(x0: pd.Series, y0: pd.Series, x1: pd.Series, y1: pd.Series) -> pd.Series:
    return ((x0 - y0) ** 2 + (x1 - y1) ** 2) ** 0.5


def jaccard(a: pd.Series, b: pd.Series) -> pd.Series:
    """Of two columns of word arrays."""
    return pd.Series([len(set(p) & set(q)) / max(1, len(set(p) | set(q))) for p, q in zip(a, b, strict=True)])


def spread(x0: pd.Series, x1: pd.Series) -> float:
    """Sum of pairwise distances of a small group."""
    import numpy as np

    x = np.stack([x0.to_numpy(float), x1.to_numpy(float)], axis=1)
    return float(np.sqrt(((x[:, None] - x[None]) ** 2).sum(axis=2)).sum() / 2)


def diverse_topk(pid: pd.Series, x0: pd.Series, x1: pd.Series, w: pd.Series, k: pd.Series, delta: pd.Series) -> list[int]:
    """The greedy's picks of a group, in order; the group is one task's, so it must be one that fits."""
    from ..operators.cdt import greedy_local

    ids = pid.to_numpy()
    return [int(ids[i]) for i in greedy_local(ids, pd.concat([x0, x1], axis=1).to_numpy(float), w.to_numpy(float), int(k.iloc[0]), float(delta.iloc[0]))]


def merge_tables(a: pd.Series, b: pd.Series, k: pd.Series) -> pd.Series:
    """Of two columns of weights by size the best weight of every size up to k from both together."""
    from ..operators.shifted import merge

    return pd.Series([[v for v, _ in merge([(float(v), ()) for v in p], [(float(v), ()) for v in q], int(n))] for p, q, n in zip(a, b, k, strict=True)])


class DyadicSplit:
    shape = "level int, idx bigint"

    def eval(self, lo: int, hi: int):
        yield from geometry.dyadic_split(lo, hi)


class CoverCells:
    shape = "c0 bigint, c1 bigint"

    def eval(self, x0: float, x1: float, radius: float, side: float):
        yield from sorted(geometry.cells_of_ball((x0, x1), radius, side))


class DirectionNet:
    shape = "uid int, opp int, u0 double, u1 double"

    def eval(self, eps: float):
        net = geometry.direction_net(2, eps)
        for r, u in enumerate(net):
            yield r, geometry.opposite(r, net), float(u[0]), float(u[1])


class ShiftCells:
    shape = "grid int, cell bigint"

    def eval(self, x: float, delta: float, eps: float):
        import math

        r = math.ceil(1 / eps - 1e-12)
        for g in range(r):
            c = math.floor((x / delta - g) / r)
            if x / delta - (g + c * r) >= 1:
                yield g, c


def register(spark: SparkSession) -> None:
    """Registers all of them in the session, under their SQL names."""
    for function in (l2, jaccard, spread):
        spark.udf.register(function.__name__, pandas_udf(function, "double"))
    spark.udf.register("diverse_topk", pandas_udf(diverse_topk, "array<bigint>"))
    spark.udf.register("merge_tables", pandas_udf(merge_tables, "array<double>"))
    for name, table in (("dyadic_split", DyadicSplit), ("cover_cells", CoverCells), ("direction_net", DirectionNet), ("shift_cells", ShiftCells)):
        spark.udtf.register(name, udtf(table, returnType=table.shape))
