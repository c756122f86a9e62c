"""Directions, cells, codes and dyadic ranges: the arithmetic that methods and indexes share."""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce
from itertools import product
from operator import add

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class PointSpec:
    """Which columns of a frame are the coordinates, the weight and the id of a point."""

    coords: tuple[str, ...] = ("x0", "x1")
    weight: str = "w"
    id: str = "pid"

    @property
    def d(self) -> int:
        return len(self.coords)

    @property
    def columns(self) -> list[str]:
        return [self.id, *self.coords, self.weight]

    def dist2(self, a: str, b: str) -> Column:
        """Squared distance of two frames' points, in one fixed order of operations."""
        return reduce(add, ((F.col(f"{a}.{c}") - F.col(f"{b}.{c}")) * (F.col(f"{a}.{c}") - F.col(f"{b}.{c}")) for c in self.coords))

    def dist2_to(self, point: dict) -> Column:
        return reduce(add, ((F.col(c) - F.lit(float(point[c]))) * (F.col(c) - F.lit(float(point[c]))) for c in self.coords))

    def within(self, box: list[tuple[float, float]]) -> Column:
        """Closed box, as comparisons that reach the Parquet scan."""
        return reduce(lambda p, q: p & q, ((F.col(c) >= float(lo)) & (F.col(c) <= float(hi)) for c, (lo, hi) in zip(self.coords, box, strict=True)))


def net_angle(eps: float) -> float:
    return math.acos(1 / (1 + eps))


def direction_net(d: int, eps: float) -> np.ndarray:
    """Unit vectors, closed under negation, one within net_angle(eps) of any direction; row r is opposed by opposite(r)."""
    if not 0 < eps < 1:
        raise ValueError("eps must lie in (0, 1)")
    if d == 1:
        return np.array([[1.0], [-1.0]])
    angle = net_angle(eps)
    if d == 2:
        m = 2 * math.ceil(math.pi / (2 * angle))
        half = [(math.cos(2 * math.pi * j / m), math.sin(2 * math.pi * j / m)) for j in range(m // 2)]
    else:
        # centres of a lattice on half of the cube's faces; a face lies at distance 1, so a chord of sin(angle) will do
        m = math.ceil(math.sqrt(d - 1) / math.sin(angle))
        ticks = [(2 * k + 1) / m - 1 for k in range(m)]
        half = []
        for axis in range(d):
            for rest in product(ticks, repeat=d - 1):
                v = np.insert(np.array(rest), axis, 1.0)
                half.append(tuple(v / np.linalg.norm(v)))
    half = np.array(half)
    return np.concatenate([half, -half])


def opposite(r: int, net: np.ndarray) -> int:
    return (r + len(net) // 2) % len(net)


def cell_index(c: str | Column, side: float, origin: float = 0.0) -> Column:
    """Half-open cells: the number of the one that holds the coordinate."""
    return F.floor(((F.col(c) if isinstance(c, str) else c) - F.lit(float(origin))) / F.lit(float(side)))


def morton(indices: list[Column], bits: int) -> Column:
    """Interleaved bits of non-negative cell numbers, so that a cell's children are one range of codes."""
    code = F.lit(0).cast("bigint")
    for b in range(bits):
        for k, index in enumerate(indices):
            bit = F.shiftright(index.cast("bigint"), b).bitwiseAND(F.lit(1).cast("bigint"))
            code = code.bitwiseOR(F.shiftleft(bit, b * len(indices) + k))
    return code


def dyadic_split(lo: int, hi: int) -> list[tuple[int, int]]:
    """Level and index of the aligned blocks that tile [lo, hi)."""
    out, level = [], 0
    while lo < hi:
        if lo & 1:
            out.append((level, lo))
            lo += 1
        if hi & 1:
            hi -= 1
            out.append((level, hi))
        lo, hi, level = lo >> 1, hi >> 1, level + 1
    return out


def cells_of_ball(centre: tuple[float, ...], radius: float, side: float) -> set[tuple[int, ...]]:
    """Half-open cells that meet the closed ball."""
    spans = [range(math.floor((c - radius) / side), math.floor((c + radius) / side) + 1) for c in centre]
    out = set()
    for cell in product(*spans):
        near = sum(max(0.0, i * side - c, c - (i + 1) * side) ** 2 for i, c in zip(cell, centre, strict=True))
        if near <= radius * radius:
            out.add(cell)
    return out
