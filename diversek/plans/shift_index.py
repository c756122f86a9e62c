"""Indexes over shifted grids: tables of sizes for dyadic blocks of cells and for the slabs at a range's borders.

In one dimension a query is cut into a left and a right slab within cells and a run of whole cells, which a handful of
dyadic blocks tile; in two dimensions into whole cells (blocks by x, then by y) and four borders. Keys of blocks are
absolute (cell >> level), so a query's keys are arithmetic and absent blocks are empty.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import PointSpec, dyadic_split
from ..operators import shifted
from ..operators.shared import cut, scratch

LINE = PointSpec(("x0",))
XY = PointSpec()


def grown(lo: float, hi: float, delta: float, r: int) -> tuple[int, int]:
    """The smallest run [a, b) of fine cells (1 / r of delta) that holds the interval; at most a fine cell more a side."""
    a = math.floor(lo / delta * r)
    b = math.floor(hi / delta * r) + 1
    return a, b


def geometric_sizes(n: int, eps: float) -> list[int]:
    out, i = {0, 1}, 0
    while (s := math.floor((1 + eps) ** i)) < n:
        out.add(s)
        i += 1
    return sorted(out | {n})


def thinned(table: shifted.Table, eps: float) -> list[tuple[int, float, tuple[int, ...]]]:
    """Entries of geometric sizes only, as size, weight, picks."""
    return [(s, *table[s]) for s in geometric_sizes(len(table) - 1, eps) if s < len(table)]


class ShiftIndex:
    """k, delta and eps are fixed when it is built. geometric=True keeps sizes (1 + eps)^i only: k comes with the query,
    which may then return up to (1 + eps) k points. borders: "precomputed" slabs (small data), or "on_demand", from the
    points of the border cells."""

    def __init__(self, spark, path: str, k: int, delta: float, eps: float, ps: PointSpec, geometric: bool, borders: str):
        self.spark, self.path, self.k, self.delta, self.eps, self.ps, self.geometric, self.borders = spark, path, k, delta, eps, ps, geometric, borders
        self.r = shifted.grids(eps, ps.d)

    @classmethod
    def build(cls, points: DataFrame, k: int, delta: float, eps: float, ps: PointSpec = LINE, geometric: bool = False, borders: str = "on_demand", path: str | None = None) -> ShiftIndex:
        spark, d = points.sparkSession, ps.d
        own = cls(spark, path or scratch(spark, "shift-index"), k, delta, eps, ps, geometric, borders)
        grid, cell = [f"g{q}" for q in range(d)], [f"c{q}" for q in range(d)]
        placed = cut(shifted.shift_explode(points, eps, delta, ps), "placed")
        placed.repartitionByRange(*grid, *cell).sortWithinPartitions(*grid, *cell).write.mode("overwrite").parquet(f"{own.path}/points")
        size = own.sizes(placed, k)
        leaves = cut(shifted.cell_tables(placed, size, delta, ps, [*grid, *cell]), "leaves")
        nodes = leaves.select(*grid, *(F.lit(0).alias(f"l{q}") for q in range(d)), *cell, "tbl")
        spans = placed.agg(*(F.max(F.abs(c)).alias(c) for c in cell)).first()
        # one axis after another: blocks of a level are merged from pairs of the level below, until one block is left
        for axis in range(d):
            level, grown_nodes = nodes, [nodes]
            top = max(1, int(spans[cell[axis]] or 0)).bit_length() + 1
            for lv in range(1, top + 1):
                up = level.withColumn(f"c{axis}", F.shiftright(F.col(f"c{axis}"), 1)).withColumn(f"l{axis}", F.lit(lv))
                keys = [*grid, *(f"l{q}" for q in range(d)), *cell]
                level = cut(_pairs(up, size, keys), "level")
                grown_nodes.append(level)
            nodes = grown_nodes[0]
            for more in grown_nodes[1:]:
                nodes = nodes.unionByName(more)
            nodes = cut(nodes, "nodes")
        kept = nodes
        if geometric:
            kept = nodes.withColumn("tbl", _geometric(F.col("tbl"), eps))
        kept.write.mode("overwrite").partitionBy(*grid).parquet(f"{own.path}/nodes")
        if borders == "precomputed" and d == 1:
            own._slabs(placed, size).write.mode("overwrite").partitionBy(*grid).parquet(f"{own.path}/slabs")
        return own

    def sizes(self, placed: DataFrame, k: int) -> int:
        """The table sizes to compute: k, or all there can be for geometric tables."""
        return k if not self.geometric else int(placed.select(self.ps.id).distinct().count())

    def _slabs(self, placed: DataFrame, k: int) -> DataFrame:
        """g0, c0, a, b, tbl: every run [a, b) of fine cells within a cell, up to its fine cells' number r^2."""
        r, delta, geometric, eps = self.r, self.delta, self.geometric, self.eps

        def run(pdf: pd.DataFrame) -> pd.DataFrame:
            g, c = int(pdf["g0"].iloc[0]), int(pdf["c0"].iloc[0])
            start = (g + c * r) * r
            fine = np.floor(pdf["x0"].to_numpy() / delta * r).astype(int) - start
            out = []
            for a in range(r * r):
                for b in range(a + 1, r * r + 1):
                    some = (fine >= a) & (fine < b)
                    if some.any():
                        own = pdf[some]
                        table = shifted.cell_table(own["pid"].to_numpy(), own[["x0"]].to_numpy(), own["w"].to_numpy(), k, delta)
                        out.append({"g0": g, "c0": c, "a": start + a, "b": start + b, "tbl": shifted.rows_of(table)})
            return pd.DataFrame(out, columns=["g0", "c0", "a", "b", "tbl"])

        slabs = placed.groupBy("g0", "c0").applyInPandas(run, f"g0 int, c0 bigint, a bigint, b bigint, tbl {shifted.TBL}")
        return slabs.withColumn("tbl", _geometric(F.col("tbl"), eps)) if geometric else slabs

    def nodes(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/nodes")

    def points(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/points")

    def stored(self) -> DataFrame:
        """rows and entries of the index: its space."""
        parts = [self.nodes().select("tbl")]
        if self.borders == "precomputed" and self.ps.d == 1:
            parts.append(self.spark.read.parquet(f"{self.path}/slabs").select("tbl"))
        whole = parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1])
        return whole.agg(F.count("*").alias("rows"), F.sum(F.size("tbl")).alias("entries"))

    def query(self, box: list[tuple[float, float]], k: int | None = None) -> DataFrame:
        """grid.., weight, picks of the best grid: a set of at least 1 - eps of the optimum in the box, which may reach
        eps * delta out of it."""
        k, d, r, delta = k or self.k, self.ps.d, self.r, self.delta
        if k > self.k and not self.geometric:
            raise ValueError("k is above the index's k")
        budget = math.floor((1 + self.eps) * k) if self.geometric else k
        fine = [grown(lo, hi, delta, r) for lo, hi in box]
        keys, shapes = [], []
        for combo in np.ndindex(*([r] * d)):
            spans = []
            for axis, (a, b) in enumerate(fine):
                g = combo[axis]
                first, last = (a - g * r) // (r * r), (b - 1 - g * r) // (r * r)
                whole_from = first if (g + first * r) * r == a else first + 1
                whole_to = last + 1 if (g + (last + 1) * r) * r == b else last
                spans.append((first, last, whole_from, max(whole_from, whole_to)))
            shapes.append((combo, spans))
            blocks = [[(lv, i) for lv, i in dyadic_split_signed(s[2], s[3])] for s in spans]
            for at in np.ndindex(*(len(b) for b in blocks)):
                chosen = [blocks[axis][i] for axis, i in enumerate(at)]
                keys.append((*map(int, combo), *(int(c[0]) for c in chosen), *(int(c[1]) for c in chosen)))
        grid, cell = [f"g{q}" for q in range(d)], [f"c{q}" for q in range(d)]
        levels = [f"l{q}" for q in range(d)]
        shape = ", ".join([*(f"{g} int" for g in grid), *(f"{lv} int" for lv in levels), *(f"{c} bigint" for c in cell)])
        wanted = F.broadcast(self.spark.createDataFrame(keys, shape))  # r^d log^d keys
        centre = self.nodes().join(wanted, [*grid, *levels, *cell]).select(*grid, "tbl")
        pieces = centre.unionByName(self._border(fine, shapes, budget))
        weighed = _budgeted(pieces, budget, grid) if self.geometric else shifted.merged_tables(pieces, k, grid)
        best = F.element_at("tbl", -1)
        return weighed.select(*grid, best["wt"].alias("weight"), best["picks"].alias("picks")).orderBy(F.desc("weight"), *grid).limit(1)

    def pieces(self, box: list[tuple[float, float]]) -> DataFrame:
        """grid.., the grown box's kept points by piece (inner, then for each axis before_q and after_q) and in more than
        one: the pieces tile what a query adds up."""
        d, r, ps = self.ps.d, self.r, self.ps
        rows, fine = self.points(), [grown(lo, hi, self.delta, r) for lo, hi in box]
        counts, hits = {}, F.lit(0)
        inner = F.lit(True)
        for q, (c, (a, b)) in enumerate(zip(ps.coords, fine, strict=True)):
            at = F.floor(F.col(c) / F.lit(self.delta) * r)
            rows = rows.filter((at >= a) & (at < b))
            start = lambda cell, q=q: (F.col(f"g{q}") + cell * r) * r
            whole = (start(F.col(f"c{q}")) >= a) & (start(F.col(f"c{q}") + 1) <= b)
            # a clipped cell belongs to the first axis that clips it
            for name, here in ((f"before_{q}", start(F.col(f"c{q}")) < a), (f"after_{q}", (start(F.col(f"c{q}")) >= a) & (start(F.col(f"c{q}") + 1) > b))):
                counts[name] = inner & here
            inner = inner & whole
        counts["inner"] = inner
        for piece in counts.values():
            hits = hits + piece.cast("int")
        made = [F.count(F.when(piece, 1)).alias(name) for name, piece in counts.items()]
        return rows.groupBy(*(f"g{q}" for q in range(d))).agg(F.count("*").alias("n"), F.count(F.when(hits != 1, 1)).alias("not_once"), *made)

    def _border(self, fine, shapes, k: int) -> DataFrame:
        d, r, ps = self.ps.d, self.r, self.ps
        grid, cell = [f"g{q}" for q in range(d)], [f"c{q}" for q in range(d)]
        if d == 1 and self.borders == "precomputed":
            wanted = []
            for (g,), [(first, last, whole_from, whole_to)] in shapes:
                a, b = fine[0]
                for c in {first, last}:
                    if not whole_from <= c < whole_to:
                        start = (g + c * r) * r
                        wanted.append((int(g), int(c), max(a, start), min(b, start + r * r)))
            slabs = self.spark.read.parquet(f"{self.path}/slabs")
            # a run within a cell ends where its last kept points do: the stored run of the same fine cells
            rows = F.broadcast(self.spark.createDataFrame(wanted or [(-1, 0, 0, 0)], "g0 int, c0 bigint, a bigint, b bigint"))
            return slabs.join(rows, ["g0", "c0", "a", "b"]).select("g0", "tbl")
        inside = F.lit(True)
        rows = self.points()
        for c, (a, b) in zip(ps.coords, fine, strict=True):
            at = F.floor(F.col(c) / F.lit(self.delta) * r)
            inside = inside & (at >= a) & (at < b)
        whole = [(*map(int, combo), *(int(x) for s in spans for x in (s[2], s[3]))) for combo, spans in shapes]
        frame = F.broadcast(self.spark.createDataFrame(whole, ", ".join([*(f"{g} int" for g in grid), *(f"from{q} bigint, to{q} bigint" for q in range(d))])))
        joined = rows.filter(inside).join(frame, grid)
        centre = F.lit(True)
        for q in range(d):
            centre = centre & (F.col(f"c{q}") >= F.col(f"from{q}")) & (F.col(f"c{q}") < F.col(f"to{q}"))
        # clipped cells are apart as whole ones are
        return shifted.cell_tables(joined.filter(~centre).select(*rows.columns), k, self.delta, ps, [*grid, *cell]).select(*grid, "tbl")


def dyadic_split_signed(lo: int, hi: int) -> list[tuple[int, int]]:
    """dyadic_split for runs on either side of zero."""
    if lo >= hi:
        return []
    if lo >= 0:
        return dyadic_split(lo, hi)
    if hi <= 0:
        return [(lv, -i - 1) for lv, i in dyadic_split(-hi, -lo)]
    return dyadic_split_signed(lo, 0) + dyadic_split(0, hi)


def _pairs(rows: DataFrame, k: int, keys: list[str]) -> DataFrame:
    """Two tables at most for each key, merged."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        out = pdf.iloc[[0]].copy()
        out["tbl"] = [shifted.rows_of(shifted.merge_all([shifted.table_of(t) for t in pdf["tbl"]], k))]
        return out[[*keys, "tbl"]]

    kinds = dict(rows.dtypes)
    return rows.select(*keys, "tbl").groupBy(*keys).applyInPandas(run, ", ".join(f"{q} {kinds[q]}" for q in keys) + f", tbl {shifted.TBL}")


def _geometric(tbl, eps: float):
    """Only the entries whose size is floor((1 + eps)^i), or the last."""
    keep = lambda i: (i <= 1) | (F.floor(F.pow(F.lit(1 + eps), F.ceil(F.log(i.cast("double")) / math.log(1 + eps) - 1e-9))) == i)
    return F.filter(tbl, lambda e, i: keep(i) | (i == F.size(tbl) - 1))


def _budgeted(pieces: DataFrame, budget: int, grid: list[str]) -> DataFrame:
    """Tables of some sizes only, merged under the budget: each part takes a stored size."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        best: dict[int, tuple[float, tuple[int, ...]]] = {0: (0.0, ())}
        for table in pdf["tbl"]:
            entries = shifted.table_of(table)
            new = dict(best)
            for used, (value, chosen) in best.items():
                for weight, own in entries:
                    size = used + len(own)
                    if size <= budget and value + weight > new.get(size, (-1.0, ()))[0]:
                        new[size] = (value + weight, chosen + own)
            best = new
        value, chosen = max(best.values(), key=lambda e: e[0])
        return pd.DataFrame([{**{g: pdf[g].iloc[0] for g in grid}, "tbl": shifted.rows_of([(value, chosen)])}])

    kinds = dict(pieces.dtypes)
    return pieces.groupBy(*grid).applyInPandas(run, ", ".join(f"{g} {kinds[g]}" for g in grid) + f", tbl {shifted.TBL}")
