"""Range queries: each box's own cells keep the ratio, and an index opens only what a batch touches."""

from __future__ import annotations

import shutil
from pathlib import Path

import numpy as np
import pytest

from diversek.functions.geometry import PointSpec
from diversek.operators.baselines import exact
from diversek.plans import ranges
from diversek.sources import points as src

XY = PointSpec()


def frame(spark, x, w):
    return spark.createDataFrame([(i, *map(float, p), float(v)) for i, (p, v) in enumerate(zip(x, w, strict=True))], "pid bigint, x0 double, x1 double, w double")


def pair(x):
    d = np.sqrt(((x[:, None] - x[None]) ** 2).sum(axis=2))
    return d[np.triu_indices(len(x), 1)]


def test_a_cluster_in_a_large_box_keeps_the_ratio(spark):
    rng = np.random.default_rng(1)
    x, w = 100 + rng.uniform(0, 0.5, (60, 2)), rng.uniform(0, 1, 60)
    got = ranges.mmd_range(frame(spark, x, w), [ranges.Query(1, ((0.0, 1000.0), (0.0, 1000.0)))], 3, 0.0, 0.1).toPandas()
    best = exact(np.arange(60), x, w, 3, "mmd")[0]
    assert len(got) == 3 and pair(got[["x0", "x1"]].to_numpy()).min() >= 0.4 * best


@pytest.mark.parametrize("lam", [0.0, 0.5, 10.0])
def test_ratios_in_many_boxes_of_clustered_points(spark, lam):
    rng = np.random.default_rng(2)
    centres = rng.uniform(0, 100, (12, 2))
    x = np.concatenate([c + rng.normal(0, 0.2, (9, 2)) for c in centres] + [rng.uniform(0, 100, (30, 2))])
    w = rng.integers(0, 6, len(x)).astype(float)
    queries = []
    for q in range(200):
        lo = rng.uniform(0, 90, 2)
        side = rng.choice([2.0, 15.0, 40.0])
        inside = ((x >= lo) & (x <= lo + side)).all(axis=1)
        if 4 <= inside.sum() <= 22:
            queries.append(ranges.Query(q, tuple((float(a), float(a + side)) for a in lo)))
    assert len(queries) > 25
    index, eps = ranges.RangeIndex.build(frame(spark, x, w), 64), 0.3
    msd = ranges.msd_range(index, queries, 3, lam, eps).toPandas()
    mmd = ranges.mmd_range(index, queries, 3, lam, eps).toPandas()
    for q in queries:
        inside = np.flatnonzero(np.all([(x[:, a] >= lo) & (x[:, a] <= hi) for a, (lo, hi) in enumerate(q.box)], axis=0))
        own = mmd[mmd["qid"] == q.qid]
        assert set(own["pid"]) <= set(inside) and len(own) == 3
        best = exact(inside, x[inside], w[inside], 3, "mmd", lam)[0]
        assert pair(own[["x0", "x1"]].to_numpy()).min() + lam * own["w"].min() >= (0.5 - eps) * best - 1e-9
        own = msd[msd["qid"] == q.qid]
        best = exact(inside, x[inside], w[inside], 3, "msd", lam)[0]
        assert pair(own[["x0", "x1"]].to_numpy()).sum() + lam * own["w"].sum() >= (0.5 - eps) * best - 1e-9


def test_an_index_opens_only_the_folders_that_are_touched(spark, tmp_path):
    points = src.p_part(spark, "/root/testdata/sf0.001")
    box = ranges.Query(7, ((10.0, 20.0), (910.0, 930.0)))
    index = ranges.RangeIndex.build(points, 64, path=str(tmp_path / "index"))
    want = sorted(map(tuple, ranges.in_ranges(points, [box]).collect()))
    assert want and sorted(map(tuple, index.inside([box]).collect())) == want
    assert "PartitionFilters: [" in index.inside([box])._jdf.queryExecution().toString()
    touched, folders = set(index.touched(box.box)), list(Path(index.path, "points").glob("part=*"))
    assert len(folders) > len(touched)
    for folder in folders:  # what is not touched may as well be gone
        if int(folder.name.split("=")[1]) not in touched:
            shutil.rmtree(folder)
    again = ranges.RangeIndex(spark, index.path)
    assert sorted(map(tuple, again.inside([box]).collect())) == want


def test_each_boxs_side_is_its_own_sets(spark):
    from diversek.plans import pyramid

    points = src.p_part(spark, "/root/testdata/sf0.001")
    queries = [ranges.Query(1, ((1.0, 50.0), (900.0, 1000.0))), ranges.Query(2, ((1.0, 9.0), (900.0, 905.0))), ranges.Query(3, ((200.0, 300.0), (0.0, 1.0)))]
    sides = ranges.choose_sides(ranges.in_ranges(points, queries), 3, 0.4)
    assert set(sides) == {1, 2} and sides[1] == pyramid.choose_side(points, 3, 0.4) and sides[2][1] < sides[1][1]
