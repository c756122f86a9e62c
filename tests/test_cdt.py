"""Greedy, soft, shifted-grid and indexed answers for constrained diversity."""

from __future__ import annotations

import numpy as np
import pytest

from diversek.functions import geometry
from diversek.functions.geometry import PointSpec
from diversek.operators import cdt, shifted
from diversek.operators.baselines import exact, exact_cdt_1d
from diversek.plans.boxtree import BoxTree
from diversek.plans.shift_index import ShiftIndex, grown

LINE = PointSpec(("x0",))


def some(seed: int, n: int, d: int, span: float = 10):
    rng = np.random.default_rng(seed)
    return np.arange(1, n + 1), rng.uniform(0, span, (n, d)), rng.integers(1, 20, n).astype(float)


@pytest.mark.parametrize("d,share", [(1, 1 / 2), (2, 1 / 5)])
def test_greedy_against_the_optimum(d, share):
    for seed in range(10):
        ids, x, w = some(seed, 12, d)
        best = exact(ids, x, w, 4, "cdt", delta=2.0)[0]
        s = cdt.greedy_local(ids, x, w, 4, 2.0)
        assert w[s].sum() >= share * best
        assert all(np.linalg.norm(x[a] - x[b]) >= 2.0 for i, a in enumerate(s) for b in s[:i])


def test_c12_boundary_and_delta_zero():
    ids, x, w = np.arange(3), np.array([[0.0], [2.0], [5.0]]), np.array([3.0, 2.0, 1.0])
    assert cdt.greedy_local(ids, x, w, 3, 2.0) == [0, 1, 2]
    assert cdt.greedy_local(ids, x, w, 3, 2.0, "closed") == [0, 2]
    assert cdt.greedy_local(ids, x, w, 2, 0.0) == [0, 1]


@pytest.mark.parametrize("eps", [0.3, 0.5])
def test_soft_greedy_sandwich_and_trim(eps):
    for seed in range(5):
        ids, x, w = some(seed, 400, 2, 60)
        side = eps * 8 / 2**0.5
        whole = cdt.soft_rounds(ids, x, w, 6, 8.0, side)
        heads = {}
        for i in np.lexsort((ids, -w)).tolist():
            heads.setdefault(tuple(np.floor(x[i] / side)), i)
        few = np.array(sorted(heads.values(), key=lambda i: (-w[i], ids[i]))[: 5 * cdt.reach(eps, 2) + 1])
        assert [few[i] for i in cdt.soft_rounds(ids[few], x[few], w[few], 6, 8.0, side)] == whole
        assert all(np.linalg.norm(x[a] - x[b]) >= 8 for i, a in enumerate(whole) for b in whole[:i])
        if len(whole) < 6:
            assert (np.sqrt(((x[:, None] - x[whole][None]) ** 2).sum(axis=2)).min(axis=1) <= (1 + eps) * 8).all()
        tree = BoxTree(ids, x, w).soft_greedy(6, 8.0, eps)
        assert tree[0] == whole[0] and all(np.linalg.norm(x[a] - x[b]) >= 8 for i, a in enumerate(tree) for b in tree[:i])


def test_box_tree_cover_is_a_sandwich_and_a_partition():
    ids, x, w = some(4, 300, 2)
    tree = BoxTree(ids, x, w)
    for centre in x[:20]:
        inside, outside = tree.cover_ball(centre, 2.0, 0.6)
        members = np.concatenate([tree.nodes[u].members for u in inside])
        rest = np.concatenate([tree.nodes[u].members for u in outside]) if outside else np.zeros(0, int)
        assert sorted([*members, *rest]) == list(range(300))
        d = np.sqrt(((x - centre) ** 2).sum(axis=1))
        assert set(np.flatnonzero(d <= 2.0)) <= set(members.tolist()) and d[members].max() <= 2.6 + 1e-9


@pytest.mark.parametrize("lo,hi", [(3, 11), (0, 8), (5, 5), (1, 2), (0, 1)])
def test_dyadic_blocks_tile(lo, hi):
    got = sorted(v for lv, i in geometry.dyadic_split(lo, hi) for v in range(i << lv, (i + 1) << lv))
    assert got == list(range(lo, hi))


def test_c17_each_point_is_left_out_of_one_grid(spark):
    rows = [(i, v, float(i)) for i, v in enumerate([0.5, 1.5, 2.2, 3.1, 4.4, 5.0, 5.9, 7.5, -1.0, 0.0], 1)]
    points = spark.createDataFrame(rows, "pid bigint, x0 double, w double")
    counts = {r["pid"]: r["n"] for r in shifted.shift_explode(points, 1 / 3, 1.0, LINE).groupBy("pid").count().withColumnRenamed("count", "n").collect()}
    assert counts == {i: 2 for i in range(1, 11)}


def test_tables_merge_like_the_union():
    for seed in range(10):
        ids, x, w = some(seed, 7, 1)
        far = x + 100
        a, b = (shifted.cell_table(i, y, w, 4, 2.0) for i, y in ((ids, x), (ids + 50, far)))
        both = shifted.cell_table(np.concatenate([ids, ids + 50]), np.concatenate([x, far]), np.concatenate([w, w]), 4, 2.0)
        assert [v for v, _ in shifted.merge(a, b, 4)] == [v for v, _ in both]


@pytest.mark.parametrize("d", [1, 2])
def test_cell_tables_are_optimal(d):
    for seed in range(8):
        ids, x, w = some(seed, 10, d)
        table = shifted.cell_table(ids, x, w, 3, 3.0)
        assert table[-1][0] == exact(ids, x, w, 3, "cdt", delta=3.0)[0]
        if d == 1:
            assert exact_cdt_1d(ids, x[:, 0], w, 3, 3.0)[0] == table[-1][0]


def frame(spark, ids, x, w):
    return spark.createDataFrame([(int(i), *map(float, p), float(v)) for i, p, v in zip(ids, x, w, strict=True)], "pid bigint, " + ", ".join(f"x{q} double" for q in range(x.shape[1])) + ", w double")


def apart(x, s, delta):
    return all(np.linalg.norm(x[a] - x[b]) >= delta - 1e-12 for i, a in enumerate(s) for b in s[:i])


def test_shifted_grids_on_a_line(spark):
    ids, x, w = some(1, 40, 1, 30)
    best = exact_cdt_1d(ids, x[:, 0], w, 5, 1.0)[0]
    got = shifted.cdt_shift_offline(frame(spark, ids, x, w), 5, 1.0, 1 / 3, LINE).first()
    s = [p - 1 for p in got["picks"]]
    assert got["weight"] == w[s].sum() >= (1 - 1 / 3) * best and apart(x, s, 1.0) and len(s) <= 5


@pytest.mark.parametrize("borders", ["on_demand", "precomputed"])
def test_line_index(spark, borders):
    ids, x, w = some(2, 30, 1, 20)
    index = ShiftIndex.build(frame(spark, ids, x, w), 4, 1.0, 1 / 3, LINE, borders=borders)
    for lo, hi in ((3.3, 15.2), (0.0, 20.0), (7.0, 8.1)):
        inside = (x[:, 0] >= lo) & (x[:, 0] <= hi)
        best = exact_cdt_1d(ids[inside], x[inside, 0], w[inside], 4, 1.0)[0]
        got = index.query([(lo, hi)]).first()
        s = [p - 1 for p in got["picks"]] if got else []
        assert w[s].sum() >= (1 - 1 / 3) * best and apart(x, s, 1.0) and len(s) <= 4
        assert all(lo - 1 / 3 <= x[i, 0] <= hi + 1 / 3 for i in s)


def test_c18_growth_is_within_a_fine_cell():
    a, b = grown(3.3, 15.2, 1.0, 3)
    assert a / 3 <= 3.3 < a / 3 + 1 / 3 and b / 3 - 1 / 3 <= 15.2 <= b / 3


def test_geometric_index_may_take_a_few_more(spark):
    ids, x, w = some(3, 24, 1, 20)
    index = ShiftIndex.build(frame(spark, ids, x, w), 4, 1.0, 1 / 3, LINE, geometric=True)
    for k in (3, 6):
        got = index.query([(2.0, 18.0)], k=k).first()
        inside = (x[:, 0] >= 2) & (x[:, 0] <= 18)
        best = exact_cdt_1d(ids[inside], x[inside, 0], w[inside], k, 1.0)[0]
        s = [p - 1 for p in got["picks"]]
        assert len(s) <= (1 + 1 / 3) * k and w[s].sum() >= (1 - 1 / 3) * best and apart(x, s, 1.0)


def test_plane_index(spark):
    ids, x, w = some(4, 30, 2, 12)
    index = ShiftIndex.build(frame(spark, ids, x, w), 3, 1.0, 0.67, PointSpec())
    box = [(2.0, 10.0), (1.5, 11.0)]
    inside = np.all([(x[:, q] >= lo) & (x[:, q] <= hi) for q, (lo, hi) in enumerate(box)], axis=0)
    best = exact(ids[inside], x[inside], w[inside], 3, "cdt", delta=1.0)[0]
    got = index.query(box).first()
    s = [p - 1 for p in got["picks"]]
    assert w[s].sum() >= (1 - 0.67) * best and apart(x, s, 1.0) and len(s) <= 3


def test_rounds_leave_no_point_undecided(spark):
    # each round decides one pick only
    points = spark.createDataFrame([(i, 0.6 * i, float(i)) for i in range(14)], "pid bigint, x0 double, w double")
    for k in (3, 40):
        got = [r["pid"] for r in cdt.cdt_greedy_rounds(points, k, 1.0, PointSpec(("x0",))).collect()]
        assert got == list(range(13, 0, -2))[:k]
