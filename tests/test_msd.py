"""Max-sum methods against enumeration, the worked examples, and the plans."""

from __future__ import annotations

import math

import numpy as np
import pytest

from diversek.functions import geometry, measures
from diversek.operators import baselines, msd
from diversek.operators.baselines import exact
from diversek.sources import points as src


def some(seed: int, n: int = 10, d: int = 2):
    rng = np.random.default_rng(seed)
    return np.arange(1, n + 1), rng.uniform(0, 10, (n, d)), rng.uniform(0, 5, n)


def value(x, w, s, lam):
    d = np.sqrt(((x[s][:, None] - x[s][None]) ** 2).sum(axis=2))
    return d[np.triu_indices(len(s), 1)].sum() + lam * w[s].sum()


@pytest.mark.parametrize("eps,size", [(0.05, 12), (0.1, 8), (0.2, 6), (0.49, 4)])
def test_net_sizes_in_the_plane(eps, size):
    assert len(geometry.direction_net(2, eps)) == size


@pytest.mark.parametrize("d", [1, 2, 3])
def test_net_is_symmetric_and_dense(d):
    net = geometry.direction_net(d, 0.2)
    assert np.allclose(net[[geometry.opposite(r, net) for r in range(len(net))]], -net)
    v = np.random.default_rng(1).normal(size=(2000, d))
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    assert np.arccos(np.clip((v @ net.T).max(axis=1), -1, 1)).max() <= geometry.net_angle(0.2) + 1e-9


def test_c1_unordered_pairs_and_shared_weights():
    ids, x, w = some(3)
    s, lam, k = [0, 3, 5, 7], 2.0, 4
    far = lambda i, j: float(np.linalg.norm(x[i] - x[j])) + lam / (k - 1) * (w[i] + w[j])
    assert math.isclose(sum(far(i, j) for a, i in enumerate(s) for j in s[:a]), value(x, w, s, lam))


@pytest.mark.parametrize("k", [2, 3, 4, 5])
@pytest.mark.parametrize("lam", [0.0, 0.1, 1.0, 10.0])
def test_greedy_pairs_ratio_and_swaps(k, lam):
    net = geometry.direction_net(2, 0.2)
    for seed in range(12):
        ids, x, w = some(seed)
        best = exact(ids, x, w, k, "msd", lam)[0]
        got = msd.greedy_pairs_net(ids, x, w, k, lam, net)
        assert len(set(got)) == k
        assert value(x, w, got, lam) >= (0.5 - 0.2) * best - 1e-9
        swapped = msd.swap_search(ids, x, w, k, lam, eps=max(0.4, 2 / k), rule="exhaust")
        assert value(x, w, swapped, lam) >= (1 - 2 / k) * best - 1e-9


def test_each_round_takes_the_farthest_pair_under_the_net():
    ids, x, w = some(7, 14)
    net, lam, k = geometry.direction_net(2, 0.2), 0.5, 6
    got = msd.greedy_pairs_net(ids, x, w, k, lam, net)
    left = list(range(14))
    for a, b in zip(got[::2], got[1::2], strict=True):
        gain = lambda i, j: (net @ (x[i] - x[j])).max() + lam / (k - 1) * (w[i] + w[j])
        assert math.isclose(gain(a, b), max(gain(i, j) for i in left for j in left if i < j), rel_tol=1e-12)
        left = [i for i in left if i not in (a, b)]


def test_one_heavy_point_leads_both_ends():
    x, w = np.array([[8.0], [13], [18], [25], [30], [35], [44]]), np.array([4.0, 12, 5, 2000, 6, 15, 3])
    got = msd.greedy_pairs_net(np.arange(7), x, w, 2, 1.0, geometry.direction_net(1, 0.2))
    assert 3 in got and len(set(got)) == 2


@pytest.mark.parametrize("k,expect", [(0, 0), (1, 1), (3, 3), (9, 5)])
def test_edges_of_k(k, expect):
    ids, x, w = some(1, 5)
    assert len(msd.greedy_pairs_net(ids, x, w, k, 1.0, geometry.direction_net(2, 0.2))) == expect
    assert len(msd.swap_search(ids, x, w, k, 1.0)) == expect


def test_snapping_loses_half_eps_at_most():
    for seed in range(10):
        ids, x, w = some(seed, 12)
        k, lam, eps = 4, 0.5, 0.4
        best = exact(ids, x, w, k, "msd", lam)[0]
        got = msd.snapped(ids, x, w, k, lam, eps, 0.05, np.zeros(2))
        assert value(x, w, got, lam) >= (0.5 - eps) * best


def test_negative_type_of_the_pair_metric():
    ids, x, w = some(5, 30)
    d = np.sqrt(((x[:, None] - x[None]) ** 2).sum(axis=2)) + 0.3 * (w[:, None] + w[None])
    np.fill_diagonal(d, 0)
    rng = np.random.default_rng(0)
    assert all(measures.negative_type_form(d, rng.normal(size=30)) <= 1e-9 for _ in range(50))


def test_engines_agree_and_plan_limits_before_the_shuffle(spark):
    points = src.p_part(spark, "/root/testdata/sf0.001")
    a = msd.direction_topk(points, 5, 0.1, 0.2)
    assert sorted(map(tuple, a.collect())) == sorted(map(tuple, msd.direction_topk(points, 5, 0.1, 0.2, engine="arrow").collect()))
    assert a._jdf.queryExecution().toString().count("WindowGroupLimit") >= 2


def test_swap_rounds_never_lose(spark):
    points = src.p_part(spark, "/root/testdata/sf0.001")
    start = measures.summary(msd.msd_offline(points, 4, 0.1, 0.4), lam=0.1).first()["msd"]
    assert measures.summary(msd.msd_swap_rounds(points, 4, 0.1), lam=0.1).first()["msd"] >= start - 1e-9


def test_invalid_points_are_dropped_or_raise(spark):
    from pyspark.sql import functions as F

    rows = spark.createDataFrame([(1, 1.0, 2.0), (2, float("nan"), 1.0), (3, 1.0, -1.0), (4, None, 1.0), (5, float("inf"), 1.0)], "i bigint, x double, w double")
    assert [r.pid for r in src.points_from(rows, "i", [F.col("x")], F.col("w")).collect()] == [1]
    with pytest.raises(Exception, match="infinite or negative"):
        src.points_from(rows, "i", [F.col("x")], F.col("w"), invalid="raise").collect()


def test_farthest_first_halves_the_remote_edge():
    for seed in range(10):
        ids, x, w = some(seed, 10)
        got = baselines.farthest_first_order(ids, x, 4)[0]
        pair = lambda s: min(np.linalg.norm(x[i] - x[j]) for a, i in enumerate(s) for j in s[:a])
        assert pair(got) >= 0.5 * pair(exact(ids, x, w, 4, "mmd", 0.0)[1]) - 1e-9


def test_swap_rounds_go_on_until_none_improves(spark):
    points = spark.createDataFrame([(i, float(i), 0.0, 0.0) for i in range(40)], "pid bigint, x0 double, x1 double, w double")
    # in the middle, all ten must go
    got = msd.msd_swap_rounds(points, 10, 0.1, start=points.filter("pid between 15 and 24"))
    assert {r["pid"] for r in got.collect()} == {*range(5), *range(35, 40)}
