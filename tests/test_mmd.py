"""The insertion structure's invariants after every point, and max-min ratios."""

from __future__ import annotations

import numpy as np
import pytest

from diversek.operators import mmd
from diversek.operators.baselines import exact, exact_three_1d
from diversek.operators.remote_edge import DoublingCenters, RemoteEdge


def streams(seed: int, n: int):
    rng = np.random.default_rng(seed)
    yield rng.uniform(0, 10, (n, 2))
    yield np.concatenate([rng.normal(0, 0.1, (n // 2, 2)), rng.normal(8, 0.1, (n - n // 2, 2))])
    yield np.sort(rng.uniform(0, 100, (n, 1)), axis=0)


def pair(x) -> float:
    d = np.sqrt(((x[:, None] - x[None]) ** 2).sum(axis=2))
    return float(d[np.triu_indices(len(x), 1)].min())


@pytest.mark.parametrize("k,eps", [(3, 0.2), (4, 0.1), (5, 0.4)])
def test_packing_invariants_after_every_insert(k, eps):
    for seed in range(4):
        for x in streams(seed, 24):
            edge = RemoteEdge(k, eps, log=True)
            alpha = (1 + eps) ** edge.count
            for t, p in enumerate(x):
                edge.insert(p)
                if t + 1 < k:
                    continue
                seen = x[: t + 1]
                radii = [edge.radius(i) for i in range(edge.count)]
                assert len({e % edge.count for e in edge.exponent}) == edge.count
                assert max(radii) >= alpha * min(radii) / (1 + eps) * (1 - 1e-9)
                for i, r in enumerate(radii):
                    s = edge.kept[i] + edge.fresh[i]
                    assert 0 < len(s) < k
                    assert len(s) < 2 or pair(x[s]) >= r
                    cover = np.sqrt(((seen[:, None] - x[s][None]) ** 2).sum(axis=2)).min(axis=1).max()
                    assert cover <= (1 + eps) * r * (1 + 1e-9)
                    whole = edge.kept[i] + edge.dropped[i]
                    assert len(whole) == k and len(set(whole)) == k
                    assert pair(x[whole]) >= r / alpha * (1 - 1e-9)
            assert edge.deletions <= edge.count * len(x) + edge.count * k
            assert edge.at_step(len(x))[1] == pytest.approx(edge.solution()[1])
            assert len(edge.points) <= 2 * k * edge.count


def test_the_structure_holds_its_members_only():
    edge, rng = RemoteEdge(4, 0.2), np.random.default_rng(5)
    for p in rng.uniform(0, 10, (5000, 2)):
        edge.insert(p)
    edge.insert(next(iter(edge.points.values())))  # a location that came before
    assert edge.seen == 5001 and len(edge.points) <= 2 * 4 * edge.count and not edge.history
    assert len(edge.solution()[0]) == 4


@pytest.mark.parametrize("eps,count", [(0.1, 26), (0.2, 10), (0.02, 199), (0.04, 84)])
def test_number_of_radii(eps, count):
    assert RemoteEdge(3, eps).count == count


def test_remote_edge_ratio():
    for seed in range(6):
        for x in streams(seed, 11):
            edge = RemoteEdge(4, 0.4 / 5)
            for p in x:
                edge.insert(p)
            best = pair(x[exact(np.arange(11), x, np.zeros(11), 4, "mmd")[1]])
            assert edge.solution()[1] >= (0.5 - 0.4) * best
            assert edge.solution("radius")[1] > 0


def value(x, w, s, lam):
    return pair(x[s]) + lam * w[s].min()


@pytest.mark.parametrize("lam", [0.0, 0.1, 1.0, 10.0])
@pytest.mark.parametrize("select", ["measured", "radius", "utility"])
def test_mmd_ratio(lam, select):
    rng = np.random.default_rng(2)
    for _ in range(8):
        x, w = rng.uniform(0, 10, (11, 2)), rng.integers(0, 5, 11).astype(float)
        got = mmd.best_of_stream(np.arange(11), x, w, 3, lam, 0.3, select)
        assert value(x, w, got, lam) >= (0.5 - 0.3) * exact(np.arange(11), x, w, 3, "mmd", lam)[0] - 1e-9


def test_c8_equal_locations_still_give_k_rows():
    x, w = np.zeros((6, 2)), np.arange(6.0)
    assert mmd.best_of_stream(np.arange(6), x, w, 3, 1.0, 0.3) == [5, 4, 3]


def test_doubling_covers_everything():
    for x in streams(3, 60):
        centres = DoublingCenters(5)
        for p in x:
            centres.insert(p)
        assert len(centres.centres) <= 5
        far = np.sqrt(((x[:, None] - np.array(centres.centres)[None]) ** 2).sum(axis=2)).min(axis=1).max()
        assert far <= max(centres.cover_bound(), 1e-9)


def test_coreset_and_stream_hold_the_bound(spark):
    from diversek.sources import points as src

    points = src.p_part(spark, "/root/testdata/sf0.001").filter("pid <= 14")
    pdf = points.orderBy("pid").toPandas()
    x, w = pdf[["x0", "x1"]].to_numpy(), pdf["w"].to_numpy()
    best = exact(pdf["pid"].to_numpy(), x, w, 3, "mmd", 0.1)[0]
    for mode in ("stream", "coreset"):
        got = mmd.mmd_offline(points, 3, 0.1, 0.4, mode=mode).toPandas()
        assert len(got) == 3
        assert value(got[["x0", "x1"]].to_numpy(), got["w"].to_numpy(), [0, 1, 2], 0.1) >= (0.5 - 0.4) * best


@pytest.mark.parametrize("kind", ["msd", "mmd"])
def test_best_three_on_a_line_without_enumeration(kind):
    for seed in range(60):
        rng = np.random.default_rng(seed)
        n, lam = int(rng.integers(2, 14)), float(rng.choice([0.0, 0.1, 3.0]))
        x, w = rng.integers(0, 12, (n, 1)).astype(float), rng.random(n) * 5
        value, s = exact_three_1d(np.arange(n), x[:, 0], w, kind, lam)
        assert value == pytest.approx(exact(np.arange(n), x, w, 3, kind, lam)[0]) and len(set(s)) == min(n, 3)


def test_best_three_of_more_than_a_hundred_suppliers(spark):
    from diversek import catalog
    from diversek.sources import points as src

    p = src.p_supp(spark, "/root/testdata/sf0.1").toPandas().sort_values("pid")
    assert len(p) > 100
    x, w = p["x0"].to_numpy(float), p["w"].to_numpy(float)
    a, c = np.triu_indices(len(p), 1)
    best = max(float((np.minimum(np.minimum(abs(x[a] - x[b]), abs(x[c] - x[b])), abs(x[a] - x[c])) + catalog.LAM * np.minimum(np.minimum(w[a], w[c]), w[b]))[(a != b) & (c != b)].max()) for b in range(0, len(p), 9))
    found = catalog.QUERIES["mmd_exact_k3_supplier"](spark, "/root/testdata/sf0.1").first()["value"]
    assert found >= best - 1e-6 and found == pytest.approx(exact_three_1d(p["pid"].to_numpy(), x, w, "mmd", catalog.LAM)[0], abs=1e-6)
