"""What the findings of round 3 were about."""

from __future__ import annotations

import subprocess
import sys
from pathlib import Path

import numpy as np
import pytest

from diversek import catalog, workloads
from diversek.functions.geometry import PointSpec
from diversek.operators import baselines, cdt, mmd, msd, shifted, solve
from diversek.operators.solve import outer_band
from diversek.plans import ranges
from diversek.plans.boxtree import BoxTree
from diversek.sources import points as src

SMALL, MIDDLE = "/root/testdata/sf0.001", "/root/testdata/sf0.01"
XY = PointSpec()


def frame(spark, ids, x, w):
    return spark.createDataFrame([(int(i), *map(float, p), float(v)) for i, p, v in zip(ids, x, w, strict=True)], "pid bigint, x0 double, x1 double, w double")


def best_three(x, w, delta):
    far = ((x[:, None] - x[None]) ** 2).sum(axis=2) >= delta * delta
    one, two, three = w.max(), np.where(far, w[:, None] + w[None], 0).max(), 0.0
    for i in range(len(w)):
        both = far & far[i][:, None] & far[i][None]
        three = max(three, np.where(both, w[i] + w[:, None] + w[None], 0).max())
    return [0.0, one, max(one, two), max(one, two, three)]


@pytest.mark.parametrize("span,delta", [(40, 20.0), (15, 20.0), (19, 20.0), (60, 20.0)])
def test_full_cells_are_solved_exactly(spark, span, delta):
    rng = np.random.default_rng(span)
    x, w = np.round(rng.uniform(0, span, (450, 2)), 1), rng.integers(1, 40, 450).astype(float)
    placed = frame(spark, np.arange(450), x, w).selectExpr("*", "0 AS g0", "0L AS c0")
    table = shifted.cell_tables(placed, 3, delta, XY, ["g0", "c0"]).first()["tbl"]
    want = best_three(x, w, delta)
    assert [r["wt"] for r in table] == want[: len(table)] and table[-1]["wt"] == want[3]
    for r in table:
        assert w[r["picks"]].sum() == r["wt"] and all(np.linalg.norm(x[a] - x[b]) >= delta for i, a in enumerate(r["picks"]) for b in r["picks"][:i])


def test_plane_index_query_keeps_its_distance_whatever_the_density(spark):
    found = catalog.QUERIES["shift2d_index_query"](spark, MIDDLE).first()
    x = {r["pid"]: np.array([r["x0"], r["x1"]]) for r in src.p_part(spark, MIDDLE).filter(src.F.col("pid").isin(found["picks"])).collect()}
    assert all(np.linalg.norm(x[a] - x[b]) >= catalog.DELTA for i, a in enumerate(found["picks"]) for b in found["picks"][:i])


def test_box_tree_ends_where_most_points_of_a_node_share_a_place():
    # nine of ten: no box however small holds fewer of them
    x = np.array([[1.0, 1.0]] * 9 + [[9.0, 9.0]])
    code = "import sys; sys.path[:0] = {!r}; import numpy as np; from diversek.plans.boxtree import BoxTree; print(BoxTree(np.arange(10), np.array({!r}), np.arange(10.0)).soft_greedy(4, 2.0, 0.3))"
    ran = subprocess.run([sys.executable, "-c", code.format([str(Path(__file__).parents[1])], x.tolist())], capture_output=True, text=True, timeout=30)
    assert ran.stdout.strip() == "[9, 8]"


def test_box_tree_looks_into_few_nodes():
    rng = np.random.default_rng(1)
    x, w = rng.uniform(0, 100, (50_000, 2)), rng.integers(0, 1000, 50_000).astype(float)
    tree = BoxTree(np.arange(50_000), x, w)
    s = tree.soft_greedy(5, 20.0, 0.3)
    assert len(tree.nodes) < 5_000 and all(np.linalg.norm(x[a] - x[b]) >= 20 for i, a in enumerate(s) for b in s[:i])


def test_sweep_of_constraints_on_points_of_one_place(spark):
    rows = workloads.sweep_cdt(spark, MIDDLE)
    assert rows.count() == 5 * 3 * 4 and rows.filter("method <> 'topk' and not diverse").count() == 0


def test_outer_points_hold_all_that_swap_search_takes(spark):
    for seed, most in ((1, 2), (2, 5), (3, 9)):
        rng = np.random.default_rng(seed)
        ids, x, w = np.arange(3000), rng.uniform(0, 50, (3000, 2)), rng.integers(1, 30, 3000).astype(float)
        own = np.sort(outer_band(ids, x, w, most))
        assert len(own) < 1000
        for lam in (0.0, 0.1, 10.0):
            for start in (None, "net"):
                from diversek.functions.geometry import direction_net

                k = most - 1
                begin = lambda i, y, v: msd.greedy_pairs_net(i, y, v, k, lam, direction_net(2, 0.2)) if start and k > 1 else None  # noqa: B023, E731
                whole = msd.swap_search(ids, x, w, k, lam, start=begin(ids, x, w))
                assert own[msd.swap_search(ids[own], x[own], w[own], k, lam, start=begin(ids[own], x[own], w[own]))].tolist() == whole


def test_local_search_and_sweep_take_more_points_than_a_task_may_hold(spark, monkeypatch):
    want = {r["rank"]: r["pid"] for r in msd.msd_local_search(src.p_part(spark, MIDDLE), 4, 0.1).collect()}
    sweep = {tuple(r)[:4]: r["utility"] for r in workloads.sweep_msd_orders(spark, SMALL).collect()}
    for module in (solve, workloads):
        monkeypatch.setattr(module, "MOST_CANDIDATES", 600)
    assert {r["rank"]: r["pid"] for r in msd.msd_local_search(src.p_part(spark, MIDDLE), 4, 0.1).collect()} == want
    assert {tuple(r)[:4]: r["utility"] for r in workloads.sweep_msd_orders(spark, SMALL).collect()} == sweep and len(sweep) == 20


def test_positions_are_those_of_the_ids_in_order(spark):
    points = spark.range(1000, 6000, 1, 7).selectExpr("id * 3 AS pid", "1D AS x0", "2D AS x1", "CAST(id AS DOUBLE) AS w").orderBy("w", ascending=False)
    assert {p: r["pid"] for p, r in workloads.at_positions(points, [0, 1, 2500, 4999]).items()} == {0: 3000, 1: 3003, 2500: 10500, 4999: 17997}


@pytest.mark.parametrize("page", [7, 40, 100_000])
def test_pages_give_what_the_stream_of_all_points_gives(spark, page):
    rng = np.random.default_rng(page)
    ids, x, w = np.arange(1500), rng.integers(0, 60, (1500, 2)).astype(float), rng.integers(0, 90, 1500).astype(float)
    # light points far out come last and are covered by nothing
    x[w < 2] *= 9
    pages = mmd.Pages(frame(spark, ids, x, w), 5, page=page)
    for k in (1, 2, 5):
        found = mmd.stream_pages(pages, k, (0.0, 1.0), 0.4)
        for lam, chosen in found.items():
            assert [p for p, *_ in chosen] == mmd.best_of_stream(ids, x, w, k, lam, 0.4)


def test_streams_take_more_points_than_a_task_may_hold(spark, monkeypatch):
    want = [r["pid"] for name in ("mmd_offline_stream_k5", "remote_edge_k5") for r in catalog.QUERIES[name](spark, MIDDLE).orderBy("rank").collect()]
    for module in (solve, workloads):
        monkeypatch.setattr(module, "MOST_CANDIDATES", 100)
    monkeypatch.setattr(mmd, "PAGE", 300)
    assert [r["pid"] for name in ("mmd_offline_stream_k5", "remote_edge_k5") for r in catalog.QUERIES[name](spark, MIDDLE).orderBy("rank").collect()] == want
    assert workloads.sweep_mmd(spark, SMALL).count() == 7 * 5 * 4 + 3


def test_farthest_first_by_passes_picks_the_same(spark):
    rng = np.random.default_rng(4)
    ids, x, w = np.arange(3, 903), rng.integers(0, 30, (900, 2)).astype(float), np.ones(900)
    got = baselines.farthest_first_passes(frame(spark, ids, x, w).repartition(5), 12)
    assert [c["pid"] for c in got] == ids[baselines.farthest_first_order(ids, x, 12)[0]].tolist()


@pytest.mark.parametrize("page", [2, 48])
def test_greedy_in_boxes_of_more_points_than_a_task_may_hold(spark, monkeypatch, page):
    points, boxes = src.p_part(spark, MIDDLE), [*catalog.BATCH, ranges.Query(5, ((0.0, 60.0), (0.0, 2000.0)))]
    pdf, want = points.toPandas(), {}
    for q in boxes:
        own = pdf[pdf["x0"].between(*q.box[0]) & pdf["x1"].between(*q.box[1])].sort_values("pid", ignore_index=True)
        want[q.qid] = [int(own["pid"][i]) for i in cdt.greedy_local(own["pid"].to_numpy(), own[["x0", "x1"]].to_numpy(), own["w"].to_numpy(), 3, 20.0)]
    monkeypatch.setattr(solve, "MOST_CANDIDATES", 1000)
    for stored in (points, ranges.RangeIndex.build(points)):
        found = ranges.cdt_range(stored, boxes, 3, 20.0, method="greedy") if page == 48 else ranges.greedy_ranges(stored, boxes, 3, 20.0, page=page)
        got = {q.qid: [] for q in boxes}
        for r in found.orderBy("qid", "rank").collect():
            got[r["qid"]].append(r["pid"])
        assert got == want
