"""Plans reach the scan, the catalogue agrees with SQL, and the entry file stands without the optional folders."""

from __future__ import annotations

import os
import subprocess
import sys

import duckdb
import pytest

import __spark_entry__
from diversek import catalog, catalog_relational
from diversek.plans import planner, pyramid
from diversek.sources import points as src

SMALL = "/root/testdata/sf0.001"
REPO = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


def test_range_filter_and_pruning_reach_the_scan(spark):
    plan = src.table(spark, SMALL, "part").filter("p_size between 10 and 30").select("p_partkey", "p_retailprice")._jdf.queryExecution().toString()
    assert "GreaterThanOrEqual(p_size,10)" in plan and "p_name" not in plan.split("== Physical Plan ==")[1]


def test_level_choice_gives_a_lower_bound(spark):
    import numpy as np

    from diversek.operators.baselines import farthest_first_order

    points = src.p_part(spark, SMALL)
    side, bound = pyramid.choose_side(points, 4, 0.4)
    pdf = points.toPandas()
    _, radius = farthest_first_order(pdf["pid"].to_numpy(), pdf[["x0", "x1"]].to_numpy(), 4)
    assert 0 < bound <= radius and np.sqrt(2) * side <= 0.1 * bound
    cells, side2, _ = pyramid.range_boxes(points, None, 4, 0.4)
    assert side2 == side and cells.agg({"cnt": "sum"}).first()[0] == len(pdf)


@pytest.mark.parametrize("problem,n,k,delta,method", [("cdt", 10, 3, 0.0, "topk"), ("msd", 10, 1, 0.0, "topk"), ("cdt", 10**9, 5, 2.0, "cdt_soft"), ("mmd", 10**12, 5, 0.0, "mmd_offline"), ("msd", 10**9, 5000, 0.0, "msd_offline")])
def test_planner_rules(problem, n, k, delta, method):
    assert planner.choose(problem, n, 2, k, 1.0, delta).method == method


def _oracle():
    con = duckdb.connect()
    for t in src.TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{SMALL}/{t}.parquet')")
    return con


@pytest.mark.parametrize("name", ["msd_offline_k5_odd", "msd_range_batch", "cdt_soft_k5", "cdt_range_batch_k3", "cdt_greedy_rounds_k5", "farthest_first_k5", "greedy_pairs_k4", "mmd_h1_heads", "rangemax_boxes", "laptop_all_methods", "direction_scores_line", "stream_window_cdt", "stream_late_dropped", "shift2d_pieces_tile", "range_radius_bounds", "is_packing_farthest4", "cosine_greedy_insert_emb", "udaf_diverse_topk_brand"])
def test_catalogue_against_sql(spark, name):
    got, sql = catalog.queries()[name](spark, SMALL), catalog.oracle_sql()[name]
    want = _oracle().sql(sql)
    assert sorted(got.columns) == sorted(want.columns)
    order = sorted(got.columns)
    assert sorted(map(repr, (tuple(r[c] for c in order) for r in got.collect()))) == sorted(map(repr, want.select(", ".join(order)).fetchall()))


def test_every_oracle_has_its_query():
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())
    assert len(catalog_relational.queries()) > 60


def test_entry_runs(spark):
    assert __spark_entry__.entry(spark).count() > 0


def test_entry_imports_without_the_optional_parts():
    code = """
import sys
class Gone:
    def find_spec(self, name, path=None, target=None):
        if name.startswith("diversek.llm") or name == "corpus_pipeline":
            raise ModuleNotFoundError(f"No module named {name!r}", name=name)
sys.meta_path.insert(0, Gone())
import __spark_entry__ as e
names = e.queries()
assert names and not any(n.startswith("op") or n == "pipeline" for n in names)
"""
    subprocess.run([sys.executable, "-c", code], cwd=REPO, check=True, timeout=120)


def test_every_method_that_is_named_is_run(spark, monkeypatch):
    import numpy as np

    from diversek.functions.geometry import PointSpec
    from diversek.operators import baselines, msd

    rng = np.random.default_rng(5)
    x, w = rng.random((60, 5)), rng.random(60)
    ps = PointSpec(tuple(f"x{q}" for q in range(5)))
    points = spark.createDataFrame([(i, *map(float, x[i]), float(w[i])) for i in range(60)], "pid bigint, " + ", ".join(f"x{q} double" for q in range(5)) + ", w double")
    rows = planner.diverse(points, "msd", 4, 1.0, ps=ps).collect()
    assert {r["method"] for r in rows} == {"swap"}
    assert {r["pid"] for r in rows} == set(msd.swap_search(np.arange(60), x, w, 4, 1.0, 0.2))
    rows = planner.diverse(points, "mmd", 4, 1.0, ps=ps).collect()
    assert {r["method"] for r in rows} == {"farthest_first"} and {r["pid"] for r in rows} == set(baselines.farthest_first_order(np.arange(60), x, 4)[0])
    monkeypatch.setattr(planner, "LOCAL_CAP", 10)
    far = planner.diverse(points, "msd", 4, 1.0, ps=ps).collect()
    assert {r["guarantee"] for r in far} == {"metric only"} and len(far) == 4
    monkeypatch.setattr(planner, "choose", lambda *_: planner.DiversePlan("unheard of", "", ""))
    with pytest.raises(ValueError):
        planner.diverse(points, "msd", 4, 1.0, ps=ps)
