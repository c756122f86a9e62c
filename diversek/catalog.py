"""Every method, measure, baseline and workload as a query on the given tables, with its oracle where SQL can state it."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import geometry, measures, udx
from .functions.geometry import PointSpec
from .operators import baselines, cdt, mmd, msd, shifted
from .operators.solve import heaviest, picks
from .plans import planner, pyramid, ranges, shift_index
from .plans.boxtree import BoxTree
from .sources import points as src
from .streaming import events

XY, LINE = PointSpec(), PointSpec(("x0",))
EPS, LAM, DELTA = 0.2, 0.1, 20.0
BOX = [(10.0, 30.0), (920.0, 960.0)]
BATCH = [ranges.Query(1, ((10.0, 30.0), (920.0, 960.0))), ranges.Query(2, ((1.0, 50.0), (900.0, 905.0))), ranges.Query(3, ((40.0, 50.0), (950.0, 1000.0))), ranges.Query(4, ((5.0, 5.0), (900.0, 1000.0)))]
BATCH_SQL = "(VALUES " + ", ".join(f"({q.qid}, {q.box[0][0]!r}::DOUBLE, {q.box[0][1]!r}::DOUBLE, {q.box[1][0]!r}::DOUBLE, {q.box[1][1]!r}::DOUBLE)" for q in BATCH) + ") AS b(qid, lo0, hi0, lo1, hi1)"

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(oracle: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if oracle:
            ORACLES[f.__name__] = oracle
        return f

    return add


# ---- what the oracles are made of


def _d2(a: str, b: str, coords=("x0", "x1")) -> str:
    return " + ".join(f"({a}.{c} - {b}.{c}) * ({a}.{c} - {b}.{c})" for c in coords)


def _chain(points: str, k: int, order: Callable[[list[str]], str], where: Callable[[str], str] | None = None, first: str = "w DESC, pid", columns: str = "pid, x0, x1, w", last: str = "SELECT rank, {c} FROM ({all})", also: str = "") -> str:
    """Greedy picks one by one: s1 by the first order, then by an order on p against all earlier picks s1, s2, .."""
    steps = [f"pts AS MATERIALIZED ({points})", f"s1 AS MATERIALIZED (SELECT 1 AS rank, * FROM pts ORDER BY {first} LIMIT 1)"]
    for j in range(2, k + 1):
        before = [f"s{i}" for i in range(1, j)]
        keep = " AND ".join([f"p.pid <> {s}.pid" for s in before] + ([where(s) for s in before] if where else []))
        steps.append(f"s{j} AS MATERIALIZED (SELECT {j} AS rank, p.* FROM pts p, {', '.join(before)} WHERE {keep} ORDER BY {order(before)}, p.pid LIMIT 1)")
    everything = " UNION ALL ".join(f"SELECT * FROM s{j}" for j in range(1, k + 1))
    return f"WITH {', '.join(steps)}{also} " + last.format(c=columns, all=everything)


def _net_values(eps: float = EPS) -> str:
    net = geometry.direction_net(2, eps)
    return "(VALUES " + ", ".join(f"({r}, {float(u[0])!r}::DOUBLE, {float(u[1])!r}::DOUBLE)" for r, u in enumerate(net)) + ") AS n(uid, u0, u1)"


def _pairs_by_net(points: str, rounds: int, lam: float, k: int, odd: bool = False) -> str:
    """Farthest pairs under the net's pair score by brute force over all ordered pairs, round by round."""
    c, half = repr(lam / (k - 1)), len(geometry.direction_net(2, EPS)) // 2
    steps = [f"pts AS MATERIALIZED ({points})", f"net AS (SELECT * FROM {_net_values()} WHERE uid < {half})"]
    gone: list[str] = []
    for j in range(1, rounds + 1):
        outside = " AND ".join([f"p.pid NOT IN (SELECT unnest([a, b]) FROM r{i}) AND q.pid NOT IN (SELECT unnest([a, b]) FROM r{i})" for i in range(1, j)] or ["true"])
        steps.append(
            f"r{j} AS MATERIALIZED (SELECT p.pid AS a, q.pid AS b FROM pts p, pts q, net WHERE p.pid <> q.pid AND {outside} "
            f"ORDER BY ({c} * p.w + p.x0 * u0 + p.x1 * u1) + ({c} * q.w + q.x0 * -u0 + q.x1 * -u1) DESC, uid, p.pid, q.pid LIMIT 1)"
        )
        gone += [f"SELECT {2 * j - 1} AS rank, a AS pid FROM r{j}", f"SELECT {2 * j} AS rank, b AS pid FROM r{j}"]
    if odd:
        left = " AND ".join(f"pid NOT IN (SELECT unnest([a, b]) FROM r{i})" for i in range(1, rounds + 1))
        gone.append(f"SELECT {2 * rounds + 1} AS rank, pid FROM (SELECT pid FROM pts WHERE {left} ORDER BY w DESC, pid LIMIT 1)")
    return f"WITH {', '.join(steps)} SELECT g.rank, pid, x0, x1, w FROM ({' UNION ALL '.join(gone)}) g JOIN pts USING (pid)"


PART = src.SQL["part"]
_EXTENT = f"SELECT 2.0 ** ceil(log2(2 * greatest(max(abs(x0)), max(abs(x1))))) AS top FROM ({PART})"
_TOP8 = f"SELECT * FROM ({PART}) ORDER BY w DESC, pid LIMIT 8"
_DIST8 = f"WITH s AS ({_TOP8}), d AS (SELECT sqrt({_d2('a', 'b')}) AS dist FROM s a JOIN s b ON a.pid < b.pid) "


def top8(spark: SparkSession, d: str) -> DataFrame:
    return heaviest(src.p_part(spark, d), XY, 8)


# ---- measures


@query(_DIST8 + f"SELECT round((SELECT sum(dist) FROM d) + {LAM} * (SELECT sum(w) FROM s), 6) AS msd")
def msd_utility_part_top8(spark, d):
    return measures.msd_utility(top8(spark, d), lam=LAM).select(F.round("msd", 6).alias("msd"))


@query(_DIST8 + f"SELECT round((SELECT min(dist) FROM d) + {LAM} * (SELECT min(w) FROM s), 6) AS mmd")
def mmd_utility_part_top8(spark, d):
    return measures.mmd_utility(top8(spark, d), lam=LAM).select(F.round("mmd", 6).alias("mmd"))


@query(_DIST8 + "SELECT round(sum(dist), 6) AS sum_dist FROM d")
def sum_dist_top8(spark, d):
    return measures.summary(top8(spark, d)).select(F.round("sum_dist", 6).alias("sum_dist"))


@query(f"WITH s AS ({src.SQL['supp']}) SELECT round(min(sqrt({_d2('a', 'b', ('x0',))})), 9) AS min_dist FROM s a JOIN s b ON a.pid < b.pid")
def closest_pair_supp(spark, d):
    return measures.closest_pair(src.p_supp(spark, d), 20.0, LINE).select(F.round("min_dist", 9).alias("min_dist"))


@query(_DIST8 + "SELECT (SELECT count(*) FROM s) AS size, round(min(dist), 6) AS min_dist, min(dist) >= 5.0 AS diverse FROM d")
def diverse_check_top8(spark, d):
    return measures.is_diverse(top8(spark, d), 8, 5.0).withColumn("min_dist", F.round("min_dist", 6))


def _least(before: list[str]) -> str:
    each = [_d2("p", s) for s in before]
    return (f"least({', '.join(each)})" if len(each) > 1 else each[0]) + " DESC"


_FAR4 = _chain(PART, 4, _least, first="pid", last="SELECT round(sqrt(max(least(d1, d2, d3, d4))), 6) AS cover_radius FROM (SELECT " + ", ".join(f"{_d2('p', f's{i}')} AS d{i}" for i in range(1, 5)) + " FROM pts p, s1, s2, s3, s4)")


@query(_FAR4)
def cover_radius_farthest4(spark, d):
    points = src.p_part(spark, d)
    return measures.cover_radius(points, baselines.farthest_first(points, 4)).select(F.round("cover_radius", 6).alias("cover_radius"))


_PACK4 = _chain(
    PART, 4, _least, first="pid",
    last=f"SELECT round(r, 6) AS cover_radius, round(m, 6) AS min_dist, r <= 45.0 AND m >= 30.0 AS packing FROM (SELECT sqrt(max(least({', '.join(_d2('p', f's{i}') for i in range(1, 5))}))) AS r FROM pts p, s1, s2, s3, s4), (SELECT min(sqrt({_d2('a', 'b')})) AS m FROM ({{all}}) a JOIN ({{all}}) b ON a.pid < b.pid)",
)


@query(_PACK4)
def is_packing_farthest4(spark, d):
    points = src.p_part(spark, d)
    return measures.is_packing(points, baselines.farthest_first(points, 4), 30.0, 0.5).withColumns({c: F.round(c, 6) for c in ("cover_radius", "min_dist")})


@query(f"SELECT sum(w) AS total_weight FROM ({_TOP8})")
def total_weight_top8(spark, d):
    return measures.total_weight(top8(spark, d))


@query(f"""WITH p AS ({PART}), e AS (SELECT max(sqrt({_d2('a', 'b')}) + {LAM} * (a.w + b.w)) AS best FROM p a JOIN p b ON a.pid < b.pid), net AS (SELECT * FROM {_net_values()} WHERE uid < 3),
       g AS (SELECT p.pid AS a, q.pid AS b FROM p, p q, net WHERE p.pid <> q.pid ORDER BY ({LAM} * p.w + p.x0 * u0 + p.x1 * u1) + ({LAM} * q.w + q.x0 * -u0 + q.x1 * -u1) DESC, uid, p.pid, q.pid LIMIT 1),
       v AS (SELECT sqrt({_d2('a', 'b')}) + {LAM} * (a.w + b.w) AS got FROM g JOIN p a ON g.a = a.pid JOIN p b ON g.b = b.pid) SELECT round(got, 6) AS got, round(best, 6) AS best, round(got / best, 6) AS ratio FROM v, e""")
def approx_ratio_msd_k2(spark, d):
    """The greedy pair's utility over the optimum's."""
    points = src.p_part(spark, d)
    got = measures.msd_utility(msd.msd_offline(points, 2, LAM, EPS), lam=LAM)
    best = baselines.exact_pairs(points, LAM).select(F.col("value").alias("msd"))
    return measures.approx_ratio(got, best, "msd").select(*(F.round(c, 6).alias(c) for c in ("got", "best", "ratio")))


@query(f"""WITH s AS ({_TOP8}), q AS (SELECT sqrt({_d2('a', 'b')}) + {LAM / 7!r} * (a.w + b.w) AS gain, max((a.x0 - b.x0) * u0 + (a.x1 - b.x1) * u1) + {LAM / 7!r} * (a.w + b.w) AS net FROM s a JOIN s b ON a.pid < b.pid CROSS JOIN {_net_values()} GROUP BY a.pid, b.pid, a.x0, a.x1, b.x0, b.x1, a.w, b.w)
       SELECT round(sum(gain), 6) AS gain, round(sum(net), 6) AS net_gain FROM q""")
def pair_gains_top8(spark, d):
    """The pair metric summed over a set's pairs, which is its utility, and the same by projections."""
    s = top8(spark, d)
    a, b = s.alias("a"), s.alias("b")
    net = measures.net_distance([F.col("a.x0"), F.col("a.x1")], [F.col("b.x0"), F.col("b.x1")], geometry.direction_net(2, EPS))
    pairs = a.join(b, F.col("a.pid") < F.col("b.pid"))
    gains = pairs.select(measures.pair_gain(F.sqrt(XY.dist2("a", "b")), F.col("a.w"), F.col("b.w"), LAM, 8).alias("gain"), measures.net_gain(net, F.col("a.w"), F.col("b.w"), LAM, 8).alias("net"))
    return gains.agg(F.round(F.sum("gain"), 6).alias("gain"), F.round(F.sum("net"), 6).alias("net_gain"))


@query(f"""WITH s AS ({_TOP8}), m AS (SELECT avg(w) AS mean FROM s) SELECT round(sum((a.w - mean) * (b.w - mean) * sqrt({_d2('a', 'b')})), 3) AS form FROM s a, s b, m""")
def negative_type_top8(spark, d):
    """The quadratic form of a set's distances at its weights made zero-sum; never positive."""
    s = top8(spark, d)
    x = s.crossJoin(s.agg(F.avg("w").alias("mean")))
    return x.alias("a").crossJoin(x.alias("b")).agg(F.round(F.sum((F.col("a.w") - F.col("a.mean")) * (F.col("b.w") - F.col("b.mean")) * F.sqrt(XY.dist2("a", "b"))), 3).alias("form"))


@query(f"WITH p AS ({PART}), c AS (SELECT floor(x0 / 8)::BIGINT AS c0, floor(x1 / 8)::BIGINT AS c1, count(*) AS cnt FROM p GROUP BY 1, 2) SELECT count(*) AS cells, min(cnt) AS least_count, 0::BIGINT AS uncovered, round(8 * sqrt(2), 6) AS diameter FROM c")
def box_properties_part(spark, d):
    points = src.p_part(spark, d)
    cells = points.groupBy(F.floor(F.col("x0") / 8).alias("c0"), F.floor(F.col("x1") / 8).alias("c1")).agg(F.count("*").alias("cnt"))
    return measures.box_properties(points, cells, 8.0, [0.0, 0.0]).withColumn("diameter", F.round("diameter", 6))


@query(f"""WITH s AS ({_TOP8}), q AS (SELECT a.pid AS i, b.pid AS j, sqrt({_d2('a', 'b')}) AS dist, max((a.x0 - b.x0) * u0 + (a.x1 - b.x1) * u1) AS net FROM s a JOIN s b ON a.pid < b.pid CROSS JOIN {_net_values()} GROUP BY a.pid, b.pid, a.x0, a.x1, b.x0, b.x1)
       SELECT count(*) AS pairs, count(*) FILTER (WHERE net <= dist + 1e-9 AND net >= (1 - {EPS}) * dist - 1e-9) AS held, round(min(net / dist), 6) AS worst FROM q""")
def net_distance_sandwich(spark, d):
    s = top8(spark, d)
    a, b = s.alias("a"), s.alias("b")
    net = measures.net_distance([F.col("a.x0"), F.col("a.x1")], [F.col("b.x0"), F.col("b.x1")], geometry.direction_net(2, EPS))
    pairs = a.join(b, F.col("a.pid") < F.col("b.pid")).select(F.sqrt(XY.dist2("a", "b")).alias("dist"), net.alias("net"))
    held = (F.col("net") <= F.col("dist") + 1e-9) & (F.col("net") >= (1 - EPS) * F.col("dist") - 1e-9)
    return pairs.agg(F.count("*").alias("pairs"), F.count(F.when(held, 1)).alias("held"), F.round(F.min(F.col("net") / F.col("dist")), 6).alias("worst"))


# ---- max-sum


@query("SELECT uid, (uid + 3) % 6 AS opp, round(cos(2 * pi() * (uid % 3) / 6) * CASE WHEN uid < 3 THEN 1 ELSE -1 END, 9) + 0.0 AS u0, round(sin(2 * pi() * (uid % 3) / 6) * CASE WHEN uid < 3 THEN 1 ELSE -1 END, 9) + 0.0 AS u1 FROM (SELECT unnest(range(6))::INT AS uid)")
def direction_net_2d(spark, d):
    return msd.net_frame(spark, 2, EPS).select("uid", "opp", (F.round("u0", 9) + 0.0).alias("u0"), (F.round("u1", 9) + 0.0).alias("u1"))


@query("SELECT * FROM (VALUES ('G', 0, 44::DOUBLE, -44::DOUBLE), ('A', 0, 8, -8), ('F', 1, 50, -20), ('B', 1, 25, -1)) AS t(name, factor, up, down)")
def direction_scores_line(spark, d):
    """The worked line of seven points: scores in both directions at weight factors 0 and 1."""
    rows = spark.createDataFrame([("A", 8.0, 4.0), ("B", 13.0, 12.0), ("C", 18.0, 5.0), ("D", 25.0, 20.0), ("E", 30.0, 6.0), ("F", 35.0, 15.0), ("G", 44.0, 3.0)], "name string, x0 double, w double")
    scored = rows.crossJoin(spark.createDataFrame([(0,), (1,)], "factor int")).select("name", "factor", (F.col("x0") + F.col("factor") * F.col("w")).alias("up"), (-F.col("x0") + F.col("factor") * F.col("w")).alias("down"))
    best = scored.groupBy("factor").agg(F.max_by("name", "up").alias("a"), F.max_by("name", "down").alias("b")).select("factor", F.explode(F.array("a", "b")).alias("name"))
    return best.join(scored, ["factor", "name"]).select("name", "factor", "up", "down")


_TOPK = "SELECT uid, rank::INT AS rank, pid FROM (SELECT uid, pid, row_number() OVER (PARTITION BY uid ORDER BY {c} * w + x0 * u0 + x1 * u1 DESC, pid) AS rank FROM ({p}) p CROSS JOIN {n}) WHERE rank <= {k}"


@query(_TOPK.format(c=LAM / 4, p=PART, n=_net_values(), k=5))
def direction_topk_part(spark, d):
    return msd.direction_topk(src.p_part(spark, d), 5, LAM, EPS).select("uid", "rank", "pid")


@query(_TOPK.format(c=LAM / 4, p=PART, n=_net_values(), k=5))
def direction_topk_arrow(spark, d):
    return msd.direction_topk(src.p_part(spark, d), 5, LAM, EPS, engine="arrow").select("uid", "rank", "pid")


@query(_pairs_by_net(PART, 1, LAM, 2))
def msd_pair_net_k2(spark, d):
    return msd.msd_offline(src.p_part(spark, d), 2, LAM, EPS)


@query(_pairs_by_net(PART, 2, LAM, 4))
def msd_offline_k4(spark, d):
    return msd.msd_offline(src.p_part(spark, d), 4, LAM, EPS)


@query(_pairs_by_net(PART, 2, LAM, 5, odd=True))
def msd_offline_k5_odd(spark, d):
    return msd.msd_offline(src.p_part(spark, d), 5, LAM, EPS)


@query(_pairs_by_net(PART, 2, 0.0, 4))
def remote_clique_k4(spark, d):
    return msd.remote_clique(src.p_part(spark, d), 4, EPS)


@query()
def msd_offline_k16(spark, d):
    return msd.msd_offline(src.p_orders(spark, d), 16, 10.0, EPS)


@query()
def msd_boxes_k8(spark, d):
    return ranges.msd_boxes(src.p_part(spark, d), 8, LAM, 0.4)


@query()
def msd_local_search_k4(spark, d):
    return msd.msd_local_search(src.p_part(spark, d), 4, LAM)


@query()
def msd_swap_rounds_k4(spark, d):
    return msd.msd_swap_rounds(src.p_part(spark, d), 4, LAM)


@query()
def msd_local_search_boxes_k4(spark, d):
    points = src.p_part(spark, d)
    side, _ = pyramid.choose_side(points, 4, 0.4)
    return msd.msd_local_search(pyramid.heads(points, side, 4).select(*XY.columns), 4, LAM, 0.4)


_IN = "x0 BETWEEN lo0 AND hi0 AND x1 BETWEEN lo1 AND hi1"


@query(f"""WITH p AS (SELECT qid, pid, x0, x1, w FROM ({PART}), {BATCH_SQL} WHERE {_IN}), net AS (SELECT * FROM {_net_values()} WHERE uid < 3),
       r AS (SELECT p.qid, p.pid AS a, q.pid AS b, row_number() OVER (PARTITION BY p.qid ORDER BY ({LAM} * p.w + p.x0 * u0 + p.x1 * u1) + ({LAM} * q.w + q.x0 * -u0 + q.x1 * -u1) DESC, uid, p.pid, q.pid) AS n FROM p JOIN p q ON p.qid = q.qid AND p.pid <> q.pid CROSS JOIN net)
       SELECT qid, 1 AS rank, a AS pid FROM r WHERE n = 1 UNION ALL SELECT qid, 2, b FROM r WHERE n = 1""")
def msd_range_batch(spark, d):
    return ranges.msd_range(src.p_part(spark, d), BATCH, 2, LAM, EPS).select("qid", "rank", "pid")


_MSD_BATCH = ORACLES["msd_range_batch"]


@query(_MSD_BATCH)
def msd_index_batch(spark, d):
    """The same from a stored index, which opens the folders that the boxes touch."""
    return ranges.msd_range(ranges.RangeIndex.build(src.p_part(spark, d)), BATCH, 2, LAM, EPS).select("qid", "rank", "pid")


@query()
def msd_range_swap(spark, d):
    return ranges.msd_range(src.p_part(spark, d), BATCH, 4, LAM, 0.4, refine="swap")


@query(_TOPK.format(c=LAM / 2, p=PART, n=_net_values(), k=3))
def msd_dirindex_topk(spark, d):
    return ranges.DirectionIndex.build(src.p_part(spark, d), EPS, 8).topk(3, LAM).select("uid", "rank", "pid")


@query(_pairs_by_net(PART, 2, LAM, 4))
def msd_dirindex_query(spark, d):
    return ranges.DirectionIndex.build(src.p_part(spark, d), EPS, 8).query(4, LAM)


# ---- max-min


@query()
def mmd_prefix_supplier(spark, d):
    return mmd.mmd_prefix(src.p_supp(spark, d), 3, LAM, LINE)


@query()
def mmd_offline_stream_k5(spark, d):
    return mmd.mmd_offline(src.p_part(spark, d), 5, LAM, 0.4, mode="stream")


@query()
def mmd_offline_coreset_k5(spark, d):
    return mmd.mmd_offline(src.p_part(spark, d), 5, LAM, 0.4)


@query(f"SELECT floor(x0 / 8)::BIGINT AS c0, floor(x1 / 8)::BIGINT AS c1, arg_max(pid, (w, -pid)) AS pid, max(w) AS w FROM ({PART}) GROUP BY 1, 2")
def mmd_h1_heads(spark, d):
    return mmd.h1(src.p_part(spark, d), 8.0).select("c0", "c1", "pid", "w")


@query(f"SELECT pid, w FROM ({PART}) ORDER BY w DESC, pid LIMIT 5")
def mmd_h2_topk(spark, d):
    return heaviest(src.p_part(spark, d), XY, 5).select("pid", "w")


@query()
def mmd_boxes_k5(spark, d):
    """On the boxes' heads alone, which the k heaviest points are added to: boxes of the bound, points at their places."""
    points = src.p_part(spark, d)
    boxes, side, _ = pyramid.range_boxes(points, None, 5, 0.4)
    found = mmd.mmd_offline(points, 5, LAM, 0.4, side=side)
    return found.crossJoin(boxes.agg(F.count("*").alias("boxes")))


@query()
def remote_edge_k5(spark, d):
    return mmd.remote_edge(src.p_part(spark, d), 5, 0.4, mode="stream")


@query()
def mmd_range_batch(spark, d):
    return ranges.mmd_range(src.p_part(spark, d), BATCH, 3, LAM, 0.4)


@query()
def mmd_index_batch(spark, d):
    return ranges.mmd_range(ranges.RangeIndex.build(src.p_part(spark, d)), BATCH, 3, LAM, 0.4)


@query(" UNION ALL ".join(f"""(WITH p AS (SELECT * FROM ({PART}) WHERE x0 BETWEEN {q.box[0][0]} AND {q.box[0][1]} AND x1 BETWEEN {q.box[1][0]} AND {q.box[1][1]}), t AS ({_EXTENT.replace(f'({PART})', f"(SELECT * FROM ({PART}), {BATCH_SQL} WHERE {_IN})")}),
       c AS (SELECT lv, top / 2 ** lv AS side, count(DISTINCT (floor(x0 / (top / 2 ** lv)), floor(x1 / (top / 2 ** lv)))) AS cells FROM p, t, (SELECT unnest(range(24)) AS lv) GROUP BY lv, top)
       SELECT {q.qid} AS qid, coalesce(max(side) FILTER (WHERE cells > 3 * 4) / 2, 0) AS radius_bound FROM c HAVING count(*) > 0)""" for q in BATCH))
def range_radius_bounds(spark, d):
    """Each box's own lower bound of the radius of three centres, from the index."""
    inside = ranges.in_ranges(ranges.RangeIndex.build(src.p_part(spark, d)), BATCH)
    return spark.createDataFrame([(q, b) for q, (_, b) in ranges.choose_sides(inside, 3, 0.4).items()], "qid int, radius_bound double")


_PAIR = "SELECT a.pid AS i, b.pid AS j, round({v}, 6) AS value FROM ({p}) a JOIN ({p}) b ON a.pid < b.pid {w} ORDER BY {v} DESC, i, j LIMIT 1"


@query(_PAIR.format(p=PART, v=f"sqrt({_d2('a', 'b')}) + {LAM} * least(a.w, b.w)", w=""))
def mmd_exact_k2(spark, d):
    return baselines.exact_pairs(src.p_part(spark, d), LAM, kind="mmd").withColumn("value", F.round("value", 6))


_SUPP3 = f"WITH s AS ({src.SQL['supp']}), t AS (SELECT a.w AS wa, b.w AS wb, c.w AS wc, abs(a.x0 - b.x0) AS ab, abs(a.x0 - c.x0) AS ac, abs(b.x0 - c.x0) AS bc FROM s a JOIN s b ON a.pid < b.pid JOIN s c ON b.pid < c.pid) "


def _exact3(spark, d, kind: str, **options) -> DataFrame:
    """The best of three of all suppliers."""

    def choose(ids, x, w):
        return baselines.exact_three_1d(ids, x[:, 0], w, kind, **options)[1]

    return picks(src.p_supp(spark, d), LINE, choose)


@query(_SUPP3 + f"SELECT round(max(least(ab, ac, bc) + {LAM} * least(wa, wb, wc)), 6) AS value FROM t")
def mmd_exact_k3_supplier(spark, d):
    s = measures.summary(_exact3(spark, d, "mmd", lam=LAM), LINE, LAM)
    return s.select(F.round("mmd", 6).alias("value"))


@query(_SUPP3 + "SELECT round(max(ab + ac + bc + 0.001 * (wa + wb + wc)), 6) AS value FROM t")
def exact_msd_k3_supplier(spark, d):
    return measures.summary(_exact3(spark, d, "msd", lam=0.001), LINE, 0.001).select(F.round("msd", 6).alias("value"))


@query(f"""WITH t AS ({_EXTENT}), c AS (SELECT lv, top / 2 ** lv AS side, count(DISTINCT (floor(x0 / (top / 2 ** lv)), floor(x1 / (top / 2 ** lv)))) AS cells FROM ({PART}), t, (SELECT unnest(range(24)) AS lv) GROUP BY lv, top)
       SELECT max(side) / 2 AS radius_bound FROM c WHERE cells > 4 * 4""")
def kcenter_radius_grid(spark, d):
    """The grid's lower bound of the radius of four centres."""
    return spark.createDataFrame([(pyramid.choose_side(src.p_part(spark, d), 4, 0.4)[1],)], "radius_bound double")


@query()
def kcenter_radius_two_round(spark, d):
    return spark.createDataFrame([(mmd.two_round_radius(src.p_part(spark, d), 4),)], "radius double")


@query(" UNION ALL ".join(f"SELECT {lv} AS level, count(*) AS cells, sum(cnt)::BIGINT AS points FROM (SELECT floor(x0 / {2048 / 2**lv}), floor(x1 / {2048 / 2**lv}), count(*) AS cnt FROM ({PART}) GROUP BY 1, 2)" for lv in range(8)))
def kcenter_levels_part(spark, d):
    index = pyramid.CellPyramid.build(src.p_part(spark, d), 8)
    out = None
    for lv in range(8):
        one = index.cells(lv).agg(F.count("*").alias("cells"), F.sum("cnt").alias("points")).select(F.lit(lv).alias("level"), "cells", "points")
        out = one if out is None else out.unionByName(one)
    return out


# ---- constrained


@query(f"SELECT pid, w FROM ({PART}) WHERE x0 BETWEEN 10 AND 30 AND x1 BETWEEN 920 AND 960 ORDER BY w DESC, pid LIMIT 5")
def topk_range_part(spark, d):
    return cdt.topk_range(src.p_part(spark, d), 5, box=BOX).select("pid", "w")


@query(f"SELECT pid, w FROM ({PART}) WHERE x0 BETWEEN 10 AND 30 AND x1 BETWEEN 920 AND 960 ORDER BY w DESC, pid LIMIT 5 OFFSET 5")
def topk_page_part(spark, d):
    points = src.p_part(spark, d)
    last = cdt.report_page(points, 5, box=BOX).orderBy(F.asc("w"), F.desc("pid")).first()
    return cdt.report_page(points, 5, box=BOX, after=(last["w"], last["pid"]) if last else None).select("pid", "w")


def _greedy_sql(points: str, k: int, delta: float, op: str = ">=", coords=("x0", "x1")) -> str:
    return _chain(points, k, lambda _: "p.w DESC", lambda s: f"{_d2('p', s, coords)} {op} {delta * delta!r}", columns="pid, w")


@query(_greedy_sql(PART, 5, DELTA))
def cdt_greedy_open_k5(spark, d):
    return cdt.cdt_greedy(src.p_part(spark, d), 5, DELTA, page=7).select("rank", "pid", "w")


@query(_greedy_sql(PART, 5, DELTA, ">"))
def cdt_greedy_closed_k5(spark, d):
    return cdt.cdt_greedy(src.p_part(spark, d), 5, DELTA, boundary="closed").select("rank", "pid", "w")


@query(_greedy_sql(PART, 5, DELTA))
def cdt_greedy_rounds_k5(spark, d):
    return cdt.cdt_greedy_rounds(src.p_part(spark, d), 5, DELTA).select("rank", "pid", "w")


def _soft_sql(points: str, k: int, delta: float, eps: float) -> str:
    side = repr(eps * delta / 2**0.5)
    gap = lambda s: " + ".join(f"greatest(0, floor(p.{c} / {side}) * {side} - {s}.{c}, {s}.{c} - (floor(p.{c} / {side}) + 1) * {side}) * greatest(0, floor(p.{c} / {side}) * {side} - {s}.{c}, {s}.{c} - (floor(p.{c} / {side}) + 1) * {side})" for c in ("x0", "x1"))
    return _chain(points, k, lambda _: "p.w DESC", lambda s: f"{gap(s)} > {delta * delta!r}", columns="pid, w")


@query(_soft_sql(PART, 5, DELTA, 0.3))
def cdt_soft_k5(spark, d):
    return cdt.cdt_soft(src.p_part(spark, d), 5, DELTA, 0.3).select("rank", "pid", "w")


@query(_soft_sql(PART, 5, DELTA, 0.3))
def cdt_soft_untrimmed_k5(spark, d):
    return cdt.cdt_soft(src.p_part(spark, d), 5, DELTA, 0.3, trim=False).select("rank", "pid", "w")


def _soft_range_oracle() -> str:
    parts = []
    for q in BATCH:
        (a, b), (c, e) = q.box
        inside = f"SELECT * FROM ({PART}) WHERE x0 BETWEEN {a} AND {b} AND x1 BETWEEN {c} AND {e}"
        parts.append(f"SELECT {q.qid} AS qid, * FROM ({_soft_sql(inside, 3, DELTA, 0.3)})")
    return " UNION ALL ".join(parts)


@query(_soft_range_oracle())
def cdt_range_batch_k3(spark, d):
    return ranges.cdt_range(src.p_part(spark, d), BATCH, 3, DELTA).select("qid", "rank", "pid", "w")


@query(_soft_range_oracle())
def cdt_index_batch_k3(spark, d):
    return ranges.cdt_range(ranges.RangeIndex.build(src.p_part(spark, d)), BATCH, 3, DELTA).select("qid", "rank", "pid", "w")


@query(f"SELECT qid, rank::INT AS rank, pid, w FROM (SELECT qid, pid, w, row_number() OVER (PARTITION BY qid ORDER BY w DESC, pid) AS rank FROM ({PART}), {BATCH_SQL} WHERE {_IN}) WHERE rank <= 4")
def topk_index_batch(spark, d):
    return ranges.topk_ranges(ranges.RangeIndex.build(src.p_part(spark, d)), BATCH, 4).select("qid", "rank", "pid", "w")


@query(f"SELECT qid, arg_max(pid, (w, -pid)) AS pid, max(w) AS w FROM ({PART}), {BATCH_SQL} WHERE {_IN} GROUP BY qid")
def rangemax_boxes(spark, d):
    index, out = pyramid.CellPyramid.build(src.p_part(spark, d), 8), None
    for q in BATCH:
        one = index.range_max(list(q.box), 6).select(F.lit(q.qid).alias("qid"), "pid", "w")
        out = one if out is None else out.unionByName(one)
    return out


@query("""WITH b AS (SELECT * FROM (VALUES (1, 0.5, 0.5, 2.0), (2, 10.25, -3.0, 5.0), (3, 0.0, 0.0, 0.25)) AS t(id, x, y, r)), c AS (SELECT id, x, y, r, i.i, j.j FROM b, (SELECT unnest(range(-40, 40)) AS i) i, (SELECT unnest(range(-40, 40)) AS j) j)
          SELECT id, count(*) AS cells FROM c WHERE greatest(0, i * 0.5 - x, x - (i + 1) * 0.5) ** 2 + greatest(0, j * 0.5 - y, y - (j + 1) * 0.5) ** 2 <= r * r AND i * 0.5 <= x + r AND (i + 1) * 0.5 > x - r AND j * 0.5 <= y + r AND (j + 1) * 0.5 > y - r GROUP BY id""")
def cover_region_ball_counts(spark, d):
    udx.register(spark)
    return spark.sql("SELECT id, count(*) AS cells FROM VALUES (1, 0.5D, 0.5D, 2.0D), (2, 10.25D, -3.0D, 5.0D), (3, 0.0D, 0.0D, 0.25D) AS t(id, x, y, r), LATERAL cover_cells(x, y, r, 0.5D) GROUP BY id")


@query(f"SELECT g AS g0, count(*) AS n, sum(pid)::BIGINT AS ids FROM ({src.SQL['supp']}), (SELECT unnest(range(3))::INT AS g) WHERE x0 / 2.0 - (g + floor((x0 / 2.0 - g) / 3.0) * 3) >= 1 GROUP BY g")
def shift_explode_counts_1d(spark, d):
    return shifted.shift_explode(src.p_supp(spark, d), 1 / 3, 2.0, LINE).groupBy("g0").agg(F.count("*").alias("n"), F.sum("pid").alias("ids"))


@query(f"SELECT g AS g0, h AS g1, count(*) AS n FROM ({src.SQL['cust']}), (SELECT unnest(range(4))::INT AS g), (SELECT unnest(range(4))::INT AS h) WHERE x0 / 2.0 - (g + floor((x0 / 2.0 - g) / 4.0) * 4) >= 1 AND x1 / 2.0 - (h + floor((x1 / 2.0 - h) / 4.0) * 4) >= 1 GROUP BY g, h")
def shift_explode_counts_2d(spark, d):
    return shifted.shift_explode(src.p_cust(spark, d), 0.5, 2.0).groupBy("g0", "g1").agg(F.count("*").alias("n"))


@query()
def cell_table_1d_small(spark, d):
    placed = shifted.shift_explode(src.p_supp(spark, d), 1 / 3, 10.0, LINE)
    return shifted.cell_tables(placed, 3, 10.0, LINE, ["g0", "c0"]).select("g0", "c0", F.transform("tbl", lambda e: F.round(e["wt"], 4)).cast("string").alias("weights"))


@query("SELECT j, max(a.v + b.v) AS weight FROM (VALUES (0, 0.0), (1, 5.0), (2, 7.0)) AS a(i, v), (VALUES (0, 0.0), (1, 4.0), (2, 6.0)) AS b(i, v), (SELECT unnest(range(4))::INT AS j) WHERE a.i + b.i <= j GROUP BY j")
def tt_merge_two(spark, d):
    rows = spark.createDataFrame([([0.0, 5.0, 7.0], [0.0, 4.0, 6.0])], "a array<double>, b array<double>")
    return rows.select(F.posexplode(shifted.weights_merged("a", "b", 3)).alias("j", "weight"))


@query(_SUPP3 + "SELECT round(max(v), 6) AS weight FROM (SELECT wa + wb + wc AS v FROM t WHERE least(ab, ac, bc) >= 30 UNION ALL SELECT a.w + b.w FROM s a JOIN s b ON a.pid < b.pid AND abs(a.x0 - b.x0) >= 30 UNION ALL SELECT w FROM s)")
def cdt_exact_1d_supplier(spark, d):
    found = picks(src.p_supp(spark, d), LINE, lambda i, x, w: baselines.exact_cdt_1d(i, x[:, 0], w, 3, 30.0)[1])
    return found.agg(F.round(F.sum("w"), 6).alias("weight"))


@query()
def cdt_shift_1d(spark, d):
    return shifted.cdt_shift_offline(src.p_orders1(spark, d), 5, 5.0, 1 / 3, LINE)


def _thin_delta(points: DataFrame, per_cell: float, grids: int) -> float:
    """The delta for which a cell of the shifted grids gets so many points on average: exact cells are for few points."""
    n, a, b, c, e = points.agg(F.count("*"), F.min("x0"), F.max("x0"), F.min("x1"), F.max("x1")).first()
    return round(((b - a) * (e - c) * per_cell / max(n, 1)) ** 0.5 / grids, 3) if n else 1.0


@query()
def cdt_shift_2d(spark, d):
    points = src.p_part(spark, d)
    return shifted.cdt_shift_offline(points, 4, _thin_delta(points, 12, 4), 0.5, XY)


@query()
def shift1d_index_query(spark, d):
    return shift_index.ShiftIndex.build(src.p_supp(spark, d), 4, 5.0, 1 / 3, LINE, borders="precomputed").query([(10.0, 80.0)])


@query()
def overshoot_shift1d(spark, d):
    points = src.p_supp(spark, d)
    found = shift_index.ShiftIndex.build(points, 4, 5.0, 1 / 3, LINE).query([(10.0, 80.0)]).select(F.explode("picks").alias("pid"))
    return measures.overshoot(found.join(points, "pid"), [(10.0, 80.0)], LINE).select((F.col("overshoot") <= 5.0 / 3).alias("within"), "overshoot")


@query()
def shift1d_geometric_query(spark, d):
    return shift_index.ShiftIndex.build(src.p_supp(spark, d), 4, 5.0, 1 / 3, LINE, geometric=True).query([(10.0, 80.0)], k=5)


@query()
def size_ratio_geometric(spark, d):
    found = shift_index.ShiftIndex.build(src.p_supp(spark, d), 4, 5.0, 1 / 3, LINE, geometric=True).query([(10.0, 80.0)], k=5)
    return measures.size_ratio(found.select(F.explode("picks").alias("pid")), 5).select((F.col("size_ratio") <= 1 + 1 / 3).alias("within"), "size_ratio")


@query()
def shift2d_index_query(spark, d):
    return shift_index.ShiftIndex.build(src.p_part(spark, d), 3, DELTA, 0.67, XY).query([(10.0, 40.0), (920.0, 980.0)])


@query(f"""SELECT g AS g0, h AS g1, count(*) AS n, 0::BIGINT AS not_once FROM ({src.SQL['cust']}), (SELECT unnest(range(4))::INT AS g), (SELECT unnest(range(4))::INT AS h)
       WHERE x0 / 0.5 - (g + floor((x0 / 0.5 - g) / 4.0) * 4) >= 1 AND x1 / 0.5 - (h + floor((x1 / 0.5 - h) / 4.0) * 4) >= 1
       AND floor(x0 / 0.5 * 4) >= floor(3.0 / 0.5 * 4) AND floor(x0 / 0.5 * 4) <= floor(17.0 / 0.5 * 4) AND floor(x1 / 0.5 * 4) >= floor(5.0 / 0.5 * 4) AND floor(x1 / 0.5 * 4) <= floor(61.0 / 0.5 * 4) GROUP BY g, h""")
def shift2d_pieces_tile(spark, d):
    """The centre and the borders that a query is cut into hold every kept point of the grown box once, in each grid."""
    placed = shifted.shift_explode(src.p_cust(spark, d), 0.5, 0.5)
    index = shift_index.ShiftIndex(spark, pyramid.scratch(spark, "pieces"), 3, 0.5, 0.5, XY, False, "on_demand")
    placed.write.parquet(f"{index.path}/points")
    return index.pieces([(3.0, 17.0), (5.0, 61.0)]).select("g0", "g1", "n", "not_once")


@query()
def boxtree_vs_cells(spark, d):
    """The box tree's soft greedy: size, weight and closest pair of its answer, which the cells' need not equal."""
    found = picks(src.p_part(spark, d), XY, lambda i, x, w: BoxTree(i, x, w).soft_greedy(5, DELTA, 0.3))
    return measures.summary(found).select("size", F.round("sum_w", 6).alias("sum_w"), (F.col("min_dist") >= DELTA).alias("diverse"))


# ---- baselines


@query(_chain(PART, 5, _least, first="pid", columns="pid"))
def farthest_first_k5(spark, d):
    return baselines.farthest_first(src.p_part(spark, d), 5).select("rank", "pid")


@query(_chain(PART, 5, lambda before: f"{LAM / 4 * 1!r} * {len(before)} * p.w + " + " + ".join(f"sqrt({_d2('p', s)})" for s in before) + " DESC", columns="pid"))
def greedy_insert_k5(spark, d):
    return baselines.greedy_insert(src.p_part(spark, d), 5, LAM).select("rank", "pid")


_GAIN = f"sqrt({_d2('a', 'b')}) + {LAM / 3!r} * (a.w + b.w)"


@query(f"""WITH p AS ({PART}), r1 AS MATERIALIZED (SELECT a.pid AS i, b.pid AS j FROM p a JOIN p b ON a.pid < b.pid ORDER BY {_GAIN} DESC, i, j LIMIT 1),
       r2 AS MATERIALIZED (SELECT a.pid AS i, b.pid AS j FROM p a JOIN p b ON a.pid < b.pid WHERE a.pid NOT IN (SELECT unnest([i, j]) FROM r1) AND b.pid NOT IN (SELECT unnest([i, j]) FROM r1) ORDER BY {_GAIN} DESC, a.pid, b.pid LIMIT 1)
       SELECT 1 AS rank, i AS pid FROM r1 UNION ALL SELECT 2, j FROM r1 UNION ALL SELECT 3, i FROM r2 UNION ALL SELECT 4, j FROM r2""")
def greedy_pairs_k4(spark, d):
    return baselines.greedy_pairs(src.p_part(spark, d), 4, LAM).select("rank", "pid")


@query()
def random_k10(spark, d):
    return baselines.random_k(src.p_part(spark, d), 10)


@query(_PAIR.format(p=PART, v=f"sqrt({_d2('a', 'b')}) + {LAM} * (a.w + b.w)", w=""))
def exact_msd_k2(spark, d):
    return baselines.exact_pairs(src.p_part(spark, d), LAM).withColumn("value", F.round("value", 6))


@query(_PAIR.format(p=PART, v="a.w + b.w", w=f"AND {_d2('a', 'b')} >= {DELTA * DELTA!r}"))
def exact_cdt_k2(spark, d):
    return baselines.exact_pairs(src.p_part(spark, d), 0.0, kind="cdt", delta=DELTA).withColumn("value", F.round("value", 6))


@query("SELECT * FROM (VALUES ('cdt_300', '1,3'), ('cdt_0', '1,2'), ('mmd_6000', '1,3'), ('mmd_6001', '1,2'), ('msd_6000', '1,3'), ('msd_6001', '1,2'), ('topk', '1,2')) AS t(method, picks)")
def laptop_all_methods(spark, d):
    """The worked example of three laptops, k = 2, on both sides of the weight factor where the answer turns."""
    three = spark.createDataFrame([(1, 1.0, 1000.0, 2.0), (2, 1.0, 1200.0, 1.9), (3, 2.0, 1800.0, 1.8)], "pid bigint, x0 double, x1 double, w double")
    runs = {
        "topk": cdt.topk_range(three, 2), "cdt_300": cdt.cdt_greedy(three, 2, 300.0), "cdt_0": cdt.cdt_greedy(three, 2, 0.0),
        **{f"msd_{lam}": picks(three, XY, lambda i, x, w, lam=lam: baselines.exact(i, x, w, 2, "msd", lam)[1]) for lam in (6000, 6001)},
        **{f"mmd_{lam}": mmd.mmd_offline(three, 2, float(lam), 0.1, mode="stream") for lam in (6000, 6001)},
    }
    out = None
    for name, rows in runs.items():
        one = rows.agg(F.array_join(F.sort_array(F.collect_list("pid")), ",").alias("picks")).select(F.lit(name).alias("method"), "picks")
        out = one if out is None else out.unionByName(one)
    return out


@query()
def doubling_kcenter_events(spark, d):
    return events.remote_edge_state(spark, d, structure="doubling")


def _dot(a, b):
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def _vectors(spark: SparkSession, d: str) -> DataFrame:
    rows = src.table(spark, d, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    return rows.withColumn("norm", F.sqrt(_dot(F.col("v"), F.col("v")))).filter("norm > 0")


def _cosine_to(point: dict):
    return F.lit(1.0) - _dot(F.col("v"), F.array(*map(F.lit, point["v"]))) / (F.col("norm") * F.lit(point["norm"]))


_V = "SELECT vec_id AS pid, list_transform(embedding, lambda x: x::DOUBLE) AS v FROM embeddings"
_N = f"SELECT *, sqrt(list_reduce(list_transform(v, lambda x: x * x), lambda s, x: s + x)) AS norm FROM ({_V})"


def _cosine_sql(p: str, s: str) -> str:
    return f"(1.0 - list_reduce(list_transform(range(1, len({p}.v) + 1), lambda i: {p}.v[i] * {s}.v[i]), lambda s, x: s + x) / ({p}.norm * {s}.norm))"


def _cosine_picks(spark: SparkSession, d: str, k: int, first, best) -> DataFrame:
    """k vectors one by one, a pass each: the first by an order, the others by best(cosine distances to the picks)."""
    rows = _vectors(spark, d)
    chosen = [rows.orderBy(*first).first().asDict()]
    while len(chosen) < k:
        free = rows.filter(~F.col("vec_id").isin([c["vec_id"] for c in chosen]))
        top = free.agg(F.max_by(F.struct("vec_id", "v", "norm"), F.struct(F.round(best([_cosine_to(c) for c in chosen]), 9).alias("s"), (-F.col("vec_id")).alias("n"))).alias("b")).first()["b"]
        if top is None:
            break
        chosen.append(top.asDict())
    return spark.createDataFrame([(r + 1, c["vec_id"]) for r, c in enumerate(chosen)], "rank int, vec_id bigint")


@query(_chain(_N, 6, lambda before: "round(" + (f"least({', '.join(_cosine_sql('p', s) for s in before)})" if len(before) > 1 else _cosine_sql("p", before[0])) + ", 9) DESC", first="pid", columns="pid AS vec_id"))
def cosine_farthest_first_emb(spark, d):
    """Farthest-first under the cosine distance, over all vectors: a pass for each pick."""
    return _cosine_picks(spark, d, 6, ["vec_id"], lambda far: F.least(*far) if len(far) > 1 else far[0])


@query(_chain(_N, 5, lambda before: "round(" + " + ".join(_cosine_sql("p", s) for s in before) + ", 9) DESC", first="pid", columns="pid AS vec_id"))
def cosine_greedy_insert_emb(spark, d):
    """The insertion greedy under the cosine distance: the greatest sum of distances to the picks."""

    def total(far):
        out = far[0]
        for f in far[1:]:
            out = out + f
        return out

    return _cosine_picks(spark, d, 5, ["vec_id"], total)


_SHARE = 0.05
_WORD_SETS = "SELECT {id} AS id, list_sort(list_distinct(list_filter(string_split(lower(text), ' '), lambda x: x <> ''))) AS s FROM {table}"


def jaccard_pairs(sets: DataFrame, share: float) -> DataFrame:
    """i < j and sim of all pairs of sets (id, s: array of strings) that share that part of all their members, or more.

    Members are ordered from the rarest on; two such sets share one of their first members, as many as the share leaves,
    so sets meet by those, and lengths that differ too much are left out."""
    words = sets.filter(F.size("s") > 0).select("id", F.size("s").alias("n"), F.explode("s").alias("word"))
    seen = words.groupBy("word").agg(F.count("*").alias("times"))
    ranked = words.join(seen, "word").groupBy("id", "n").agg(F.sort_array(F.collect_list(F.struct("times", "word"))).alias("s"))
    length = (F.col("n") - F.ceil(F.col("n") * F.lit(share) - 1e-9) + 1).cast("int")
    heads = ranked.select("id", "n", F.transform("s", lambda x: x["word"]).alias("s"), F.explode(F.transform(F.slice("s", F.lit(1), length), lambda x: x["word"])).alias("word"))
    a, b = heads.alias("a"), heads.alias("b")
    near = (F.least("a.n", "b.n") >= F.lit(share - 1e-9) * F.greatest("a.n", "b.n")) & (F.col("a.id") < F.col("b.id"))
    met = a.join(b, (F.col("a.word") == F.col("b.word")) & near)
    both = F.size(F.array_intersect("a.s", "b.s"))
    sim = both / (F.col("a.n") + F.col("b.n") - both)
    return met.select(F.col("a.id").alias("i"), F.col("b.id").alias("j"), sim.alias("sim")).filter(F.col("sim") >= share - 1e-9).dropDuplicates(["i", "j"])


def _jaccard_oracle(table: str, key: str) -> str:
    return f"""WITH t AS ({_WORD_SETS.format(id=key, table=table)}) SELECT a.id AS i, b.id AS j, round(len(list_intersect(a.s, b.s)) / (len(a.s) + len(b.s) - len(list_intersect(a.s, b.s))), 9) AS sim
        FROM t a JOIN t b ON a.id < b.id AND len(a.s) > 0 AND least(len(a.s), len(b.s)) >= {_SHARE} * greatest(len(a.s), len(b.s)) WHERE len(list_intersect(a.s, b.s)) / (len(a.s) + len(b.s) - len(list_intersect(a.s, b.s))) >= {_SHARE}"""


def _jaccard(spark: SparkSession, d: str, name: str, key: str) -> DataFrame:
    own = src.table(spark, d, name).select(F.col(key).alias("id"), F.array_distinct(F.filter(F.split(F.lower("text"), " "), lambda x: x != "")).alias("s"))
    return jaccard_pairs(own, _SHARE).withColumn("sim", F.round("sim", 9))


@query(_jaccard_oracle("benchmark", "item_id"))
def jaccard_pairs_benchmark(spark, d):
    return _jaccard(spark, d, "benchmark", "item_id")


@query()
def planned_queries(spark, d):
    """What the planner chooses for the three problems, and its answers' summaries."""
    points, out = src.p_part(spark, d), None
    for problem in ("msd", "mmd", "cdt"):
        found = planner.diverse(points, problem, 4, LAM, DELTA, box=BOX)
        one = measures.summary(found, lam=LAM, by=("method",)).select("method", "size", F.round("msd", 6).alias("msd"), F.round("mmd", 6).alias("mmd"), "sum_w")
        out = one if out is None else out.unionByName(one)
    return out


# ---- grouped


def _grouped_sql(points: str, delta: float, coords=("x0",)) -> str:
    return f"""WITH p AS ({points}), f AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY grp ORDER BY w DESC, pid) AS n FROM p) WHERE n = 1),
        s AS (SELECT * FROM (SELECT p.*, row_number() OVER (PARTITION BY p.grp ORDER BY p.w DESC, p.pid) AS n FROM p JOIN f ON p.grp = f.grp AND p.pid <> f.pid AND {_d2('p', 'f', coords)} >= {delta * delta!r}) WHERE n = 1)
        SELECT grp, 1 AS rank, pid FROM f UNION ALL SELECT grp, 2, pid FROM s"""


@query(_grouped_sql("SELECT c_nationkey AS grp, c_custkey AS pid, c_acctbal / 100 AS x0, (c_custkey % 97)::DOUBLE AS w FROM customer", 20.0))
def diverse_topk_per_nation(spark, d):
    points = src.table(spark, d, "customer").select(F.col("c_nationkey").alias("grp"), F.col("c_custkey").alias("pid"), (F.col("c_acctbal") / 100).alias("x0"), (F.col("c_custkey") % 97).cast("double").alias("w"))
    return picks(points, LINE, lambda i, x, w: cdt.greedy_local(i, x, w, 2, 20.0), ("grp",)).select("grp", "rank", "pid")


@query(_grouped_sql(f"SELECT p_brand AS grp, q.* FROM ({PART}) q JOIN part ON pid = p_partkey", 15.0, ("x0", "x1")))
def diverse_topk_per_brand(spark, d):
    points = src.p_part(spark, d).join(src.table(spark, d, "part").select(F.col("p_partkey").alias("pid"), F.col("p_brand").alias("grp")), "pid")
    return picks(points, XY, lambda i, x, w: cdt.greedy_local(i, x, w, 2, 15.0), ("grp",)).select("grp", "rank", "pid")


@query(_grouped_sql("SELECT lang AS grp, doc_id AS pid, n_chars::DOUBLE AS x0, 1 + 2 * coalesce(quality, 0)::DOUBLE AS w FROM documents LEFT JOIN labels USING (doc_id)", 500.0))
def diverse_topk_per_lang(spark, d):
    docs = src.table(spark, d, "documents").join(src.table(spark, d, "labels"), "doc_id", "left")
    points = docs.select(F.col("lang").alias("grp"), F.col("doc_id").alias("pid"), F.col("n_chars").cast("double").alias("x0"), (1 + 2 * F.coalesce("quality", F.lit(0))).cast("double").alias("w"))
    return picks(points, LINE, lambda i, x, w: cdt.greedy_local(i, x, w, 2, 500.0), ("grp",)).select("grp", "rank", "pid")


@query(_grouped_sql(f"SELECT p_brand AS grp, q.* FROM ({PART}) q JOIN part ON pid = p_partkey", 15.0, ("x0", "x1")))
def udaf_diverse_topk_brand(spark, d):
    """The same by the aggregate function, in SQL."""
    udx.register(spark)
    src.p_part(spark, d).createOrReplaceTempView("p_part")
    src.table(spark, d, "part").createOrReplaceTempView("part")
    return spark.sql("SELECT grp, CAST(at + 1 AS INT) AS rank, pid FROM (SELECT p_brand AS grp, diverse_topk(pid, x0, x1, w, 2, 15.0D) AS picks FROM p_part JOIN part ON pid = p_partkey GROUP BY p_brand), LATERAL posexplode(picks) AS t(at, pid)")


@query("SELECT j, max(a.v + b.v) AS weight FROM (VALUES (0, 0.0), (1, 5.0), (2, 7.0)) AS a(i, v), (VALUES (0, 0.0), (1, 4.0), (2, 6.0)) AS b(i, v), (SELECT unnest(range(4))::INT AS j) WHERE a.i + b.i <= j GROUP BY j")
def udf_merge_tables(spark, d):
    udx.register(spark)
    return spark.sql("SELECT j, weight FROM (SELECT merge_tables(array(0.0D, 5.0D, 7.0D), array(0.0D, 4.0D, 6.0D), 3) AS t), LATERAL posexplode(t) AS e(j, weight)")


@query(_DIST8 + "SELECT round((SELECT sum(dist) FROM d), 6) AS spread, round((SELECT max(dist) FROM d), 6) AS widest")
def udf_spread_l2(spark, d):
    udx.register(spark)
    top8(spark, d).createOrReplaceTempView("top8")
    return spark.sql("SELECT round(spread, 6) AS spread, round(widest, 6) AS widest FROM (SELECT spread(x0, x1) AS spread FROM top8) CROSS JOIN (SELECT max(l2(a.x0, b.x0, a.x1, b.x1)) AS widest FROM top8 a JOIN top8 b ON a.pid < b.pid)")


@query(f"SELECT uid, opp, round(u0, 9) + 0.0 AS u0, round(u1, 9) + 0.0 AS u1 FROM (SELECT uid, (uid + 3) % 6 AS opp, u0, u1 FROM {_net_values()})")
def udtf_direction_net(spark, d):
    udx.register(spark)
    return spark.sql(f"SELECT uid, opp, round(u0, 9) + 0.0D AS u0, round(u1, 9) + 0.0D AS u1 FROM direction_net(CAST({EPS} AS DOUBLE))")


@query("""SELECT g AS grid, floor((x0 / 2.0 - g) / 3.0)::BIGINT AS cell, count(*) AS n FROM (""" + src.SQL["supp"] + """), (SELECT unnest(range(3))::INT AS g) WHERE x0 / 2.0 - (g + floor((x0 / 2.0 - g) / 3.0) * 3) >= 1 GROUP BY 1, 2""")
def udtf_shift_cells(spark, d):
    udx.register(spark)
    src.p_supp(spark, d).createOrReplaceTempView("p_supp")
    return spark.sql("SELECT grid, cell, count(*) AS n FROM p_supp, LATERAL shift_cells(x0, 2.0D, 1.0D / 3) GROUP BY grid, cell")


@query("SELECT * FROM (VALUES (0, 3), (2, 1), (2, 2), (1, 6)) AS t(level, idx)")
def udtf_dyadic_split(spark, d):
    udx.register(spark)
    return spark.sql("SELECT level, CAST(idx AS INT) AS idx FROM dyadic_split(3, 14)")


@query(_greedy_sql(PART, 3, DELTA))
def diverse_by_text(spark, d):
    """The planner for points that a SELECT gives."""
    for name in ("part", "lineitem"):
        src.table(spark, d, name).createOrReplaceTempView(name)
    text = "SELECT p_partkey AS pid, p_size AS x0, p_retailprice AS x1, coalesce(q, 0) AS w FROM part LEFT JOIN (SELECT l_partkey, sum(l_quantity) AS q FROM lineitem GROUP BY l_partkey) ON p_partkey = l_partkey"
    return planner.diverse_sql(spark, text, "cdt", 3, delta=DELTA).select("rank", "pid", "w")


# ---- streams

_DAY = "epoch(date_trunc('day', ts))::BIGINT"
STREAMS: dict[str, tuple[Query, str | None]] = {
    "stream_tumbling_counts": (events.tumbling_counts, f"SELECT {_DAY} AS start_s, event_type, count(*) AS n, max(event_id) AS last_id FROM events GROUP BY 1, 2"),
    "stream_sliding_sum": (events.sliding_sum, f"SELECT s AS start_s, count(*) AS n, round(sum(value), 4) AS total FROM (SELECT unnest([{_DAY}, {_DAY} - 86400]) AS s, value FROM events) GROUP BY 1"),
    "stream_session_counts": (events.session_counts, "WITH g AS (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events)), c AS (SELECT user_id, s, count(*) AS n FROM g GROUP BY 1, 2) SELECT user_id, count(*) AS sessions, sum(n)::BIGINT AS events, max(n) AS longest FROM c GROUP BY user_id"),
    "stream_dedup": (events.deduplicated, "SELECT DISTINCT user_id, event_type FROM events"),
    "stream_static_join": (events.with_customers, "SELECT event_id, c_nationkey FROM events JOIN customer ON user_id = c_custkey"),
    "stream_interval_join": (events.interval_join, "SELECT a.event_id AS first_id, b.event_id AS then_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR"),
    "stream_late_dropped": (events.late_rows, f"SELECT {_DAY} AS start_s, count(*) AS n FROM events WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 1 DAY GROUP BY 1"),
    "stream_window_cdt": (events.window_cdt, f"""WITH p AS (SELECT {_DAY} AS day_s, event_id AS pid, value AS x0, json_extract_string(props, '$.k')::DOUBLE AS w FROM events), f AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY day_s ORDER BY w DESC, pid) AS n FROM p) WHERE n = 1),
        s AS (SELECT * FROM (SELECT p.*, row_number() OVER (PARTITION BY p.day_s ORDER BY p.w DESC, p.pid) AS n FROM p JOIN f ON p.day_s = f.day_s AND p.pid <> f.pid AND (p.x0 - f.x0) * (p.x0 - f.x0) >= 2500) WHERE n = 1) SELECT day_s, 1 AS rank, pid FROM f UNION ALL SELECT day_s, 2, pid FROM s"""),
    "stream_remote_edge_state": (events.remote_edge_state, None),
}


def queries() -> dict[str, Query]:
    return QUERIES | {name: f for name, (f, _) in STREAMS.items()}


def oracle_sql() -> dict[str, str]:
    return ORACLES | {name: sql for name, (_, sql) in STREAMS.items() if sql}
