"""Exact top-k inner products by norm-bucketed retrieval (operator 5).

Vectors are grouped by length into buckets, long ones first. A query's threshold is its k-th best score so far; first
that of the longest bucket. With the bucket's greatest length it gives the cosine that a vector of the bucket must
reach. Above one, the whole bucket is passed over. If it is high, a few of the query's largest coordinates bound those
of the vector, and what lies outside the bounds falls out (coordinate pruning); if it is low, only vectors long enough
to reach the threshold at cosine one are kept (length pruning). The rest are verified by their products.

Queries go in blocks against the buckets, block by bucket, so no task holds more than a block and a bucket; only the
best k of each pair go on. The table of buckets' lengths is the driver's: at most a number fixed by a parameter.

Vectors that are null or hold a null or non-finite component take no part; vectors are compared with those of their own
dimension. Inner products must stay below 2^63. Repeated rows are candidates as often as they occur (but for the
query's own id); a query id that occurs several times is answered for its least vector. Columns other than the id and
the vector are not read. An empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import written


def _matrix(values: pa.Array) -> np.ndarray:
    flat = values.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(values), -1).astype(np.float64) if len(values) else np.zeros((0, 0))


def _products(queries: np.ndarray, vectors: np.ndarray) -> np.ndarray:
    """Exact integer products: in doubles where every partial sum is below 2^53, else in 64-bit integers."""
    largest = max(np.abs(queries).max(initial=0), 1) * max(np.abs(vectors).max(initial=0), 1) * queries.shape[1]
    if largest < 2**53:
        return (queries @ vectors.T).astype(np.int64)
    return queries.astype(np.int64) @ vectors.T.astype(np.int64)


def best(ids: np.ndarray, scores: np.ndarray, k: int) -> np.ndarray:
    """Places of the k best, ties to smaller ids."""
    if len(ids) > 4 * k:
        least = np.partition(scores, len(scores) - k)[len(scores) - k]
        some = np.flatnonzero(scores >= least)
        return some[np.lexsort((ids[some], -scores[some]))[:k]]
    return np.lexsort((ids, -scores))[:k]


def retrieve(query: np.ndarray, query_length: np.ndarray, floor: np.ndarray, vectors: np.ndarray, lengths: np.ndarray, focus: int = 5, steep: float = 0.6) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """For each query that is not done with the bucket: its number, the places of its candidates, and their products.

    floor is each query's threshold (-inf: none); lengths go down. What is left out has a product below the floor."""
    longest = lengths[0] if len(lengths) else 0.0
    reach = query_length * longest
    cosine = np.where(reach > 0, floor / np.where(reach > 0, reach, 1), np.where(floor > 0, np.inf, -np.inf))
    cosine = cosine - 1e-9 * np.abs(cosine)
    by_length = np.flatnonzero(cosine < steep)
    if len(by_length):
        # lengths go down, so the vectors that can reach the threshold come first
        with np.errstate(divide="ignore", invalid="ignore"):
            needed = np.where(query_length > 0, floor / query_length, -np.inf)
        for at in range(0, len(by_length), 64):
            rows = by_length[at : at + 64]
            reachable = np.searchsorted(-lengths, -(needed[rows] - 1e-9 * np.abs(needed[rows])), "right")
            most = int(reachable.max())
            if most:
                scores = _products(query[rows], vectors[:most])
                for row, n, own in zip(rows.tolist(), reachable.tolist(), scores, strict=True):
                    yield row, np.arange(n), own[:n]
    unit = None
    for row in np.flatnonzero((cosine >= steep) & (cosine <= 1)).tolist():
        if unit is None:
            unit = vectors / np.maximum(lengths, 1e-300)[:, None]
        direction = query[row] / query_length[row]
        # the cosine that each vector must reach, by its own length
        near = floor[row] / (query_length[row] * np.maximum(lengths, 1e-300)) * (1 - 1e-9)
        keep = np.flatnonzero(near <= 1)
        near = near[keep]
        for c in np.argsort(-np.abs(direction))[:focus]:
            # a unit vector of that cosine lies within this of the direction's share in every coordinate; a greater
            # cosine moves the bounds towards the direction itself
            middle, spread = direction[c] * near, np.sqrt(np.maximum(0.0, (1 - near**2) * (1 - direction[c] ** 2))) + 1e-9
            low = np.where(direction[c] >= -near, np.minimum(middle - spread, direction[c]), -1.0)
            high = np.where(direction[c] <= near, np.maximum(middle + spread, direction[c]), 1.0)
            fits = (unit[keep, c] >= low - 1e-9) & (unit[keep, c] <= high + 1e-9)
            keep, near = keep[fits], near[fits]
        if len(keep):
            yield row, keep, _products(query[row : row + 1], vectors[keep])[0]


def top_k(vectors: DataFrame, is_query: Column, k: int = 5, scale: float = 256.0, id_col: str = "vec_id", vector_col: str = "embedding", bucket_rows: int = 2048, block_rows: int = 256, groups: int = 64, bucket_bytes: int = 32 << 20) -> DataFrame:
    """query_id, rank (from 1), id, score: the k best inner products of floor(scale * x) of every query row with the
    other rows.

    A bucket has bucket_rows rows, and more where there are many (the fewer buckets, the fewer copies of the queries), up
    to bucket_bytes of a task's memory."""
    spark = vectors.sparkSession
    ints = F.transform(F.col(vector_col), lambda x: F.floor(F.lit(scale) * x.cast("double")).cast("double"))
    fit = F.col(vector_col).isNotNull() & (F.size(vector_col) > 0) & F.forall(F.col(vector_col), lambda x: x.isNotNull() & ~F.isnan(x.cast("double")) & (F.abs(x.cast("double")) < float("inf")))
    rows = vectors.filter(F.col(id_col).isNotNull() & fit).select(F.col(id_col).cast("bigint").alias("id"), ints.alias("v"), F.coalesce(is_query, F.lit(False)).alias("asks"))
    rows = rows.withColumn("d", F.size("v")).withColumn("length", F.sqrt(F.aggregate("v", F.lit(0.0), lambda s, x: s + x * x)))
    rows = written(rows, "vectors")
    total, asked = rows.agg(F.count("*"), F.count(F.when(F.col("asks"), 1))).first()
    shape = "query_id bigint, rank int, id bigint, score bigint"
    if not total or not asked:
        return spark.createDataFrame([], shape).select("query_id", "rank", F.col("id").alias(id_col), "score")
    # groups of lengths, long ones first, and within each as many buckets as its rows need
    parts = min(groups, -(-total // bucket_rows))
    rows_of = lambda d: max(bucket_rows, min(total // 512, bucket_bytes // (8 * d)))
    edges = sorted(set(rows.agg(F.percentile_approx("length", [k_ / parts for k_ in range(1, parts)] or [0.5], 10_000)).first()[0]), reverse=True)
    group = F.lit(0)
    for edge in edges if parts > 1 else []:
        group = group + F.when(F.col("length") < edge, 1).otherwise(0)
    grouped = rows.withColumn("g", group)
    sizes = grouped.groupBy("d", "g").agg(F.count("*").alias("n"), F.max("length").alias("longest")).collect()  # at most groups rows a dimension
    buckets = spark.createDataFrame([(r["d"], r["g"], -(-r["n"] // rows_of(r["d"])), float(r["longest"])) for r in sizes], "d int, g int, c int, longest double")
    member = grouped.join(F.broadcast(buckets.drop("longest")), ["d", "g"]).withColumn("s", F.pmod(F.xxhash64("id", "v"), F.col("c")).cast("int"))
    # the group of each dimension that the first thresholds come from
    first = {d: min(r["g"] for r in sizes if r["d"] == d) for d in {r["d"] for r in sizes}}
    firsts = spark.createDataFrame([(r["d"], r["g"], -(-r["n"] // rows_of(r["d"]))) for r in sizes if first[r["d"]] == r["g"]], "d int, g int, c int")
    blocks = max(1, asked // block_rows)
    query = rows.filter("asks").groupBy("id", "d").agg(F.min("v").alias("v")).withColumn("length", F.sqrt(F.aggregate("v", F.lit(0.0), lambda s, x: s + x * x)))
    query = written(query.withColumn("block", F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int")), "asked")

    def answered(sent: DataFrame, member: DataFrame) -> DataFrame:
        """The k best of each query in each bucket that it is sent to."""
        left = sent.select("d", "g", "s", "block", "id", "v", "length", "floor")
        right = member.select("d", "g", "s", F.lit(-1).alias("block"), "id", "v", "length", F.lit(None).cast("double").alias("floor"))
        met = left.unionByName(right).repartition("d", "g", "s").sortWithinPartitions("d", "g", "s", "block")
        return met.mapInArrow(run, "query_id bigint, id bigint, score bigint")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, key, at_block = None, None, None
        pending: list[pa.RecordBatch] = []

        def flush() -> Iterator[pa.RecordBatch]:
            nonlocal held
            if not pending:
                return
            whole = pa.Table.from_batches(pending).combine_chunks().to_batches()[0]
            pending.clear()
            ids, lengths = whole.column("id").to_numpy(), whole.column("length").to_numpy()
            matrix = _matrix(whole.column("v"))
            if at_block == -1:
                order = np.argsort(-lengths, kind="stable")
                held = (ids[order], matrix[order], lengths[order])
                return
            if held is None:
                return
            floor = whole.column("floor").to_numpy(zero_copy_only=False).astype(np.float64)
            floor = np.where(np.isnan(floor), -np.inf, floor)
            out = ([], [], [])
            for row, places, scores in retrieve(matrix, lengths, floor, held[1], held[2]):
                some = (held[0][places] != ids[row]) & (scores >= floor[row])
                found, scores = held[0][places[some]], scores[some]
                top = best(found, scores, k)
                out[0].append(np.full(len(top), ids[row]))
                out[1].append(found[top])
                out[2].append(scores[top])
            if out[0]:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c).astype(np.int64)) for c in out], ["query_id", "id", "score"])

        # a bucket's vectors come first (block -1), then its blocks of queries
        for batch in batches:
            keys = [tuple(x) for x in zip(*(batch.column(c).to_pylist() for c in ("d", "g", "s", "block")), strict=True)]
            start = 0
            for n in range(len(keys) + 1):
                if n == len(keys) or keys[n] != keys[start]:
                    if start < n:
                        if (keys[start][:3], keys[start][3]) != (key, at_block):
                            yield from flush()
                            if keys[start][:3] != key:
                                held = None
                            key, at_block = keys[start][:3], keys[start][3]
                        pending.append(batch.slice(start, n - start))
                    start = n
        yield from flush()

    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "id")

    def ranked(found: DataFrame) -> DataFrame:
        return found.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k)

    # each block of queries asks one bucket of that group, so all of its buckets share the work; no other rows are sent
    asking = query.withColumn("floor", F.lit(None).cast("double")).join(F.broadcast(firsts), "d").withColumn("s", F.pmod(F.xxhash64("block"), F.col("c")).cast("int"))
    leading = member.join(F.broadcast(firsts.select("d", "g")), ["d", "g"], "left_semi")
    seeds = ranked(answered(asking, leading))
    floors = written(seeds.groupBy("query_id").agg(F.when(F.count("*") >= k, F.min("score")).cast("double").alias("floor")), "floors")
    with_floor = query.join(floors, F.col("id") == F.col("query_id"), "left").drop("query_id")
    # a group too short to reach the floor is not sent the query; the others' buckets all are
    able = F.col("floor").isNull() | (F.col("floor") <= 0) | (F.col("floor") <= F.col("length") * F.col("longest") * (1 + 1e-9))
    sent = with_floor.join(F.broadcast(buckets), "d").filter(able).withColumn("s", F.explode(F.sequence(F.lit(0), F.col("c") - 1)))
    return ranked(answered(sent, member)).select("query_id", "rank", F.col("id").alias(id_col), "score")
