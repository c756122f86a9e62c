"""Streams of events: windows, sessions, duplicates, joins, and diverse selections that are maintained as rows arrive."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.cdt import greedy_local
from ..operators.remote_edge import DoublingCenters, RemoteEdge
from ..operators.shared import scratch
from ..sources.points import table


def stream(spark: SparkSession, sf_dir: str, name: str = "events") -> DataFrame:
    """The table as a stream of files; ts as a timestamp with time zone, which watermarks need."""
    schema = table(spark, sf_dir, name).schema
    rows = spark.readStream.schema(schema).option("pathGlobFilter", f"{name}.parquet").parquet(sf_dir)
    return rows.withColumn("ts", F.col("ts").cast("timestamp")) if "ts" in rows.columns else rows


def replayed(df: DataFrame, mode: str = "append") -> DataFrame:
    """All there is, processed once and stopped; the rows from tables in the shared folder, one for each batch. With
    "complete" the last batch's table is the result; with "update" the batches' rows follow one another."""
    spark, found = df.sparkSession, []

    def keep(rows: DataFrame, number: int) -> None:
        path = scratch(spark, f"batch-{number}")
        rows.write.parquet(path)
        if mode == "complete":
            found.clear()
        found.append(path)

    query = df.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", scratch(spark, "stream")).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(df.schema).parquet(*found) if found else spark.createDataFrame([], df.schema)


def tumbling_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = stream(spark, sf_dir).groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n"), F.max("event_id").alias("last_id"))
    return replayed(out, "complete").select(F.unix_seconds("w.start").alias("start_s"), "event_type", "n", "last_id")


def sliding_sum(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = stream(spark, sf_dir).groupBy(F.window("ts", "2 days", "1 day").alias("w")).agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))
    return replayed(out, "complete").select(F.unix_seconds("w.start").alias("start_s"), "n", "total")


def session_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = stream(spark, sf_dir).withWatermark("ts", "1 hour").groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count("*").alias("n"))
    return replayed(out, "complete").groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("events"), F.max("n").alias("longest"))


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One event of each user and type within the watermark; the first is kept."""
    return replayed(stream(spark, sf_dir).withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["user_id", "event_type"])).select("user_id", "event_type")


def with_customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = stream(spark, sf_dir).join(table(spark, sf_dir, "customer"), F.col("user_id") == F.col("c_custkey")).select("event_id", "c_nationkey")
    return replayed(rows)


def interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Views and the same user's purchases within an hour, both sides streams."""
    views = stream(spark, sf_dir).filter("event_type = 'view'").withWatermark("ts", "2 hours").select(F.col("event_id").alias("first_id"), F.col("user_id").alias("u1"), F.col("ts").alias("t1"))
    buys = stream(spark, sf_dir).filter("event_type = 'purchase'").withWatermark("ts", "2 hours").select(F.col("event_id").alias("then_id"), F.col("user_id").alias("u2"), F.col("ts").alias("t2"))
    joined = views.join(buys, F.expr("u1 = u2 AND t2 > t1 AND t2 <= t1 + INTERVAL 1 HOUR"))
    return replayed(joined).select("first_id", "then_id")


def late_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Windows that a watermark closes; rows behind it are dropped and those of open windows not yet given."""
    out = stream(spark, sf_dir).withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n"))
    return replayed(out, "append").select(F.unix_seconds("w.start").alias("start_s"), "n")


def window_cdt(spark: SparkSession, sf_dir: str, k: int = 2, delta: float = 50.0, rows: DataFrame | None = None) -> DataFrame:
    """Greedy CDT of each day's events by value on their value axis (weight: JSON k); a later batch's answer for a day
    takes the place of the earlier one.

    State for a day: the heaviest event of each value. No other event can be left out, as later ones may rule out any of
    its rivals; cells of a soft radius would bound it."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        import pickle

        held = pickle.loads(state.get[0]) if state.exists else None
        for pdf in batches:
            new = pdf[["pid", "x0", "w"]]
            held = new if held is None else pd.concat([held, new])
            held = held.sort_values(["w", "pid"], ascending=[False, True]).drop_duplicates("x0", ignore_index=True)
        state.update((pickle.dumps(held),))
        pdf = held.sort_values("pid", ignore_index=True)
        s = greedy_local(pdf["pid"].to_numpy(), pdf[["x0"]].to_numpy(float), pdf["w"].to_numpy(float), k, delta)
        yield pdf.iloc[s].assign(rank=range(1, len(s) + 1), day_s=key[0])[["day_s", "rank", "pid"]]

    rows = stream(spark, sf_dir) if rows is None else rows
    points = rows.select(F.unix_seconds(F.date_trunc("day", "ts")).alias("day_s"), F.col("event_id").alias("pid"), F.col("value").alias("x0"), F.get_json_object("props", "$.k").cast("double").alias("w"))
    out = points.groupBy("day_s").applyInPandasWithState(step, "day_s bigint, rank int, pid bigint", "s binary", "update", GroupStateTimeout.NoTimeout)
    found: list[str] = []

    def keep(answers: DataFrame, number: int) -> None:
        path = scratch(spark, f"windows-{number}")
        answers.withColumn("batch", F.lit(number)).write.parquet(path)
        found.append(path)

    query = out.writeStream.foreachBatch(keep).outputMode("update").option("checkpointLocation", scratch(spark, "stream")).trigger(availableNow=True).start()
    query.awaitTermination()
    if not found:
        return spark.createDataFrame([], "day_s bigint, rank int, pid bigint")
    answers = spark.read.schema("day_s bigint, rank int, pid bigint, batch int").parquet(*found)
    last = answers.groupBy("day_s").agg(F.max("batch").alias("batch"))
    return answers.join(last, ["day_s", "batch"]).select("day_s", "rank", "pid")


def remote_edge_state(spark: SparkSession, sf_dir: str, k: int = 4, eps: float = 0.2, structure: str = "remote_edge") -> DataFrame:
    """For each event type k events far apart in (day, value), kept up as events come in; order of arrival does not
    matter to the bound, as no weight takes part. State: the structure of at most k points for each of its radii."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        import pickle

        edge = pickle.loads(state.get[0]) if state.exists else RemoteEdge(k, eps) if structure == "remote_edge" else DoublingCenters(k)
        for pdf in batches:
            for p in zip(pdf["x0"], pdf["x1"], strict=True):
                # of the first k each location counts once; later ones fall to the packings
                if structure != "remote_edge" or edge.seen >= k or not any((q == p).all() for q in edge.points.values()):
                    edge.insert(p)
        state.update((pickle.dumps(edge),))
        if structure == "remote_edge":
            chosen, pair = edge.solution()
            yield pd.DataFrame({"event_type": [key[0]], "size": [len(chosen)], "min_dist": [pair]})
        else:
            yield pd.DataFrame({"event_type": [key[0]], "size": [len(edge.centres)], "min_dist": [edge.cover_bound()]})

    day = F.unix_micros("ts") / 86_400_000_000
    rows = stream(spark, sf_dir).select("event_type", "event_id", day.alias("x0"), (F.col("value") / 10).alias("x1"))
    out = rows.groupBy("event_type").applyInPandasWithState(step, "event_type string, size int, min_dist double", "s binary", "update", GroupStateTimeout.NoTimeout)
    return replayed(out, "update")
