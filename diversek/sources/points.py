"""Point sets over the given tables, the scans they come from, and the same sets as SQL text."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def points_from(df: DataFrame, pid: Column | str, coords: list[Column], weight: Column, invalid: str = "drop") -> DataFrame:
    """pid, x0.., w as doubles. Nulls, NaN, infinities and negative weights are dropped, or raise with invalid="raise"."""
    out = df.select((F.col(pid) if isinstance(pid, str) else pid).cast("bigint").alias("pid"), *(c.cast("double").alias(f"x{k}") for k, c in enumerate(coords)), weight.cast("double").alias("w"))
    fine = out["pid"].isNotNull() & (out["w"] >= 0) & (out["w"] < float("inf"))
    for k in range(len(coords)):
        fine = fine & out[f"x{k}"].isNotNull() & (F.abs(out[f"x{k}"]) < float("inf")) & ~F.isnan(out[f"x{k}"])
    if invalid == "raise":
        return out.withColumn("w", F.when(F.coalesce(fine, F.lit(False)), F.col("w")).otherwise(F.raise_error(F.lit("a point has a null, infinite or negative value")).cast("double")))
    return out.filter(fine)


def p_part(spark: SparkSession, d: str) -> DataFrame:
    sold = table(spark, d, "lineitem").groupBy("l_partkey").agg(F.sum("l_quantity").alias("q"))
    part = table(spark, d, "part").join(sold, F.col("p_partkey") == F.col("l_partkey"), "left")
    return points_from(part, "p_partkey", [F.col("p_size"), F.col("p_retailprice")], F.coalesce("q", F.lit(0.0)))


def p_orders(spark: SparkSession, d: str) -> DataFrame:
    orders = table(spark, d, "orders")
    days = F.datediff(F.col("o_orderdate").cast("date"), F.lit("1995-01-01").cast("date"))
    return points_from(orders, "o_orderkey", [days, F.col("o_totalprice") / 1000], 6 - F.substring("o_orderpriority", 1, 1).cast("int"))


def p_orders1(spark: SparkSession, d: str) -> DataFrame:
    return points_from(table(spark, d, "orders"), "o_orderkey", [F.col("o_totalprice") / 1000], 6 - F.substring("o_orderpriority", 1, 1).cast("int"))


def p_cust(spark: SparkSession, d: str) -> DataFrame:
    return points_from(table(spark, d, "customer"), "c_custkey", [F.col("c_nationkey"), F.col("c_acctbal") / 100], F.greatest("c_acctbal", F.lit(0.0)))


def p_supp(spark: SparkSession, d: str) -> DataFrame:
    sold = table(spark, d, "lineitem").groupBy("l_suppkey").agg(F.sum("l_quantity").alias("q"))
    supp = table(spark, d, "supplier").join(sold, F.col("s_suppkey") == F.col("l_suppkey"), "left")
    return points_from(supp, "s_suppkey", [F.col("s_acctbal") / 100], F.coalesce("q", F.lit(0.0)))


def p_ev(spark: SparkSession, d: str) -> DataFrame:
    events = table(spark, d, "events")
    day = F.unix_micros(F.col("ts").cast("timestamp")) / 86_400_000_000
    return points_from(events, "event_id", [day, F.col("value")], F.get_json_object("props", "$.k"))


def p_line(spark: SparkSession, d: str) -> DataFrame:
    line = table(spark, d, "lineitem")
    # no key is unique: equal rows share an id by a hash of all columns and a number among their equals
    from pyspark.sql import Window

    key = F.xxhash64(*line.columns)
    nth = F.row_number().over(Window.partitionBy(*line.columns).orderBy(F.lit(0)))
    return points_from(line.withColumn("pid", F.abs(F.xxhash64(key, nth))), "pid", [F.col("l_quantity"), F.col("l_extendedprice") / 1000], F.col("l_tax") * 100)


def p_doc(spark: SparkSession, d: str) -> DataFrame:
    words = F.split(F.lower("text"), r"\s+")
    docs = table(spark, d, "documents").join(table(spark, d, "labels"), "doc_id", "left").filter(F.coalesce("toxic", F.lit(0)) == 0)
    return points_from(docs, "doc_id", [F.log(F.greatest("n_chars", F.lit(1))), F.size(F.array_distinct(words)) / F.size(words)], 1 + 2 * F.coalesce("quality", F.lit(0)))


def p_page(spark: SparkSession, d: str) -> DataFrame:
    pages = table(spark, d, "pages")
    return points_from(pages, "page_id", [F.length("html"), F.size(F.split("url", "/")) - 3], F.regexp_count("html", F.lit("<a ")))


LOADERS = {"part": p_part, "orders": p_orders, "orders1": p_orders1, "cust": p_cust, "supp": p_supp, "ev": p_ev, "line": p_line, "doc": p_doc, "page": p_page}

#: The same sets for the oracle's engine.
SQL = {
    "part": "SELECT p_partkey AS pid, p_size::DOUBLE AS x0, p_retailprice::DOUBLE AS x1, coalesce(q, 0)::DOUBLE AS w FROM part LEFT JOIN (SELECT l_partkey, sum(l_quantity) AS q FROM lineitem GROUP BY l_partkey) ON p_partkey = l_partkey",
    "orders": "SELECT o_orderkey AS pid, date_diff('day', DATE '1995-01-01', o_orderdate::DATE)::DOUBLE AS x0, o_totalprice / 1000 AS x1, (6 - o_orderpriority[1]::INT)::DOUBLE AS w FROM orders",
    "orders1": "SELECT o_orderkey AS pid, o_totalprice / 1000 AS x0, (6 - o_orderpriority[1]::INT)::DOUBLE AS w FROM orders",
    "cust": "SELECT c_custkey AS pid, c_nationkey::DOUBLE AS x0, c_acctbal / 100 AS x1, greatest(c_acctbal, 0) AS w FROM customer",
    "supp": "SELECT s_suppkey AS pid, s_acctbal / 100 AS x0, coalesce(q, 0)::DOUBLE AS w FROM supplier LEFT JOIN (SELECT l_suppkey, sum(l_quantity) AS q FROM lineitem GROUP BY l_suppkey) ON s_suppkey = l_suppkey",
}
