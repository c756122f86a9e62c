"""Sources and sinks beside Parquet: tables written in another format or layout in the shared folder and read again."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.shared import scratch
from .points import table


def rewritten(rows: DataFrame, kind: str, by: tuple[str, ...] = (), **options: str) -> DataFrame:
    """The rows as they come back from csv, json, orc or parquet, in folders of by; the schema is given, not guessed."""
    path = scratch(rows.sparkSession, kind)
    writer = rows.write.format(kind).options(**options)
    (writer.partitionBy(*by) if by else writer).save(path)
    return rows.sparkSession.read.format(kind).schema(rows.schema).options(**options).load(path)


def csv_part(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "part").select("p_partkey", "p_name", "p_size", "p_retailprice")
    return rewritten(rows, "csv", header="true", quoteAll="true").filter("p_size <= 20")


def json_events(spark: SparkSession, d: str) -> DataFrame:
    return rewritten(table(spark, d, "events").select("event_id", "user_id", "event_type", "props"), "json")


def orc_orders(spark: SparkSession, d: str) -> DataFrame:
    return rewritten(table(spark, d, "orders").select("o_orderkey", "o_custkey", "o_totalprice"), "orc").filter("o_totalprice > 100000")


def partitioned_lineitem(spark: SparkSession, d: str) -> DataFrame:
    """Folders by return flag: the filter opens one of them."""
    rows = table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_quantity", "l_returnflag")
    return rewritten(rows.repartition("l_returnflag", F.pmod(F.xxhash64("l_orderkey"), F.lit(8))), "parquet", ("l_returnflag",)).filter("l_returnflag = 'R'")


def bucketed_join(spark: SparkSession, d: str) -> DataFrame:
    """Orders and lineitems bucketed by their key: the join and the sums need no shuffle."""
    import uuid

    names = []
    for name, key, columns in (("orders", "o_orderkey", ["o_orderkey", "o_custkey"]), ("lineitem", "l_orderkey", ["l_orderkey", "l_quantity"])):
        made = f"bucketed_{name}_{uuid.uuid4().hex}"
        table(spark, d, name).select(*columns).repartition(8, key).write.bucketBy(8, key).sortBy(key).option("path", scratch(spark, made)).saveAsTable(made)
        names.append(made)
    orders, lines = (spark.table(n) for n in names)
    return orders.hint("merge").join(lines.hint("merge"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(F.sum("l_quantity").alias("quantity"))


def text_pages(spark: SparkSession, d: str) -> DataFrame:
    """A sink and a source of plain lines."""
    path = scratch(spark, "text")
    table(spark, d, "pages").select(F.concat_ws("\t", "page_id", "url")).write.text(path)
    cut = F.split("value", "\t", 2)
    return spark.read.text(path).select(cut[0].cast("bigint").alias("page_id"), cut[1].alias("url"))


def rate_windows(spark: SparkSession, d: str) -> DataFrame:
    """The rate source: 200 numbered rows, counted in tens by a stream that stops behind them."""
    rows = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", 200).option("numPartitions", 2).load().filter("value < 200")
    path = scratch(spark, "rate")

    def keep(batch: DataFrame, number: int) -> None:
        if number == 0:
            batch.groupBy(F.floor(F.col("value") / 10).alias("ten")).agg(F.count("*").alias("n")).write.parquet(path)

    query = rows.writeStream.foreachBatch(keep).option("checkpointLocation", scratch(spark, "rate-state")).trigger(once=True).start()
    query.awaitTermination()
    return spark.read.schema("ten bigint, n bigint").parquet(path)


def sample_fraction(spark: SparkSession, d: str) -> DataFrame:
    """Bernoulli by a seed: the same rows in every run on the same splits; here whether its share is near a tenth."""
    rows = table(spark, d, "lineitem")
    share = rows.sample(0.1, seed=3).count() / max(1, rows.count())
    return spark.createDataFrame([(abs(share - 0.1) < 0.02,)], "near boolean")


def sample_strata(spark: SparkSession, d: str) -> DataFrame:
    """Strata by a hash of the key, so that shares hold in each and the rows don't hang on the splits."""
    share = F.when(F.col("l_returnflag") == "R", 50).when(F.col("l_returnflag") == "A", 10).otherwise(0)
    return table(spark, d, "lineitem").filter((F.col("l_orderkey") * 7919 + F.col("l_linenumber") * 104729) % 100 < share).select("l_orderkey", "l_linenumber", "l_returnflag")


def sample_reservoir(spark: SparkSession, d: str) -> DataFrame:
    """A fixed number from each group, by an order that arithmetic on the key gives."""
    from pyspark.sql import Window

    order = Window.partitionBy("c_nationkey").orderBy(F.col("c_custkey") * 7919 % 10007, "c_custkey")
    return table(spark, d, "customer").withColumn("n", F.row_number().over(order)).filter("n <= 3").select("c_nationkey", "c_custkey")


QUERIES = {
    "source_csv_part": (csv_part, "SELECT p_partkey, p_name, p_size, p_retailprice FROM part WHERE p_size <= 20"),
    "source_json_events": (json_events, "SELECT event_id, user_id, event_type, props FROM events"),
    "source_orc_orders": (orc_orders, "SELECT o_orderkey, o_custkey, o_totalprice FROM orders WHERE o_totalprice > 100000"),
    "sink_partitioned_lineitem": (partitioned_lineitem, "SELECT l_orderkey, l_linenumber, l_quantity, l_returnflag FROM lineitem WHERE l_returnflag = 'R'"),
    "sink_bucketed_join": (bucketed_join, "SELECT o_orderkey, sum(l_quantity) AS quantity FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey"),
    "source_text_pages": (text_pages, "SELECT page_id, url FROM pages"),
    "source_rate_windows": (rate_windows, "SELECT unnest(range(20))::BIGINT AS ten, 10::BIGINT AS n"),
    "sample_fraction": (sample_fraction, "SELECT true AS near"),
    "sample_strata": (sample_strata, "SELECT l_orderkey, l_linenumber, l_returnflag FROM lineitem WHERE (l_orderkey * 7919 + l_linenumber * 104729) % 100 < CASE l_returnflag WHEN 'R' THEN 50 WHEN 'A' THEN 10 ELSE 0 END"),
    "sample_reservoir": (sample_reservoir, "SELECT c_nationkey, c_custkey FROM (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_custkey * 7919 % 10007, c_custkey) AS n FROM customer) WHERE n <= 3"),
}
