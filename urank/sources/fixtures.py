"""Uncertain objects and queries over the given tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from urank.model import INSTANCES, with_totals
from urank.sources.io import load

RADIUS = 0.02


def numbered(rows: DataFrame, object_column: str, coords: list[Column], order: list[str]) -> DataFrame:
    """Equal-weight instances: one for each row, numbered inside an object by all the columns named in ``order``."""
    number = F.row_number().over(Window.partitionBy(object_column).orderBy(*order)).cast("long")
    total = F.count("*").over(Window.partitionBy(object_column)).cast("long")
    return rows.select(F.col(object_column).cast("long").alias("object_id"), number.alias("instance_id"), F.array(*coords).alias("coords"), F.lit(1).cast("long").alias("w"), total.alias("w_total"))


LINE_ORDER = ["l_orderkey", "l_linenumber", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]


def compact(spark: SparkSession, folder: str, radius: float = RADIUS) -> DataFrame:
    """Parts in the unit square, spread by their order lines: small regions, so that the region filter bites."""
    part = load(spark, folder, "part").select(F.col("p_partkey").alias("l_partkey"), "p_retailprice", "p_size")
    rows = load(spark, folder, "lineitem").join(part.hint("merge"), "l_partkey")  # parts grow; the numbering deals rows by part anyway
    x = (F.col("p_retailprice") - 900.0) / 100.0 + radius * (F.col("l_quantity") - 25.5) / 24.5
    y = (F.col("p_size") - 1) / F.lit(49.0) + radius * (F.col("l_discount") - 0.05) / 0.05
    return numbered(rows, "l_partkey", [x, y], LINE_ORDER)


def lines_by(spark: SparkSession, folder: str, key: str = "l_partkey") -> DataFrame:
    """Order lines by part, supplier or order: wide regions, the worst case of the filter."""
    rows = load(spark, folder, "lineitem")
    order = [*[c for c in LINE_ORDER if c != key], "l_partkey"]
    return numbered(rows, key, [F.col("l_quantity") / 50.0, F.col("l_extendedprice") / 100000.0], order)


def customers(spark: SparkSession, folder: str) -> DataFrame:
    """Customers by their orders: (price, day)."""
    day = F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")).cast("double") / 1000.0
    return numbered(load(spark, folder, "orders"), "o_custkey", [F.col("o_totalprice") / 100000.0, day], ["o_orderkey"])


def users(spark: SparkSession, folder: str) -> DataFrame:
    """Users by their events: (value, second of the day)."""
    return numbered(load(spark, folder, "events"), "user_id", [F.col("value"), second_of_day()], ["event_id"])


def second_of_day() -> Column:
    """Seconds of ``ts`` since midnight."""
    return (F.hour("ts") * 3600 + F.minute("ts") * 60 + F.second("ts")).cast("double")


def labels(spark: SparkSession, folder: str) -> DataFrame:
    """Embedding labels by their vectors."""
    rows = load(spark, folder, "embeddings")
    made = numbered(rows, "label", [F.lit(0.0)], ["vec_id"])
    vectors = rows.select(F.col("label").cast("long").alias("object_id"), F.row_number().over(Window.partitionBy("label").orderBy("vec_id")).cast("long").alias("instance_id"), F.col("embedding").cast("array<double>").alias("coords"))
    return made.drop("coords").join(vectors, ["object_id", "instance_id"]).select(*INSTANCES.names)


def regions_by_nations(spark: SparkSession, folder: str) -> DataFrame:
    """Regions by their nations: (number, length of the name): few enough to go through all worlds."""
    return numbered(load(spark, folder, "nation"), "n_regionkey", [F.col("n_nationkey") / 25.0, F.length("n_name") / 10.0], ["n_nationkey"])


def sources(spark: SparkSession, folder: str) -> DataFrame:
    """Document sources by (characters, words)."""
    rows = load(spark, folder, "documents").select(F.regexp_extract("source", r"(\d+)", 1).cast("long").alias("source_no"), "doc_id", "n_chars", F.size(F.split("text", " ")).alias("n_words"))
    return numbered(rows, "source_no", [F.col("n_chars").cast("double"), F.col("n_words").cast("double")], ["doc_id"])


def conversations(spark: SparkSession, folder: str) -> DataFrame:
    """Conversations by (turn, length of the text)."""
    rows = load(spark, folder, "conversations").withColumn("n", F.length("text"))
    return numbered(rows, "conv_id", [F.col("turn").cast("double"), F.col("n").cast("double")], ["turn", "role", "n"])


def user_days(spark: SparkSession, folder: str) -> DataFrame:
    """Intervals of the values of a user on a day: object_id, day (as node_id), d_lo, d_hi, w; query 0."""
    rows = load(spark, folder, "events").withColumn("day", F.dayofmonth("ts").cast("long"))
    per = rows.groupBy(F.col("user_id").alias("object_id"), F.col("day").alias("node_id")).agg(F.min("value").alias("d_lo"), F.max("value").alias("d_hi"), F.count("*").alias("w"))
    total = F.sum("w").over(Window.partitionBy("object_id"))
    return per.select(F.lit(0).cast("long").alias("query_id"), "object_id", "node_id", "d_lo", "d_hi", "w", total.alias("w_total"))


def customer_prices(spark: SparkSession, folder: str) -> DataFrame:
    """Intervals of a customer's order prices, weighted by the number of orders; query 0."""
    per = load(spark, folder, "orders").groupBy(F.col("o_custkey").alias("object_id")).agg(F.min("o_totalprice").alias("d_lo"), F.max("o_totalprice").alias("d_hi"), F.count("*").alias("w"))
    return per.select(F.lit(0).cast("long").alias("query_id"), "object_id", F.lit(0).cast("long").alias("node_id"), "d_lo", "d_hi", "w", F.col("w").alias("w_total"))


def day_worlds(spark: SparkSession, folder: str, worlds: int = 6) -> DataFrame:
    """Correlated worlds: world = day modulo six, position = a user's mean (value, second of the day)."""
    rows = load(spark, folder, "events").withColumn("world_id", (F.dayofmonth("ts") % worlds).cast("int"))
    mean = rows.groupBy("world_id", F.col("user_id").alias("object_id")).agg(F.round(F.avg("value"), 9).alias("x"), F.round(F.avg(second_of_day()), 9).alias("y"))
    return mean.select("world_id", "object_id", F.col("world_id").cast("long").alias("instance_id"), F.array("x", "y").alias("coords"))


def points(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    """Query points from (query_id, [coordinates])."""
    return spark.createDataFrame([(int(i), [float(x) for x in c]) for i, c in rows], "query_id long, coords array<double>")


def object_query(instances: DataFrame, objects: list[int]) -> DataFrame:
    """Objects of a data set as uncertain queries: query_id = object_id."""
    return instances.where(F.col("object_id").isin(objects)).select(F.col("object_id").alias("query_id"), F.col("instance_id").alias("qi_id"), "coords", "w", "w_total")


def skewed_weights(instances: DataFrame, levels: int = 5) -> DataFrame:
    """The same instances with weights 1 to ``levels`` by their numbers."""
    return with_totals(instances.withColumn("w", (F.col("instance_id") % levels + 1).cast("long")))
