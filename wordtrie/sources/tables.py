"""Readers of tables and of series files, and the fixtures made from the given tables (IO1-IO4, S7)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import series as S

READING_ORDER = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_series_text(spark: SparkSession, path: str, sep: str = ",") -> DataFrame:
    """series_id, label, values from lines "label, v1, v2, ..."; lines with anything that is no number have null values."""
    parts = F.split(F.trim("value"), rf"\s*{sep}\s*")
    rows = spark.read.text(path).filter(F.length(F.trim("value")) > 0).select(F.xxhash64("value").alias("series_id"), parts.alias("p"))
    numbers = F.transform(F.slice("p", 2, F.greatest(F.size("p") - 1, F.lit(0))), lambda v: v.try_cast("double"))
    return rows.select("series_id", F.element_at("p", 1).alias("label"), F.when(F.forall(numbers, lambda v: v.isNotNull()), numbers).alias("values"))


def read_series(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """series_id, values from Parquet, ORC or JSON files."""
    return spark.read.schema("series_id bigint, values array<double>").format(fmt).load(path)


def write_series(series: DataFrame, path: str, fmt: str = "parquet") -> None:
    series.write.mode("overwrite").format(fmt).save(path)


def embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("series_id"), F.col("embedding").cast("array<double>").alias("values"))


def supplier_readings(spark: SparkSession, sf_dir: str, value: str = "l_quantity") -> DataFrame:
    return S.assemble(table(spark, sf_dir, "lineitem").select("l_suppkey", *READING_ORDER, value), "l_suppkey", READING_ORDER, value)


def nation_rows(spark: SparkSession, sf_dir: str, value: str = "l_quantity") -> DataFrame:
    return table(spark, sf_dir, "lineitem").select("l_suppkey", *READING_ORDER, value).join(table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))


def nation_readings(spark: SparkSession, sf_dir: str, value: str = "l_quantity") -> DataFrame:
    return S.assemble(nation_rows(spark, sf_dir, value), "s_nationkey", READING_ORDER, value)


def event_readings(spark: SparkSession, sf_dir: str, key: str = "event_type") -> DataFrame:
    events = table(spark, sf_dir, "events").select("ts", "event_id", "value", F.abs(F.xxhash64(key) % 1_000_000).alias("key") if key == "event_type" else F.col(key).alias("key"))
    return S.assemble(events, "key", ["ts", "event_id"], "value")


def order_readings(spark: SparkSession, sf_dir: str, key: str = "o_orderpriority") -> DataFrame:
    orders = table(spark, sf_dir, "orders").select("o_orderdate", "o_orderkey", "o_totalprice", "o_custkey", "o_orderpriority")
    if key == "c_nationkey":
        orders = orders.join(table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey")).withColumn("key", F.col("c_nationkey").cast("bigint"))
    else:
        orders = orders.withColumn("key", F.substring("o_orderpriority", 1, 1).cast("bigint"))
    return S.assemble(orders, "key", ["o_orderdate", "o_orderkey"], "o_totalprice")


def several_readings(spark: SparkSession, sf_dir: str, kind: str, values) -> DataFrame:
    """series_id and a list of each of values: the suppliers' or nations' readings of all values, put in order once."""
    rows = table(spark, sf_dir, "lineitem").select("l_suppkey", *READING_ORDER, *(F.col(c).cast("double").alias(c) for c in values))
    if kind == "nation":
        rows = rows.join(table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
    key = F.col("l_suppkey" if kind == "supplier" else "s_nationkey").cast("bigint").alias("series_id")
    grouped = rows.groupBy(key).agg(F.array_sort(F.collect_list(F.struct(*READING_ORDER, *values))).alias("_r"))
    return grouped.select("series_id", *(F.col(f"_r.{c}").alias(c) for c in values))


#: The readings of lineitem that the datasets are made of.
MEASURED = ("l_quantity", "l_extendedprice", "l_discount", "l_tax")


def datasets(n: int = 256, stride: int = 32) -> dict:
    """The 29 stand-in datasets: name -> function of (spark, sf_dir) giving series of n values (embeddings and users have their own n)."""
    out = {}

    def add(read, shape, size=n, step=stride, source=None):
        def make(spark, sf_dir, read=read, shape=shape, size=size, step=step):
            rows = read(spark, sf_dir)
            rows = S.walk(rows) if shape == "walk" else S.moving_avg(rows, int(shape)) if shape.isdigit() else rows
            return rows if size is None else S.windows(rows, size, step)

        make.read, make.shape, make.size, make.step, make.source = read, shape, size, step, source or read
        out[f"D{len(out) + 1:02d}"] = make

    columns = MEASURED
    for shape in ("walk", "8", "raw"):
        for c in columns:
            add(lambda sp, d, c=c: supplier_readings(sp, d, c), shape, source=("supplier", c))
    for c in columns:
        add(lambda sp, d, c=c: nation_readings(sp, d, c), "walk", source=("nation", c))
    for c in columns[:2]:
        add(lambda sp, d, c=c: nation_readings(sp, d, c), "32", source=("nation", c))
    for shape in ("raw", "walk", "8"):
        add(event_readings, shape, source="events")
    for shape in ("raw", "walk", "8"):
        add(order_readings, shape, source="orders")
    for shape in ("walk", "8"):
        add(lambda sp, d: order_readings(sp, d, "c_nationkey"), shape, source="nations' orders")
    add(embeddings, "raw", None, source="embeddings")
    add(embeddings, "walk", None, source="embeddings")
    add(lambda sp, d: event_readings(sp, d, "user_id"), "walk", 32, 4, "users")
    return out
