"""Cost vectors from the given tables: ``point_id`` and integer columns c1 .. cd, all minimised."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .tables import table


def _cents(c: str) -> Column:
    return F.round(F.col(c) * 100).cast("long")


def lineitem_points(spark: SparkSession, sf_dir: str, d: int = 3, extra: tuple[str, ...] = ()) -> DataFrame:
    """Price in cents, 50 - quantity, 10 - discount percent, tax percent, clamped delay in days."""
    lines = table(spark, sf_dir, "lineitem")
    if d > 4:
        lines = lines.join(table(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate"), F.col("l_orderkey") == F.col("o_orderkey"))
    costs = [
        lambda: _cents("l_extendedprice"),
        lambda: (50 - F.round("l_quantity")).cast("long"),
        lambda: 10 - F.round(F.col("l_discount") * 100).cast("long"),
        lambda: F.round(F.col("l_tax") * 100).cast("long"),
        lambda: F.greatest(F.lit(0), F.datediff("l_shipdate", "o_orderdate")).cast("long"),
    ][:d]
    return lines.select(*extra, *(c().alias(f"c{i + 1}") for i, c in enumerate(costs)))


def orders_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Total price in cents; days before the newest order."""
    orders = table(spark, sf_dir, "orders")
    newest = F.broadcast(orders.agg(F.max("o_orderdate").alias("newest")))  # one row
    return orders.crossJoin(newest).select(F.col("o_orderkey").alias("point_id"), _cents("o_totalprice").alias("c1"), F.datediff("newest", "o_orderdate").cast("long").alias("c2"))


def part_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").select(F.col("p_partkey").alias("point_id"), F.round(F.col("p_retailprice") * 10).cast("long").alias("c1"), (50 - F.col("p_size")).cast("long").alias("c2"))


def supplier_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Balance below 10,000 in cents; number of order lines above none."""
    lines = table(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("lines"))
    s = table(spark, sf_dir, "supplier").join(lines, F.col("s_suppkey") == F.col("l_suppkey"), "left")
    return s.select(F.col("s_suppkey").alias("point_id"), (1_000_000 - _cents("s_acctbal")).alias("c1"), F.coalesce("lines", F.lit(0)).cast("long").alias("c2"))


def event_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Value in cents above the least possible, 100 - k of the JSON column."""
    e = table(spark, sf_dir, "events")
    k = F.get_json_object("props", "$.k").cast("long")
    return e.select(F.col("event_id").alias("point_id"), "ts", "user_id", "event_type", F.round(F.col("value") * 100).cast("long").alias("c1"), (100 - k).alias("c2"))


def document_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Length below 50,000, words, 1 - quality, toxicity of the labelled documents."""
    d = table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels"), "doc_id")
    words = F.regexp_count("text", F.lit(" ")).cast("long")
    return d.select(F.col("doc_id").alias("point_id"), F.greatest(F.lit(0), 50_000 - F.col("n_chars")).cast("long").alias("c1"), words.alias("c2"), (1 - F.col("quality")).cast("long").alias("c3"), F.col("toxic").cast("long").alias("c4"))


def conversation_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = table(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.count(F.lit(1)).alias("turns"), F.sum(F.coalesce(F.char_length("text"), F.lit(0))).alias("chars"))
    return g.select(F.col("conv_id").alias("point_id"), F.greatest(F.lit(0), 100 - F.col("turns")).cast("long").alias("c1"), F.col("chars").cast("long").alias("c2"))


def page_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = table(spark, sf_dir, "pages")
    depth = F.size(F.split("url", "/")).cast("long")
    return p.select(F.col("page_id").alias("point_id"), F.coalesce(F.char_length("html"), F.lit(0)).cast("long").alias("c1"), (1000 - F.least(F.lit(1000), F.regexp_count("html", F.lit("<a ")))).cast("long").alias("c2"), depth.alias("c3"))


def embedding_points(spark: SparkSession, sf_dir: str, d: int = 4) -> DataFrame:
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("point_id"), *(F.round((F.col("embedding")[i].cast("double") + 10) * 1000).cast("long").alias(f"c{i + 1}") for i in range(d)))
