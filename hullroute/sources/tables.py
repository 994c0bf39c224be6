"""The given tables and the formats networks and results are read and written in."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

NAMES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
EDGES = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType()), T.StructField("edge_id", T.LongType()), T.StructField("cost", T.ArrayType(T.LongType()))])


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def register_views(spark: SparkSession, sf_dir: str) -> None:
    for name in NAMES:
        table(spark, sf_dir, name).createOrReplaceTempView(name)


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """Edges from parquet, orc or json as they are; from csv or text with costs as 'c1;c2;..' in the last column."""
    if fmt in ("parquet", "orc", "json"):
        return spark.read.schema(EDGES).format(fmt).load(path)
    if fmt == "csv":
        flat = spark.read.schema("src long, dst long, edge_id long, cost string").csv(path)
    elif fmt == "text":
        part = F.split("value", "\t")
        flat = spark.read.text(path).select(*(part[i].cast("long").alias(n) for i, n in enumerate(("src", "dst", "edge_id"))), part[3].alias("cost"))
    else:
        raise ValueError(f"no format {fmt}")
    return flat.withColumn("cost", F.split("cost", ";").cast("array<long>"))


def write_edges(edges: DataFrame, path: str, fmt: str = "parquet") -> None:
    if fmt in ("parquet", "orc", "json"):
        edges.write.format(fmt).save(path)
        return
    flat = edges.withColumn("cost", F.array_join(F.transform("cost", lambda c: c.cast("string")), ";"))
    if fmt == "csv":
        flat.write.csv(path)
    elif fmt == "text":
        flat.select(F.concat_ws("\t", *(F.col(c).cast("string") for c in flat.columns))).write.text(path)
    else:
        raise ValueError(f"no format {fmt}")


def bucketed_edges(edges: DataFrame, name: str, buckets: int, by: str = "src") -> DataFrame:
    """A table of the edges bucketed and sorted by one end, so that a frontier joins it without moving it."""
    edges.write.bucketBy(buckets, by).sortBy(by).mode("overwrite").saveAsTable(name)
    return edges.sparkSession.table(name)
