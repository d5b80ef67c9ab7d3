"""Tables in and out."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def load(spark: SparkSession, folder: str, name: str, fmt: str = "parquet", schema: str | None = None) -> DataFrame:
    """A table of a folder. Parquet and ORC bring their schema; csv and json must be given one."""
    if fmt in ("csv", "json") and schema is None:
        raise ValueError("text formats need a schema: a domain read off the data would leak it")
    reader = spark.read.format(fmt)
    if schema is not None:
        reader = reader.schema(schema)
    if fmt == "csv":
        reader = reader.option("header", True)
    return reader.load(f"{folder}/{name}.{fmt}")


def register_views(spark: SparkSession, folder: str) -> None:
    for name in TABLES:
        load(spark, folder, name).createOrReplaceTempView(name)


def save(table: DataFrame, path: str, fmt: str = "parquet") -> None:
    """Released tables, one folder per marginal order where they have orders."""
    writer = table.write.format(fmt).mode("error")
    if "mask_order" in table.columns:
        writer = writer.partitionBy("mask_order")
    writer.save(path)


def star(spark: SparkSession, folder: str, columns: list[str]) -> DataFrame:
    """Line items with their order, customer, nation, region and part; unused columns are pruned by the optimizer."""
    t = {n: load(spark, folder, n) for n in ("lineitem", "orders", "customer", "nation", "region", "part")}
    joined = (
        t["lineitem"]
        .join(t["orders"], F.col("l_orderkey") == F.col("o_orderkey"))
        .join(t["customer"], F.col("o_custkey") == F.col("c_custkey"))
        .join(t["nation"], F.col("c_nationkey") == F.col("n_nationkey"))
        .join(t["region"], F.col("n_regionkey") == F.col("r_regionkey"))
        .join(t["part"], F.col("l_partkey") == F.col("p_partkey"))
    )
    return joined.select(*columns) if columns else joined
