"""Units of several rows: bounded contributions, so that a guarantee for rows becomes one for people."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def cap_rows(df: DataFrame, unit: str, row_id: str, most: int, salt: str) -> DataFrame:
    """At most `most` rows of each unit, chosen by a keyed hash of the row's id. Rows without a unit are units of their own.

    A release with eps on the result protects units with `group_epsilon(eps, most)`.
    """
    if most < 1:
        raise ValueError("a unit keeps at least one row")
    key = F.md5(F.concat_ws("|", F.lit(salt), F.col(row_id).cast("string")))
    place = F.row_number().over(Window.partitionBy(unit).orderBy(key, row_id))
    # rows without a unit never meet in the window's task; within a unit, Spark keeps the first `most` before it shuffles
    named = df.where(F.col(unit).isNotNull()).withColumn("place_", place).where(F.col("place_") <= most).drop("place_")
    return named.unionByName(df.where(F.col(unit).isNull()))


def largest_unit(df: DataFrame, unit: str) -> DataFrame:
    """Rows of the largest unit; for the curator, never to be published."""
    return df.groupBy(unit).agg(F.count("*").alias("n")).agg(F.max("n").alias("largest"))
