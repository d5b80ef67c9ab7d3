"""Synthetic rows from a released whole-number table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .domain import Domain

#: Rows that one array makes at most; larger counts are cut into pieces first.
PIECE = 10_000


def synthesize(spark: SparkSession, table: dict[int, int] | DataFrame, domain: Domain) -> DataFrame:
    """One row per unit of weight, with every attribute's label: any count over the released marginals comes out as in the table."""
    if isinstance(table, dict):
        table = spark.createDataFrame([(c, n) for c, n in sorted(table.items())], "cell bigint, w bigint")
    pieces = table.where("w > 0").select("cell", "w", F.explode(F.expr(f"sequence(0L, (w - 1) div {PIECE})")).alias("piece"))
    rows = pieces.select("cell", F.explode(F.expr(f"sequence(1L, least({PIECE}L, w - piece * {PIECE}))")).alias("unit"))
    return domain.decode(rows.select("cell")).drop("unused")
