"""The algebra for SQL users: table functions and one scalar, registered on a session."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


def register(spark: SparkSession) -> None:
    """submasks(mask), i_way_masks(k, i) and expand_marginal(mask) as table functions; walsh_sign(a, c) as a scalar.

    The scalar is a SQL expression, which the optimizer inlines; the table functions run over masks, never over rows.
    """

    @udtf(returnType="submask: bigint")
    class Submasks:
        def eval(self, mask: int):
            sub = mask
            while True:
                yield (sub,)
                if not sub:
                    return
                sub = (sub - 1) & mask

    @udtf(returnType="mask: bigint")
    class IWayMasks:
        def eval(self, k: int, i: int):
            from itertools import combinations

            for bits in combinations(range(k), i):
                yield (sum(1 << b for b in bits),)

    @udtf(returnType="mask: bigint, cell: bigint")
    class ExpandMarginal:
        def eval(self, mask: int):
            sub = mask
            while True:
                yield mask, sub
                if not sub:
                    return
                sub = (sub - 1) & mask

    spark.udtf.register("submasks", Submasks)
    spark.udtf.register("i_way_masks", IWayMasks)
    spark.udtf.register("expand_marginal", ExpandMarginal)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION walsh_sign(a BIGINT, c BIGINT) RETURNS BIGINT RETURN CAST(1 - 2 * (bit_count(a & c) % 2) AS BIGINT)")
