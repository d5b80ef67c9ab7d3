"""Mask algebra: sets of binary attributes as bits of a long, on the driver and as columns."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

WORD_BITS = 62


def order(mask: int) -> int:
    return int(mask).bit_count()


def is_sub(a: int, b: int) -> bool:
    """Whether every attribute of `a` is one of `b`."""
    return a & ~b == 0


def submasks(mask: int) -> list[int]:
    """All submasks, smallest first."""
    out, sub = [], mask
    while True:
        out.append(sub)
        if not sub:
            return out[::-1]
        sub = (sub - 1) & mask


def closure(requested: list[int]) -> list[int]:
    """The requested masks and all their submasks, each once, ascending."""
    return sorted({s for m in requested for s in submasks(m)})


def maximal(masks: list[int]) -> list[int]:
    """Those that are submask of no other."""
    own = sorted(set(masks), key=lambda m: (-order(m), m))
    out: list[int] = []
    for m in own:
        if not any(is_sub(m, o) for o in out):
            out.append(m)
    return sorted(out)


def i_way(k: int, i: int, up_to: bool = False) -> list[int]:
    """Masks of exactly `i` of `k` bits, or of 1 to `i` with `up_to`."""
    sizes = range(1, i + 1) if up_to else (i,)
    return sorted(sum(1 << b for b in bits) for n in sizes for bits in combinations(range(k), n))


def check_masks(masks: list[int], k: int) -> list[int]:
    if k > WORD_BITS:
        raise ValueError(f"{k} bits do not fit one word; release projections of at most {WORD_BITS} bits")
    for m in masks:
        if not 0 <= m < 1 << k:
            raise ValueError(f"mask {m} is outside the {k}-bit domain")
    if not masks:
        raise ValueError("no marginals are requested")
    return sorted(set(masks))


def order_of(mask: Column) -> Column:
    return F.bit_count(mask)


def sign(a: Column, c: Column) -> Column:
    """+1 or -1 by the parity of the bits that the two share."""
    return (1 - 2 * (F.bit_count(a.bitwiseAND(c)) % 2)).cast("bigint")


def sub_of(a: Column, b: Column) -> Column:
    return a.bitwiseAND(F.bitwise_not(b)) == 0


def masks_df(spark: SparkSession, masks: list[int]) -> DataFrame:
    return spark.createDataFrame([(int(m),) for m in masks], "mask bigint").coalesce(1)


def submask_array() -> Column:
    """All submasks of the column `mask` as an array; a bit at a time doubles the array. Meant for masks of low order."""
    return F.expr(
        f"aggregate(sequence(0, {WORD_BITS - 1}), array(0L), (acc, b) -> "
        "if(shiftright(mask, b) % 2 = 1, concat(acc, transform(acc, s -> s + shiftleft(1L, b))), acc))"
    )


def closure_df(requested: DataFrame) -> DataFrame:
    """Downward closure of a column `mask`, on the cluster."""
    return requested.select(F.explode(submask_array()).alias("mask")).distinct()


def cells_df(masks: DataFrame) -> DataFrame:
    """(mask, cell) for every cell of every mask, empty ones included."""
    return masks.select("mask", F.explode(submask_array()).alias("cell"))
