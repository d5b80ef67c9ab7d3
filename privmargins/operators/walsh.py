"""Parity coefficients: signed counts that carry exactly what marginals need.

Coefficients are kept un-normalised (`chi`, whole numbers for exact tables); `phi` is chi / 2^(k/2), in which the
basis is orthonormal. A marginal over `mask` needs the coefficients of its submasks, and no others.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.bits import closure, masks_df, maximal, sign, submask_array
from ..sources.scratch import ship
from .domain import Domain
from .hist import counted, counting_plan, few, histogram, inside, marginals, shared

#: Largest number of bits for which a whole table is built in one place (128 MB).
LOCAL_BITS = 24


def fwht(values: np.ndarray) -> np.ndarray:
    """Sums of values[c] * sign(a, c) for every a: k passes of sums and differences over 2^k numbers."""
    out = np.array(values, copy=True)
    half = 1
    while half < len(out):
        pairs = out.reshape(-1, 2, half)
        out = np.stack([pairs[:, 0] + pairs[:, 1], pairs[:, 0] - pairs[:, 1]], axis=1).reshape(-1)
        half *= 2
    return out


def coefficients(hist: DataFrame, masks: list[int]) -> DataFrame:
    """(mask, chi) of the given masks from a histogram: each occurring cell meets each broadcast mask."""
    wanted = masks_df(hist.sparkSession, few(masks))
    found = inside(hist).crossJoin(F.broadcast(wanted)).groupBy("mask").agg(F.sum(F.col("cnt") * sign(F.col("mask"), F.col("cell"))).alias("chi"))
    return wanted.join(found, "mask", "left").select("mask", F.coalesce("chi", F.lit(0).cast(dict(found.dtypes)["chi"])).alias("chi"))


def coefficients_wide(df: DataFrame, domain: Domain, masks: list[int], policy: str = "error") -> DataFrame:
    """The same in one pass over the rows with a signed sum per mask, without counting cells first; for few masks."""
    sums = [F.coalesce(F.sum(sign(F.lit(m).cast("bigint"), F.col("cell"))), F.lit(0).cast("bigint")).alias(f"m{m}") for m in masks]
    row = inside(domain.encode(df, policy)).agg(*sums)
    pairs = F.array(*[F.struct(F.lit(m).cast("bigint").alias("mask"), F.col(f"m{m}").alias("chi")) for m in masks])
    return row.select(F.inline(pairs))


def coefficients_from_marginals(margs: DataFrame, masks: list[int], tops: list[int]) -> DataFrame:
    """Coefficients from the counts of the marginals `tops`: each mask from the smallest of them above it."""
    spark = margs.sparkSession
    plan = []
    for m in masks:
        above = [t for t in tops if m & ~t == 0]
        if not above:
            raise ValueError(f"no marginal covers mask {m}")
        plan.append((min(above, key=lambda t: (t.bit_count(), t)), m))
    wanted = spark.createDataFrame(plan, "mask bigint, target bigint")
    return margs.join(shared(wanted, len(plan)), "mask").groupBy(F.col("target").alias("mask")).agg(F.sum(F.col("cnt") * sign(F.col("target"), F.col("cell"))).alias("chi"))


def all_coefficients(hist: DataFrame, k: int) -> DataFrame:
    """All 2^k coefficients of a small domain, by one fast transform over the collected histogram (at most 2^k rows, in Arrow)."""
    if k > LOCAL_BITS:
        raise ValueError("too many bits for a whole transform; ask for the closure of the marginals instead")
    got = inside(hist).select("cell", F.col("cnt").cast("bigint").alias("cnt")).toArrow()
    table = np.bincount(got["cell"].to_numpy(), got["cnt"].to_numpy(), 1 << k).astype(np.int64)
    return numbered(hist.sparkSession, fwht(table), "mask", "chi")


def numbered(spark: SparkSession, values: np.ndarray, number: str, value: str) -> DataFrame:
    """A row per value, with its place."""
    import pyarrow as pa

    return spark.createDataFrame(pa.table({number: pa.array(np.arange(len(values), dtype=np.int64)), value: pa.array(values)}))


def phi(chi: Column, k: int) -> Column:
    return chi / F.lit(2.0 ** (k / 2))


def marginals_from_coefficients(coef: DataFrame, masks: list[int], value: str = "chi", by: list[str] | None = None) -> DataFrame:
    """(mask, mask_order, cell, cnt) of marginals, each by one small transform of its 2^order coefficients; `by` columns are kept apart.

    A coefficient goes to the marginals above it; a task transforms one marginal at a time, order * 2^order steps. Coefficients that
    are missing count as 0.
    """
    by = by or []
    ship(coef.sparkSession)
    above = masks_df(coef.sparkSession, masks).select("mask", F.explode(submask_array()).alias("sub"))
    parts = coef.select(*by, F.col("mask").alias("sub"), F.col(value).cast("double").alias("chi")).join(above, "sub")

    def transform(key, table):
        import pyarrow as pa

        from ..functions.bits import submasks

        mask = key[-1].as_py()
        cells = np.array(submasks(mask), np.int64)
        chi = np.zeros(len(cells))
        chi[np.searchsorted(cells, table["sub"].to_numpy())] = table["chi"].to_numpy()
        size = len(cells)
        same = [pa.array([key[i].as_py()] * size, key[i].type) for i in range(len(by))]
        columns = [*same, pa.array(np.full(size, mask)), pa.array(np.full(size, mask.bit_count(), np.int64)), pa.array(cells), pa.array(fwht(chi) / size)]
        return pa.table(columns, names=[*by, "mask", "mask_order", "cell", "cnt"])

    kinds = dict(coef.dtypes)
    schema = ", ".join([f"{b} {kinds[b]}" for b in by] + ["mask bigint, mask_order bigint, cell bigint, cnt double"])
    return parts.groupBy(*by, "mask").applyInArrow(transform, schema)


def table_from_coefficients(coef: DataFrame, k: int) -> DataFrame:
    """(cell, w) of the whole real table with these coefficients and zeros elsewhere; small domains only."""
    if k > LOCAL_BITS:
        raise ValueError("too many bits for a whole table")
    got = coef.select("mask", F.col("chi").cast("double").alias("chi")).toArrow()
    chi = np.zeros(1 << k)
    chi[got["mask"].to_numpy()] = got["chi"].to_numpy()
    return numbered(coef.sparkSession, fwht(chi) / (1 << k), "cell", "w")


def requested_coefficients(hist: DataFrame, requested: list[int], by_marginals: bool = False) -> DataFrame:
    """Coefficients of the closure of the requested marginals."""
    needed = closure(requested)
    tops = maximal(requested)
    return coefficients_from_marginals(marginals(hist, tops), needed, tops) if by_marginals else coefficients(hist, needed)


def counted_coefficients(df: DataFrame, domain: Domain, requested: list[int], policy: str = "error") -> DataFrame:
    """Coefficients of the closure straight from the rows, by the counting plan that fits the public sizes.

    Of a domain with too many cells to count, only the maximal requested marginals are counted; they hold all that is needed.
    """
    needed, tops = closure(requested), maximal(requested)
    if counting_plan(domain.k, needed) == "cells":
        return coefficients(histogram(df, domain, policy), needed)
    return coefficients_from_marginals(counted(df, domain, tops, policy=policy), needed, tops)
