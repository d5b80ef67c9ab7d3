"""Contingency tables and marginals: one scan, counts by partial aggregation, everything after on the counts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bits import cells_df, masks_df, maximal
from .domain import Domain

#: Domains of up to so many bits have few enough cells to count cells first; a kernel's tables have as many cells at most.
DENSE_BITS = 24
#: Cells times masks that may meet after counting cells.
MEETINGS = 1 << 31
#: Rows of masks that are broadcast; more are joined by a shuffle, or refused where each would meet each.
BROADCAST_MASKS = 1 << 20


def shared(masks: DataFrame, n: int) -> DataFrame:
    """A frame of `n` rows made from the caller's masks, broadcast if they are few enough."""
    return F.broadcast(masks) if n <= BROADCAST_MASKS else masks


def few(masks: list[int]) -> list[int]:
    """Masks that each row of a table is to meet."""
    if len(masks) > BROADCAST_MASKS:
        raise ValueError(f"{len(masks)} masks are too many to meet every cell; count marginals and roll them up")
    return masks


def histogram(df: DataFrame, domain: Domain, policy: str = "error") -> DataFrame:
    """(cell, cnt) of the cells that occur."""
    return domain.encode(df, policy).groupBy("cell").agg(F.count(F.lit(1)).alias("cnt"))


def merge_hist(*hists: DataFrame) -> DataFrame:
    """Sum of the histograms of disjoint row sets."""
    out = hists[0]
    for h in hists[1:]:
        out = out.unionByName(h)
    return out.groupBy("cell").agg(F.sum("cnt").alias("cnt"))


def scale_hist(hist: DataFrame, factor: float) -> DataFrame:
    return hist.select("cell", (F.col("cnt") * factor).alias("cnt"))


def marginal(hist: DataFrame, mask: int) -> DataFrame:
    """(cell, cnt) summed over all cells that agree on the mask; occurring cells only."""
    return inside(hist).groupBy(F.col("cell").bitwiseAND(F.lit(mask)).alias("cell")).agg(F.sum("cnt").alias("cnt"))


def inside(hist: DataFrame) -> DataFrame:
    """Without the count of the rows outside the domain (cell -1), which has no place in a marginal."""
    return hist.where("cell >= 0")


def marginals(hist: DataFrame, masks: list[int], dense: bool = True) -> DataFrame:
    """(mask, mask_order, cell, cnt) of several marginals of one histogram; `dense` adds the empty cells.

    The masks are broadcast: their number is the caller's, not the data's. Each histogram row counts once per mask,
    partially aggregated before the shuffle.
    """
    spark = hist.sparkSession
    wanted = masks_df(spark, few(masks))
    out = (
        inside(hist)
        .crossJoin(F.broadcast(wanted))
        .groupBy("mask", F.col("cell").bitwiseAND(F.col("mask")).alias("cell"))
        .agg(F.sum("cnt").alias("cnt"))
    )
    if dense:
        out = cells_df(wanted).join(out, ["mask", "cell"], "left").withColumn("cnt", F.coalesce("cnt", F.lit(0).cast(dict(out.dtypes)["cnt"])))
    return out.select("mask", F.bit_count("mask").cast("bigint").alias("mask_order"), "cell", "cnt")


def marginals_by_sets(df: DataFrame, domain: Domain, masks: list[int], policy: str = "error") -> DataFrame:
    """The same counts in one pass over the rows by GROUPING SETS, for tables whose cells hardly repeat.

    Each mask's projected cell is a column; the set that a row belongs to gives the mask.
    """
    rows = inside(domain.encode(df, policy))
    rows = rows.select(*[F.col("cell").bitwiseAND(F.lit(m)).alias(f"p{i}") for i, m in enumerate(masks)])
    sets = [[F.col(f"p{i}")] for i in range(len(masks))]
    cols = [F.col(f"p{i}") for i in range(len(masks))]
    out = rows.groupingSets(sets, *cols).agg(F.count(F.lit(1)).alias("cnt"), F.grouping_id().alias("gid"))
    full = (1 << len(masks)) - 1
    mask = F.coalesce(*[F.when(F.col("gid") == full - (1 << (len(masks) - 1 - i)), F.lit(m).cast("bigint")) for i, m in enumerate(masks)])
    return out.select(mask.alias("mask"), F.coalesce(*cols).alias("cell"), "cnt").withColumn("mask_order", F.bit_count("mask").cast("bigint"))


def marginals_by_kernel(df: DataFrame, domain: Domain, masks: list[int], policy: str = "error") -> DataFrame:
    """The same counts by one numpy table per mask and task, for many masks over very many rows.

    A task holds 8 bytes a cell of the requested marginals and sends each cell once, however many rows it reads.
    """
    if sum(1 << m.bit_count() for m in masks) > 1 << DENSE_BITS:
        raise ValueError("the requested marginals have too many cells for a table in each task")
    positions = {m: [b for b in range(domain.k) if m >> b & 1] for m in masks}

    def work(batches):
        import numpy as np
        import pyarrow as pa

        tables = {m: np.zeros(1 << len(p), np.int64) for m, p in positions.items()}
        for batch in batches:
            cell = batch.column(0).to_numpy(zero_copy_only=False)
            for m, p in positions.items():
                packed = np.zeros(len(cell), np.int64)
                for j, b in enumerate(p):
                    packed |= (cell >> b & 1) << j
                tables[m] += np.bincount(packed, minlength=1 << len(p))
        for m, p in positions.items():
            there = np.flatnonzero(tables[m])
            cell = np.zeros(len(there), np.int64)
            for j, b in enumerate(p):
                cell |= (there >> j & 1) << b
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(there), m)), pa.array(cell), pa.array(tables[m][there])], names=["mask", "cell", "cnt"])

    counted = inside(domain.encode(df, policy)).select("cell").mapInArrow(work, "mask bigint, cell bigint, cnt bigint")
    return counted.groupBy("mask", "cell").agg(F.sum("cnt").alias("cnt")).withColumn("mask_order", F.bit_count("mask").cast("bigint"))


def counting_plan(k: int, masks: list[int]) -> str:
    """Which plan counts marginals, from public sizes only: `cells` while the whole domain is small and its cells meet few masks, else one
    numpy table a task and mask (`kernel`), else, for marginals with very many cells, `sets`."""
    if k <= DENSE_BITS and len(masks) << k <= MEETINGS:
        return "cells"
    return "kernel" if sum(1 << m.bit_count() for m in masks) <= 1 << DENSE_BITS else "sets"


def counted(df: DataFrame, domain: Domain, masks: list[int], plan: str = "auto", policy: str = "error") -> DataFrame:
    """Dense marginals of the rows by the plan that fits, or the one that is named."""
    plan = counting_plan(domain.k, masks) if plan == "auto" else plan
    if plan == "cells":
        return marginals(histogram(df, domain, policy), masks)
    sparse = {"kernel": marginals_by_kernel, "sets": marginals_by_sets}[plan](df, domain, masks, policy)
    every = cells_df(masks_df(df.sparkSession, masks))
    out = every.join(sparse.select("mask", "cell", "cnt"), ["mask", "cell"], "left")
    return out.select("mask", F.bit_count("mask").cast("bigint").alias("mask_order"), "cell", F.coalesce("cnt", F.lit(0).cast("bigint")).alias("cnt"))


def rolled_up(margs: DataFrame, masks: list[int], available: list[int]) -> DataFrame:
    """Marginals read off larger ones: each mask from the smallest available mask above it."""
    parents = []
    for m in masks:
        above = [a for a in available if m & ~a == 0]
        if not above:
            raise ValueError(f"no available marginal covers mask {m}")
        parents.append((min(above, key=lambda a: (a.bit_count(), a)), m))
    plan = margs.sparkSession.createDataFrame(parents, "mask bigint, target bigint")
    out = margs.join(shared(plan, len(parents)), "mask").groupBy(F.col("target").alias("mask"), F.col("cell").bitwiseAND(F.col("target")).alias("cell")).agg(F.sum("cnt").alias("cnt"))
    return out.withColumn("mask_order", F.bit_count("mask").cast("bigint")).select("mask", "mask_order", "cell", "cnt")


def maximal_marginals(hist: DataFrame, masks: list[int]) -> DataFrame:
    return marginals(hist, maximal(masks))


def as_percent(margs: DataFrame) -> DataFrame:
    """Shares of each marginal's total, in percent; null where the total is 0."""
    total = margs.groupBy("mask").agg(F.sum("cnt").alias("total"))
    return margs.join(F.broadcast(total), "mask").select("mask", "mask_order", "cell", F.expr("100.0 * cnt / nullif(total, 0)").alias("percent"))


def to_crosstab(margs: DataFrame, domain: Domain, rows: str, cols: str) -> DataFrame:
    """A two-way marginal as a wide table: a row per label of `rows`, a column per public label of `cols`."""
    own = domain.decode(margs.where(F.col("mask") == domain.mask(rows, cols)), domain.mask(rows, cols)).where(~F.col("unused"))
    return own.groupBy(rows).pivot(cols, list(domain[cols].labels)).agg(F.sum("cnt"))
