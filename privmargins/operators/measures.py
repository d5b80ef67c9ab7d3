"""Costs and accuracies. What compares with the truth stays with the curator; bounds need public numbers only."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bits import masks_df, order, submask_array
from .accountant import check_delta, check_epsilon


def compared(true: DataFrame, released: DataFrame) -> DataFrame:
    """(mask, cell, t, r): both counts, 0 where a side lacks the cell."""
    a = true.select("mask", "cell", F.col("cnt").cast("double").alias("t"))
    b = released.select("mask", "cell", F.col("cnt").cast("double").alias("r"))
    return a.join(b, ["mask", "cell"], "full").select("mask", "cell", F.coalesce("t", F.lit(0.0)).alias("t"), F.coalesce("r", F.lit(0.0)).alias("r"))


def l1_error(true: DataFrame, released: DataFrame) -> DataFrame:
    """(mask, mask_order, l1, largest) by marginal."""
    gap = F.abs(F.col("t") - F.col("r"))
    return compared(true, released).groupBy("mask").agg(F.sum(gap).alias("l1"), F.max(gap).alias("largest")).withColumn("mask_order", F.bit_count("mask").cast("bigint"))


def error_by_order(true: DataFrame, released: DataFrame) -> DataFrame:
    return l1_error(true, released).groupBy("mask_order").agg(F.avg("l1").alias("mean_l1"), F.max("l1").alias("max_l1"), F.count("*").alias("n"))


def bound_rough(largest_order: int, n_marginals: int, eps: float, delta: float) -> float:
    """2^(j+3) C ln(C / delta) / eps + C: stated for C requested marginals; right if they are closed downward."""
    check_epsilon(eps), check_delta(delta)
    return 2 ** (largest_order + 3) * n_marginals * math.log(n_marginals / delta) / eps + n_marginals


def bound_coefficient_lp(mask_order: int, n_needed: int, eps: float, delta: float, tight: bool = False) -> float:
    """2^order 8 B ln(B / delta) / eps + B. `tight` halves the first term: the tail needs no more (our own remark)."""
    check_epsilon(eps), check_delta(delta)
    return 2**mask_order * (4 if tight else 8) * n_needed * math.log(n_needed / delta) / eps + n_needed


def bound_marginal_lp(mask_order: int, requested: list[int], eps: float, delta: float) -> float:
    """2^order 8 A ln(cells / delta) / eps + cells, rounding included."""
    check_epsilon(eps), check_delta(delta)
    cells = sum(1 << order(m) for m in requested)
    return 2**mask_order * 8 * len(requested) * math.log(cells / delta) / eps + cells


def coverage(errors: DataFrame, bounds: dict[int, float]) -> DataFrame:
    """Share of runs (column `run`) in which any marginal's l1 exceeds its bound."""
    limits = errors.sparkSession.createDataFrame([(m, float(b)) for m, b in bounds.items()], "mask bigint, bound double")
    by_run = errors.join(F.broadcast(limits), "mask").groupBy("run").agg(F.max(F.col("l1") > F.col("bound")).alias("over"))
    return by_run.agg(F.count("*").alias("runs"), F.avg(F.col("over").cast("double")).alias("exceeded"))


def workload_size(masks: list[int], needed: list[int]) -> dict[str, int]:
    return {"requested": len(masks), "needed": len(needed), "cells": sum(1 << order(m) for m in masks)}


def laplace_variance(scale: float) -> float:
    return 2.0 * scale * scale


def cell_noise_variance(k: int, mask_order: int, eps: float) -> float:
    """Of one marginal cell under noise on all cells: 2^(k - order) draws of scale 2 / eps."""
    return 2.0 ** (k - mask_order) * laplace_variance(2.0 / check_epsilon(eps))


def expected_sd(route: str, k: int, requested: list[int], mask: int, eps: float) -> float:
    """Standard deviation of one cell of a marginal before any fit."""
    from ..functions.bits import closure

    o = order(mask)
    if route == "coefficient":
        return 2 ** (-o / 2) * math.sqrt(2) * 2 * len(closure(requested)) / check_epsilon(eps)
    if route == "direct":
        return math.sqrt(2) * 2 * len(requested) / check_epsilon(eps)
    if route == "cells":
        return math.sqrt(cell_noise_variance(k, o, eps))
    raise ValueError(f"no route {route}")


def equivalent_rows(n_needed: int, eps: float, t: float = 3.0) -> dict[str, float]:
    """Rows moved or added that weigh like the noise: as stated (4 B^2 / eps), by matching deviations (4 B^2 / eps^2), by the shift."""
    check_epsilon(eps)
    return {"relocated_stated": 4 * n_needed**2 / eps, "relocated_matched": 4 * n_needed**2 / eps**2, "shifted": 4 * t * n_needed**2 / eps}


def perturbation_norm(n_needed: int, k: int, eps: float) -> dict[str, float]:
    """The L1 norm of the coefficients' noise (phi units) before it is drawn: a sum of n exponentials, hence Gamma.

    The value stated for its deviation, 2^1.5 n^2 / eps, is beside it. The norm that was drawn must never leave the curator.
    """
    scale = 2 * n_needed / (check_epsilon(eps) * 2 ** (k / 2))
    return {"mean": n_needed * scale, "sd": math.sqrt(n_needed) * scale, "sd_stated": 2**1.5 * n_needed**2 / eps}


def consistency_gap(released: DataFrame) -> DataFrame:
    """(mask, gap): for each common submask of released marginals, by how much they disagree on any of its cells.

    Every marginal is summed down to all its submasks, and sums of different marginals for one cell are compared.
    """
    spark = released.sparkSession
    masks = [r["mask"] for r in released.select("mask").distinct().collect()]
    subs = masks_df(spark, masks).select("mask", F.explode(submask_array()).alias("sub"))
    down = released.join(F.broadcast(subs), "mask").groupBy("mask", "sub", F.col("cell").bitwiseAND(F.col("sub")).alias("at")).agg(F.sum("cnt").alias("s"))
    both = down.groupBy("sub", "at").agg((F.max("s") - F.min("s")).alias("gap"), F.count("*").alias("n")).where("n > 1")
    return both.groupBy(F.col("sub").alias("mask")).agg(F.max("gap").alias("gap"))


def cell_defects(released: DataFrame, tol: float = 1e-9) -> DataFrame:
    """Cells in all, below zero, and not whole."""
    c = F.col("cnt").cast("double")
    return released.agg(F.count("*").alias("cells"), F.count_if(c < -tol).alias("negative"), F.count_if(F.abs(c - F.round(c)) > tol).alias("fractional"))


def negativity_rate(runs: DataFrame) -> DataFrame:
    """Share of runs (column `run`) with a cell below zero."""
    return runs.groupBy("run").agg((F.min("cnt") < 0).alias("negative")).agg(F.count("*").alias("runs"), F.avg(F.col("negative").cast("double")).alias("rate"))


def sampling_error(margs: DataFrame) -> DataFrame:
    """sqrt(n p (1 - p)) of each cell: the error of having drawn n rows at all."""
    total = margs.groupBy("mask").agg(F.sum("cnt").alias("total"))
    p = F.col("cnt") / F.expr("nullif(total, 0)")
    return margs.join(F.broadcast(total), "mask").select("mask", "cell", "cnt", F.sqrt(F.col("total") * p * (1 - p)).alias("sampling_sd"))


def privacy_ratio(out: DataFrame, f1: DataFrame, f2: DataFrame, scale: float, keys: list[str]) -> DataFrame:
    """log density ratio of one noisy output under two databases' exact answers; at most eps in size if scale is right."""
    a = f1.select(*keys, F.col("cnt").cast("double").alias("c1"))
    b = f2.select(*keys, F.col("cnt").cast("double").alias("c2"))
    both = out.select(*keys, F.col("value")).join(a, keys, "left").join(b, keys, "left").na.fill(0.0, ["c1", "c2"])
    return both.agg((F.sum(F.abs(F.col("value") - F.col("c2")) - F.abs(F.col("value") - F.col("c1"))) / F.lit(float(scale))).alias("log_ratio"))


def derived_stats(margs: DataFrame, x_shift: int, x_bits: int, y_shift: int, y_bits: int) -> DataFrame:
    """Weighted mean, variance, covariance and regression slope of two attributes' codes, by marginal."""
    code = lambda s, b: F.shiftright("cell", s).bitwiseAND(F.lit((1 << b) - 1)).cast("double")
    w, x, y = F.col("cnt").cast("double"), code(x_shift, x_bits), code(y_shift, y_bits)
    s = margs.groupBy("mask").agg(F.sum(w).alias("n"), F.sum(w * x).alias("sx"), F.sum(w * y).alias("sy"), F.sum(w * x * x).alias("sxx"), F.sum(w * y * y).alias("syy"), F.sum(w * x * y).alias("sxy"))
    return s.select(
        "mask", F.expr("sx / n").alias("mean_x"), F.expr("sy / n").alias("mean_y"), F.expr("sxx / n - (sx / n) * (sx / n)").alias("var_x"), F.expr("syy / n - (sy / n) * (sy / n)").alias("var_y"),
        F.expr("sxy / n - (sx / n) * (sy / n)").alias("covar"), F.expr("(sxy / n - (sx / n) * (sy / n)) / nullif(sxx / n - (sx / n) * (sx / n), 0)").alias("slope"),
    )


def disclosure_report(margs: DataFrame, threshold: int = 5) -> DataFrame:
    """By marginal: cells in all, empty, of one row, and small (1 to threshold - 1). Needs the empty cells to be there."""
    c = F.col("cnt")
    return margs.groupBy("mask").agg(F.count("*").alias("cells"), F.count_if(c == 0).alias("empty"), F.count_if(c == 1).alias("unique"), F.count_if((c > 0) & (c < threshold)).alias("small"))


def fit_guarantee(true: list[float], noisy: list[float], fitted: list[float], norm: str) -> dict[str, float]:
    """Distance of a fit to the truth against twice the noise, in the fit's own norm."""
    size = max if norm == "max" else sum
    d = lambda a, b: size(abs(x - y) for x, y in zip(a, b, strict=True))
    return {"fit_to_truth": d(fitted, true), "fit_to_noisy": d(fitted, noisy), "noise": d(noisy, true), "twice_noise": 2 * d(noisy, true)}
