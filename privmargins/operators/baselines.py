"""What the releases are compared with: randomised response, suppression, rounding, adjustment, and syntactic checks.

The text only names suppression, rounding, adjustment and the anonymity checks; their plain published forms are built here.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.noise import NoiseSource
from .domain import Domain


def randomised_response(df: DataFrame, domain: Domain, p: float, source: NoiseSource, row_id: str) -> DataFrame:
    """(row id, cell): each attribute keeps its code with probability p, else takes a uniform one; a draw per row and attribute."""
    if not 0 < p < 1:
        raise ValueError("p must lie between 0 and 1")
    rows = domain.encode(df)
    cell: Column = F.lit(0).cast("bigint")
    for a in domain.attributes:
        keep = source.uniform(F.lit(f"keep-{a.name}"), F.col(row_id)) < p
        other = F.floor(source.uniform(F.lit(f"code-{a.name}"), F.col(row_id)) * len(a.labels)).cast("bigint")
        code = F.when(keep, domain.code_of(a.name).cast("bigint")).otherwise(other)
        cell = cell + F.shiftleft(code, domain.shifts[a.name])
    return rows.select(row_id, cell.alias("cell"))


def reconstruct(margs: DataFrame, domain: Domain, p: float) -> DataFrame:
    """Unbiased marginals from those of randomised rows: each attribute's mixing is inverted in turn.

    Mixing keeps a code with probability p and spreads the rest evenly over the m codes; so the true count is
    (seen - (1 - p) / m * sum over the attribute's codes) / p. Counts may come out below zero. Masks are of whole attributes;
    for others, undo the mixing of a larger marginal and sum it up.
    """
    out = margs.select("mask", "mask_order", "cell", F.col("cnt").cast("double").alias("cnt"))
    for a in domain.attributes:
        own = domain.mask(a.name)
        touched = F.col("mask").bitwiseAND(F.lit(own)) != 0
        line = Window.partitionBy("mask", F.col("cell").bitwiseAND(F.bitwise_not(F.lit(own).cast("bigint"))))
        valid = domain.code_of(a.name) < len(a.labels)
        even = F.sum("cnt").over(line) * ((1 - p) / len(a.labels))
        out = out.withColumn("cnt", F.when(touched & valid, (F.col("cnt") - even) / p).otherwise(F.col("cnt")))
    return out


def amplification(p: float, codes: list[int]) -> float:
    """Largest ratio of two transition probabilities of randomised response over all attributes."""
    out = 1.0
    for m in codes:
        out *= (p + (1 - p) / m) / ((1 - p) / m)
    return out


def breach_free(gamma: float, rho1: float, rho2: float) -> bool:
    """Whether a ratio of gamma excludes that a belief rises from rho1 or less to rho2 or more."""
    if not 0 < rho1 < rho2 < 1:
        raise ValueError("0 < rho1 < rho2 < 1")
    return rho2 * (1 - rho1) / (rho1 * (1 - rho2)) > gamma


def breach(prior: float, posterior: float, rho1: float, rho2: float) -> bool:
    return prior <= rho1 and posterior >= rho2


def posteriors(hist: DataFrame, domain: Domain, name: str, p: float) -> DataFrame:
    """(seen, code, prior, posterior) of an attribute's code given its randomised code, by Bayes' rule on the true shares."""
    m = len(domain[name].labels)
    share = hist.groupBy(domain.code_of(name).alias("code")).agg(F.sum("cnt").alias("n"))
    total = share.agg(F.sum("n").alias("total"))
    prior = share.crossJoin(F.broadcast(total)).select("code", (F.col("n") / F.col("total")).alias("prior"))
    seen = hist.sparkSession.range(m).select(F.col("id").cast("int").alias("seen"))
    joint = prior.crossJoin(F.broadcast(seen)).withColumn("joint", F.col("prior") * (F.when(F.col("seen") == F.col("code"), p).otherwise(0.0) + (1 - p) / m))
    return joint.withColumn("posterior", F.col("joint") / F.sum("joint").over(Window.partitionBy("seen"))).select("seen", "code", "prior", "posterior")


def is_k_anonymous(df: DataFrame, quasi: list[str], k: int) -> DataFrame:
    """(groups, small_groups, holds): whether each combination of quasi-identifiers has k rows or more."""
    return df.groupBy(*quasi).agg(F.count("*").alias("n")).agg(F.count("*").alias("groups"), F.count_if(F.col("n") < k).alias("small_groups")).withColumn("holds", F.col("small_groups") == 0)


def is_l_diverse(df: DataFrame, quasi: list[str], sensitive: str, l: int) -> DataFrame:  # noqa: E741
    """(groups, poor_groups, holds): whether each combination has l different sensitive values or more."""
    distinct = df.select(*quasi, sensitive).distinct().groupBy(*quasi).agg(F.count(sensitive).alias("n"))
    return distinct.agg(F.count("*").alias("groups"), F.count_if(F.col("n") < l).alias("poor_groups")).withColumn("holds", F.col("poor_groups") == 0)


def suppress(table: np.ndarray, threshold: int) -> np.ndarray:
    """Which cells of a two-way table to hide: those from 1 to threshold - 1, then, in every row or column with exactly one hidden
    cell, its smallest shown cell above 0 (else its smallest), again and again. A line total then gives no hidden cell away."""
    hidden = (table > 0) & (table < threshold)
    for _ in range(table.size):
        changed = False
        for axis in (0, 1):
            view, h = (table, hidden) if axis == 0 else (table.T, hidden.T)
            for i in range(view.shape[0]):
                if h[i].sum() == 1 and view.shape[1] > 1:
                    free = [j for j in range(view.shape[1]) if not h[i, j]]
                    h[i, min(free, key=lambda j: (view[i, j] == 0, view[i, j], j))] = True
                    changed = True
        if not changed:
            break
    return hidden


def hidden_ranges(table: np.ndarray, hidden: np.ndarray) -> np.ndarray:
    """(low, high) of each hidden cell, rows x columns x 2, that the shown cells and all line totals leave open; shown cells as they are.

    Ranges of a row's or column's hidden cells are narrowed by one another until nothing moves. A hidden cell whose range is one
    number is recovered by anyone.
    """
    low, high = np.where(hidden, 0.0, table), np.where(hidden, np.inf, table)
    for _ in range(table.size):
        before = low.copy(), high.copy()
        for axis in (0, 1):
            total = table.sum(axis=axis, keepdims=True)
            some_low, some_high = low.sum(axis=axis, keepdims=True), high.sum(axis=axis, keepdims=True)
            with np.errstate(invalid="ignore"):
                rest = np.where(np.isinf(high), np.where(np.isinf(high).sum(axis=axis, keepdims=True) == 1, np.where(np.isinf(high), 0, high).sum(axis=axis, keepdims=True), np.inf), some_high - high)
            low, high = np.where(hidden, np.maximum(low, total - rest), low), np.where(hidden, np.minimum(high, total - (some_low - low)), high)
        if (low == before[0]).all() and (high == before[1]).all():
            break
    return np.stack([low, high], axis=2)


def rounding_report(table: np.ndarray, rounded: np.ndarray) -> dict[str, float]:
    """How far rounded cells, row totals, column totals and the grand total are from the true ones, at most."""
    off = rounded - table
    return {"cell": float(np.abs(off).max(initial=0)), "row": float(np.abs(off.sum(axis=1)).max(initial=0)), "column": float(np.abs(off.sum(axis=0)).max(initial=0)), "total": float(abs(off.sum()))}


def controlled_round(table: np.ndarray, base: int) -> np.ndarray:
    """A two-way table in multiples of `base`, each cell one of its two neighbours, row sums rounded by the same rule.

    Rows are rounded cumulatively; then columns whose sums are off by a multiple of the base trade steps within rows. Tables of three
    or more ways are refused: the exact problem is NP-hard.
    """
    if table.ndim != 2:
        raise ValueError("only two-way tables are rounded")
    steps = table / base
    low = np.floor(steps).astype(int)
    ends = np.floor(np.cumsum(steps, axis=1) + 0.5 + 1e-9).astype(int)
    up = np.clip(np.diff(np.concatenate([np.zeros((len(table), 1), int), ends], axis=1), axis=1) - low, 0, 1)
    up[np.isclose(steps, low)] = 0
    want = np.floor(steps.sum(axis=0) + 0.5).astype(int)
    for _ in range(table.size):
        off = (low + up).sum(axis=0) - want
        give, take = int(off.argmax()), int(off.argmin())
        if off[give] <= 0 or off[take] >= 0:
            break
        movable = [i for i in range(len(table)) if up[i, give] == 1 and up[i, take] == 0 and not np.isclose(steps[i, take], low[i, take])]
        if not movable:
            break
        up[movable[0], give], up[movable[0], take] = 0, 1
    return (low + up) * base


def tabular_adjust(table: np.ndarray, threshold: int, norm: str = "l1") -> np.ndarray:
    """A two-way table with its totals, whose small cells (1 to threshold - 1) are 0 or threshold, and the others changed least.

    `l1`: by linear programming; `l2`: by least squares under the totals, cells that fall below zero fixed there and solved again.
    """
    table = table.astype(float)
    small = (table > 0) & (table < threshold)
    fixed = np.where(small, np.where(table * 2 < threshold, 0, threshold), table).astype(float)
    rows, cols = table.shape
    lines = []
    for i in range(rows):
        line = np.zeros(table.shape)
        line[i] = 1
        lines.append(line.ravel())
    for j in range(cols):
        line = np.zeros(table.shape)
        line[:, j] = 1
        lines.append(line.ravel())
    lines = np.array(lines)
    want = lines @ table.ravel()
    free = ~small.ravel()
    need = want - lines[:, ~free] @ fixed.ravel()[~free]
    if norm == "l2":
        x, active = fixed.ravel().copy(), free.copy()
        for _ in range(table.size):
            a = lines[:, active]
            gap = need - lines[:, free] @ np.where(active, x, 0)[free]
            x[active] += np.linalg.lstsq(a, gap, rcond=None)[0]
            below = active & (x < -1e-9)
            if not below.any():
                break
            x[below] = 0.0
            active &= ~below
            x[active] = fixed.ravel()[active]
        return x.reshape(table.shape)
    from .lp import Cells, Term, solve

    # totals weigh far more than cells, so they are met where that is possible
    eye = np.eye(table.size)[free][:, free]
    totals, cells = Term([], need, "sum", 1000.0, dense=lines[:, free]), Term([], fixed.ravel()[free], "sum", dense=eye)
    out = solve([totals, cells], Cells(table.size, list(range(int(free.sum())))), batch=table.size)
    x = fixed.ravel().copy()
    x[free] = [out.table.get(i, 0.0) for i in range(int(free.sum()))]
    return x.reshape(table.shape)


def two_way(margs: DataFrame, domain: Domain, rows: str, cols: str) -> np.ndarray:
    """A released or exact two-way marginal as a small array, by public labels."""
    own = margs.where(F.col("mask") == domain.mask(rows, cols)).select(domain.code_of(rows).alias("r"), domain.code_of(cols).alias("c"), "cnt").collect()
    out = np.zeros((len(domain[rows].labels), len(domain[cols].labels)))
    for x in own:
        if x["r"] < out.shape[0] and x["c"] < out.shape[1]:
            out[x["r"], x["c"]] = x["cnt"]
    return out
