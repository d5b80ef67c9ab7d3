"""Releases end to end, and the choice between them. Raw rows are read once, by the measuring step; the rest sees its result."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.bits import check_masks, closure, order, submasks
from ..functions.noise import NoiseSource
from ..operators import lp
from ..operators.accountant import Budget, check_delta, check_epsilon
from ..operators.domain import Domain
from ..operators.hist import as_percent, counted, counting_plan, histogram, marginals
from ..operators.measures import bound_coefficient_lp, bound_marginal_lp, bound_rough, expected_sd
from ..operators.mechanism import NoisyMeasurements, measure_by_order, measure_coefficients, measure_marginals, measured, noise_scale, public_cells, release_key
from ..operators.walsh import LOCAL_BITS, marginals_from_coefficients
from ..sources.scratch import cut, shared_dir


@dataclass
class Release:
    """Released marginals and how they came about. `table` is a whole-number table where one was fitted."""

    marginals: DataFrame
    measurements: NoisyMeasurements | None
    method: str
    table: dict[int, int] | None = None
    fit: lp.FitResult | None = None
    requested: list[int] | None = None
    objective: str | dict | None = None  # of the fit
    shift: float = 0.0

    def __post_init__(self):
        if self.requested is None:
            self.requested = self.measurements.requested

    def above(self, mask: int) -> int:
        """The smallest requested mask over `mask`."""
        own = [m for m in self.requested if mask & ~m == 0]
        if not own:
            raise ValueError(f"mask {mask} lies under no requested marginal")
        return min(own, key=lambda m: (order(m), m))

    def marginal(self, mask: int) -> DataFrame:
        """Any submask of a requested marginal, at no further cost, from what was released."""
        above = self.above(mask)
        if self.table is not None:
            return table_marginals(self.marginals.sparkSession, self.table, [mask])
        base = self.marginals.where(F.col("mask") == above)
        out = base.groupBy(F.col("cell").bitwiseAND(F.lit(mask)).alias("cell")).agg(F.sum("cnt").alias("cnt"))
        return out.select(F.lit(mask).cast("bigint").alias("mask"), F.lit(order(mask)).cast("bigint").alias("mask_order"), "cell", "cnt")

    def bound(self, mask: int, delta: float) -> float:
        """L1 error that the marginal stays under with probability 1 - delta, whatever the data. ValueError where none is known.

        Fits of the objectives that the printed bounds are about have those; others follow from the same step: the truth is a
        candidate of the fit, so in the objective's own norm the fit is no farther from the truth than twice the noise.
        """
        above, m = self.above(mask), self.measurements
        if self.method == "exact":
            return 0.0
        if m.scale <= 0:
            raise ValueError("the noise of these measurements is not known")
        if self.method == "coefficient_lp" and m.by_order is None and self.objective == "max_coef":
            return bound_coefficient_lp(order(mask), len(m.needed), m.eps, delta)
        if self.method == "marginal_lp" and self.objective == "max_cell":
            return bound_marginal_lp(order(mask), m.requested, m.eps, delta)
        tail = math.log((len(m.needed) if m.kind == "chi" else sum(1 << order(r) for r in m.needed)) / check_delta(delta))
        if self.method == "fast":
            return self.shift + sum(m.scale_of(s) for s in submasks(mask)) * tail
        if self.method in ("independent", "cells"):
            return m.scale * tail * (1 << (m.k if self.method == "cells" else order(above)))
        return bound_fit(m, self.objective, mask, above, tail) + (len(m.needed) if m.kind == "chi" else sum(1 << order(r) for r in m.requested))

    def percent(self) -> DataFrame:
        return as_percent(self.marginals)


def bound_fit(m: NoisyMeasurements, objective: str | dict, mask: int, above: int, tail: float) -> float:
    """L1 distance of the marginal of a fitted real table to the truth while no draw exceeds `tail` scales.

    Of a weighted sum of norms, no part is larger than the sum is for the truth, so each part gives a bound.
    """
    weights = {objective: 1.0} if isinstance(objective, str) else objective
    sizes = [1 << order(r) for r in m.requested]
    cell = max(m.scale_of(s) for s in m.needed) * tail  # a coefficient's draw, a cell's draw, and the mean of a cell's coefficients' draws
    noise = {"max_coef": tail, "sum_coef": sum(m.scale_of(s) for s in m.needed) * tail, "max_cell": cell, "sum_cell": sum(sizes) * cell, "max_marginal_l1": max(sizes) * cell}
    if m.by_order is None:
        noise["max_coef"] = cell
    total = sum(w * noise[o] for o, w in weights.items())
    within = {o: noise[o] + total / w for o, w in weights.items() if w > 0}
    parts = sum(m.scale_of(s) for s in submasks(mask)) if m.by_order is not None else 1 << order(mask)
    reach = {"max_coef": parts, "sum_coef": 1, "max_cell": 1 << order(above), "sum_cell": 1, "max_marginal_l1": 1}
    return min(reach[o] * n for o, n in within.items())


def table_marginals(spark: SparkSession, table: dict[int, int], masks: list[int]) -> DataFrame:
    hist = spark.createDataFrame([(c, n) for c, n in sorted(table.items())], "cell bigint, cnt bigint")
    return marginals(hist, masks)


def from_fit(meas: NoisyMeasurements, objective, method: str, lexicographic: list[str] | None = None) -> Release:
    """Fit, round, read off: what an analyst can do with released measurements alone."""
    found = lp.fit(meas, objective, lexicographic)
    table = lp.round_table(found.table)
    first = lexicographic[0] if lexicographic else objective  # whose optimum later ones keep
    return Release(table_marginals(meas.table.sparkSession, table, meas.requested), meas, method, table, found, objective=first)


def release_marginals(df: DataFrame, domain: Domain, requested: list[int], eps: float, fit: str | dict = "max_coef", source: NoiseSource | None = None, budget: Budget | None = None, hist: DataFrame | None = None, lexicographic: list[str] | None = None) -> Release:
    """Noisy coefficients, linear program, rounding: consistent whole-number marginals."""
    meas = measure_coefficients(df, domain, requested, eps, source, budget, hist=hist)
    return from_fit(meas, fit, "coefficient_lp", lexicographic)


def release_marginals_direct(df: DataFrame, domain: Domain, requested: list[int], eps: float, fit: str | dict = "max_cell", source: NoiseSource | None = None, budget: Budget | None = None, hist: DataFrame | None = None) -> Release:
    """Noisy marginals, linear program, rounding."""
    meas = measure_marginals(df, domain, requested, eps, source, budget, hist=hist)
    return from_fit(meas, fit, "marginal_lp")


def shift_amount(n_coefficients: int, eps: float, t: float) -> float:
    """What is added to the count of all rows: 4 t B^2 / eps, a public number."""
    if t < 1:
        raise ValueError("t must be at least 1: below, the guarantee that the shift is derived from does not hold")
    return 4.0 * t * n_coefficients**2 / check_epsilon(eps)


def shift_nonneg(meas: NoisyMeasurements, t: float) -> NoisyMeasurements:
    """Raises the order-0 coefficient by the public amount; the table behind it is negative with probability exp(-t) at most."""
    if meas.kind != "chi":
        raise ValueError("only coefficients can be shifted")
    amount = shift_amount(len(meas.needed), meas.eps, t)
    return replace(meas, table=meas.table.select("mask", (F.col("value") + F.when(F.col("mask") == 0, F.lit(amount)).otherwise(F.lit(0.0))).alias("value")))


def release_marginals_fast(df: DataFrame, domain: Domain, requested: list[int], eps: float, t: float = 3.0, source: NoiseSource | None = None, budget: Budget | None = None, hist: DataFrame | None = None) -> Release:
    """No linear program and no table of 2^k cells: shift, and build the marginals from the coefficients. Not whole numbers."""
    meas = shift_nonneg(measure_coefficients(df, domain, requested, eps, source, budget, hist=hist), t)
    return Release(marginals_from_coefficients(meas.table, meas.requested, "value"), meas, "fast", shift=shift_amount(len(meas.needed), eps, t))


def release_independent(df: DataFrame, domain: Domain, requested: list[int], eps: float, source: NoiseSource | None = None, budget: Budget | None = None, hist: DataFrame | None = None) -> Release:
    """Noise on each marginal, no repair: private and accurate, but tables disagree and may be negative."""
    meas = measure_marginals(df, domain, requested, eps, source, budget, hist=hist)
    out = meas.table.select("mask", F.bit_count("mask").cast("bigint").alias("mask_order"), "cell", F.col("value").alias("cnt"))
    return Release(out, meas, "independent")


def release_cells(df: DataFrame, domain: Domain, requested: list[int], eps: float, source: NoiseSource | None = None, budget: Budget | None = None, hist: DataFrame | None = None) -> Release:
    """Noise on every cell of the whole table, then marginals: consistent, with an error that grows with the table."""
    if domain.k > LOCAL_BITS:
        raise ValueError("too many cells to put noise on each")
    source, requested = source or NoiseSource(), check_masks(requested, domain.k)
    scale, whole = noise_scale("histogram", eps), (1 << domain.k) - 1
    name = release_key("table", domain, [whole], eps, source)

    def make() -> NoisyMeasurements:
        counts = hist if hist is not None else histogram(df, domain)
        every = df.sparkSession.range(1 << domain.k).withColumnRenamed("id", "cell").join(counts, "cell", "left")
        value = F.coalesce("cnt", F.lit(0)).cast("double") + source.keyed(name).draw(scale, F.col("cell"))
        noisy = cut(every.select(F.lit(whole).cast("bigint").alias("mask"), "cell", value.alias("value")), "noisycells")
        return NoisyMeasurements(noisy, "cells", domain.k, [whole], [whole], scale, eps)

    meas = measured(budget, name, eps, make)
    return Release(marginals(meas.table.select("cell", F.col("value").alias("cnt")), requested), meas, "cells", requested=requested)


def release_exact(df: DataFrame, domain: Domain, requested: list[int]) -> Release:
    """No noise: truth, for comparison."""
    requested = check_masks(requested, domain.k)
    return Release(counted(df, domain, requested), None, "exact", requested=requested)


def project_consistent(spark: SparkSession, noisy: DataFrame, domain: Domain, requested: list[int], eps: float, objective: str | dict = "max_cell") -> Release:
    """Nearest consistent marginals to any noisy ones (mask, cell, value), whatever mechanism made them; so no bound is known."""
    meas = NoisyMeasurements(noisy, "cells", domain.k, requested, requested, 0.0, eps, public_cells(domain))
    return from_fit(meas, objective, "marginal_lp")


METHODS = ("coefficient", "direct", "cells")


def choose_method(domain: Domain, requested: list[int], eps: float, want_integral: bool = True, max_cells: int = 1 << 14, t: float = 3.0) -> list[dict]:
    """Routes by expected error per cell, smallest first, from public numbers only: the noise's deviation, and the shift of the fast route.

    A route with a linear program or a whole table needs the table's cells to be few; the fast route never does.
    """
    requested = check_masks(requested, domain.k)
    small = 1 << domain.k <= max_cells
    shift = shift_amount(len(closure(requested)), eps, t)
    out = []
    for route in METHODS:
        sd = sum(expected_sd(route, domain.k, requested, m, eps) for m in requested) / len(requested)
        how = {"coefficient": "coefficient_lp" if small and want_integral else "fast", "direct": "marginal_lp" if small else "independent", "cells": "cells"}[route]
        usable = route == "coefficient" or small or (route == "direct" and not want_integral)
        added = sum(shift / (1 << order(m)) for m in requested) / len(requested) if how == "fast" else 0.0
        out.append({"route": route, "method": how, "sd": sd, "error": sd + added, "usable": usable})
    return sorted(out, key=lambda r: (not r["usable"], r["error"]))


def plan_release(spark: SparkSession, domain: Domain, requested: list[int], eps: float, delta: float = 0.05, t: float = 3.0, budget: Budget | None = None) -> DataFrame:
    """What a release would cost and guarantee, a row per requested marginal; no data is touched."""
    requested, needed = check_masks(requested, domain.k), closure(check_masks(requested, domain.k))
    check_delta(delta)
    cells = sum(1 << order(m) for m in requested)
    left = budget.left - eps if budget is not None else math.nan
    rows = [
        (
            m, order(m), domain.k, len(requested), len(needed), cells, noise_scale("chi", eps, len(needed)), noise_scale("marginals", eps, len(requested)),
            expected_sd("coefficient", domain.k, requested, m, eps), expected_sd("direct", domain.k, requested, m, eps), expected_sd("cells", domain.k, requested, m, eps),
            bound_rough(max(map(order, requested)), len(requested), eps, delta), bound_coefficient_lp(order(m), len(needed), eps, delta), bound_marginal_lp(order(m), requested, eps, delta),
            shift_amount(len(needed), eps, t), left,
        )
        for m in requested
    ]
    return spark.createDataFrame(rows, "mask bigint, mask_order int, k int, n_requested int, n_needed int, n_cells int, scale_coefficient double, scale_cell double, sd_coefficient double, sd_direct double, sd_cells double, bound_rough double, bound_coefficient_lp double, bound_marginal_lp double, shift_rows double, budget_left double")


class Transcript:
    """Questions known in advance, answered by one release."""

    def __init__(self, domain: Domain, eps: float):
        self.domain, self.eps, self.asked = domain, check_epsilon(eps), []

    def ask(self, mask: int) -> Transcript:
        self.asked.append(mask)
        return self

    def publish(self, df: DataFrame, fast: bool = False, source: NoiseSource | None = None, budget: Budget | None = None) -> Release:
        f = release_marginals_fast if fast else release_marginals
        return f(df, self.domain, check_masks(self.asked, self.domain.k), self.eps, source=source, budget=budget)


class Session:
    """Questions one at a time: each is charged on its own; the same question gets the stored answer again. Rows are read once."""

    def __init__(self, df: DataFrame, domain: Domain, budget: Budget, source: NoiseSource | None = None):
        if counting_plan(domain.k, [(1 << domain.k) - 1]) != "cells":
            raise ValueError("too many cells to keep; name the questions in a Transcript")
        self.hist, self.df, self.domain, self.budget = cut(histogram(df, domain), "session"), df, domain, budget
        self.source, self.answers = source or NoiseSource(), {}

    def ask(self, mask: int, eps: float) -> DataFrame:
        if mask not in self.answers:
            meas = measure_marginals(self.df, self.domain, [mask], eps, self.source, self.budget, hist=self.hist)
            self.answers[mask] = meas.table.select("mask", F.bit_count("mask").cast("bigint").alias("mask_order"), "cell", F.col("value").alias("cnt"))
        return self.answers[mask]


def release_by_order(df: DataFrame, domain: Domain, requested: list[int], eps_by_order: dict[int, float], fit: str | dict = "max_coef", source: NoiseSource | None = None, budget: Budget | None = None) -> Release:
    """Budgets by order, linear program, rounding. Residuals of coefficients count in units of their own scales."""
    return from_fit(measure_by_order(df, domain, requested, eps_by_order, source, budget), fit, "coefficient_lp")
