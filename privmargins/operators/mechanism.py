"""Laplace measurements: the only objects that later steps may see.

A measurement is written out and read back, so its plan holds no raw table, and its noise is fixed once.
"""

from __future__ import annotations

import hashlib
import json
import secrets
from collections import Counter
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.bits import check_masks, closure
from ..functions.noise import NoiseSource
from ..sources.scratch import cut
from .accountant import Budget, check_epsilon
from .domain import Domain
from .hist import counted, marginals
from .walsh import coefficients, counted_coefficients

RULES = ("replace", "add_remove")


def sensitivity(kind: str, count: int = 1, k: int = 0, neighbours: str = "replace") -> float:
    """L1 sensitivity of a query.

    Replacing a row moves it from one cell of a histogram or marginal to another: 2 per table; it changes each parity coefficient
    by at most 2 (by 2 / 2^(k/2) in the orthonormal basis, `phi`). Adding or removing a row changes half as much. The text this
    follows counts 1 a marginal in one place and 2 in others; the larger one, right for replacement, is the default.
    """
    if neighbours not in RULES:
        raise ValueError(f"neighbours must be one of {RULES}")
    one = 2.0 if neighbours == "replace" else 1.0
    if kind in ("histogram", "marginal"):
        return one
    if kind in ("marginals", "chi"):
        return one * count
    if kind == "phi":
        return one * count / 2 ** (k / 2)
    raise ValueError(f"no query of kind {kind}")


def noise_scale(kind: str, eps: float, count: int = 1, k: int = 0, neighbours: str = "replace") -> float:
    return sensitivity(kind, count, k, neighbours) / check_epsilon(eps)


def laplace(df: DataFrame, value: str, scale: float, source: NoiseSource, *names: str) -> DataFrame:
    """Adds noise to a column, named by other columns. The query's rows must not depend on the data: give all cells."""
    return df.withColumn(value, F.col(value).cast("double") + source.draw(scale, *[F.col(n) for n in names]))


def release_key(kind: str, domain, requested: list, eps: object, source: NoiseSource, neighbours: str = "replace") -> str:
    """Name of one measurement: a digest of the method, domain, masks, epsilon, neighbour rule, population and release id.

    Equal names are the same measurement. Without a release id of the source's own a fresh one is drawn, so no name comes twice.
    """
    about = domain.described() if isinstance(domain, Domain) else domain
    parts = [kind, about, requested, eps, neighbours, source.population, source.release or secrets.token_hex(16)]
    return hashlib.sha256(json.dumps(parts).encode()).hexdigest()[:24]


def measured(budget: Budget | None, name: str, eps: float, make: Callable):
    """`make()`, charged to the budget under its name if there is one; the stored result if it was charged before."""
    return make() if budget is None else budget.once(name, eps, make)


@dataclass
class NoisyMeasurements:
    """Noisy coefficients (mask, value) or marginal cells (mask, cell, value), with all that is public about them."""

    table: DataFrame
    kind: str  # chi or cells
    k: int
    requested: list[int]
    needed: list[int]
    scale: float
    eps: float
    allowed: list[int] | None = None  # cells that stand for something, where the domain is small
    by_order: dict[int, float] | None = None  # scale by order (order 0 goes with 1), where orders have budgets of their own

    def scale_of(self, mask: int) -> float:
        return self.scale if self.by_order is None else self.by_order[max(1, mask.bit_count())]

    def save(self, path: str) -> None:
        self.table.write.parquet(f"{path}/values")
        about = {n: getattr(self, n) for n in ("kind", "k", "requested", "needed", "scale", "eps", "allowed", "by_order")}
        self.table.sparkSession.createDataFrame([(json.dumps(about),)], "about string").coalesce(1).write.parquet(f"{path}/about")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> NoisyMeasurements:
        about = json.loads(spark.read.parquet(f"{path}/about").first()["about"])
        if about["by_order"] is not None:
            about["by_order"] = {int(o): s for o, s in about["by_order"].items()}
        return cls(spark.read.parquet(f"{path}/values"), **about)

    def values(self) -> dict:
        """On the driver: as many numbers as were requested, whatever the data."""
        if self.kind == "chi":
            return {r["mask"]: r["value"] for r in self.table.collect()}
        return {(r["mask"], r["cell"]): r["value"] for r in self.table.collect()}


def public_cells(domain: Domain, limit: int = 1 << 16) -> list[int] | None:
    size = 1
    for a in domain.attributes:
        size *= len(a.labels)
    return domain.allowed() if size <= limit else None


def measure_coefficients(
    df: DataFrame, domain: Domain, requested: list[int], eps: float, source: NoiseSource | None = None, budget: Budget | None = None, neighbours: str = "replace", hist: DataFrame | None = None
) -> NoisyMeasurements:
    """Noisy coefficients of the closure of the requested marginals; scale 2|closure| / eps a coefficient."""
    requested, source = check_masks(requested, domain.k), source or NoiseSource()
    needed = closure(requested)
    scale = noise_scale("chi", eps, len(needed), neighbours=neighbours)
    name = release_key("chi", domain, requested, eps, source, neighbours)

    def make() -> NoisyMeasurements:
        exact = coefficients(hist, needed) if hist is not None else counted_coefficients(df, domain, requested)
        noisy = exact.select("mask", (F.col("chi").cast("double") + source.keyed(name).draw(scale, F.col("mask"))).alias("value"))
        return NoisyMeasurements(cut(noisy, "chi"), "chi", domain.k, requested, needed, scale, eps, public_cells(domain))

    return measured(budget, name, eps, make)


def measure_marginals(
    df: DataFrame, domain: Domain, requested: list[int], eps: float, source: NoiseSource | None = None, budget: Budget | None = None, neighbours: str = "replace", hist: DataFrame | None = None
) -> NoisyMeasurements:
    """Noisy cells of the requested marginals, empty cells included; scale 2|requested| / eps a cell."""
    requested, source = check_masks(requested, domain.k), source or NoiseSource()
    scale = noise_scale("marginals", eps, len(requested), neighbours=neighbours)
    name = release_key("cells", domain, requested, eps, source, neighbours)

    def make() -> NoisyMeasurements:
        exact = marginals(hist, requested) if hist is not None else counted(df, domain, requested)
        noisy = exact.select("mask", "cell", (F.col("cnt").cast("double") + source.keyed(name).draw(scale, F.col("mask"), F.col("cell"))).alias("value"))
        return NoisyMeasurements(cut(noisy, "cells"), "cells", domain.k, requested, requested, scale, eps, public_cells(domain))

    return measured(budget, name, eps, make)


def measure_by_order(df: DataFrame, domain: Domain, requested: list[int], eps_by_order: dict[int, float], source: NoiseSource | None = None, budget: Budget | None = None) -> NoisyMeasurements:
    """Noisy coefficients with a budget of their own per order, so low orders can be kept sharper; the sum is spent.

    Masks of each order are one measurement; order 0 goes with order 1.
    """
    requested, source = check_masks(requested, domain.k), source or NoiseSource()
    needed = closure(requested)
    size = Counter(max(1, m.bit_count()) for m in needed)
    if set(size) - set(eps_by_order):
        raise ValueError(f"no budget for orders {sorted(set(size) - set(eps_by_order))}")
    total = sum(check_epsilon(eps_by_order[o]) for o in size)
    scales = {o: noise_scale("chi", eps_by_order[o], n) for o, n in sorted(size.items())}
    name = release_key("by_order", domain, requested, sorted(eps_by_order.items()), source)

    def make() -> NoisyMeasurements:
        scale = F.lit(0.0)
        for o, s in scales.items():
            scale = F.when(F.greatest(F.lit(1), F.bit_count("mask")) == o, F.lit(s)).otherwise(scale)
        exact = counted_coefficients(df, domain, requested)
        noisy = cut(exact.select("mask", (F.col("chi").cast("double") + source.keyed(name).draw(scale, F.col("mask"))).alias("value")), "byorder")
        return NoisyMeasurements(noisy, "chi", domain.k, requested, needed, max(scales.values()), total, public_cells(domain), scales)

    return measured(budget, name, total, make)
