"""Cubes: releases over star joins, then slicing, rolling up and drilling down in what was released."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.noise import NoiseSource
from ..plans.release import Release, release_marginals, release_marginals_direct, release_marginals_fast
from .accountant import Budget
from .domain import Domain


@dataclass
class Cube:
    release: Release
    domain: Domain

    def level(self, *names: str) -> DataFrame:
        """Counts by some attributes, decoded; those of a coarser level are sums of a finer one's."""
        mask = self.domain.mask(*names)
        return self.domain.decode(self.release.marginal(mask), mask)

    def slice(self, where: dict[str, str], *names: str) -> DataFrame:
        """A level with some attributes held at a label."""
        out = self.level(*names, *where)
        for name, label in where.items():
            out = out.where(F.col(name) == label)
        return out

    def dice(self, where: dict[str, list[str]], *names: str) -> DataFrame:
        out = self.level(*dict.fromkeys([*names, *where]))
        for name, labels in where.items():
            out = out.where(F.col(name).isin(*labels))
        return out

    def roll_up(self, fine: DataFrame, *names: str) -> DataFrame:
        return fine.groupBy(*names).agg(F.sum("cnt").alias("cnt"))

    def drill_down(self, label: str, coarse: str, *finer: str) -> DataFrame:
        """The members of a finer attribute under one label of a coarser one."""
        return self.slice({coarse: label}, *finer)


def release_cube(fact: DataFrame, dims: list[tuple[DataFrame, Column]], domain: Domain, levels: list[list[str]], eps: float, method: str = "fast", source: NoiseSource | None = None, budget: Budget | None = None, where: Column | None = None) -> Cube:
    """Joins a fact table with its dimensions (table, condition), counts once, and releases the levels.

    `where` is a public definition of the population; on the fact's own columns it reaches the scan.
    """
    rows = fact if where is None else fact.where(where)
    for table, on in dims:
        rows = rows.join(table, on)
    masks = sorted({domain.mask(*names) for names in levels})
    make = {"fast": release_marginals_fast, "coefficient_lp": release_marginals, "marginal_lp": release_marginals_direct}[method]
    return Cube(make(rows, domain, masks, eps, source=source, budget=budget), domain)
