"""What has been spent of a privacy budget: releases add up, and groups of rows multiply."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession


class BudgetExceeded(RuntimeError):
    pass


class AlreadyReleased(RuntimeError):
    """A measurement was charged before and its values are not at hand: drawing them again would cost again."""


def check_epsilon(eps: float) -> float:
    if not eps > 0:
        raise ValueError("epsilon must be positive")
    return float(eps)


def check_delta(delta: float) -> float:
    if not 0 < delta < 1:
        raise ValueError("delta must lie between 0 and 1")
    return float(delta)


def group_epsilon(eps: float, t: int) -> float:
    """Guarantee for groups of up to t rows."""
    if t < 1:
        raise ValueError("a group has at least one row")
    return check_epsilon(eps) * t


def composed(eps: float, s: int) -> float:
    """Guarantee of s releases of eps each."""
    return check_epsilon(eps) * s


@dataclass
class Budget:
    """A total that releases are charged to, before they read a row; charges add up.

    A name stands for one measurement: it is charged once, and repeating it gives the stored values, never a new draw. Names
    are digests of all that a measurement is made of (see `mechanism.release_key`), so a different one has another name.
    """

    total: float
    entries: dict[str, float] = field(default_factory=dict)
    stored: dict[str, object] = field(default_factory=dict, repr=False)

    def __post_init__(self):
        check_epsilon(self.total)

    @property
    def spent(self) -> float:
        return sum(self.entries.values())

    @property
    def left(self) -> float:
        return self.total - self.spent

    def spend(self, name: str, eps: float) -> bool:
        """Charges eps; False if this name was charged before; BudgetExceeded if too little is left."""
        check_epsilon(eps)
        if name in self.entries:
            if self.entries[name] != eps:
                raise ValueError(f"{name} was charged {self.entries[name]} before")
            return False
        if eps > self.left + 1e-12:
            raise BudgetExceeded(f"{name} asks for {eps}, {self.left} is left")
        self.entries[name] = float(eps)
        return True


    def once(self, name: str, eps: float, make):
        """The measurement of this name: made by `make` and charged, or the stored one."""
        if self.spend(name, eps):
            self.stored[name] = make()
        elif name not in self.stored:
            raise AlreadyReleased(f"{name} was charged before; load the stored values")
        return self.stored[name]


class Ledger(Budget):
    """A budget whose entries are appended to a parquet table; one driver writes it."""

    def __init__(self, spark: SparkSession, path: str, total: float):
        super().__init__(total)
        self.spark, self.path = spark, path
        if self._exists():
            self.entries = {r["release"]: r["eps"] for r in self.read().collect()}

    def _exists(self) -> bool:
        jvm = self.spark._jvm
        p = jvm.org.apache.hadoop.fs.Path(self.path)
        return p.getFileSystem(self.spark._jsc.hadoopConfiguration()).exists(p)

    def read(self) -> DataFrame:
        return self.spark.read.schema("release string, eps double, at double").parquet(self.path)

    def spend(self, name: str, eps: float) -> bool:
        fresh = super().spend(name, eps)
        if fresh:
            self.spark.createDataFrame([(name, float(eps), time.time())], "release string, eps double, at double").coalesce(1).write.mode("append").parquet(self.path)
        return fresh
