"""Noise as a pure function of a key and a name, so retried and repeated tasks draw the same values.

A release takes a secret key from the operating system and throws it away; tests and oracles use a public salt.
"""

from __future__ import annotations

import hashlib
import math
import secrets
from dataclasses import dataclass, field, replace

from pyspark.sql import Column
from pyspark.sql import functions as F

RESOLUTION = 52  # bits of a uniform draw


@dataclass(frozen=True)
class NoiseSource:
    """Where draws come from. `kind`: laplace, geometric (two-sided, for whole numbers) or none.

    Every measurement draws under a key of its own (`keyed`), made of what is measured and of a release id: fresh for each
    measurement, unless `release` names it. One who names releases names the `population` (the table and its version) as
    well, so that no two tables are ever measured with the same draws.
    """

    salt: str = field(default_factory=lambda: secrets.token_hex(16), repr=False)
    kind: str = "laplace"
    release: str | None = None
    population: str = ""

    def __post_init__(self):
        if self.kind not in ("laplace", "geometric", "none"):
            raise ValueError(f"no noise of kind {self.kind}")

    def keyed(self, key: str) -> NoiseSource:
        """The same source under a key, whose draws are independent of those under any other."""
        return replace(self, salt=f"{self.salt}|{key}")

    def uniform(self, *names: Column) -> Column:
        """A uniform draw in (0, 1) for a name, never 0, 1/2 or 1."""
        key = F.concat_ws("|", F.lit(self.salt), *[n.cast("string") for n in names])
        return (F.conv(F.substring(F.md5(key), 1, RESOLUTION // 4), 16, 10).cast("bigint").cast("double") + 0.5) / F.lit(float(1 << RESOLUTION))

    def draw(self, scale: float | Column, *names: Column) -> Column:
        """A draw of the given scale: density proportional to exp(-|y| / scale)."""
        scale = scale if isinstance(scale, Column) else F.lit(float(scale))
        if self.kind == "none":
            return F.lit(0.0)
        u = self.uniform(*names) - 0.5
        if self.kind == "laplace":
            return -scale * F.signum(u) * F.ln(1 - 2 * F.abs(u))
        # P(|y| > n) of the two-sided geometric law with ratio a = exp(-1/scale) is 2 a^(n+1) / (1 + a)
        a = F.exp(-1 / scale)
        tail = (1 - 2 * F.abs(u)) * (1 + a) / 2
        return F.signum(u) * F.greatest(F.lit(0.0), F.ceil(F.ln(tail) / F.ln(a)) - 1).cast("double")

    def number(self, scale: float, *names: object) -> float:
        """The same Laplace draw on the driver."""
        if self.kind == "none":
            return 0.0
        key = "|".join([self.salt, *map(str, names)])
        u = (int(hashlib.md5(key.encode()).hexdigest()[: RESOLUTION // 4], 16) + 0.5) / (1 << RESOLUTION) - 0.5
        return -scale * math.copysign(1, u) * math.log(1 - 2 * abs(u))


def laplace_sql(salt: str, scale: float | str, *names: str) -> str:
    """The Laplace draw in DuckDB's SQL."""
    key = " || '|' || ".join([f"'{salt}'", *[f"CAST({n} AS VARCHAR)" for n in names]])
    u = f"((CAST('0x' || substr(md5({key}), 1, {RESOLUTION // 4}) AS BIGINT) + 0.5) / {1 << RESOLUTION}.0 - 0.5)"
    return f"(-({scale}) * sign({u}) * ln(1 - 2 * abs({u})))"


def rounded(c: Column, digits: int = 6) -> Column:
    """For comparison across engines; adding 0.0 turns -0.0 into 0.0."""
    return F.round(c, digits) + F.lit(0.0)
