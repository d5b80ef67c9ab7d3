"""Many binary attributes at once: bits in as many words as they need, marginals over few of them.

A set of attributes is a sorted tuple of bit positions; only the requested sets' own cells, of at most 62 bits, are
ever packed. Nothing here grows with the number of possible rows.
"""

from __future__ import annotations

from dataclasses import dataclass
from itertools import combinations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.noise import NoiseSource
from ..sources.scratch import cut, ship
from .accountant import Budget, check_epsilon
from .hist import shared
from .mechanism import measured, release_key

WORD = 62
Set = tuple[int, ...]


@dataclass(frozen=True)
class BitColumns:
    """Words of bits: `words` are SQL expressions of longs, the first holding bits 0 to 61."""

    words: tuple[str, ...]
    k: int

    @classmethod
    def of_predicates(cls, predicates: list[str]) -> BitColumns:
        words = []
        for a in range(0, len(predicates), WORD):
            parts = [f"CASE WHEN {p} THEN {1 << j}L ELSE 0L END" for j, p in enumerate(predicates[a : a + WORD])]
            words.append(" + ".join(parts))
        return cls(tuple(words), len(predicates))

    def packed(self, df: DataFrame) -> DataFrame:
        return df.select(*[F.expr(w).cast("bigint").alias(f"w{i}") for i, w in enumerate(self.words)])


def set_closure(requested: list[Set]) -> list[Set]:
    return sorted({s for r in requested for n in range(len(r) + 1) for s in combinations(sorted(r), n)}, key=lambda s: (len(s), s))


def set_name(positions: Set) -> str:
    return ",".join(map(str, positions))


def wide_coefficients(df: DataFrame, bits: BitColumns, sets: list[Set]) -> DataFrame:
    """(attrs, chi): rows are read once; a task counts equal rows of a batch, keeps one signed sum per set, and sends those."""
    ship(df.sparkSession)
    names = [set_name(s) for s in sets]
    masks = [[(w, np.uint64(sum(1 << p % WORD for p in s if p // WORD == w))) for w in sorted({p // WORD for p in s})] for s in sets]

    def work(batches):
        import numpy as np
        import pyarrow as pa

        sums = np.zeros(len(names), np.int64)
        for batch in batches:
            words, counts = np.unique(np.stack([c.to_numpy(zero_copy_only=False).astype(np.uint64) for c in batch.columns], axis=1), axis=0, return_counts=True)
            for i, own in enumerate(masks):
                odd = np.zeros(len(counts), np.uint8)
                for w, mask in own:
                    odd ^= np.bitwise_count(words[:, w] & mask) & 1
                sums[i] += counts.sum() - 2 * counts[odd == 1].sum()
        yield pa.RecordBatch.from_arrays([pa.array(names, pa.string()), pa.array(sums)], names=["attrs", "chi"])

    return bits.packed(df).mapInArrow(work, "attrs string, chi bigint").groupBy("attrs").agg(F.sum("chi").alias("chi"))


def wide_marginals(coef: DataFrame, requested: list[Set], value: str = "chi") -> DataFrame:
    """(attrs, cell, cnt): bit j of cell is the j-th position of the set."""
    rows = []
    for r in requested:
        for local in range(1 << len(r)):
            own = tuple(p for j, p in enumerate(r) if local >> j & 1)
            rows.append((set_name(r), set_name(own), local, len(r)))
    plan = coef.sparkSession.createDataFrame(rows, "target string, attrs string, local bigint, n int").coalesce(1)
    parts = shared(plan, len(rows)).join(coef.select("attrs", F.col(value).cast("double").alias("chi")), "attrs")
    cells = parts.withColumn("cell", F.explode(F.expr("sequence(0L, shiftleft(1L, n) - 1)")))
    sign = 1 - 2 * (F.bit_count(F.col("cell").bitwiseAND(F.col("local"))) % 2)
    return cells.groupBy(F.col("target").alias("attrs"), "cell").agg((F.sum(F.col("chi") * sign) / F.pow(F.lit(2.0), F.first("n"))).alias("cnt"))


def release_wide(df: DataFrame, bits: BitColumns, requested: list[Set], eps: float, t: float = 3.0, source: NoiseSource | None = None, budget: Budget | None = None) -> DataFrame:
    """Marginals over any attributes of a table too wide for a word: noisy coefficients, public shift, no linear program."""
    from ..plans.release import shift_amount

    source = source or NoiseSource()
    needed = set_closure(requested)
    scale = 2.0 * len(needed) / check_epsilon(eps)
    name = release_key("wide", list(bits.words), [list(s) for s in requested], eps, source)

    def make() -> DataFrame:
        return cut(wide_coefficients(df, bits, needed).select("attrs", (F.col("chi") + source.keyed(name).draw(scale, F.col("attrs"))).alias("value")), "widechi")

    shifted = measured(budget, name, eps, make).select("attrs", (F.col("value") + F.when(F.col("attrs") == "", F.lit(shift_amount(len(needed), eps, t))).otherwise(F.lit(0.0))).alias("value"))
    return wide_marginals(shifted, requested, "value")
