"""Public domains: attributes of finitely many codes, packed into the bits of one long per row."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from itertools import combinations, product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.bits import WORD_BITS


@dataclass(frozen=True)
class Attribute:
    """An attribute: its code as a SQL expression over the row, and what the codes from 0 up stand for.

    `duck` is the expression for DuckDB where it differs. Code expressions must be null outside the domain.
    """

    name: str
    sql: str
    labels: tuple[str, ...]
    duck: str = ""

    @property
    def bits(self) -> int:
        """ceil(log2 m) for m codes, at least 1."""
        return max(1, (len(self.labels) - 1).bit_length())

    @classmethod
    def listed(cls, name: str, column: str, values: list[str]) -> Attribute:
        """Codes in the order of a public list of values."""
        cases = " ".join(f"WHEN '{v}' THEN {i}" for i, v in enumerate(values))
        return cls(name, f"CASE {column} {cases} END", tuple(values))

    @classmethod
    def flag(cls, name: str, predicate: str, duck: str = "") -> Attribute:
        made = [f"CASE WHEN {p} THEN 1 ELSE 0 END" if p else "" for p in (predicate, duck)]
        return cls(name, made[0], ("no", "yes"), made[1])

    @classmethod
    def number(cls, name: str, sql: str, codes: int, first: int = 0, duck: str = "") -> Attribute:
        """A whole number from 0 to codes - 1."""
        return cls(name, sql, tuple(str(first + i) for i in range(codes)), duck)

    @classmethod
    def bucket(cls, name: str, column: str, edges: list[float]) -> Attribute:
        """Buckets between public edges; an edge belongs to the bucket above it."""
        cases = " ".join(f"WHEN {column} < {e} THEN {i}" for i, e in enumerate(edges))
        labels = [f"<{edges[0]}", *[f"{a}..{b}" for a, b in zip(edges, edges[1:], strict=False)], f">={edges[-1]}"]
        return cls(name, f"CASE {cases} WHEN {column} IS NOT NULL THEN {len(edges)} END", tuple(labels))


class Domain:
    """Attributes side by side: the first takes the lowest bits of `cell`."""

    def __init__(self, attributes: list[Attribute]):
        if len({a.name for a in attributes}) != len(attributes):
            raise ValueError("attribute names repeat")
        self.attributes = list(attributes)
        self.shifts, at = {}, 0
        for a in attributes:
            self.shifts[a.name] = at
            at += a.bits
        self.k = at
        if self.k > WORD_BITS:
            raise ValueError(f"{self.k} bits do not fit one word of {WORD_BITS}; see operators.wide for more")

    def __getitem__(self, name: str) -> Attribute:
        return next(a for a in self.attributes if a.name == name)

    def mask(self, *names: str) -> int:
        """Bits of whole attributes."""
        return sum((1 << self[n].bits) - 1 << self.shifts[n] for n in names)

    def attr_i_way(self, i: int, up_to: bool = False) -> list[int]:
        """Masks of every choice of `i` attributes (1 to `i` with `up_to`)."""
        names = [a.name for a in self.attributes]
        return sorted({self.mask(*c) for n in (range(1, i + 1) if up_to else (i,)) for c in combinations(names, n)})

    def allowed(self) -> list[int]:
        """All cells whose codes stand for something, ascending; the others are structural zeros."""
        ranges = [[code << self.shifts[a.name] for code in range(len(a.labels))] for a in self.attributes]
        return sorted(map(sum, product(*ranges)))

    def cell_sql(self, duck: bool = False) -> str:
        return " + ".join(f"CAST({(a.duck or a.sql) if duck else a.sql} AS BIGINT) * {1 << self.shifts[a.name]}" for a in self.attributes)

    def described(self) -> list:
        """What the domain is, for digests: names, expressions and labels."""
        return [[a.name, a.sql, [str(v) for v in a.labels]] for a in self.attributes]

    def encode(self, df: DataFrame, policy: str = "error") -> DataFrame:
        """`df` with `cell`; a row outside the domain has a null code and is an error, dropped, or (`other`) counted in cell -1.

        Cell -1 is a count beside the table: histograms hold it, marginals and coefficients leave it out.
        """
        out = df.withColumn("cell", F.expr(self.cell_sql()))
        if policy == "drop":
            return out.where("cell is not null")
        if policy == "other":
            return out.withColumn("cell", F.coalesce("cell", F.lit(-1).cast("bigint")))
        if policy == "error":
            return out.withColumn("cell", F.coalesce("cell", F.raise_error(F.lit("a row is outside the public domain")).cast("bigint")))
        raise ValueError(f"no policy {policy}")

    def check(self, df: DataFrame) -> DataFrame:
        """Number of rows outside the domain, by attribute."""
        return df.select(*[F.count_if(F.expr(a.sql).isNull()).alias(a.name) for a in self.attributes])

    def code_of(self, name: str, cell: Column | str = "cell") -> Column:
        cell = F.col(cell) if isinstance(cell, str) else cell
        return F.shiftright(cell, self.shifts[name]).bitwiseAND(F.lit((1 << self[name].bits) - 1)).cast("int")

    def decode(self, table: DataFrame, mask: int | None = None) -> DataFrame:
        """Adds a label column per attribute that the mask touches whole, and `unused` for codes that stand for nothing."""
        out, unused = table, []
        for a in self.attributes:
            own = self.mask(a.name)
            if mask is not None and mask & own != own:
                continue
            labels = F.array(*[F.lit(v) for v in a.labels])
            out = out.withColumn(a.name, F.get(labels, self.code_of(a.name)))
            unused.append(self.code_of(a.name) >= len(a.labels))
        return out.withColumn("unused", reduce(lambda x, y: x | y, unused, F.lit(False)))
