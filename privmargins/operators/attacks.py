"""Why exact and careless answers are not safe: differences of releases, and rebuilding bits from subset counts."""

from __future__ import annotations

import math
from itertools import product

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.noise import NoiseSource
from ..sources.scratch import ship
from .measures import compared


def differencing(before: DataFrame, after: DataFrame) -> DataFrame:
    """Cells in which two exact releases differ: a row that came or went shows in every marginal."""
    return compared(before, after).where("t <> r").select("mask", "cell", F.col("t").cast("bigint").alias("before"), F.col("r").cast("bigint").alias("after"))


def subset_counts(rows: DataFrame, bit: str, row_id: str, n_queries: int, salt: str, block: str | None = None) -> DataFrame:
    """(query, n), by `block` if that names a column: exact counts of rows with the bit in random subsets, which hold each row with probability one half.

    Membership is a hash of query and row, so whoever asks can repeat it. A hash word serves 48 queries at a time.
    """
    words = -(-n_queries // 48)
    by = [block] if block else []
    member = rows.select(*by, F.col(bit).cast("bigint").alias("bit"), F.explode(F.sequence(F.lit(0), F.lit(words - 1))).alias("word"), F.col(row_id))
    member = member.withColumn("h", F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(salt), "word", row_id)), 1, 12), 16, 10).cast("bigint"))
    sums = [F.sum(F.col("bit") * (F.shiftright("h", j) % 2)).alias(f"q{j}") for j in range(48)]
    wide = member.groupBy(*by, "word").agg(*sums)
    pairs = F.array(*[F.struct((F.col("word") * 48 + j).cast("bigint").alias("query"), F.col(f"q{j}").alias("n")) for j in range(48)])
    return wide.select(*by, F.inline(pairs)).where(F.col("query") < n_queries)


def memberships(ids: list[int], n_queries: int, salt: str) -> np.ndarray:
    """The same subsets on the attacker's side: queries x rows."""
    from hashlib import md5

    out = np.zeros((n_queries, len(ids)), np.int8)
    for r, i in enumerate(ids):
        for w in range(-(-n_queries // 48)):
            h = int(md5(f"{salt}|{w}|{i}".encode()).hexdigest()[:12], 16)
            for j in range(min(48, n_queries - 48 * w)):
                out[48 * w + j, r] = h >> j & 1
    return out


def reconstruct_bits(members: np.ndarray, answers: np.ndarray, trim: float = 0.25) -> np.ndarray:
    """Bits whose subset counts come nearest to the answers: least squares, then again without the worst answers, rounded."""
    keep = np.arange(len(answers))
    x = np.full(members.shape[1], 0.5)
    for _ in range(6):
        x = np.linalg.lstsq(members[keep].astype(float), answers[keep], rcond=None)[0]
        x = np.clip(x, 0, 1)
        gap = np.abs(members @ x - answers)
        keep = np.argsort(gap, kind="stable")[: max(members.shape[1], int(len(answers) * (1 - trim)))]
    return (x >= 0.5).astype(int)


def exhaustive_candidate(n: int, answers: dict[tuple[int, ...], float], error: float) -> np.ndarray | None:
    """A bit vector within `error` of all subset counts, by trying all; it differs from the truth in at most 4 * error places."""
    subsets = np.array(list(answers))
    values = np.array(list(answers.values()))
    for bits in product((0, 1), repeat=n):
        if np.abs(subsets @ np.array(bits) - values).max() <= error + 1e-9:
            return np.array(bits)
    return None


def noisy_answers(counts: np.ndarray, scale: float, source: NoiseSource, wild: float = 0.0, size: int | None = None, *names: object) -> np.ndarray:
    """Answers with Laplace noise; each is, with probability `wild`, replaced by any number from 0 to `size` (the largest answer)."""
    out = np.array([c + source.number(scale, "answer", *names, i) for i, c in enumerate(counts.tolist())])
    top = float(size if size is not None else counts.max(initial=0))
    draw = lambda tag, i: 0.5 + 0.5 * math.copysign(1 - math.exp(-abs(x := source.number(1.0, tag, *names, i))), x)  # noqa: E731  uniform
    for i in range(len(out)):
        if wild and draw("wild", i) < wild:
            out[i] = top * draw("value", i)
    return out


def enough_queries(n: int) -> int:
    """Random subset counts that give n bits away: n log^2 n, with binary logarithms."""
    return math.ceil(n * math.log2(max(2, n)) ** 2)


def reconstruct_table(rows: DataFrame, bit: str, row_id: str, scale: float, wild: float, source: NoiseSource, salt: str, size: int = 96) -> DataFrame:
    """(block, bits, wrong): the attack on a bit of all rows, in blocks of about `size` rows by a hash of the row's id.

    Every block is asked its own random subset counts; the truth is only looked at to count what came out wrong.
    """
    ship(rows.sparkSession)
    n_blocks, n_queries = max(1, -(-rows.count() // size)), enough_queries(size)
    own = rows.select(F.pmod(F.xxhash64(row_id), F.lit(n_blocks)).alias("block"), F.col(row_id).cast("bigint").alias("id"), F.col(bit).cast("bigint").alias("bit"))
    asked = subset_counts(own, "bit", "id", n_queries, salt, "block").groupBy("block").agg(F.sort_array(F.collect_list(F.struct("query", "n"))).alias("answers"))
    told = own.groupBy("block").agg(F.sort_array(F.collect_list(F.struct("id", "bit"))).alias("rows"))  # about `size` rows a block

    def attack(batches):
        import pyarrow as pa

        for batch in batches:
            out = []
            for block, answers, truth in zip(*(batch.column(c).to_pylist() for c in ("block", "answers", "rows")), strict=True):
                counts, ids = np.array([a["n"] for a in answers], float), [t["id"] for t in truth]
                found = reconstruct_bits(memberships(ids, len(counts), salt), noisy_answers(counts, scale, source, wild, len(ids), block))
                out.append((block, len(ids), int((found != np.array([t["bit"] for t in truth])).sum())))
            yield pa.RecordBatch.from_arrays([pa.array([o[k] for o in out], pa.int64()) for k in range(3)], names=["block", "bits", "wrong"])

    return asked.join(told, "block").repartition("block").mapInArrow(attack, "block bigint, bits bigint, wrong bigint")
