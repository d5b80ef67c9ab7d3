"""Shards as runs of a Hilbert curve through several quantised metadata dimensions. DataFrame functions only.

Each dimension is quantised to a few bits; the cells' order along the curve comes from one small table, built by
rule and looked up by cell number. Rows are sorted by curve index across the cluster, numbered without a single
task seeing them all, and cut into runs of equal counts. Files of a run then span few cells, so a filter on
any of the dimensions prunes files by their smallest and largest values.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialize

BITS = 4  # of each dimension
ROW_BYTES = 8


def hilbert_index(point: tuple[int, ...], bits: int) -> int:
    """Place of a cell along the curve that visits all cells of a cube, each next to the one before.

    The cell's coordinates are untangled level by level: at each level the axes that are low there are reflected
    or exchanged with the first, then a Gray code is undone, and the bits are read off level by level.
    """
    x, n = list(point), len(point)
    level = 1 << (bits - 1)
    while level > 1:
        mask = level - 1
        for i in range(n):
            if x[i] & level:
                x[0] ^= mask
            else:
                swap = (x[0] ^ x[i]) & mask
                x[0] ^= swap
                x[i] ^= swap
        level >>= 1
    for i in range(1, n):
        x[i] ^= x[i - 1]
    flip, level = 0, 1 << (bits - 1)
    while level > 1:
        if x[n - 1] & level:
            flip ^= level - 1
        level >>= 1
    x = [v ^ flip for v in x]
    place = 0
    for b in reversed(range(bits)):
        for v in x:
            place = place << 1 | v >> b & 1
    return place


def curve_table(dimensions: int, bits: int) -> list[int]:
    """Curve place of each cell, by cell number (first dimension highest)."""
    side = 1 << bits
    cells = [()]
    for _ in range(dimensions):
        cells = [(*c, v) for c in cells for v in range(side)]
    return [hilbert_index(c, bits) for c in cells]


def curve_index(levels: list[Column], bits: int = BITS) -> Column:
    """Curve place of quantised levels (0 to 2^bits - 1 each), by a literal table of 2^(bits * dimensions) entries."""
    if bits * len(levels) > 12:
        raise ValueError("at most 4096 cells: use fewer bits or dimensions")
    cell = F.lit(0)
    for level in levels:
        cell = cell * (1 << bits) + level.cast("int")
    table = ",".join(map(str, curve_table(len(levels), bits)))
    # split of a literal folds to one constant array
    return F.element_at(F.split(F.lit(table), ",").cast("array<int>"), cell + 1)


def level_of_name(name: str) -> Column:
    """Level of a text dimension: a hash of its value; null is level 0."""
    return F.when(F.col(name).isNull(), 0).otherwise(F.pmod(F.xxhash64(F.col(name).cast("string")), F.lit(1 << BITS)).cast("int"))


def level_of_size(size: Column) -> Column:
    """Level of a size in bytes: its binary logarithm, from 16 bytes on, in steps of a factor of two."""
    return F.least(F.lit((1 << BITS) - 1), F.greatest(F.lit(0), F.floor(F.log2(size.cast("double"))) - 3)).cast("int")


def numbered(rows: DataFrame, order: list[str]) -> DataFrame:
    """`rows` with `place`: their number, from 0, in the given order, which should leave ties only among equal rows.

    Rows are range-partitioned and sorted; a row's number is its place in its partition plus the sizes of the
    partitions before. Only the partitions' sizes come together in one place.
    """
    n = max(int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")), 1)
    dealt = rows.repartitionByRange(n, *order).sortWithinPartitions(*order)
    part = materialize(dealt.withColumn("mono", F.monotonically_increasing_id()), "sorted").withColumn("part", F.shiftright("mono", 33))
    sizes = part.groupBy("part").agg(F.count("*").alias("n"), F.min("mono").alias("first"))
    listed = sizes.orderBy("part").collect()  # one row per shuffle partition
    before, starts = 0, []
    for r in listed:
        starts.append((r["part"], before - r["first"]))
        before += r["n"]
    offsets = rows.sparkSession.createDataFrame(starts, "part bigint, shift bigint")
    return part.join(F.broadcast(offsets), "part").select(*rows.columns, (F.col("mono") + F.col("shift")).alias("place"))


def assign(docs: DataFrame, shards: int = 24, keep: list[str] | None = None) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot and grown_shard of every row, and its columns `keep`, as `of_` and their names.

    Law `rows`: shard counts differ by one at most. Dimensions are text size, language and source where the table has them; rows
    of one cell are ordered by size, text checksum and doc_id, so equal texts of a cell stand together. Equal
    texts of other languages or sources are in other cells, and a cut may fall between equal texts: counts leave no choice. Null
    texts have no bytes, null doc_ids sort first, repeated rows take places one after another, and an empty table gives an
    empty one. grown_shard is null under this law.
    """
    raw = F.coalesce(F.col("text"), F.lit("")).cast("binary")
    have = [c for c in ("lang", "source") if c in docs.columns]
    rows = docs.select(
        F.col("doc_id").cast("bigint").alias("doc_id"),
        (F.octet_length(raw) + ROW_BYTES).cast("bigint").alias("size"),
        F.crc32(raw).alias("text_crc32"),
        *[level_of_name(c).alias(f"level_{c}") for c in have],
        *[F.col(c).alias(f"of_{c}") for c in keep or []],
    )
    levels = [level_of_size(F.col("size")), *[F.col(f"level_{c}") for c in have]]
    rows = materialize(rows.select("doc_id", "size", "text_crc32", curve_index(levels).alias("curve"), *[f"of_{c}" for c in keep or []]), "curve")
    total = rows.count()
    placed = numbered(rows, ["curve", "size", "text_crc32", "doc_id"])
    small, more = divmod(total, shards)
    edge = more * (small + 1)
    place = F.col("place")
    if small:
        shard = F.when(place < edge, F.floor(place / (small + 1))).otherwise(more + F.floor((place - edge) / small))
        first = F.when(place < edge, F.col("shard") * (small + 1)).otherwise(edge + (F.col("shard") - more) * small)
    else:
        shard, first = place, F.col("shard").cast("bigint")
    return (
        placed.withColumn("shard", shard.cast("int"))
        .withColumn("slot", (place - first).cast("bigint"))
        .select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), *[f"of_{c}" for c in keep or []])
    )


def shard_bounds(docs: DataFrame, columns: list[str], shards: int = 24) -> DataFrame:
    """Rows, and smallest and largest value of each column, of each shard: what a reader prunes files by."""
    found = assign(docs, shards, columns)
    return found.groupBy("shard").agg(F.count("*").alias("n_rows"), *[f(f"of_{c}").alias(f"{n}_{c}") for c in columns for n, f in (("min", F.min), ("max", F.max))])


def write_shards(docs: DataFrame, path: str, shards: int = 24) -> None:
    """Writes all rows and columns of `docs`, each row once, as one folder per shard (`shard=0` and so on), in slot order within each file.

    A column `shard` of the table's own is written as `shard_`, with as many lines below as it takes.
    """
    found = assign(docs, shards, docs.columns)
    names = {c: c for c in docs.columns}
    for c in docs.columns:
        while names[c].lower() == "shard" or (names[c] != c and names[c].lower() in {x.lower() for x in docs.columns}):
            names[c] += "_"
    rows = found.select("shard", "slot", *[F.col(f"of_{c}") for c in docs.columns])
    rows = rows.repartition("shard").sortWithinPartitions("shard", "slot").drop("slot")
    rows.select("shard", *[F.col(f"of_{c}").alias(names[c]) for c in docs.columns]).write.partitionBy("shard").parquet(path)
