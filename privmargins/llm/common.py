"""Helpers that the corpus operators share: scratch tables, worker paths, Arrow row streams."""

from __future__ import annotations

import os
import tempfile
import uuid

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

REPO = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))

#: Texts are handled in runs of at most this many characters (one longer text is a run of its own).
RUN_CHARS = 2_000_000
#: Spark's setting that a statement's shuffle files are deleted when it ends.
TIDY = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: Scratch folders of local sessions that name none, by application.
_LOCAL: dict[str, str] = {}
#: Tables that this driver has written there, by application.
_MADE: dict[str, list[str]] = {}


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ship(spark: SparkSession) -> None:
    """Lets Python workers import this package wherever the driver was started from."""
    env = spark.sparkContext.environment
    paths = env.get("PYTHONPATH", "").split(os.pathsep)
    if REPO not in paths:
        env["PYTHONPATH"] = os.pathsep.join([REPO, *filter(None, paths)])


def scratch_dir(spark: SparkSession) -> str:
    """The shared folder the cluster names; a local one only where the session names none."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        named = spark.sparkContext._jsc.sc().getCheckpointDir().get()
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        app = spark.sparkContext.applicationId
        if app not in _LOCAL:
            _LOCAL[app] = "file://" + tempfile.mkdtemp(prefix="corpus-scratch-")
        named = _LOCAL[app]
    return named.rstrip("/")


def materialize(df: DataFrame, tag: str) -> DataFrame:
    """Writes `df` once to the shared folder and reads it back: lineage ends, lost executors lose nothing. `clean` deletes it.

    The step's shuffle files go as soon as it is written, not when the driver happens to collect its garbage: steps never add up on disk.
    """
    spark = df.sparkSession
    path = f"{scratch_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    _MADE.setdefault(spark.sparkContext.applicationId, []).append(path)
    schema, before = df.schema, spark.conf.get(TIDY, None)
    spark.conf.set(TIDY, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.unset(TIDY) if before is None else spark.conf.set(TIDY, before)
    return spark.read.schema(schema).parquet(path)


def clean(spark: SparkSession) -> int:
    """Deletes the tables that this session's operators have written between their steps, and says how many. Frames that read them must be done with."""
    made = _MADE.pop(spark.sparkContext.applicationId, [])
    for path in made:
        p = spark._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)
    return len(made)


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Names like `names` that no column of `df` has."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name = "_" + name
        taken.add(name.lower())
        out.append(name)
    return out


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name), F.lit(""))


def runs(texts: list[str], limit: int = RUN_CHARS):
    """(start, end) of runs of consecutive texts with at most `limit` characters together."""
    start = size = 0
    for i, text in enumerate(texts):
        if i > start and size + len(text) > limit:
            yield start, i
            start, size = i, 0
        size += len(text)
    if start < len(texts):
        yield start, len(texts)


def map_texts(df: DataFrame, make, schema: str, text: str = "text") -> DataFrame:
    """Maps rows to rows by `make() -> f(dict of lists) -> dict of lists`, in runs of bounded size.

    `make` is called once a task, so what it builds (tables, caches) serves all runs of the task.
    """
    ship(df.sparkSession)
    names = [part.split()[0] for part in schema.split(",")]
    arrow = df.sparkSession.createDataFrame([], schema).schema

    def work(batches):
        from pyspark.sql.pandas.types import to_arrow_schema

        target = to_arrow_schema(arrow)
        handle = make()
        for batch in batches:
            columns = {n: batch.column(i) for i, n in enumerate(batch.schema.names)}
            texts = columns[text].to_pylist()
            rest = {n: c.to_pylist() for n, c in columns.items() if n != text}
            for a, b in runs([t or "" for t in texts]):
                part = {n: v[a:b] for n, v in rest.items()}
                part[text] = texts[a:b]
                out = handle(part)
                yield pa.RecordBatch.from_arrays([pa.array(out[n], type=target.field(n).type) for n in names], names=names)

    return df.mapInArrow(work, schema)
