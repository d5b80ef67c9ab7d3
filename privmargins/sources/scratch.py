"""Where lineage is cut: tables in the folder that all executors share."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


REPO = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
#: Tables that this driver has cut, by application.
_MADE: dict[str, list[str]] = {}
#: Folders of local sessions that name none, by application.
_LOCAL: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        app = spark.sparkContext.applicationId
        if app not in _LOCAL:
            _LOCAL[app] = "file://" + tempfile.mkdtemp(prefix="marginals-")
        named = _LOCAL[app]
    return named.rstrip("/")


def ship(spark: SparkSession) -> None:
    """Lets Python workers import this package wherever the driver was started from."""
    env = spark.sparkContext.environment
    paths = env.get("PYTHONPATH", "").split(os.pathsep)
    if REPO not in paths:
        env["PYTHONPATH"] = os.pathsep.join([REPO, *filter(None, paths)])


def clean(spark: SparkSession) -> int:
    """Deletes the tables that this session has cut, and says how many. Frames that read them must be done with."""
    made = _MADE.pop(spark.sparkContext.applicationId, [])
    for path in made:
        p = spark._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)
    return len(made)


def cut(df: DataFrame, tag: str) -> DataFrame:
    """Writes a table once and reads it back; `clean` deletes it."""
    path = f"{shared_dir(df.sparkSession)}/{tag}-{uuid.uuid4().hex}"
    _MADE.setdefault(df.sparkSession.sparkContext.applicationId, []).append(path)
    schema = df.schema
    df.write.parquet(path)
    return df.sparkSession.read.schema(schema).parquet(path)


def cut_in_order(df: DataFrame, parts: int, column: str, tag: str) -> DataFrame:
    """Writes a table once, in `parts` files by ranges of `column`, whose modification times ascend with it.

    A stream reads a folder's files by modification time. Tasks that write side by side end in any order, and a file that comes before
    an earlier one moves the watermark past the earlier one's rows.
    """
    out = cut(df.repartitionByRange(parts, column), tag)
    spark, names = df.sparkSession, sorted(out.inputFiles())  # part-00000 and so on: by range
    paths = [spark._jvm.org.apache.hadoop.fs.Path(name) for name in names]
    if paths:
        fs = paths[0].getFileSystem(spark._jsc.hadoopConfiguration())
        first = min(fs.getFileStatus(p).getModificationTime() for p in paths) - 1000 * len(paths)
        for k, p in enumerate(paths):
            fs.setTimes(p, first + 1000 * k, -1)
        if any(fs.getFileStatus(p).getModificationTime() >= fs.getFileStatus(q).getModificationTime() for p, q in zip(paths, paths[1:])):
            raise RuntimeError(f"{shared_dir(spark)} does not keep modification times, by which a stream orders its files")
    return out
