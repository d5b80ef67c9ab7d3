"""Releases over a stream: counts per public window, one release per closed window, its noise drawn once.

A window is released when the watermark closes it. A replayed batch finds its folder and leaves what was
stored: drawing again would let noise be averaged away.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.bits import check_masks, closure, masks_df, sign
from ..functions.noise import NoiseSource
from ..operators.accountant import Budget
from ..operators.domain import Domain
from ..operators.mechanism import release_key
from ..operators.walsh import marginals_from_coefficients
from ..plans.release import shift_amount


def event_stream(spark: SparkSession, path: str, schema: str, time_column: str = "ts", per_trigger: int = 1) -> DataFrame:
    """A folder of parquet files as a stream; times are read as timestamps, which watermarks need."""
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(path)
    return stream.withColumn(time_column, F.col(time_column).cast("timestamp"))


def windowed_cells(events: DataFrame, domain: Domain, window: str = "1 day", slide: str | None = None, late: str = "1 day", time_column: str = "ts", dedup: str | None = None) -> DataFrame:
    """(window_start, cell, cnt) on tumbling, or with `slide` sliding, windows. `dedup` names an event id."""
    marked = events.withWatermark(time_column, late)
    if dedup:
        marked = marked.dropDuplicatesWithinWatermark([dedup])
    span = F.window(time_column, window, slide) if slide else F.window(time_column, window)
    return domain.encode(marked, "drop").groupBy(span.alias("span"), "cell").agg(F.count(F.lit(1)).alias("cnt")).select(F.col("span.start").alias("window_start"), "cell", "cnt")


def session_counts(events: DataFrame, user: str, gap: str, late: str = "1 day", time_column: str = "ts") -> DataFrame:
    """Sessions per user. Their boundaries depend on the data: a feature to count by, not a window to publish."""
    return events.withWatermark(time_column, late).groupBy(F.session_window(time_column, gap).alias("span"), user).agg(F.count("*").alias("n")).select(user, F.col("span.start").alias("start"), F.col("span.end").alias("stop"), "n")


def windows_per_event(window_s: int, slide_s: int | None) -> int:
    """In how many windows an event counts: the factor on the sensitivity of all windows together."""
    return 1 if not slide_s else -(-window_s // slide_s)


class WindowReleaser:
    """A sink for closed windows: `release` is what foreachBatch calls; all windows of a batch are one job.

    eps is per window and event; with `overlap` windows an event, each window gets eps / overlap. A budget, if given, is
    charged eps per window (releases compose by sums). With `disjoint_units`, which is right only when a unit's rows lie in
    one window, the largest window is charged once.

    Which windows have rows at all discloses something: `calendar`, the public starts of all windows ("yyyy-MM-dd HH:mm:ss"),
    has each of them released, empty ones too, once a later window closes or `finish` is called. Windows that are not on it are left out.
    """

    def __init__(self, domain: Domain, requested: list[int], eps: float, path: str, t: float = 3.0, source: NoiseSource | None = None, budget: Budget | None = None, overlap: int = 1, disjoint_units: bool = False, calendar: list[str] | None = None):
        self.domain, self.requested = domain, check_masks(requested, domain.k)
        self.needed = closure(self.requested)
        self.eps, self.path, self.t = eps / overlap, path, t
        self.source, self.budget, self.disjoint = source or NoiseSource(), budget, disjoint_units
        self.key = release_key("window", domain, self.requested, self.eps, self.source)
        self.calendar = None if calendar is None else sorted(calendar)
        self.done: set[str] = set()

    def release(self, batch: DataFrame, epoch: int) -> None:
        spark = batch.sparkSession
        folder = f"{self.path}/epoch={epoch}"
        if self._stored(spark, folder):  # a replayed batch: what was drawn stands
            self.done |= {r["window_start"] for r in spark.read.parquet(folder).select("window_start").distinct().collect()}
            return
        cells = batch.select(F.date_format("window_start", "yyyy-MM-dd HH:mm:ss").alias("window_start"), "cell", "cnt")
        starts = {r["window_start"] for r in cells.select("window_start").distinct().collect()}
        if self.calendar is not None:
            last = max(starts, default="")
            starts = {s for s in self.calendar if s <= last}
        self._write(cells, sorted(starts - self.done), folder)

    def finish(self, spark: SparkSession) -> None:
        """Releases what is left of the calendar as empty, when no more rows can come."""
        folder = f"{self.path}/epoch=-1"
        if self.calendar is not None and not self._stored(spark, folder):
            self._write(spark.createDataFrame([], "window_start string, cell bigint, cnt bigint"), [s for s in self.calendar if s not in self.done], folder)

    def _stored(self, spark: SparkSession, folder: str) -> bool:
        p = spark._jvm.org.apache.hadoop.fs.Path(f"{folder}/_SUCCESS")
        return p.getFileSystem(spark._jsc.hadoopConfiguration()).exists(p)

    def _write(self, cells: DataFrame, starts: list[str], folder: str) -> None:
        spark = cells.sparkSession
        for start in starts:
            if self.budget is not None:
                self.budget.spend(f"{self.key} all windows" if self.disjoint else f"{self.key} window {start}", self.eps)
        scale = 2.0 * len(self.needed) / self.eps
        shift = shift_amount(len(self.needed), self.eps, self.t)
        masks = masks_df(spark, self.needed)
        wanted = spark.createDataFrame([(s,) for s in starts], "window_start string").crossJoin(F.broadcast(masks))
        sums = cells.crossJoin(F.broadcast(masks)).groupBy("window_start", "mask").agg(F.sum(F.col("cnt") * sign(F.col("mask"), F.col("cell"))).alias("chi"))
        exact = wanted.join(sums, ["window_start", "mask"], "left")
        draw = self.source.keyed(self.key).draw(scale, F.col("window_start"), F.col("mask"))
        noisy = exact.select("window_start", "mask", (F.coalesce("chi", F.lit(0)) + draw + F.when(F.col("mask") == 0, F.lit(shift)).otherwise(F.lit(0.0))).alias("value"))
        marginals_from_coefficients(noisy, self.requested, "value", ["window_start"]).write.mode("overwrite").parquet(folder)
        self.done |= set(starts)

    def read(self, spark: SparkSession) -> DataFrame:
        return spark.read.option("basePath", self.path).parquet(f"{self.path}/epoch=*").drop("epoch")


def run_to_end(windowed: DataFrame, sink: WindowReleaser, checkpoint: str) -> None:
    """Feeds all files that are there to the sink; windows that the watermark has not closed stay open."""
    query = windowed.writeStream.outputMode("append").foreachBatch(sink.release).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
