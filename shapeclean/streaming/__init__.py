"""Steps, checks and running statistics on streams."""

from __future__ import annotations

import tempfile
from collections.abc import Callable, Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import shape_profile
from ..operators.detect import Check, audit
from ..plans.pipeline import Pipeline

LATE = "2 hours"


def file_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """A folder of Parquet files, or a single file, as a stream."""
    reader = spark.readStream.schema(spark.read.parquet(path).schema).option("maxFilesPerTrigger", files_per_trigger)
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    if where.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(where).isDirectory():
        return reader.parquet(path)
    folder, _, name = path.rpartition("/")
    return reader.option("pathGlobFilter", name).parquet(folder)


def transformed(stream: DataFrame, pipeline: Pipeline) -> DataFrame:
    """Row-local steps only; others are refused."""
    return pipeline.apply(stream)


def audited(stream: DataFrame, key: str, checks: Sequence[Check]) -> DataFrame:
    return audit(stream, key, checks)


def windowed_counts(stream: DataFrame, at: str, width: str, slide: str | None = None, by: Sequence[str] = (), late: str = LATE) -> DataFrame:
    """Counts by tumbling or sliding window."""
    frame = F.window(at, width, slide) if slide else F.window(at, width)
    counts = stream.withWatermark(at, late).groupBy(frame.alias("w"), *by).agg(F.count("*").alias("n_rows"))
    return counts.select(F.col("w.start").alias("window_start"), *by, "n_rows")


def session_counts(stream: DataFrame, at: str, gap: str, by: str, late: str = LATE) -> DataFrame:
    counts = stream.withWatermark(at, late).groupBy(F.session_window(at, gap).alias("w"), by).agg(F.count("*").alias("n_rows"))
    return counts.select(by, F.col("w.start").alias("session_start"), "n_rows")


def without_duplicates(stream: DataFrame, at: str, keys: Sequence[str], late: str = LATE) -> DataFrame:
    return stream.withWatermark(at, late).dropDuplicatesWithinWatermark(list(keys))


def running_sigma(stream: DataFrame, at: str, number: str, width: str, by: Sequence[str] = (), late: str = LATE) -> DataFrame:
    """Mean and deviation by window, from which later batches are judged."""
    stats = stream.withWatermark(at, late).groupBy(F.window(at, width).alias("w"), *by).agg(F.count(number).alias("n"), F.avg(number).alias("mean"), F.stddev_samp(number).alias("stddev"))
    return stats.select(F.col("w.start").alias("window_start"), *by, "n", "mean", "stddev")


def split_late(stream: DataFrame, at: str, now: Column, late: str = LATE) -> tuple[DataFrame, DataFrame]:
    """(in time, late): rows older than the bound go to the quarantine sink instead of being lost to the watermark."""
    bound = F.expr(f"INTERVAL {late}")
    return stream.where(F.col(at) >= now - bound), stream.where(F.col(at) < now - bound)


class RunningSigma:
    """Judges each micro-batch by the statistics of those before it, then adds its own.

    Use as writeStream.foreachBatch(RunningSigma(...)); found gets (batch_id, anomalies). folder holds a row of sums a batch, of it and
    all before, so a restarted stream goes on from them, and a batch that is delivered again is judged by the same sums. The last
    few are kept.
    """

    KEPT = 10

    def __init__(self, number: str, found: Callable[[int, DataFrame], None], folder: str, k: float = 2.0):
        self.number, self.found, self.folder, self.k = number, found, folder.rstrip("/"), k

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        path = spark._jvm.org.apache.hadoop.fs.Path
        files = path(self.folder).getFileSystem(spark._jsc.hadoopConfiguration())
        there = sorted(int(s.getPath().getName()[6:]) for s in files.listStatus(path(self.folder)) if s.getPath().getName().startswith("batch-")) if files.exists(path(self.folder)) else []
        before = [i for i in there if i < batch_id]
        n, total, squares = tuple(spark.read.parquet(f"{self.folder}/batch-{before[-1]}").first()) if before else (0, 0.0, 0.0)
        if n > 1:
            mean, deviation = total / n, max((squares - total * total / n) / (n - 1), 0.0) ** 0.5
            self.found(batch_id, batch.where(F.abs(F.col(self.number) - mean) > self.k * deviation))
        x = F.col(self.number).cast("double")
        sums = batch.agg((F.count(x) + n).alias("n"), (F.coalesce(F.sum(x), F.lit(0.0)) + total).alias("total"), (F.coalesce(F.sum(x * x), F.lit(0.0)) + squares).alias("squares"))
        sums.write.mode("overwrite").parquet(f"{self.folder}/batch-{batch_id}")
        for i in before[: -self.KEPT]:
            files.delete(path(f"{self.folder}/batch-{i}"), True)


def shape_counts(stream: DataFrame, column: str) -> DataFrame:
    """shape, n and the smallest example of the values so far: the state from which structures are inferred on a stream, as large as there are shapes."""
    return shape_profile(stream, column)


def drained(result: DataFrame, mode: str = "append", spark: SparkSession | None = None, folder: str | None = None) -> DataFrame:
    """The stream run to its end with availableNow, and its output as a table."""
    spark = spark or result.sparkSession
    base = folder or spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="shapeclean-stream-")
    import uuid

    name = f"drained_{uuid.uuid4().hex}"
    path = f"{base.rstrip('/')}/{name}"
    if mode == "complete":
        query = result.writeStream.outputMode("complete").option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).foreachBatch(lambda df, _: df.write.mode("overwrite").parquet(f"{path}/out")).start()
    else:
        query = result.writeStream.outputMode(mode).format("parquet").option("checkpointLocation", f"{path}/checkpoint").option("path", f"{path}/out").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(result.schema).parquet(f"{path}/out")
