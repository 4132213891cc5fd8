"""Keeps the base cuboid of a stream of events, so that a search can run on it at any time.

A micro-batch is reduced to distributive partials per dimension combination and appended to a table under its batch id
(written again under the same id if the batch is repeated, so every event counts once); the base cuboid is the merge of
all partials. Events later than the watermark are left out by the windowed form.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cubefind.model import Dataset, Dim, Encoded, Measure, base_cuboid, encode_base, merged
from cubefind.sources.io import shared_dir

EVENT_DIMS = [Dim("day", "day(ts)", True), Dim("hour", "hour(ts)", True), Dim("event_type")]


def windowed(events: DataFrame, ts: str, keys: list[str | Column], value: Column, size: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Tumbling (or sliding) windows with a watermark: partials per window and key, for a streaming or batch frame."""
    timed = events.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, late)
    window = F.window(ts, size, slide) if slide else F.window(ts, size)
    grouped = timed.groupBy(window.alias("window"), *keys).agg(F.sum(value.cast("decimal(18,2)")).alias("s"), F.count("*").alias("n"))
    names = [k if isinstance(k, str) else k._jc.toString() for k in keys]
    return grouped.select(F.col("window.start").alias("start"), F.col("window.end").alias("end"), *names, "s", "n")


def sessions(events: DataFrame, ts: str, user: str, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    timed = events.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, late)
    return timed.groupBy(F.session_window(ts, gap).alias("window"), user).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), user, "n")


class BaseCuboid:
    """Partials of all batches in a folder, and their merge."""

    def __init__(self, spark: SparkSession, dims: list[Dim], measure: Measure, folder: str | None = None):
        self.spark, self.dims, self.measure = spark, dims, measure
        self.folder = folder or f"{shared_dir(spark).rstrip('/')}/stream-{uuid.uuid4().hex}"
        self.schema = None

    def add(self, batch: DataFrame, batch_id: int) -> None:
        self._base(batch).write.mode("overwrite").parquet(f"{self.folder}/partials/batch={batch_id}")

    def _base(self, events: DataFrame) -> DataFrame:
        return base_cuboid(Dataset(events, self.dims, self.measure))

    def attach(self, stream: DataFrame, once: bool = True):
        """Starts the query; with once it ends when all there is has been read."""
        self.schema = self._base(stream).schema
        writer = stream.writeStream.foreachBatch(self.add).option("checkpointLocation", f"{self.folder}/progress")
        return (writer.trigger(availableNow=True) if once else writer).start()

    def merged(self) -> DataFrame:
        names = [d.name for d in self.dims]
        path = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{self.folder}/partials")
        if not path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).exists(path):  # no event has come yet
            if self.schema is None:
                raise ValueError("no batch was added and no stream attached")
            return self.spark.createDataFrame([], self.schema).groupBy(*names).agg(*merged())
        return self.spark.read.parquet(f"{self.folder}/partials").groupBy(*names).agg(*merged())

    def encode(self) -> Encoded:
        return encode_base(self.merged().persist(), self.dims, self.measure)


def parquet_stream(spark: SparkSession, path: str, **options) -> DataFrame:
    """A table as a stream: a folder of files, as Spark writes it, or one plain file."""
    schema = spark.read.parquet(path).schema
    reader = spark.readStream.schema(schema).options(**options)
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    if target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(target).isDirectory():
        return reader.parquet(path)
    folder, _, name = path.rpartition("/")
    return reader.parquet(folder, pathGlobFilter=name)


def maintain_from_parquet(spark: SparkSession, path: str) -> DataFrame:
    """The base cuboid of an events table read as a stream, file by file."""
    cuboid = BaseCuboid(spark, EVENT_DIMS, Measure("value"))
    cuboid.attach(parquet_stream(spark, path, maxFilesPerTrigger=1)).awaitTermination()
    return cuboid.merged()
