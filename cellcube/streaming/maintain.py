"""A class store kept current from a stream of new rows.

Each micro-batch merges into the newest version and becomes the next one; the
version's name carries the batch id, so a batch that is replayed after a
failure is recognised and changes nothing.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.maintain import insert_classes
from ..plans.spec import CubeSpec
from ..sources.shared import shared_dir


class StreamedClasses:
    """Versions of the classes below one folder; ``latest`` is what queries read."""

    def __init__(self, spark: SparkSession, spec: CubeSpec, classes: DataFrame, path: str | None = None):
        self.spark, self.spec = spark, spec
        self.path = path or f"{shared_dir(spark)}/streamed-{uuid.uuid4().hex}"
        classes.write.parquet(f"{self.path}/v=-1")
        self.schema = classes.schema

    def versions(self) -> list[int]:
        """Batch ids of complete versions (those with a success mark)."""
        jvm = self.spark._jvm
        root = jvm.org.apache.hadoop.fs.Path(self.path)
        fs = root.getFileSystem(self.spark._jsc.hadoopConfiguration())
        names = [s.getPath() for s in fs.listStatus(root)]
        return sorted(int(p.getName()[2:]) for p in names if fs.exists(jvm.org.apache.hadoop.fs.Path(p, "_SUCCESS")))

    @property
    def latest(self) -> DataFrame:
        return self.spark.read.schema(self.schema).parquet(f"{self.path}/v={self.versions()[-1]}")

    def apply(self, rows: DataFrame, batch_id: int) -> None:
        """One micro-batch; a batch id at or below the newest version was applied before."""
        if batch_id <= self.versions()[-1]:
            return
        new = insert_classes(self.latest, self.spec, rows)
        new.select(self.schema.names).write.mode("overwrite").parquet(f"{self.path}/v={batch_id}")

    def follow(self, stream: DataFrame, checkpoint: str | None = None):
        """Starts the stream; it ends when all that is there has been read."""
        where = checkpoint or f"{shared_dir(self.spark)}/offsets-{uuid.uuid4().hex}"
        return stream.writeStream.foreachBatch(self.apply).option("checkpointLocation", where).trigger(availableNow=True).start()


def table_stream(spark: SparkSession, sf_dir: str, name: str, files_per_batch: int = 1) -> DataFrame:
    """A table's files as a stream."""
    schema = spark.read.parquet(f"{sf_dir}/{name}.parquet").schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).option("recursiveFileLookup", "true").parquet(f"{sf_dir}/{name}.parque[t]")


def _timed(stream: DataFrame) -> DataFrame:
    """Watermarks need instants: times without zone are read in the session's zone."""
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def windowed_counts(stream: DataFrame, size: str = "1 hour", slide: str | None = None, late: str = "2 hours") -> DataFrame:
    """Counts per window and event type; rows later than the watermark are left out."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return _timed(stream).withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"))


def sessions(stream: DataFrame, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    """Events per user session."""
    return _timed(stream).withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))


def collected(df: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there and returns what it wrote, from the shared folder."""
    spark = df.sparkSession
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    schema = df.schema

    def put(rows: DataFrame, batch_id: int) -> None:
        rows.write.mode("overwrite").parquet(f"{base}/out/batch={batch_id}")

    df.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{base}/offsets").trigger(availableNow=True).start().awaitTermination()
    got = spark.read.schema(schema).parquet(f"{base}/out")
    if mode == "complete":  # each batch holds the whole result: the last one counts
        last = spark.read.parquet(f"{base}/out").agg(F.max("batch")).first()[0]
        got = spark.read.schema(schema).parquet(f"{base}/out/batch={last}")
    return got.select(schema.names)
