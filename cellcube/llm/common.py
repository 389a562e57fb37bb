"""Helpers shared by the operators: tables, shared-folder cuts, Arrow batches."""

from __future__ import annotations

import gc
import re
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of text that one inner step of an Arrow function holds as Python objects.
SLICE_BYTES = 8 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder named by ``spark.checkpoint.dir``; a local one only where that is unset and all runs in one process."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        found = "file://" + tempfile.mkdtemp(prefix="shared-")
        spark.conf.set("spark.checkpoint.dir", found)
    return found.rstrip("/")


def cut(df: DataFrame, what: str, codec: str | None = None) -> DataFrame:
    """``df`` written to the shared folder and read back: lineage ends there, an executor loss costs nothing."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"
    df.write.parquet(path, compression=codec)
    return spark.read.schema(df.schema).parquet(path)


def release(spark: SparkSession) -> None:
    """Asks the driver to forget finished plans, so that Spark's cleaner drops the shuffle files only they read."""
    gc.collect()
    spark._jvm.System.gc()


def discard(*frames: DataFrame) -> None:
    """Delete the files of earlier cuts that no later plan reads."""
    for df in frames:
        spark = df.sparkSession
        hadoop = spark._jsc.hadoopConfiguration()
        for name in {f.rpartition("/")[0] for f in df.inputFiles()}:
            path = spark._jvm.org.apache.hadoop.fs.Path(name)
            path.getFileSystem(hadoop).delete(path, True)


def crc_mod(col: str, n: int) -> Column:
    """crc32 of the id as text, modulo n: the split into folds."""
    return F.crc32(F.col(col).cast("string")) % n


def slices(batch: pa.RecordBatch, column: str, most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Consecutive parts of a batch, each of about ``most`` bytes of ``column`` (one row at least)."""
    values = batch.column(batch.schema.get_field_index(column))
    sizes = pa.compute.fill_null(pa.compute.binary_length(values), 0).to_numpy(zero_copy_only=False)
    start, held = 0, 0
    for i, size in enumerate(sizes.tolist()):
        if held and held + size > most:
            yield batch.slice(start, i - start)
            start, held = i, 0
        held += size + 64
    if start < batch.num_rows:
        yield batch.slice(start)


def map_text(df: DataFrame, keys: list[str], text: str, step: Callable[[list[str | None]], dict[str, pa.Array]], schema: str) -> DataFrame:
    """``keys`` of every row beside what ``step`` makes of its texts (a list in, named Arrow arrays out).

    ``schema`` lists the new columns as DDL.  Only ``keys`` and ``text`` are read.
    """
    ddl = ", ".join(f"`{k}` {df.schema[k].dataType.simpleString()}" for k in keys)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for part in slices(whole, "__text"):
                made = step(part.column(part.schema.get_field_index("__text")).to_pylist())
                arrays = {k: part.column(part.schema.get_field_index(k)) for k in keys} | made
                yield pa.RecordBatch.from_arrays(list(arrays.values()), list(arrays))

    return df.select(*keys, F.col(text).alias("__text")).mapInArrow(run, f"{ddl}, {schema}")
