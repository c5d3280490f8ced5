"""Helpers that the corpus operators share: shared storage, Arrow batches and word splitting."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import uuid
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

#: ASCII white space of the corpus contracts (0x20 and 0x09 to 0x0D); ``bytes.split()`` splits on exactly these.
SPACES = " \t\n\x0b\x0c\r"
#: The same words as a Java regular expression.
WORD_REGEX = r"[^\x20\x09-\x0D]+"
#: Rows of a batch that Python code holds at a time.
SLICE_ROWS = 256
#: Rows that Spark hands to Python code at a time while a table is written: texts and sets of hashes are long rows.
BATCH, BATCH_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch", 1024


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``, or a temporary one where that is unset and the master is local (tests)."""
    if path := spark.conf.get("spark.checkpoint.dir", None):
        return path.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    path = tempfile.mkdtemp(prefix="corpus-shared-")
    atexit.register(shutil.rmtree, path, ignore_errors=True)
    spark.conf.set("spark.checkpoint.dir", f"file://{path}")
    return f"file://{path}"


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` once to the shared folder and return the table read back; lost executors lose none of it."""
    spark = df.sparkSession
    path, rows = new_path(spark, name), spark.conf.get(BATCH)
    spark.conf.set(BATCH, str(min(int(rows), BATCH_ROWS)) if int(rows) > 0 else str(BATCH_ROWS))
    try:
        df.write.option("compression", "zstd").parquet(path)
    finally:
        spark.conf.set(BATCH, rows)
    return spark.read.schema(df.schema).parquet(path)


def remove(df: DataFrame) -> None:
    """Delete the files of a table that :func:`materialise` made, once nothing reads it any more."""
    spark = df.sparkSession
    for root in {os.path.dirname(f) for f in df.inputFiles()}:
        path = spark._jvm.org.apache.hadoop.fs.Path(root)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def joined(left: DataFrame, right: DataFrame, on, how: str = "inner") -> DataFrame:
    """A join of two tables that both grow with the corpus: always dealt to the executors, so that neither is gathered by the driver, whatever its files' size."""
    return left.join(right.hint("merge"), on, how)


def pick(docs: DataFrame, **columns: str) -> DataFrame:
    """Only the columns that an operator reads, under its own names; other columns cannot clash."""
    return docs.select(*[docs[source].alias(name) for name, source in columns.items()])


def slices(batches: Iterable[pa.RecordBatch], rows: int = SLICE_ROWS) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def as_bytes(column: pa.Array) -> list[bytes]:
    """UTF-8 of a string column; null reads as empty."""
    return [b"" if x is None else x for x in column.cast(pa.binary()).to_pylist()]


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
