"""Pieces that the training-data operators share."""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from contextlib import contextmanager

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ranklens.sources.session import shared_folder as shared_path
from ranklens.sources.session import shared_root

__all__ = ["byte_texts", "empty_like", "modest_batches", "read_table", "shared_path", "shared_root", "slices", "staged", "text_digest", "unstage"]


BATCH_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch"


@contextmanager
def modest_batches(spark: SparkSession, rows: int = 1000) -> Iterator[None]:
    """Fewer rows a batch between the JVM and Python while texts pass; the session's own setting comes back after."""
    before = spark.conf.get(BATCH_ROWS)
    spark.conf.set(BATCH_ROWS, str(rows))
    try:
        yield
    finally:
        spark.conf.set(BATCH_ROWS, before)


def staged(df: DataFrame, name: str) -> DataFrame:
    """df written to the shared folder as Parquet and reread: cuts lineage and survives lost executors."""
    path = shared_path(df.sparkSession, name)
    with modest_batches(df.sparkSession):
        df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def unstage(df: DataFrame) -> None:
    """Deletes the files under a staged frame that nothing will read again."""
    spark = df.sparkSession
    jvm = spark.sparkContext._jvm
    for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        path = jvm.org.apache.hadoop.fs.Path(folder)
        if "/ranklens/" in folder:
            path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def empty_like(spark: SparkSession, schema: str) -> DataFrame:
    return spark.createDataFrame([], schema)


def byte_texts(column: pa.Array | pa.ChunkedArray) -> list[bytes]:
    """The texts of an Arrow column as UTF-8 bytes; null becomes empty. bytes.split() then cuts at exactly \\x20 and
    \\x09-\\x0D, and bytes.lower() changes A-Z alone."""
    return pc.fill_null(column.cast(pa.binary()), b"").to_pylist()


def slices(batches: Iterable[pa.RecordBatch], rows: int = 256) -> Iterator[pa.RecordBatch]:
    """Views of at most so many rows, so that few texts at a time become Python objects."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)
        pa.default_memory_pool().release_unused()


def text_digest(text: str = "text"):
    """128 bits that stand for a whole text (null and empty alike)."""
    return F.unhex(F.md5(F.coalesce(F.col(text), F.lit("")).cast("binary")))


def read_table(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")
