"""Helpers that the operators of this subpackage share."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of text handled at once inside an Arrow task; a longer text is a chunk of its own.
CHUNK_BYTES = (1 << 20) - 1


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def doc_key() -> Column:
    """Internal join key: the id, or a hash of the text where the id is null."""
    return F.coalesce(F.col("doc_id").cast("long"), F.xxhash64("text"))


def text_hash() -> Column:
    """Beside ``doc_key``, what tells rows of one id with different texts apart (null counts as empty)."""
    return F.xxhash64(F.coalesce(F.col("text"), F.lit("")))


def row_key() -> Column:
    """One number for a row's id and text."""
    return F.xxhash64(F.col("doc_id").cast("long"), F.coalesce(F.col("text"), F.lit("")))


def shared_dir(spark: SparkSession) -> str:
    """The folder that the driver and all executors share (``spark.checkpoint.dir``).

    Where the setting is missing, a temporary folder is used on one machine (tests);
    on a cluster that is an error, since executors would not see each other's files.
    """
    at = spark.conf.get("spark.checkpoint.dir", None)
    if not at:
        if not spark.sparkContext.master.split("[")[0] == "local":
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        at = getattr(shared_dir, "own", None) or tempfile.mkdtemp(prefix="shared-")
        shared_dir.own = at  # type: ignore[attr-defined]
    return at


def drop_written(spark: SparkSession) -> None:
    """Delete every intermediate table of this application, once its results are stored."""
    at = spark._jvm.org.apache.hadoop.fs.Path(f"{shared_dir(spark)}/{spark.sparkContext.applicationId}")  # type: ignore[union-attr]
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)  # type: ignore[union-attr]


def written(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as Parquet to the shared folder and read it back: lineage is cut,
    and a lost executor costs no recomputation of what came before."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex}"
    schema = df.schema
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(schema).parquet(path)


def row_count(df: DataFrame) -> int:
    return df.count()


def release() -> None:
    """Give memory that Arrow and the C library have kept back to the system."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except AttributeError:  # another C library
        pass


def freeing(run: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """``run`` over a partition, after which its worker, which Spark keeps for later tasks, is small again."""

    def through(batches: Iterator) -> Iterator:
        try:
            yield from run(batches)
        finally:
            release()

    return through


def as_binary(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets (from 0) of a string or binary Arrow array without nulls."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_binary())
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = column.buffers()[2]
    whole = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return whole[offsets[0] : offsets[-1]], offsets - offsets[0]


def chunks(offsets: np.ndarray, limit: int = CHUNK_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges whose texts have at most ``limit`` bytes together (one row at least)."""
    i, n = 0, len(offsets) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + limit, "right")) - 1)
        yield i, min(j, n)
        i = min(j, n)
