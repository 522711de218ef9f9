"""Sinks."""

from __future__ import annotations

import json
import uuid
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql.datasource import DataSource, DataSourceStreamArrowWriter, WriterCommitMessage
from pyspark.sql.types import StructType


def write_joined(df: DataFrame, path: str, batch_id: int) -> None:
    """One batch as a partition directory; a repeated batch replaces it, so nothing is written twice."""
    df.write.mode("overwrite").parquet(f"{path}/batch_id={batch_id}")


def write_table(df: DataFrame, path: str, partition: list[str] | None = None, fmt: str = "parquet") -> None:
    writer = df.write.mode("overwrite").format(fmt)
    (writer.partitionBy(*partition) if partition else writer).save(path)


def save_bucketed(df: DataFrame, table: str, buckets: int, key: str) -> None:
    """A bucketed and sorted table: later joins and anti joins on the key need no exchange of it."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)


@dataclass
class Written(WriterCommitMessage):
    path: str


class JsonLinesWriter(DataSourceStreamArrowWriter):
    """A folder of JSON lines for each micro-batch: tasks write files of their own, the batch's
    folder gets its name when all have; a repeated batch replaces it."""

    def __init__(self, path: str):
        self.path = path

    def _open(self):
        from pyarrow import fs

        return fs.FileSystem.from_uri(self.path) if "://" in self.path else (fs.LocalFileSystem(), self.path)

    def write(self, iterator: Iterator[pa.RecordBatch]) -> Written:
        system, at = self._open()
        system.create_dir(f"{at}/_new")
        path = f"{at}/_new/{uuid.uuid4().hex}.json"
        with system.open_output_stream(path) as f:
            for batch in iterator:
                for row in batch.to_pylist():
                    f.write((json.dumps(row, default=str) + "\n").encode())
        return Written(path)

    def commit(self, messages, batchId: int) -> None:
        """Move the files of the tasks that counted; those of failed tasks stay out of sight."""
        system, at = self._open()
        to = f"{at}/batch={batchId}"
        system.create_dir(to)
        system.delete_dir_contents(to)
        for m in messages:
            if m is not None:
                system.move(m.path, f"{to}/{m.path.rpartition('/')[2]}")

    def abort(self, messages, batchId: int) -> None:
        system, _ = self._open()
        for m in messages:
            if m is not None:
                system.delete_file(m.path)


class JsonLines(DataSource):
    """``writeStream.format("json_lines").option("path", …)``."""

    @classmethod
    def name(cls) -> str:
        return "json_lines"

    def streamWriter(self, schema: StructType, overwrite: bool) -> JsonLinesWriter:
        return JsonLinesWriter(self.options["path"])
