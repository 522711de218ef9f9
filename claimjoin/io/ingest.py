"""Streaming and batch sources."""

from __future__ import annotations

import io
from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceStreamReader, InputPartition
from pyspark.sql.types import StructType


def growing(spark: SparkSession, path: str, schema: StructType, fmt: str = "parquet", files_per_trigger: int | None = 1, **options: str) -> DataFrame:
    """A growing directory; the checkpoint keeps which files were read."""
    reader = spark.readStream.format(fmt).schema(schema)
    if files_per_trigger is not None:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    for k, v in options.items():
        reader = reader.option(k, v)
    return reader.load(path)


def split_to_files(df: DataFrame, path: str, n: int, order: str) -> None:
    """Write ``df`` as ``n`` files in the order of a column, for a file stream to read one by one."""
    numbered = df.withColumn("_part", F.ntile(n).over(Window.orderBy(order)))
    for k in range(1, n + 1):
        numbered.where(F.col("_part") == k).drop("_part").coalesce(1).write.mode("append").parquet(path)


#: Bytes of a log that one task reads.
PIECE = 64 << 20


@dataclass
class Piece(InputPartition):
    """The lines of one file that begin in ``[start, end)``; ``first`` is where the batch begins in it."""

    name: str
    first: int
    start: int
    end: int


class LogTailReader(DataSourceStreamReader):
    """Tails text logs of a folder; the offset is a byte position for each file, always behind a newline.

    The driver looks at sizes and at the last piece of each grown file only; lines are
    read by tasks, at most ``PIECE`` bytes each. Lines end with a newline and nothing
    else (a carriage return stays in the line); a line still being written waits; bytes
    that are no UTF-8 become replacement characters.
    """

    def __init__(self, path: str):
        self.path = path

    def _open(self):
        from pyarrow import fs

        return fs.FileSystem.from_uri(self.path) if "://" in self.path else (fs.LocalFileSystem(), self.path)

    def initialOffset(self) -> dict:
        return {}

    def latestOffset(self) -> dict:
        from pyarrow import fs

        system, at = self._open()
        return {f.base_name: self._whole(system, f.path, f.size) for f in system.get_file_info(fs.FileSelector(at)) if f.is_file}

    @staticmethod
    def _whole(system, path: str, size: int) -> int:
        """The place behind the last newline before ``size``."""
        with system.open_input_file(path) as f:
            while size > 0:
                begin = max(0, size - (1 << 16))
                f.seek(begin)
                cut = f.read(size - begin).rfind(b"\n")
                if cut >= 0:
                    return begin + cut + 1
                size = begin
        return 0

    def partitions(self, start: dict, end: dict) -> list[InputPartition]:
        return [Piece(name, start.get(name, 0), a, min(a + PIECE, to)) for name, to in sorted(end.items()) for a in range(start.get(name, 0), to, PIECE)]

    def read(self, partition: Piece) -> Iterator[tuple]:
        system, at = self._open()
        with io.BufferedReader(system.open_input_file(f"{at}/{partition.name}")) as f:
            place = partition.start
            if place > partition.first:  # the line that began before belongs to the piece before
                f.seek(place - 1)
                place += len(f.readline()) - 1
            f.seek(place)
            while place < partition.end:
                line = f.readline()
                yield partition.name, place, line.removesuffix(b"\n").decode(errors="replace")
                place += len(line)


class LogTail(DataSource):
    """``spark.readStream.format("log_tail").option("path", …)``: ``file, offset, line``."""

    @classmethod
    def name(cls) -> str:
        return "log_tail"

    def schema(self) -> str:
        return "file string, offset long, line string"

    def streamReader(self, schema: StructType) -> LogTailReader:
        return LogTailReader(self.options["path"])
