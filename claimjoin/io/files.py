"""Small marker files on any file system that Spark reads."""

from __future__ import annotations

import uuid

from pyspark.sql import SparkSession


class Folder:
    """A folder of small files; ``create`` fails if the name is there, which is the only lock used.

    The file system must refuse to rename onto a name that is there (HDFS does; a plain
    local disk is safe for one writer at a time).
    """

    def __init__(self, spark: SparkSession, path: str):
        self.path = path
        self._fs_path = spark._jvm.org.apache.hadoop.fs.Path  # type: ignore[union-attr]
        self._io = spark._jvm.org.apache.commons.io.IOUtils  # type: ignore[union-attr]
        root = self._fs_path(path)
        self._fs = root.getFileSystem(spark._jsc.hadoopConfiguration())
        self._fs.mkdirs(root)

    def _at(self, name: str):
        return self._fs_path(f"{self.path}/{name}")

    def names(self, sub: str = "") -> list[str]:
        """Names in the folder or in one of its subfolders, in order."""
        at = self._at(sub) if sub else self._fs_path(self.path)
        if not self._fs.exists(at):
            return []
        return sorted(n for n in (s.getPath().getName() for s in self._fs.listStatus(at)) if not n.startswith((".", "_")))

    def create(self, name: str, text: str) -> bool:
        """A new file, there at once with all its text; False if the name is taken."""
        at, first = self._at(name), self._at(f".new-{uuid.uuid4().hex}")
        if self._fs.exists(at):
            return False
        self._fs.mkdirs(at.getParent())
        self._write(first, text)
        if not self._fs.exists(at) and self._fs.rename(first, at):
            return True
        self._fs.delete(first, False)
        return False

    def _write(self, at, text: str) -> None:
        out = self._fs.create(at, True)
        out.write(bytearray(text.encode()))
        out.close()

    def replace(self, name: str, text: str) -> None:
        self._write(self._at(name), text)

    def text(self, name: str) -> str | None:
        at = self._at(name)
        if not self._fs.exists(at):
            return None
        found = self._fs.open(at)
        try:
            return self._io.toString(found, "UTF-8")
        finally:
            found.close()

    def exists(self, name: str) -> bool:
        return self._fs.exists(self._at(name))

    def delete(self, name: str) -> None:
        self._fs.delete(self._at(name), True)
