"""Binary files in the shared folder, reached from Python workers through Arrow's file systems."""

from __future__ import annotations

from pyarrow import fs
from pyspark.sql import SparkSession


def qualified(spark: SparkSession, path: str) -> str:
    """``path`` with the scheme of the file system that Spark would use for it."""
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    full = p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).makeQualified(p).toString()
    return "file:///" + full[6:].lstrip("/") if full.startswith("file:/") else full


def opened(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri)


class Commit:
    """An output file that appears under its name only when complete, so that a repeated task replaces it whole."""

    def __init__(self, uri: str, attempt: int) -> None:
        self.fs, self.path = opened(uri)
        self.temp = f"{self.path}.{attempt}.tmp"
        self.fs.create_dir(self.path.rsplit("/", 1)[0], recursive=True)
        self.out = self.fs.open_output_stream(self.temp)
        self.at = 0

    def write(self, data: bytes) -> int:
        """Appends; the offset at which ``data`` starts."""
        start = self.at
        self.out.write(data)
        self.at += len(data)
        return start

    def done(self) -> None:
        self.out.close()
        self.fs.move(self.temp, self.path)
