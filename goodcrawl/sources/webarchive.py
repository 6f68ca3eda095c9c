"""Web-archive (WARC) files as a Python data source: ``spark.read.format('webarchive').load(folder)``."""

from __future__ import annotations

import glob
import os

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

SCHEMA = "url string, html string"


class WebArchiveReader(DataSourceReader):
    """One partition for each file."""

    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[InputPartition]:
        files = sorted(glob.glob(os.path.join(self.path, "*.warc")) if os.path.isdir(self.path) else glob.glob(self.path))
        return [InputPartition(f) for f in files]

    def read(self, partition: InputPartition):
        if not partition.value:
            return
        with open(partition.value, "rb") as f:
            yield from records(f)


def records(f):
    """(url, html) of the response records of an open file; other records are skipped by their length."""
    while line := f.readline():
        if not line.startswith(b"WARC/"):
            continue
        head = {}
        while (line := f.readline().strip()) and b":" in line:
            key, _, value = line.partition(b":")
            head[key.strip().lower()] = value.strip().decode("utf-8", "replace")
        body = f.read(int(head.get(b"content-length", 0)))
        if head.get(b"warc-type") == "response":
            _, _, html = body.partition(b"\r\n\r\n")
            yield head.get(b"warc-target-uri", ""), html.decode("utf-8", "replace")


class WebArchive(DataSource):
    @classmethod
    def name(cls) -> str:
        return "webarchive"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return WebArchiveReader(self.options["path"])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(WebArchive)


def record_bytes(url: str, html: str) -> bytes:
    """One response record."""
    body = b"HTTP/1.1 200 OK\r\nContent-Type: text/html\r\n\r\n" + html.encode()
    return f"WARC/1.0\r\nWARC-Type: response\r\nWARC-Target-URI: {url}\r\nContent-Length: {len(body)}\r\n\r\n".encode() + body + b"\r\n\r\n"


def write_folder(pages: DataFrame, path: str) -> None:
    """A file for each partition of (url, html), written by the tasks; ``path`` must be a folder they share."""

    def write(batches):
        from pyspark import TaskContext

        os.makedirs(path, exist_ok=True)
        with open(os.path.join(path, f"part-{TaskContext.get().partitionId():05d}.warc"), "wb") as f:
            n = 0
            for pdf in batches:
                for url, html in zip(pdf["url"], pdf["html"], strict=True):
                    f.write(record_bytes(url, html))
                    n += 1
        import pandas as pd

        yield pd.DataFrame({"n": [n]})

    pages.select("url", "html").mapInPandas(write, "n long").collect()
