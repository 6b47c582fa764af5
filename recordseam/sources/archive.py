"""A Spark data source for web archive files: format("page_archive") gives (page_id, url, html), a partition per file.

    spark.dataSource.register(PageArchive)
    spark.read.format("page_archive").load("hdfs:///crawl/")        # a file or a folder of .warc files

Records other than responses are passed over; of a response the HTTP head is dropped. page_id is a hash of file and offset.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from recordseam.sources.tables import PAGES


class _File(InputPartition):
    pass


def _filesystem(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri)


def records(stream) -> Iterator[tuple[int, dict[str, str], bytes]]:
    """(offset, headers, body) of each record of an open file."""
    offset = 0
    while line := stream.readline():
        at, offset = offset, offset + len(line)
        if not line.startswith(b"WARC/"):
            continue
        headers: dict[str, str] = {}
        while (line := stream.readline()).strip():
            offset += len(line)
            name, _, value = line.decode("utf-8", "replace").partition(":")
            headers[name.strip().lower()] = value.strip()
        offset += len(line)
        body = stream.read(int(headers.get("content-length", 0)))
        offset += len(body)
        yield at, headers, body


class _Reader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs

        system, path = _filesystem(self.path)
        info = system.get_file_info(path)
        found = [info] if info.type == fs.FileType.File else system.get_file_info(fs.FileSelector(path, recursive=True))
        return [_File(f.path) for f in found if f.type == fs.FileType.File and f.path.endswith(".warc")]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        import io

        system, _ = _filesystem(self.path)
        with io.BufferedReader(system.open_input_stream(partition.value)) as stream:
            for at, headers, body in records(stream):
                if headers.get("warc-type") == "response":
                    _, _, html = body.partition(b"\r\n\r\n")
                    yield zlib.crc32(partition.value.encode()) << 31 | at & 0x7FFFFFFF, headers.get("warc-target-uri"), html.decode("utf-8", "replace")


class PageArchive(DataSource):
    @classmethod
    def name(cls) -> str:
        return "page_archive"

    def schema(self) -> str:
        return PAGES

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options["path"])
