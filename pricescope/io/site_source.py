"""Captured pages as if fetched: a data source with one partition a hash range of hosts, batch and stream; and a price outbox."""

from __future__ import annotations

import json
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.dataset as pads
import pyarrow.fs as pafs
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceStreamReader, DataSourceWriter, InputPartition, WriterCommitMessage

SCHEMA = "page_id bigint, url string, html string"


def _open(path: str):
    fs, at = pafs.FileSystem.from_uri(path) if ":" in path.split("/")[0] else (pafs.LocalFileSystem(), path)
    return pads.dataset(at, filesystem=fs, format="parquet")


class Part(InputPartition):
    def __init__(self, k: int, lo: int = 0, hi: int | None = None):
        self.k, self.lo, self.hi = k, lo, hi


def _host_part(url: str | None, n: int) -> int:
    import zlib

    host = (url or "").split("//")[-1].split("/")[0]
    return zlib.crc32(host.encode()) % n


class SiteReader(DataSourceReader):
    def __init__(self, options):
        self.path, self.n = options["path"], int(options.get("partitions", 8))

    def partitions(self):
        return [Part(k) for k in range(self.n)]

    def read(self, part) -> Iterator[pa.RecordBatch]:
        for batch in _open(self.path).to_batches(columns=["page_id", "url", "html"]):
            mine = pa.array([_host_part(u, self.n) == part.k for u in batch.column("url").to_pylist()])
            yield batch.filter(mine)


class SiteStream(DataSourceStreamReader):
    """Offsets are page numbers in order of page_id; a trigger takes so many pages."""

    def __init__(self, options):
        self.path, self.step, self.at = options["path"], int(options.get("pages_a_trigger", 100)), 0

    def initialOffset(self) -> dict:
        return {"at": 0}

    def latestOffset(self) -> dict:
        self.at = min(self.at + self.step, _open(self.path).count_rows())
        return {"at": self.at}

    def partitions(self, start: dict, end: dict):
        return [Part(0, start["at"], end["at"])] if end["at"] > start["at"] else []

    def read(self, part) -> Iterator[tuple]:
        t = _open(self.path).to_table(columns=["page_id", "url", "html"]).sort_by("page_id").slice(part.lo, part.hi - part.lo)
        yield from zip(*(t.column(c).to_pylist() for c in ("page_id", "url", "html")))

    def commit(self, end: dict) -> None:
        pass


class SitePages(DataSource):
    """spark.read.format('site_pages').option('path', ...).load()"""

    @classmethod
    def name(cls) -> str:
        return "site_pages"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return SiteReader(self.options)

    def streamReader(self, schema) -> DataSourceStreamReader:
        return SiteStream(self.options)


class Sent(WriterCommitMessage):
    def __init__(self, path: str, n: int):
        self.path, self.n = path, n


class OutboxWriter(DataSourceWriter):
    """Price proposals as one JSON file a task, in a folder that a pricing system watches; a file counts once its task commits."""

    def __init__(self, options):
        self.root = options["path"]

    def _fs(self):
        return pafs.FileSystem.from_uri(self.root) if ":" in self.root.split("/")[0] else (pafs.LocalFileSystem(), self.root)

    def write(self, rows) -> Sent:
        from uuid import uuid4

        fs, at = self._fs()
        fs.create_dir(at, recursive=True)
        path, n = f"{at}/.{uuid4().hex}.json", 0
        with fs.open_output_stream(path) as f:
            for r in rows:
                f.write((json.dumps(r.asDict(), default=str) + "\n").encode())
                n += 1
        return Sent(path, n)

    def commit(self, messages) -> None:
        fs, _ = self._fs()
        for m in messages:
            if m:
                folder, name = m.path.rsplit("/", 1)
                fs.move(m.path, f"{folder}/{name[1:]}")

    def abort(self, messages) -> None:
        fs, _ = self._fs()
        for m in messages:
            if m:
                fs.delete_file(m.path)


class PriceOutbox(DataSource):
    @classmethod
    def name(cls) -> str:
        return "price_outbox"

    def writer(self, schema, overwrite: bool) -> DataSourceWriter:
        return OutboxWriter(self.options)


def register(spark) -> None:
    spark.dataSource.register(SitePages)
    spark.dataSource.register(PriceOutbox)
