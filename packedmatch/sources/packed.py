"""`format('packedtext')`: packed texts in container files of their own, as a Python data source.

A file holds records, each `length u32 | zlib of a header of fixed width, then labels, halo, signature and references (as i32)`: all
columns of an explicit-label table, so that what is read can be searched. Null texts and null ids are kept. Reading splits by
file. It reaches files by Python, so it is for folders that all executors share; tables in other stores are kept as Parquet
(`sources.tables`).
"""

from __future__ import annotations

import os
import struct
import uuid
import zlib
from dataclasses import dataclass

import numpy as np
from packedmatch.model import EXPLICIT
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceStreamReader, DataSourceWriter, InputPartition, WriterCommitMessage

SCHEMA = f"id long, {EXPLICIT}"
#: Is the id null, is the text null, id, row_key, blocks, block_no, start_pos, n, u, bytes of labels, of the halo, of the signature.
_HEAD = struct.Struct("<??qqiiqiiiii")


def pack_record(row) -> bytes:
    labels, halo, charset = (row.labels or "").encode(), (row.halo or "").encode(), bytes(row.charset or b"")
    head = _HEAD.pack(row.id is None, row.n is None, row.id or 0, row.row_key, row.blocks, row.block_no, row.start_pos, row.n or 0, row.u or 0, len(labels), len(halo), len(charset))
    z = zlib.compress(b"".join((head, labels, halo, charset, np.asarray(row.refs or [], "<i4").tobytes())), 1)
    return struct.pack("<I", len(z)) + z


def read_records(path: str):
    with open(path, "rb") as f:
        while head := f.read(4):
            body = zlib.decompress(f.read(struct.unpack("<I", head)[0]))
            lone, empty, i, key, blocks, block, start, n, u, *sizes = _HEAD.unpack_from(body)
            at, parts = _HEAD.size, []
            for size in sizes:
                parts.append(body[at : at + size])
                at += size
            told = (None if lone else i, key, blocks, block, start)
            if empty:
                yield (*told, None, None, None, None, None, None)
            else:
                yield (*told, n, u, np.frombuffer(body[at:], "<i4").tolist(), parts[0].decode(), parts[1].decode(), parts[2])


@dataclass
class FilePart(InputPartition):
    path: str


@dataclass
class Written(WriterCommitMessage):
    path: str
    rows: int


def _files(folder: str) -> list[str]:
    return sorted(os.path.join(folder, f) for f in os.listdir(folder) if f.endswith(".packed"))


class PackedReader(DataSourceReader):
    def __init__(self, folder: str):
        self.folder = folder

    def partitions(self):
        return [FilePart(p) for p in _files(self.folder)]

    def read(self, partition):
        yield from read_records(partition.path)


class PackedStreamReader(DataSourceStreamReader):
    """New files, in order of name."""

    def __init__(self, folder: str):
        self.folder = folder

    def initialOffset(self):
        return {"files": 0}

    def latestOffset(self):
        return {"files": len(_files(self.folder))}

    def partitions(self, start, end):
        return [FilePart(p) for p in _files(self.folder)[start["files"] : end["files"]]]

    def read(self, partition):
        yield from read_records(partition.path)


class PackedWriter(DataSourceWriter):
    """Each task writes a file under a name of its own; files appear when the job commits."""

    def __init__(self, folder: str, overwrite: bool):
        self.folder, self.overwrite = folder, overwrite

    def write(self, rows):
        os.makedirs(self.folder, exist_ok=True)
        path, n = os.path.join(self.folder, f"{uuid.uuid4().hex}.part"), 0
        with open(path, "wb") as f:
            for row in rows:
                f.write(pack_record(row))
                n += 1
        return Written(path, n)

    def commit(self, messages):
        if self.overwrite and os.path.isdir(self.folder):
            for p in _files(self.folder):
                os.remove(p)
        for m in messages:
            if m is not None:
                os.rename(m.path, m.path.removesuffix(".part") + ".packed")

    def abort(self, messages):
        for m in messages:
            if m is not None and os.path.exists(m.path):
                os.remove(m.path)


class PackedText(DataSource):
    @classmethod
    def name(cls):
        return "packedtext"

    def schema(self):
        return SCHEMA

    def _folder(self) -> str:
        return self.options["path"].removeprefix("file://")

    def reader(self, schema):
        return PackedReader(self._folder())

    def streamReader(self, schema):
        return PackedStreamReader(self._folder())

    def writer(self, schema, overwrite):
        return PackedWriter(self._folder(), overwrite)


def register(spark) -> None:
    from packedmatch.session import ensure_shipped

    ensure_shipped(spark)
    spark.dataSource.register(PackedText)
