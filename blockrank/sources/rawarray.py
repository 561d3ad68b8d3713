"""Raw arrays: files of little-endian 32-bit unsigned integers, as a Spark data source.

``raw_array`` reads and writes folders that every machine sees under the same
path. A file's name holds the position of its first element; big files are read
in pieces, so one file may feed many tasks. Codes outside 32 bits are an error
when written; an empty array is a folder without files.
"""

from __future__ import annotations

import os
from urllib.parse import urlparse

from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, InputPartition, WriterCommitMessage

SCHEMA = "pos long, code long"
#: Elements that one task reads of a file.
PIECE = 1 << 22


def local(path: str) -> str:
    parsed = urlparse(path)
    if parsed.scheme not in ("", "file"):
        raise ValueError(f"raw arrays lie in a mounted folder, not at {path}")
    return parsed.path


class Piece(InputPartition):
    def __init__(self, path: str, first: int, skip: int, count: int):
        self.path, self.first, self.skip, self.count = path, first, skip, count


class RawReader(DataSourceReader):
    def __init__(self, options):
        self.folder = local(options["path"])

    def partitions(self):
        out = []
        for name in sorted(os.listdir(self.folder)):
            if name.endswith(".u32"):
                path, first = os.path.join(self.folder, name), int(name.split("-")[1].split(".")[0])
                n = os.path.getsize(path) // 4
                out += [Piece(path, first, a, min(PIECE, n - a)) for a in range(0, n, PIECE)]
        return out or [Piece("", 1, 0, 0)]

    def read(self, partition):
        import numpy as np
        import pyarrow as pa

        if partition.count:
            codes = np.fromfile(partition.path, "<u4", partition.count, offset=4 * partition.skip)
            at = partition.first + partition.skip + np.arange(len(codes), dtype=np.int64)
            for a in range(0, len(codes), 1 << 16):
                yield pa.RecordBatch.from_arrays([pa.array(at[a : a + (1 << 16)]), pa.array(codes[a : a + (1 << 16)].astype(np.int64))], names=["pos", "code"])


class Written(WriterCommitMessage):
    def __init__(self, files):
        self.files = files


class RawWriter(DataSourceWriter):
    """Each task writes its runs of consecutive positions under hidden names; the commit renames them."""

    def __init__(self, options, overwrite):
        self.folder = local(options["path"])

    def write(self, rows):
        import numpy as np
        from pyspark import TaskContext

        os.makedirs(self.folder, exist_ok=True)
        tag, files, codes, first = f"{TaskContext.get().taskAttemptId()}", [], [], None

        def flush():
            if codes:
                data = np.array(codes, np.int64)
                if data.min() < 0 or data.max() >= 1 << 32:
                    raise ValueError("a raw array holds unsigned 32-bit integers")
                hidden = os.path.join(self.folder, f".{tag}-{first}.tmp")
                data.astype("<u4").tofile(hidden)
                files.append((hidden, os.path.join(self.folder, f"part-{first}.u32")))

        for row in rows:
            if first is None or row["pos"] != first + len(codes) or len(codes) >= PIECE:
                flush()
                codes, first = [], row["pos"]
            codes.append(row["code"])
        flush()
        return Written(files)

    def commit(self, messages):
        os.makedirs(self.folder, exist_ok=True)
        for m in messages:
            for a, b in m.files if m else []:
                os.replace(a, b)

    def abort(self, messages):
        for m in messages:
            for a, _ in m.files if m else []:
                if os.path.exists(a):
                    os.remove(a)


class RawArray(DataSource):
    @classmethod
    def name(cls):
        return "raw_array"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return RawReader(self.options)

    def writer(self, schema, overwrite):
        return RawWriter(self.options, overwrite)


def register(spark) -> None:
    from ..shipping import ship

    ship(spark)
    spark.dataSource.register(RawArray)
