"""A Python data source of line corpora: files with a variety, a tab and a text on each line, read as a batch or as a stream of arriving files.

spark.dataSource.register(LineCorpus), then spark.read.format("line_corpus").load(folder) or readStream likewise. A file
is a partition. Lines without a tab have a null variety; a text is what follows the first tab. The folder is any that
pyarrow opens by its URI. A stream's offset is the name of the last file read: files must arrive in order of their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceStreamReader, InputPartition

SCHEMA = "variety string, text string"
BLOCK = 1 << 22
LINES = 8192


def _store(path: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(path if "://" in path else "file://" + path)


class File(InputPartition):
    def __init__(self, name: str) -> None:
        super().__init__(name)


def files(path: str) -> list[str]:
    """Names of the files of a folder, in order; hidden ones and marks are left out."""
    from pyarrow import fs

    store, place = _store(path)
    found = store.get_file_info(fs.FileSelector(place, allow_not_found=True))
    return sorted(f.base_name for f in found if f.type == fs.FileType.File and f.base_name[0] not in "._")


def lines(path: str, name: str) -> Iterator[pa.RecordBatch]:
    """Record batches of a file's lines; a block of the file is in memory at a time."""
    store, place = _store(path)
    schema = pa.schema([("variety", pa.string()), ("text", pa.string())])

    def batch(rows: list[bytes]) -> pa.RecordBatch:
        parts = [r.decode("utf-8", "replace").partition("\t") for r in rows]
        return pa.RecordBatch.from_arrays([pa.array([a if tab else None for a, tab, _ in parts], pa.string()), pa.array([b if tab else a for a, tab, b in parts], pa.string())], schema=schema)

    with store.open_input_stream(f"{place}/{name}") as f:
        rest = b""
        while block := f.read(BLOCK):
            *full, rest = (rest + block).split(b"\n")
            for i in range(0, len(full), LINES):
                yield batch(full[i : i + LINES])
        if rest:
            yield batch([rest])


class _Batch(DataSourceReader):
    def __init__(self, path: str) -> None:
        self.path = path

    def partitions(self) -> list[File]:
        return [File(f) for f in files(self.path)] or [File("")]

    def read(self, partition: File) -> Iterator[pa.RecordBatch]:
        return lines(self.path, partition.value) if partition.value else iter(())


class _Stream(DataSourceStreamReader):
    def __init__(self, path: str) -> None:
        self.path = path

    def initialOffset(self) -> dict:
        return {"last": ""}

    def latestOffset(self) -> dict:
        return {"last": (files(self.path) or [""])[-1]}

    def partitions(self, start: dict, end: dict) -> list[File]:
        return [File(f) for f in files(self.path) if start["last"] < f <= end["last"]]

    def read(self, partition: File) -> Iterator[pa.RecordBatch]:
        return lines(self.path, partition.value)

    def commit(self, end: dict) -> None:
        """Files stay where they are."""


class LineCorpus(DataSource):
    @classmethod
    def name(cls) -> str:
        return "line_corpus"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _Batch(self.options["path"])

    def streamReader(self, schema) -> DataSourceStreamReader:
        return _Stream(self.options["path"])
