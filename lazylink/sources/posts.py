"""Python data sources: mentions in files of a shared folder; for tests and replay, batch and stream readers over the worked
mentions."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import pyarrow.parquet as pq
from pyarrow import fs
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

from lazylink.sources.corpora import WORKED

SCHEMA = "mention_id long, post_id long, surface string, truth string"


def rows(first: int, last: int) -> Iterator[tuple]:
    for m, post, _, truth in WORKED[first:last]:
        yield m, post, f"m{m:02d}", truth


class PostSource(DataSource):
    """format('worked_posts'): the worked mentions, `partitions` of them (2)."""

    @classmethod
    def name(cls) -> str:
        return "worked_posts"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return PostReader(int(self.options.get("partitions", 2)))

    def simpleStreamReader(self, schema) -> SimpleDataSourceStreamReader:
        return PostStreamReader(int(self.options.get("rowspertrigger", 4)))


class PostReader(DataSourceReader):
    def __init__(self, parts: int):
        self.parts = parts

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        step = -(-len(WORKED) // self.parts)
        yield from rows(partition.value * step, (partition.value + 1) * step)


class PostStreamReader(SimpleDataSourceStreamReader):
    def __init__(self, step: int):
        self.step = step

    def initialOffset(self) -> dict:
        return {"at": 0}

    def read(self, start: dict) -> tuple[Iterator[tuple], dict]:
        end = min(len(WORKED), start["at"] + self.step)
        return rows(start["at"], end), {"at": end}

    def readBetweenOffsets(self, start: dict, end: dict) -> Iterator[tuple]:
        return rows(start["at"], end["at"])


class MentionFiles(DataSource):
    """format('mention_files'): mentions that were written as Parquet into the folder `path`, a partition for each file."""

    @classmethod
    def name(cls) -> str:
        return "mention_files"

    def schema(self) -> str:
        return "mention_id long, surface string"

    def reader(self, schema) -> DataSourceReader:
        return FileReader(self.options["path"])


class FileReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[InputPartition]:
        store, path = where(self.path)
        return [InputPartition(f.path) for f in store.get_file_info(fs.FileSelector(path)) if f.path.endswith(".parquet")]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        with where(self.path)[0].open_input_file(partition.value) as file:
            yield from pq.ParquetFile(file).iter_batches(columns=["mention_id", "surface"])


def where(path: str) -> tuple[fs.FileSystem, str]:
    """File system and path within it; Spark writes local paths with and without `file:`."""
    path = path.removeprefix("file:") if path.startswith("file:") and not path.startswith("file://") else path
    return fs.FileSystem.from_uri(path) if "://" in path else (fs.LocalFileSystem(), path)
