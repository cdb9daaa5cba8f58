"""``spark.read.format("framewise")``: frames of stored vectors, in batches or as a stream.

Options: path, a folder that ``store`` wrote and all executors share; filesPerTrigger for
streams. Where a video decoder exists it would plug in here.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import floor

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader
from pyspark.sql.types import StructType

SCHEMA = "video_id long, shot_no int, at int, level int"


def store(vectors: DataFrame, path: str) -> list[str]:
    """Writes vec_id and embedding of every row for the source to read; the files, in order of their names."""
    vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("embedding")).write.parquet(path)
    return files_of(path)


def _system(path: str):
    """File system and path there; a bare path or file:/path is a local one."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(path if "://" in path else f"file://{path.removeprefix('file:')}")


def files_of(path: str) -> list[str]:
    from pyarrow import fs

    system, base = _system(path)
    found = system.get_file_info(fs.FileSelector(base))
    return sorted(f.path for f in found if f.base_name.startswith("part-"))


def rows_of(path: str, name: str) -> Iterator[tuple]:
    """The frames of one file, read in batches."""
    import pyarrow.parquet as pq

    with _system(path)[0].open_input_file(name) as data:
        for batch in pq.ParquetFile(data).iter_batches(1024):
            for vec_id, vector in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                yield from frames_of(vec_id, vector)


class File(InputPartition):
    def __init__(self, name: str):
        super().__init__(name)
        self.name = name


def frames_of(vec_id: int, vector: list[float]) -> Iterator[tuple]:
    """A vector's frames as (video_id, shot_no, at, level): a component a frame, as a level of 0 to 255."""
    for at in range(3 + vec_id * 7 % 8):
        yield vec_id // 10, vec_id % 10 + 1, at, min(255, max(0, floor(vector[at] * 512 + 128)))


class FrameReader(DataSourceReader):
    def __init__(self, options: dict):
        self.path = options["path"]

    def partitions(self) -> list[File]:
        return [File(name) for name in files_of(self.path)]

    def read(self, partition: File) -> Iterator[tuple]:
        yield from rows_of(self.path, partition.name)


class FrameStream(SimpleDataSourceStreamReader):
    """The same frames, a few files a trigger."""

    def __init__(self, options: dict):
        self.path, self.step = options["path"], int(options.get("filesPerTrigger", 1))

    def initialOffset(self) -> dict:
        return {"file": 0}

    def read(self, start: dict) -> tuple[Iterator[tuple], dict]:
        stop = min(len(files_of(self.path)), start["file"] + self.step)
        return self.readBetweenOffsets(start, {"file": stop}), {"file": stop}

    def readBetweenOffsets(self, start: dict, end: dict) -> Iterator[tuple]:
        return iter([f for name in files_of(self.path)[start["file"] : end["file"]] for f in rows_of(self.path, name)])

    def commit(self, end: dict) -> None:
        pass


class FrameSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "framewise"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema: StructType) -> FrameReader:
        return FrameReader(self.options)

    def simpleStreamReader(self, schema: StructType) -> FrameStream:
        return FrameStream(self.options)
