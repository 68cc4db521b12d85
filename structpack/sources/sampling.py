"""Samplers that go before statistics: of rows, or of the heads of files."""

from __future__ import annotations

from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

Sampler = Callable[[DataFrame], DataFrame]


def bernoulli(p: float, seed: int = 42) -> Sampler:
    """Each row with probability p; all rows are still read and parsed."""
    return lambda df: df.sample(False, p, seed)


def stratified(column: str, fractions: dict, seed: int = 42) -> Sampler:
    return lambda df: df.sampleBy(column, fractions, seed)


def head_per_file(k: int, index: str = "_metadata.row_index") -> Sampler:
    """The first k rows of each Parquet file, by the rows' own numbers; row groups behind them are pruned by the scan."""
    return lambda df: df.filter(F.col(index) < k)


class _Head(InputPartition):
    def __init__(self, path: str):
        self.path = path


class _HeadReader(DataSourceReader):
    def __init__(self, options: dict):
        self.path, self.k = options["path"], int(options.get("k", "1000"))

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs as pafs

        fs, path = pafs.FileSystem.from_uri(self.path) if "://" in self.path else (pafs.LocalFileSystem(), self.path)
        found = fs.get_file_info(pafs.FileSelector(path, recursive=True))
        base = self.path[: len(self.path) - len(path)] if self.path.endswith(path) else ""
        return [_Head(base + x.path) for x in sorted(found, key=lambda x: x.path) if x.is_file and not x.base_name.startswith(("_", "."))]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        from pyarrow import fs as pafs

        fs, path = pafs.FileSystem.from_uri(partition.path) if "://" in partition.path else (pafs.LocalFileSystem(), partition.path)
        left = self.k
        with fs.open_input_stream(path) as f:
            rest = b""
            while left and (block := f.read(1 << 16)):
                *lines, rest = (rest + block).split(b"\n")
                for line in lines[:left]:
                    yield (line.decode("utf-8", "replace"),)
                left -= min(left, len(lines))
            if left and rest:
                yield (rest.decode("utf-8", "replace"),)


class HeadLines(DataSource):
    """The first k lines of every file below a path; a file's task stops reading there."""

    @classmethod
    def name(cls) -> str:
        return "head_lines"

    def schema(self) -> str:
        return "value string"

    def reader(self, schema) -> DataSourceReader:
        return _HeadReader(dict(self.options))


def head_of_json(spark, path: str, schema, k: int) -> DataFrame:
    """Documents from the first k lines of each JSON-lines file."""
    spark.dataSource.register(HeadLines)
    lines = spark.read.format("head_lines").option("path", path).option("k", str(k)).load()
    return lines.select(F.from_json("value", schema, {"mode": "PERMISSIVE"}).alias("d")).select("d.*")
