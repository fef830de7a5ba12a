"""Text adjacency lists as a Python data source and as plain text."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from tightgraph.model import to_adj


class _File(InputPartition):
    def __init__(self, path: str):
        super().__init__(path)


class _AdjacencyReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[_File]:
        """One partition for each file of the folder."""
        from pyarrow import fs

        store, root = fs.FileSystem.from_uri(self.path if ":" in self.path else f"file://{self.path}")
        found = store.get_file_info(fs.FileSelector(root)) if store.get_file_info(root).type == fs.FileType.Directory else [store.get_file_info(root)]
        scheme = self.path.split("://")[0] + "://" if "://" in self.path else "file://"
        return [_File(f"{scheme}{i.path}") for i in found if i.type == fs.FileType.File and not i.base_name.startswith(("_", "."))]

    def read(self, partition: _File) -> Iterator[tuple[int, list[int]]]:
        from pyarrow import fs

        store, path = fs.FileSystem.from_uri(partition.value)
        with store.open_input_stream(path, compression=None) as stream:
            rest = b""
            while chunk := stream.read(1 << 20):
                *lines, rest = (rest + chunk).split(b"\n")
                yield from (self._row(x) for x in lines if x.strip())
            if rest.strip():
                yield self._row(rest)

    @staticmethod
    def _row(line: bytes) -> tuple[int, list[int]]:
        vid, *nbrs = map(int, line.split())
        return vid, nbrs


class AdjacencySource(DataSource):
    """``spark.read.format('adjlist')``: lines of a vertex and its neighbours."""

    @classmethod
    def name(cls) -> str:
        return "adjlist"

    def schema(self) -> str:
        return "vid bigint, nbrs array<bigint>"

    def reader(self, schema) -> _AdjacencyReader:
        return _AdjacencyReader(self.options["path"])


def register_sources(spark: SparkSession) -> None:
    spark.dataSource.register(AdjacencySource)


def write_adjacency_text(edges: DataFrame, path: str) -> None:
    """One line for each source: the vertex, then its neighbours in order."""
    lines = to_adj(edges).select(F.concat_ws(" ", F.col("vid").cast("string"), F.transform("nbrs", lambda x: x.cast("string"))).alias("value"))
    lines.write.mode("overwrite").text(path)
