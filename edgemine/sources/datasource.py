"""Graph files as a Spark data source: ``spark.read.format("labeled_graph").option("part", "vertices" or "edges").load(path)``.

Records are those of :mod:`edge_list`.  Each file is one input partition, read by the executors through the
file system that the path names, in batches; a record of another form is an error.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

VERTEX, EDGE = "vid bigint, name string", "src bigint, dst bigint, name string"
#: Rows handed over at a time.
ROWS = 10_000


class _File(InputPartition):
    def __init__(self, path: str) -> None:
        self.path = path


def _system(path: str):
    from pyarrow.fs import FileSystem, LocalFileSystem

    return FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (LocalFileSystem(), path)


class _Reader(DataSourceReader):
    def __init__(self, path: str, edges: bool) -> None:
        self.path, self.edges = path, edges

    def partitions(self) -> list[_File]:
        from pyarrow.fs import FileSelector, FileType

        system, at = _system(self.path)
        if system.get_file_info(at).type == FileType.File:
            return [_File(self.path)]
        files = [f for f in system.get_file_info(FileSelector(at)) if f.type == FileType.File and f.base_name[0] not in "._"]
        return [_File(f"{self.path.rstrip('/')}/{f.base_name}") for f in sorted(files, key=lambda f: f.path)]

    def read(self, partition: _File) -> Iterator:
        import io

        import pyarrow as pa

        system, at = _system(partition.path)
        names = ["src", "dst", "name"] if self.edges else ["vid", "name"]
        rows: list = []
        with system.open_input_stream(at) as raw:
            for line in io.TextIOWrapper(io.BufferedReader(raw), encoding="utf-8"):
                part = line.rstrip("\n").split(" ")
                if part == [""]:
                    continue
                if part[0] not in ("v", "e") or len(part) != (3 if part[0] == "v" else 4):
                    raise ValueError("a line is neither a vertex nor an edge")
                if (part[0] == "e") == self.edges:
                    rows.append((*map(int, part[1:-1]), part[-1]))
                if len(rows) == ROWS:
                    yield _batch(pa, rows, names)
                    rows = []
        if rows:
            yield _batch(pa, rows, names)


def _batch(pa, rows: list, names: list[str]):
    columns = list(zip(*rows, strict=True))
    return pa.RecordBatch.from_arrays([pa.array(c, pa.string() if n == "name" else pa.int64()) for c, n in zip(columns, names, strict=True)], names=names)


class LabeledGraphSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "labeled_graph"

    def _edges(self) -> bool:
        part = self.options.get("part", "edges")
        if part not in ("vertices", "edges"):
            raise ValueError(f"part is vertices or edges, not {part}")
        return part == "edges"

    def schema(self) -> str:
        return EDGE if self._edges() else VERTEX

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options["path"], self._edges())


def register(spark: SparkSession) -> None:
    spark.dataSource.register(LabeledGraphSource)
