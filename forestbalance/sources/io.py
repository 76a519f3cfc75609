"""Sources and sinks of graphs and shards."""

from __future__ import annotations

import io
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def write_edge_list(ge: DataFrame, path: str, fmt: str = "csv") -> None:
    ge.select("src", "dst", "w").write.mode("overwrite").format(fmt).save(path)


def read_edge_list(spark: SparkSession, path: str, fmt: str = "csv") -> DataFrame:
    return spark.read.schema("src long, dst long, w long").format(fmt).load(path)


def write_adjacency(ge: DataFrame, path: str) -> None:
    """One line per vertex: id, then neighbour:weight, split by spaces."""
    both = ge.union(ge.select("dst", "src", "w"))
    line = F.concat_ws(" ", F.col("src").cast("string"), F.transform(F.array_sort("nbrs"), lambda n: F.concat_ws(":", n["dst"].cast("string"), n["w"].cast("string"))))
    both.groupBy("src").agg(F.collect_list(F.struct("dst", "w")).alias("nbrs")).select(line.alias("value")).write.mode("overwrite").text(path)


def read_adjacency(spark: SparkSession, path: str) -> DataFrame:
    """Edges with src < dst of adjacency lines."""
    words = F.split("value", " ")
    rows = spark.read.text(path).select(words[0].cast("long").alias("src"), F.explode(F.slice(words, F.lit(2), F.size(words))).alias("n"))
    pair = F.split("n", ":")
    return rows.select("src", pair[0].cast("long").alias("dst"), pair[1].cast("long").alias("w")).filter("src < dst")


class AdjacencySource(DataSource):
    """Adjacency files as a data source: ``path`` names a folder or file, ``bytes`` the size of a split.

    Every file is cut into splits; a reader takes the lines that begin in its split.
    """

    @classmethod
    def name(cls) -> str:
        return "adjacency"

    def schema(self) -> str:
        return "src long, dst long, w long"

    def reader(self, schema) -> DataSourceReader:
        return _AdjacencyReader(self.options["path"], int(self.options.get("bytes", str(32 << 20))))


class _Split(InputPartition):
    def __init__(self, path: str, first: int, last: int):
        super().__init__((path, first))
        self.path, self.first, self.last = path, first, last


class _AdjacencyReader(DataSourceReader):
    def __init__(self, path: str, size: int):
        self.path, self.size = path, size

    def _files(self):
        from pyarrow import fs

        if "://" not in self.path and self.path.startswith("file:"):
            return fs.LocalFileSystem(), self.path[5:]
        return fs.FileSystem.from_uri(self.path)

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs

        store, base = self._files()
        found = store.get_file_info(fs.FileSelector(base, recursive=True)) if store.get_file_info(base).type == fs.FileType.Directory else [store.get_file_info(base)]
        own = [f for f in found if f.type == fs.FileType.File and not f.base_name.startswith(("_", "."))]
        return [_Split(f.path, at, min(at + self.size, f.size)) for f in sorted(own, key=lambda f: f.path) for at in range(0, f.size, self.size)]

    def read(self, partition) -> Iterator[tuple]:
        store, _ = self._files()
        with io.BufferedReader(store.open_input_file(partition.path)) as file:
            at = partition.first
            if at:
                # A line that begins before the split is read by the one before.
                file.seek(at - 1)
                at += len(file.readline()) - 1
            while at < partition.last and (line := file.readline()):
                at += len(line)
                src, *near = line.decode().split()
                for n in near:
                    dst, w = n.split(":")
                    if int(src) < int(dst):
                        yield (int(src), int(dst), int(w))


def write_bucketed(df: DataFrame, name: str, key: str, buckets: int) -> None:
    """A table bucketed and sorted by its shard key, for joins without a shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).format("parquet").saveAsTable(name)
