"""A data source of triples kept as text lines ``s p o``, with the predicate filter pushed into the reader."""

from __future__ import annotations

from collections.abc import Iterator

from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, InputPartition


class _File(InputPartition):
    def __init__(self, path: str):
        self.path = path


class TriplesReader(DataSourceReader):
    def __init__(self, path: str):
        self.path, self.predicate = path, None

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("p",):
                self.predicate = f.value
            else:
                yield f

    def partitions(self) -> list[InputPartition]:
        store, base = _store(self.path)
        return [_File(i.path) for i in store.get_file_info(fs.FileSelector(base, recursive=True)) if i.is_file and i.base_name.startswith("part-")]

    def read(self, partition: _File) -> Iterator[tuple[str, str, str]]:
        store, _ = _store(self.path)
        with store.open_input_stream(partition.path) as f:
            for line in f.read().decode().splitlines():
                s, p, o = line.split(" ", 2)
                if self.predicate is None or p == self.predicate:
                    yield s, p, o


class TriplesSource(DataSource):
    """Options: ``path``, a folder that the workers can read."""

    @classmethod
    def name(cls) -> str:
        return "triples"

    def schema(self) -> str:
        return "s string, p string, o string"

    def reader(self, schema) -> TriplesReader:
        return TriplesReader(self.options["path"])


def _store(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("file:") else f"file://{uri}")


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(TriplesSource)


def write_lines(triples: DataFrame, path: str) -> None:
    triples.select(F.concat_ws(" ", "s", "p", "o").alias("value")).write.mode("overwrite").text(path)
