"""Sources: columnar and text files, and edge lists as a Python data source."""

from __future__ import annotations

import sys
from collections.abc import Iterator

import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType

cloudpickle.register_pickle_by_value(sys.modules[__name__])  # executors need no copy of this package


def read(spark: SparkSession, path: str, form: str = "parquet", schema: StructType | str | None = None, **options) -> DataFrame:
    """parquet, orc, csv or json; csv and json need a schema, so that nothing is inferred by an extra pass."""
    if form in ("csv", "json") and schema is None:
        raise ValueError(f"{form} needs a schema")
    reader = spark.read.options(**options)
    return (reader.schema(schema) if schema is not None else reader).format(form).load(path)


class EdgeListSource(DataSource):
    """Lines `source label target` of the rows option (for small hand-written graphs); # begins a comment."""

    @classmethod
    def name(cls) -> str:
        return "edgelist"

    def schema(self) -> str:
        return "src long, elabel string, dst long"

    def reader(self, schema: StructType) -> DataSourceReader:
        return _EdgeReader(self.options)


class _EdgeReader(DataSourceReader):
    def __init__(self, options) -> None:
        self.lines = [line for line in options.get("rows", "").splitlines() if line.strip() and not line.lstrip().startswith("#")]
        self.parts = int(options.get("partitions", 2))

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        yield from map(_edge, self.lines[partition.value :: self.parts])


def _edge(line: str) -> tuple[int, str, int]:
    src, label, dst = line.split()
    return int(src), label, int(dst)


def edge_lists(spark: SparkSession, path: str) -> DataFrame:
    """The same lines from text files of any size: Spark reads the files, its Python tasks parse them."""
    def parse(batches):
        for pdf in batches:
            lines = [line for line in pdf["value"] if line.strip() and not line.lstrip().startswith("#")]
            yield pd.DataFrame([_edge(line) for line in lines], columns=["src", "elabel", "dst"])

    return spark.read.text(path).mapInPandas(parse, "src long, elabel string, dst long")
