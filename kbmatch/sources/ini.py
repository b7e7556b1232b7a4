"""INI snapshots as a Spark data source: one section a machine, one row a setting."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType


def settings_of(text: str) -> Iterator[tuple[str, str, str]]:
    """(machine, name, value) of every line of INI text."""
    machine = ""
    for line in text.splitlines():
        line = line.strip()
        if line.startswith("[") and line.endswith("]"):
            machine = line[1:-1]
        elif "=" in line and not line.startswith((";", "#")):
            name, _, value = line.partition("=")
            yield machine, name.strip(), value.strip()


class _Part(InputPartition):
    def __init__(self, text: str):
        self.text = text


class IniReader(DataSourceReader):
    """Sections are dealt over partitions; the text comes as an option, so no worker opens a file of the driver."""

    def __init__(self, text: str, parts: int):
        self.text, self.parts = text, parts

    def partitions(self) -> list[InputPartition]:
        sections = ["[" + s for s in self.text.split("[") if "]" in s]
        return [_Part("".join(sections[i :: self.parts])) for i in range(min(self.parts, len(sections)) or 1)]

    def read(self, partition: _Part) -> Iterator[tuple]:
        yield from settings_of(partition.text)


class IniSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "ini_snapshots"

    def schema(self) -> str:
        return "machine string, param string, value_raw string"

    def reader(self, schema: StructType) -> DataSourceReader:
        return IniReader(self.options.get("text", ""), int(self.options.get("parts", "4")))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(IniSource)


def read(spark: SparkSession, path: str) -> DataFrame:
    """machine, param, value_raw of all INI files under a path, whichever store holds them.

    Spark's own reader lists and splits the files at section heads; a section is one row, parsed by the source's parser,
    so no file passes through the driver and none is opened by path.
    """
    sections = spark.read.option("lineSep", "\n[").text(path)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [r for text in batch.column(0).to_pylist() for r in settings_of("[" + text.removeprefix("["))]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], pa.string()) for i in range(3)], ["machine", "param", "value_raw"])

    return sections.mapInArrow(run, IniSource({}).schema())
