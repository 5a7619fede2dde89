"""A data source of a catalog's schema: ``spark.read.format("topicscope").option("folder", ...).load()``."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

SCHEMA = "tab string, col string, position int, type string, family string"


class CatalogSource(DataSource):
    """Rows of the schemas of all tables of a folder; the driver reads the schemas, tasks return them table by table."""

    @classmethod
    def name(cls) -> str:
        return "topicscope"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return CatalogReader(self.options)


class TablePartition(InputPartition):
    def __init__(self, rows: list[tuple]) -> None:
        self.rows = rows


class CatalogReader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.rows = [tuple(r.split("\x1f")) for r in options.get("rows", "").split("\x1e") if r]

    def partitions(self) -> list[InputPartition]:
        tables: dict[str, list[tuple]] = {}
        for t, c, i, k, f in self.rows:
            tables.setdefault(t, []).append((t, c, int(i), k, f))
        return [TablePartition(x) for x in tables.values()] or [TablePartition([])]

    def read(self, partition: TablePartition) -> Iterator[tuple]:
        yield from partition.rows


def load_catalog(spark: SparkSession, catalog):
    """The catalog's schema through the source; the schemas travel as an option, values are not read."""
    spark.dataSource.register(CatalogSource)
    rows = "\x1e".join("\x1f".join(map(str, r)) for r in catalog.schema_rows().collect())
    return spark.read.format("topicscope").option("rows", rows).load()
