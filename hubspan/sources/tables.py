"""Scans of the tables, edge lists from files, and an edge-list data source."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import DoubleType, LongType, StructField, StructType

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "pages", "benchmark", "labels", "conversations", "embeddings")

EDGE_SCHEMA = StructType([StructField("u", LongType()), StructField("v", LongType()), StructField("w", DoubleType())])


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """One table, by Parquet scan; with columns named, only these."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def load_tables(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = TABLES) -> dict[str, DataFrame]:
    return {n: table(spark, sf_dir, n) for n in names}


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", header: bool = True) -> DataFrame:
    """Base distances (u, v, w) from Parquet, ORC, CSV or JSON lines; the schema is stated, never inferred."""
    reader = spark.read.schema(EDGE_SCHEMA)
    if fmt == "csv":
        reader = reader.option("header", header).option("mode", "FAILFAST")
    elif fmt == "json":
        reader = reader.option("mode", "FAILFAST")
    elif fmt not in ("parquet", "orc"):
        raise ValueError(f"unknown format {fmt!r}")
    return reader.format(fmt).load(path)


def edges_from_rows(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    """A small edge list given inline."""
    return spark.createDataFrame([(int(u), int(v), float(w)) for u, v, w in rows], EDGE_SCHEMA)


class _Part(InputPartition):
    def __init__(self, path: str):
        self.path = path


class _EdgeReader(DataSourceReader):
    def __init__(self, options: dict):
        self.options = options

    def partitions(self) -> list[InputPartition]:
        from pyarrow import dataset

        return [_Part(f.path) for f in dataset.dataset(self.options["path"], format=self.options.get("format", "parquet")).get_fragments()]

    def read(self, partition: InputPartition) -> Iterator:
        from pyarrow import dataset

        found = dataset.dataset(partition.path, format=self.options.get("format", "parquet"))
        low = float(self.options.get("least", "1"))
        columns = {k: dataset.field(self.options.get(k, k)) for k in ("u", "v")}
        for batch in found.to_batches(columns=columns):
            for u, v in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if u is not None and v is not None:
                    yield int(u), int(v), low


class EdgeSource(DataSource):
    """`spark.read.format("proximity_edges")`: two key columns of a Parquet table as links of one weight. Options: path, u, v, least."""

    @classmethod
    def name(cls) -> str:
        return "proximity_edges"

    def schema(self) -> StructType:
        return EDGE_SCHEMA

    def reader(self, schema: StructType) -> DataSourceReader:
        return _EdgeReader(self.options)


def register_edge_source(spark: SparkSession) -> None:
    spark.dataSource.register(EdgeSource)
