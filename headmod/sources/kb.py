"""The knowledge base as a versioned folder of tables, its SQL surface, and a Python data source for its manifest."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader

TABLES = ("isa", "concepts", "patterns", "pure_modifiers", "priors")


def write_kb(folder: str, version: int, **tables: DataFrame) -> None:
    """Tables of one version, and their manifest last: a reader sees a version only when all of it is there."""
    rows = []
    for name, df in tables.items():
        if name not in TABLES:
            raise ValueError(f"unknown table {name}")
        path = f"{folder}/v{version}/{name}"
        df.write.parquet(path)
        rows.append((version, name, path, df.schema.json()))
    spark = next(iter(tables.values())).sparkSession
    spark.createDataFrame(rows, "version int, name string, path string, kind string").coalesce(1).write.mode("append").json(f"{folder}/manifest")


def load_kb(spark: SparkSession, folder: str, version: int | None = None) -> dict[str, DataFrame]:
    """Tables of a version, the latest by default."""
    manifest = spark.read.schema("version int, name string, path string, kind string").json(f"{folder}/manifest")
    if version is None:
        version = manifest.agg(F.max("version")).first()[0]
    return {r.name: spark.read.parquet(r.path) for r in manifest.where(F.col("version") == version).collect()}  # a handful of tables


def register(spark: SparkSession, tables: dict[str, DataFrame]) -> None:
    """Temporary views and SQL functions, so that every detector step can be written in SQL."""
    from headmod.functions.udfs import register_sql

    for name, df in tables.items():
        df.createOrReplaceTempView(name)
    register_sql(spark)


def write_bucketed(df: DataFrame, name: str, key: str, buckets: int, path: str) -> None:
    """A table of the catalog, bucketed and sorted by a key in a folder, for joins on it without a shuffle."""
    df.write.mode("overwrite").option("path", path).bucketBy(buckets, key).sortBy(key).saveAsTable(name)


class ManifestSource(DataSource):
    """``spark.read.format("kb_manifest").option("lines", ...)``: manifest lines as rows of version, name, path."""

    @classmethod
    def name(cls):
        return "kb_manifest"

    def schema(self):
        return "version int, name string, path string"

    def reader(self, schema):
        return ManifestReader(self.options.get("lines", ""))


class ManifestReader(DataSourceReader):
    def __init__(self, lines: str):
        self.lines = lines

    def read(self, partition):
        for line in filter(None, self.lines.split("\n")):
            row = json.loads(line)
            yield row["version"], row["name"], row["path"]
