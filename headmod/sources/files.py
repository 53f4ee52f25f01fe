"""Readers and writers of external logs and dumps, always with a declared schema."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

LOG_SCHEMA = "query string, freq bigint, month date"
ISA_SCHEMA = "entity string, concept string, n bigint, relation string"


def read_log(spark: SparkSession, path: str, form: str = "parquet") -> DataFrame:
    """A query log (query, freq, month) from parquet, orc, csv, json or text lines (each line a query of traffic 1)."""
    if form == "text":
        return spark.read.text(path).select(F.col("value").alias("query"), F.lit(1).cast("bigint").alias("freq"), F.lit(None).cast("date").alias("month"))
    reader = spark.read.schema(LOG_SCHEMA)
    return reader.option("header", True).csv(path) if form == "csv" else reader.format(form).load(path)


def read_isa(spark: SparkSession, path: str, form: str = "parquet", relation: str = "isa") -> DataFrame:
    """isA edges of a dump that may hold other relations too."""
    rows = spark.read.schema(ISA_SCHEMA)
    rows = rows.option("sep", "\t").csv(path) if form == "tsv" else rows.format(form).load(path)
    return rows.where(F.coalesce("relation", F.lit("isa")) == relation).drop("relation")


def write_log(df: DataFrame, path: str, form: str = "parquet", by: tuple[str, ...] = ()) -> None:
    """A log in a format, partitioned by columns such as prep or month."""
    writer = df.write.partitionBy(*by) if by else df.write
    (writer.option("header", True) if form == "csv" else writer).format(form).save(path)
