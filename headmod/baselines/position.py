"""Position rules: the head is the last (or the first) component; the last-noun rule is the same on noun phrases."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def position_detect(queries: DataFrame, end: str = "last") -> DataFrame:
    """query(a, b and the text) with the head by place: the component that starts later (or first)."""
    a, b = F.instr("query", F.col("a")), F.instr("query", F.col("b"))
    later = F.when(a > b, F.col("a")).when(b > a, F.col("b"))
    first = F.when(a < b, F.col("a")).when(b < a, F.col("b"))
    return queries.withColumn("head", later if end == "last" else first)


def position_rate(queries: DataFrame) -> DataFrame:
    """Share of distinct queries, and of traffic, whose true head comes last; queries(query, head, modifier, n)."""
    rows = queries.groupBy("query", "head", "modifier").agg(F.sum("n").alias("n"))
    last = F.col("query").endswith(F.col("head")).cast("int")
    return rows.agg(F.avg(last).alias("rate_unique"), (F.sum(last * F.col("n")) / F.sum("n")).alias("rate_traffic"), F.count("*").alias("n_queries"))


last_noun_detect = position_detect
