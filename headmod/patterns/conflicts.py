"""Pairs that occur in both directions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import window as W


def canonical(pairs: DataFrame, *keep: str) -> DataFrame:
    """a <= b with the traffic of each direction; one aggregation instead of a self-join on swapped keys."""
    flipped = F.col("head") > F.col("modifier")
    rows = pairs.where("head <> modifier").select(F.least("head", "modifier").alias("a"), F.greatest("head", "modifier").alias("b"), flipped.alias("flipped"), "n", *keep)
    return rows


def conflicts(pairs: DataFrame, kind: str = "any", prep: str | None = None, preps: tuple[str, str] | None = None) -> DataFrame:
    """Ordered pairs (head, modifier, n) whose reverse also occurs.

    ``inner``: both with one preposition; ``outer``: this one with the first, the reverse with the second preposition;
    ``any``: with whatever.
    """
    if kind == "inner":
        pairs = pairs.where(F.col("prep") == prep)
    if kind == "outer":
        one = pairs.where(F.col("prep") == preps[0]).groupBy("head", "modifier").agg(F.sum("n").alias("n"))
        two = pairs.where(F.col("prep") == preps[1]).groupBy(F.col("modifier").alias("head"), F.col("head").alias("modifier")).agg(F.sum("n").alias("n_reverse"))
        return one.join(two, ["head", "modifier"]).where("head <> modifier")
    both = canonical(pairs).groupBy("a", "b").agg(F.sum(F.when(~F.col("flipped"), F.col("n"))).alias("n"), F.sum(F.when(F.col("flipped"), F.col("n"))).alias("m"))
    found = both.where("n is not null and m is not null").select(F.expr("inline(array(struct(a as head, b as modifier, n as n, m as n_reverse), struct(b as head, a as modifier, m as n, n as n_reverse)))"))
    return found


def conflict_ratio(pairs: DataFrame, kind: str = "any", unit: str = "ordered", weighted: bool = False, **of) -> DataFrame:
    """conflicts, all and their ratio: ordered or unordered distinct pairs, or traffic."""
    found = conflicts(pairs, kind, **of)
    if kind == "inner":
        pairs = pairs.where(F.col("prep") == of["prep"])
    if kind == "outer":
        pairs = pairs.where(F.col("prep").isin(*of["preps"]))
    every = pairs.where("head <> modifier").groupBy("head", "modifier").agg(F.sum("n").alias("n"))
    if unit == "unordered":
        pair = lambda df: df.groupBy(F.least("head", "modifier").alias("head"), F.greatest("head", "modifier").alias("modifier")).agg(F.sum("n").alias("n"))
        found, every = pair(found), pair(every)
    count = F.sum("n") if weighted else F.count("*")
    totals = found.agg(F.coalesce(count, F.lit(0)).alias("conflicts")).join(every.agg(F.coalesce(count, F.lit(0)).alias("pairs")))  # one row each
    return totals.select("conflicts", "pairs", F.try_divide("conflicts", "pairs").alias("ratio"))


def resolve_inner(pairs: DataFrame, min_gap: float = 10.0) -> DataFrame:
    """Without the rarer direction of a pair within one preposition where the other has ``min_gap`` times its traffic."""
    rows = pairs.groupBy("head", "modifier", "prep").agg(F.sum("n").alias("n"))
    key = W.Window.partitionBy("prep", F.least("head", "modifier"), F.greatest("head", "modifier"))
    return rows.withColumn("most", F.max("n").over(key)).where(F.col("n") * min_gap > F.col("most")).drop("most")


def drop_conflicts(pairs: DataFrame) -> DataFrame:
    """Without both directions of every conflicting pair."""
    gone = conflicts(pairs).select("head", "modifier").distinct()
    return pairs.join(gone, ["head", "modifier"], "left_anti")


def concept_conflicts(pairs: DataFrame, concepts: DataFrame) -> DataFrame:
    """Pairs of first concepts of both sides, with traffic: the input of conflict measures at concept level."""
    first = concepts.where("rank = 1")
    lifted = pairs.join(first.select(F.col("entity").alias("head"), F.col("concept").alias("h")), "head").join(first.select(F.col("entity").alias("modifier"), F.col("concept").alias("m")), "modifier")
    return lifted.groupBy(F.col("h").alias("head"), F.col("m").alias("modifier")).agg(F.sum("n").alias("n"))
