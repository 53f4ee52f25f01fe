"""Concept patterns: instance pairs lifted through concepts, and their weights."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import window as W


def damped(n: Column, damping: str = "ln") -> Column:
    return {"ln": F.ln(n), "log1p": F.log1p(n), "none": n.cast("double")}[damping]


def _side(concepts: DataFrame, term: str, concept: str, weight: str) -> DataFrame:
    return concepts.select(F.col("entity").alias(term), F.col("concept").alias(concept), F.col("affinity").alias(weight))


def lift_pairs(pairs: DataFrame, concepts: DataFrame, damping: str = "ln") -> DataFrame:
    """Every combination of a pair's concepts: head, modifier, head_concept, mod_concept, value (k * k rows a pair)."""
    rows = pairs.select("head", "modifier", damped(F.col("n"), damping).alias("ln"))
    both = rows.join(_side(concepts, "head", "head_concept", "ah"), "head").join(_side(concepts, "modifier", "mod_concept", "am"), "modifier")
    return both.select("head", "modifier", "head_concept", "mod_concept", (F.col("ah") * F.col("am") * F.col("ln")).alias("value"))


def score_patterns(lifted: DataFrame) -> DataFrame:
    """head_concept, mod_concept, score, support."""
    return lifted.groupBy("head_concept", "mod_concept").agg(F.sum("value").alias("score"), F.count("*").alias("support"))


def score_patterns_factorised(pairs: DataFrame, concepts: DataFrame, damping: str = "ln", salts: int = 1) -> DataFrame:
    """The same weights without the k * k rows.

    The sum over pairs is a sum of products, so modifier concepts are aggregated for each head first: k rows a
    pair, then one row for each (head, modifier concept), and only those meet the head's concepts. With ``salts`` above 1
    a generic modifier concept is first summed in that many parts.
    """
    rows = pairs.select("head", "modifier", damped(F.col("n"), damping).alias("ln"))
    half = rows.join(_side(concepts, "modifier", "mod_concept", "am"), "modifier").groupBy("head", "mod_concept").agg(F.sum(F.col("am") * F.col("ln")).alias("part"), F.count("*").alias("support"))
    full = half.join(_side(concepts, "head", "head_concept", "ah"), "head")
    if salts > 1:
        salted = full.withColumn("salt", F.pmod(F.xxhash64("head"), F.lit(salts)))
        full = salted.groupBy("head_concept", "mod_concept", "salt").agg(F.sum(F.col("ah") * F.col("part")).alias("part"), F.sum("support").alias("support")).withColumn("ah", F.lit(1.0))
    return full.groupBy("head_concept", "mod_concept").agg(F.sum(F.col("ah") * F.col("part")).alias("score"), F.sum("support").alias("support"))


def keep_strong(patterns: DataFrame, min_score: float = 3.0, min_support: int = 1) -> DataFrame:
    return patterns.where((F.col("score") > min_score) & (F.col("support") >= min_support))


def relative_weight(patterns: DataFrame) -> DataFrame:
    """Each pattern's share of the score of both directions."""
    key = W.Window.partitionBy(F.least("head_concept", "mod_concept"), F.greatest("head_concept", "mod_concept"))
    return patterns.withColumn("share", F.try_divide("score", F.sum("score").over(key)))


def top_patterns(patterns: DataFrame, size: int) -> DataFrame:
    """The strongest patterns within a dictionary size."""
    return patterns.orderBy(F.desc(F.round("score", 9)), "head_concept", "mod_concept").limit(size)
