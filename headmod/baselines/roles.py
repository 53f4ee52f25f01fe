"""Dictionaries of entity roles, entity pairs and concept roles, each with the same interface.

Training gives a dictionary that can be cut to a size; detection of pairs (a, b) gives a, b and the head, null where the
method cannot tell.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from headmod.detect.pair import TIE


def _cut(rows: DataFrame, score: str, keys: list[str], size: int | None) -> DataFrame:
    return rows if size is None else rows.orderBy(F.desc(F.abs(F.round(score, 9))), *keys).limit(size)


def entity_role_train(pairs: DataFrame, size: int | None = None) -> DataFrame:
    """term, score = traffic as head - traffic as modifier."""
    rows = pairs.select(F.expr("inline(array(struct(head as term, n as s), struct(modifier as term, -n as s)))")).groupBy("term").agg(F.sum("s").alias("score"))
    return _cut(rows, "score", ["term"], size)


def entity_role_detect(pairs: DataFrame, roles: DataFrame) -> DataFrame:
    """Needs one positive and one negative term."""
    side = lambda t: roles.select(F.col("term").alias(t), F.col("score").alias(f"s_{t}"))
    rows = pairs.select("a", "b").distinct().join(side("a"), "a", "left").join(side("b"), "b", "left")
    return rows.select("a", "b", F.when((F.col("s_a") > 0) & (F.col("s_b") < 0), F.col("a")).when((F.col("s_b") > 0) & (F.col("s_a") < 0), F.col("b")).alias("head"))


def entity_pair_train(pairs: DataFrame, size: int | None = None) -> DataFrame:
    """a <= b, score = traffic of a as head - traffic of b as head."""
    s = F.when(F.col("head") <= F.col("modifier"), F.col("n")).otherwise(-F.col("n"))
    rows = pairs.select(F.least("head", "modifier").alias("a"), F.greatest("head", "modifier").alias("b"), s.alias("s")).groupBy("a", "b").agg(F.sum("s").alias("score"))
    return _cut(rows, "score", ["a", "b"], size)


def entity_pair_detect(pairs: DataFrame, known: DataFrame) -> DataFrame:
    rows = pairs.select("a", "b").distinct().join(known, ["a", "b"], "left")
    return rows.select("a", "b", F.when(F.col("score") > 0, F.col("a")).when(F.col("score") < 0, F.col("b")).alias("head"))


def concept_role_train(pairs: DataFrame, concepts: DataFrame, size: int | None = None) -> DataFrame:
    """concept, score = affinities of distinct modifiers - affinities of distinct heads."""
    terms = pairs.select(F.expr("inline(array(struct(head as entity, -1 as role), struct(modifier as entity, 1 as role)))")).distinct()
    rows = terms.join(concepts, "entity").groupBy("concept").agg(F.sum(F.col("role") * F.col("affinity")).alias("score"))
    return _cut(rows, "score", ["concept"], size)


def concept_role_detect(pairs: DataFrame, concepts: DataFrame, roles: DataFrame) -> DataFrame:
    """The term whose concepts score lower is the head; equal or unknown: not identifiable."""
    score = concepts.join(roles, "concept").groupBy("entity").agg(F.sum(F.col("affinity") * F.col("score")).alias("s"))
    side = lambda t: score.select(F.col("entity").alias(t), F.col("s").alias(f"s_{t}"))
    rows = pairs.select("a", "b").distinct().join(side("a"), "a", "left").join(side("b"), "b", "left")
    a, b = F.coalesce("s_a", F.lit(0.0)), F.coalesce("s_b", F.lit(0.0))
    return rows.select("a", "b", F.when(a < b - TIE, F.col("a")).when(b < a - TIE, F.col("b")).alias("head"))
