"""Typicality, entropy and affinity over isA edges."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import window as W

#: Affinity by mode: how close an entity and a concept are.
MODES = ("joint", "concept_given_entity", "entity_given_concept", "identity", "root")


def typicality(isa: DataFrame, marginals: str = "joint") -> DataFrame:
    """Edges with p_e_c = n / n(concept) and p_c_e = n / n(entity).

    Marginals are sums of the edges' counts, aggregated and joined back so that a hot concept is summed before the
    shuffle, or the supplied columns n_c and n_e.
    """
    if marginals == "supplied":
        rows = isa
    else:
        of_c = isa.groupBy("concept").agg(F.sum("n").alias("n_c"))
        of_e = isa.groupBy("entity").agg(F.sum("n").alias("n_e"))
        rows = isa.join(of_c, "concept").join(of_e, "entity")
    return rows.select("entity", "concept", "n", (F.col("n") / F.col("n_c")).alias("p_e_c"), (F.col("n") / F.col("n_e")).alias("p_c_e"))


def typical_entities(typ: DataFrame, n: int) -> DataFrame:
    """The n most typical entities of every concept, by P(e|c)."""
    order = W.Window.partitionBy("concept").orderBy(F.desc("p_e_c"), "entity")
    return typ.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= n).select("concept", "entity", "rank", "p_e_c")


def concept_entropy(typ: DataFrame) -> DataFrame:
    """h = -sum P(e|c) ln P(e|c), and the number of entities, of every concept."""
    return typ.groupBy("concept").agg(F.sum(-F.col("p_e_c") * F.ln("p_e_c")).alias("h"), F.count("*").alias("n_entities"), F.sum("n").alias("freq"))


def self_concepts(isa: DataFrame, entropy: DataFrame, min_freq: int = 10) -> DataFrame:
    """Terms that stand for themselves: concepts of higher entropy than each super-concept, often enough seen.

    A concept without a super-concept passes that test.
    """
    parents = isa.select(F.col("entity").alias("term"), "concept").join(entropy.select("concept", "h"), "concept").groupBy("term").agg(F.max("h").alias("parent_h"))
    own = entropy.select(F.col("concept").alias("term"), "h", "freq")
    return own.join(parents, "term", "left").where((F.col("freq") >= min_freq) & (F.col("parent_h").isNull() | (F.col("h") > F.col("parent_h") + 1e-9))).select("term", "h", "parent_h", "freq")


def affinity(mode: str = "joint") -> Column:
    """Affinity of an edge by mode."""
    by = {"joint": F.col("p_c_e") * F.col("p_e_c"), "concept_given_entity": F.col("p_c_e"), "entity_given_concept": F.col("p_e_c")}
    return by[mode]


def granularity_report(patterns: DataFrame, entropy: DataFrame) -> DataFrame:
    """Per head concept: breadth, patterns, and how many have a reverse (too general concepts claim both)."""
    back = patterns.select(F.col("mod_concept").alias("head_concept"), F.col("head_concept").alias("mod_concept"), F.lit(1).alias("back"))
    both = patterns.join(back, ["head_concept", "mod_concept"], "left")
    rows = both.groupBy("head_concept").agg(F.count("*").alias("n_patterns"), F.count("back").alias("n_reversed"))
    return rows.join(entropy.select(F.col("concept").alias("head_concept"), "h", "n_entities"), "head_concept", "left")
