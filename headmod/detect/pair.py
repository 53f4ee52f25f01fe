"""Evidence of patterns for ordered pairs of components, and verdicts for one and two."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

TIE = 1e-12


def pair_evidence(pairs: DataFrame, concepts: DataFrame, patterns: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """a, b, f_ab, f_ba of distinct term pairs: sum of affinities times pattern score, both ways in one pass."""
    side = lambda t, c, w: concepts.select(F.col("entity").alias(t), F.col("concept").alias(c), F.col("affinity").alias(w))
    rows = pairs.select(a, b).distinct().join(side(a, "ca", "wa"), a, "left").join(side(b, "cb", "wb"), b, "left")
    there = patterns.select(F.col("head_concept").alias("ca"), F.col("mod_concept").alias("cb"), F.col("score").alias("s1"))
    back = patterns.select(F.col("head_concept").alias("cb"), F.col("mod_concept").alias("ca"), F.col("score").alias("s2"))
    both = rows.join(there, ["ca", "cb"], "left").join(back, ["ca", "cb"], "left")
    w = F.coalesce(F.col("wa") * F.col("wb"), F.lit(0.0))
    return both.groupBy(a, b).agg(F.sum(w * F.coalesce("s1", F.lit(0.0))).alias("f_ab"), F.sum(w * F.coalesce("s2", F.lit(0.0))).alias("f_ba"))


def with_relations(found: DataFrame, relations: DataFrame, weight: float = 1.0) -> DataFrame:
    """Evidence plus that of another relation (head, modifier, strength), such as attributes: a hook for further knowledge."""
    one = relations.select(F.col("head").alias("a"), F.col("modifier").alias("b"), F.col("strength").alias("s_ab"))
    two = relations.select(F.col("modifier").alias("a"), F.col("head").alias("b"), F.col("strength").alias("s_ba"))
    rows = found.join(one, ["a", "b"], "left").join(two, ["a", "b"], "left")
    return rows.select("a", "b", *((F.col(f) + weight * F.coalesce(s, F.lit(0.0))).alias(f) for f, s in (("f_ab", "s_ab"), ("f_ba", "s_ba"))))


def verdict(f_ab, f_ba, a: str = "a", b: str = "b"):
    """The head, or null where evidence ties or is missing."""
    return F.when(f_ab > f_ba + TIE, F.col(a)).when(f_ba > f_ab + TIE, F.col(b))


def detect_pair(pairs: DataFrame, concepts: DataFrame, patterns: DataFrame) -> DataFrame:
    """a, b, head (null: not identifiable), f_ab, f_ba."""
    return pair_evidence(pairs, concepts, patterns).select("a", "b", verdict(F.col("f_ab"), F.col("f_ba")).alias("head"), "f_ab", "f_ba")


def component_affinity(comps: DataFrame, concepts: DataFrame) -> DataFrame:
    """query, component, concept, w: affinities summed over a component's terms."""
    c = concepts.select(F.col("entity").alias("term"), "concept", "affinity")
    return comps.join(c, "term").groupBy("query", "component", "concept").agg(F.sum("affinity").alias("w"))


def evidence(comps: DataFrame, concepts: DataFrame, patterns: DataFrame) -> DataFrame:
    """query, head, modifier, f for every ordered pair of components of a query; pairs without evidence have 0."""
    w = component_affinity(comps, concepts)
    names = comps.select("query", "component").distinct()
    ordered = names.select("query", F.col("component").alias("head")).join(names.select("query", F.col("component").alias("modifier")), "query").where("head <> modifier")
    h = w.select("query", F.col("component").alias("head"), F.col("concept").alias("head_concept"), F.col("w").alias("wh"))
    m = w.select("query", F.col("component").alias("modifier"), F.col("concept").alias("mod_concept"), F.col("w").alias("wm"))
    found = ordered.join(h, ["query", "head"]).join(m, ["query", "modifier"]).join(patterns, ["head_concept", "mod_concept"])
    f = found.groupBy("query", "head", "modifier").agg(F.sum(F.col("wh") * F.col("wm") * F.col("score")).alias("f"))
    return ordered.join(f, ["query", "head", "modifier"], "left").select("query", "head", "modifier", F.coalesce("f", F.lit(0.0)).alias("f"))


def single(comps: DataFrame) -> DataFrame:
    """Queries of one component: it is the head; several terms in it are several heads (a comparison)."""
    rows = comps.groupBy("query").agg(F.count_distinct("component").alias("n"), F.min("component").alias("head"), F.array_sort(F.collect_set("term")).alias("heads"))
    return rows.where("n = 1").select("query", "head", "heads")
