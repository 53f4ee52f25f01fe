"""Pattern clusters, sizes of the knowledge base, patterns by preposition."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import window as W


def cluster_patterns(patterns: DataFrame, clusters: DataFrame) -> DataFrame:
    """Patterns merged by the clusters of both concepts: score is the members' sum, the strongest member represents them."""
    side = lambda c, out: clusters.select(F.col("concept").alias(c), F.col("cluster").alias(out))
    rows = patterns.join(side("head_concept", "hk"), "head_concept", "left").join(side("mod_concept", "mk"), "mod_concept", "left")
    rows = rows.select("head_concept", "mod_concept", "score", "support", F.coalesce("hk", "head_concept").alias("head_cluster"), F.coalesce("mk", "mod_concept").alias("mod_cluster"))
    best = F.struct(F.round("score", 9).alias("s"), F.col("head_concept").alias("h"), F.col("mod_concept").alias("m"))
    merged = rows.groupBy("head_cluster", "mod_cluster").agg(F.sum("score").alias("score"), F.sum("support").alias("support"), F.count("*").alias("size"), F.max(best).alias("b"))
    return merged.select("head_cluster", "mod_cluster", "score", "support", "size", F.col("b.h").alias("head_concept"), F.col("b.m").alias("mod_concept"))


def size_report(pairs: DataFrame, patterns: DataFrame, strong: DataFrame, clustered: DataFrame) -> DataFrame:
    """Rows of each stage of the knowledge base, and as a share of the instance pairs."""
    stages = None
    for i, (name, df) in enumerate((("instance_pairs", pairs), ("concept_pairs", patterns), ("strong_patterns", strong), ("clustered_patterns", clustered))):
        row = df.agg(F.count("*").alias("n")).select(F.lit(i).alias("stage"), F.lit(name).alias("name"), "n")
        stages = row if stages is None else stages.unionByName(row)
    base = pairs.agg(F.count("*").alias("base"))
    return stages.join(base).select("stage", "name", "n", F.try_divide("n", "base").alias("share"))  # one row each


def patterns_by_prep(pairs: DataFrame, concepts: DataFrame) -> DataFrame:
    """prep, head_concept, mod_concept, score, support from pairs counted by preposition."""
    rows = pairs.select("head", "modifier", "prep", F.ln("n").alias("ln"))
    h = concepts.select(F.col("entity").alias("head"), F.col("concept").alias("head_concept"), F.col("affinity").alias("ah"))
    m = concepts.select(F.col("entity").alias("modifier"), F.col("concept").alias("mod_concept"), F.col("affinity").alias("am"))
    both = rows.join(h, "head").join(m, "modifier")
    return both.groupBy("prep", "head_concept", "mod_concept").agg(F.sum(F.col("ah") * F.col("am") * F.col("ln")).alias("score"), F.count("*").alias("support"))


def top_by_prep(patterns: DataFrame, n: int) -> DataFrame:
    order = W.Window.partitionBy("prep").orderBy(F.desc(F.round("score", 9)), "head_concept", "mod_concept")
    return patterns.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= n)


def diversity(patterns: DataFrame) -> DataFrame:
    """By preposition: patterns, distinct head and modifier concepts, and entropy of the score over head concepts."""
    by_head = patterns.groupBy("prep", "head_concept").agg(F.sum("score").alias("s"), F.count("*").alias("n"), F.collect_set("mod_concept").alias("m"))
    total = W.Window.partitionBy("prep")
    rows = by_head.withColumn("p", F.try_divide("s", F.sum("s").over(total)))
    return rows.groupBy("prep").agg(F.sum("n").alias("n_patterns"), F.count("*").alias("n_head_concepts"), F.coalesce(F.sum(F.when(F.col("p") > 0, -F.col("p") * F.ln("p"))), F.lit(0.0)).alias("head_entropy"))


def predict_preposition(terms: DataFrame, concepts: DataFrame, patterns: DataFrame) -> DataFrame:
    """For pairs of terms (a, b): the preposition with most evidence, and which of the two it makes the head."""
    side = lambda t, c, w: concepts.select(F.col("entity").alias(t), F.col("concept").alias(c), F.col("affinity").alias(w))
    both = terms.select("a", "b").join(side("a", "ca", "wa"), "a").join(side("b", "cb", "wb"), "b")
    ways = both.select("a", "b", F.expr("inline(array(struct(a as head, ca as head_concept, cb as mod_concept, wa * wb as w), struct(b as head, cb as head_concept, ca as mod_concept, wa * wb as w)))"))
    scored = ways.join(patterns, ["head_concept", "mod_concept"]).groupBy("a", "b", "head", "prep").agg(F.sum(F.col("w") * F.col("score")).alias("evidence"))
    best = scored.where("evidence > 0").groupBy("a", "b").agg(F.max(F.struct(F.round("evidence", 12).alias("e"), "prep", "head")).alias("x"))
    return best.select("a", "b", F.col("x.prep").alias("prep"), F.col("x.head").alias("head"), F.col("x.e").alias("evidence"))
