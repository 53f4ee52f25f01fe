"""Matching queries to ad keywords by concept vectors of heads and modifiers."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import window as W

from headmod.functions.vectors import sparse_cosine


def concept_vector(parsed: DataFrame, concepts: DataFrame, item: str, w_head: float = 0.7) -> DataFrame:
    """item, role, concept, w of parsed texts (item, head, modifiers): the head weighs more, roles are apart.

    A text's own terms are coordinates too, so equal heads match beyond their concepts.
    """
    n = F.greatest(F.size("modifiers"), F.lit(1))
    row = lambda term, role, w: F.struct(term.alias("entity"), F.lit(role).alias("role"), w.alias("weight"))
    terms = F.concat(F.array(row(F.col("head"), "head", F.lit(w_head))), F.transform("modifiers", lambda m: row(m, "modifier", (1 - w_head) / n)))
    rows = parsed.where("head is not null").select(item, F.explode(terms).alias("t")).select(item, "t.*")
    lifted = rows.join(concepts.select("entity", "concept", "affinity"), "entity").select(item, "role", "concept", (F.col("weight") * F.col("affinity")).alias("w"))
    own = rows.select(item, "role", F.concat(F.lit("="), "entity").alias("concept"), (F.col("weight") * 0.1).alias("w"))
    return lifted.unionByName(own).groupBy(item, "role", "concept").agg(F.sum("w").alias("w"))


def ads_similarity(queries: DataFrame, ads: DataFrame, concepts: DataFrame, w_head: float = 0.7) -> DataFrame:
    """query, ad_id, cosine of weighted concept vectors; only pairs with a common coordinate."""
    q, a = concept_vector(queries, concepts, "query", w_head), concept_vector(ads, concepts, "ad_id", w_head)
    return sparse_cosine(q, a, "query", "ad_id", ["role", "concept"])


def match_ads(queries: DataFrame, ads: DataFrame, concepts: DataFrame, n: int = 3, w_head: float = 0.7) -> DataFrame:
    """The n most similar ads of every query; ties by the ad's number."""
    order = W.Window.partitionBy("query").orderBy(F.desc(F.round("cosine", 9)), "ad_id")
    return ads_similarity(queries, ads, concepts, w_head).withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= n)


def match_heads_first(queries: DataFrame, ads: DataFrame, concepts: DataFrame, n: int = 3) -> DataFrame:
    """Ads whose head shares the query head's first concept, ordered by common modifiers."""
    first = concepts.where("rank = 1").select(F.col("entity").alias("head"), F.col("concept").alias("head_concept"))
    q = queries.join(first, "head").select("query", "head_concept", F.col("head").alias("qh"), F.col("modifiers").alias("qm"))
    a = ads.join(first, "head").select("ad_id", "head_concept", F.col("head").alias("ah"), F.col("modifiers").alias("am"))
    score = (F.col("qh") == F.col("ah")).cast("int") * 2 + F.size(F.array_intersect("qm", "am"))
    rows = q.join(a, "head_concept").select("query", "ad_id", score.alias("score"))
    order = W.Window.partitionBy("query").orderBy(F.desc("score"), "ad_id")
    return rows.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= n)


def grade_pair(q_head, q_mods, a_head, a_mods):
    """2: same head and a common modifier; 1: same main component but other modifiers; 0: no matching component."""
    noun = lambda t: F.element_at(F.split(t, " "), -1)
    common = F.size(F.array_intersect(q_mods, a_mods)) > 0
    return F.when((q_head == a_head) & common, 2).when(noun(q_head) == noun(a_head), 1).otherwise(0)


def grade_histogram(graded: DataFrame) -> DataFrame:
    return graded.groupBy("grade").agg(F.count("*").alias("n"))
