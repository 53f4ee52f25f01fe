"""Mapping terms to their best concepts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import window as W

from headmod.taxonomy.typicality import affinity


def conceptualize(typ: DataFrame, k: int = 10, mode: str = "joint", selves: DataFrame | None = None) -> DataFrame:
    """entity, concept, rank, affinity: the k closest concepts of every entity.

    A term that stands for itself takes the first place with affinity 1 and leaves k - 1 to others; its own edge is
    then ignored. Ties go to the smaller name. ``identity`` maps each term to itself and ``root`` to one concept.
    """
    if mode in ("identity", "root"):
        to = F.col("entity") if mode == "identity" else F.lit("object")
        return typ.select("entity").distinct().select("entity", to.alias("concept"), F.lit(1).alias("rank"), F.lit(1.0).alias("affinity"))
    rows = typ.select("entity", "concept", affinity(mode).alias("affinity"), F.lit(1).alias("later"))
    if selves is not None:
        own = selves.select(F.col("term").alias("entity"), F.col("term").alias("concept"), F.lit(1.0).alias("affinity"), F.lit(0).alias("later"))
        rows = rows.where("entity <> concept").unionByName(own)
    order = W.Window.partitionBy("entity").orderBy("later", F.desc(F.round("affinity", 12)), "concept")
    return rows.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("entity", "concept", "rank", "affinity")


def with_unseen(concepts: DataFrame, terms: DataFrame) -> DataFrame:
    """Concepts with those of terms that have none, taken from their last word: the kind that the longer term names."""
    last = terms.select("term", F.element_at(F.split("term", " "), -1).alias("entity")).join(concepts.select(F.col("entity").alias("term")).distinct(), "term", "left_anti")
    added = last.join(concepts, "entity").select(F.col("term").alias("entity"), *(c for c in concepts.columns if c != "entity"))
    return concepts.unionByName(added)
