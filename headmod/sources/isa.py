"""Weighted isA edges (entity, concept, n) of the star tables and of texts."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from headmod.sources.query_log import table


def star_isa(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts, brands, markets, nations, regions and suppliers with their concepts; n counts the rows behind an edge."""
    part, low = table(spark, sf_dir, "part"), lambda c: F.lower(F.col(c))
    noun = F.element_at(F.split(low("p_name"), " "), 2)
    edge = lambda e, c: F.struct(e.alias("entity"), c.alias("concept"))
    parts = part.select(
        F.explode(
            F.array(
                edge(low("p_name"), noun), edge(low("p_name"), F.concat(low("p_type"), F.lit(" good"))), edge(low("p_name"), low("p_brand")),
                edge(noun, F.lit("part")), edge(low("p_brand"), F.lit("brand")),
            )
        ).alias("e")
    ).select("e.*")
    nation, region = table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")
    places = nation.join(region, F.col("n_regionkey") == F.col("r_regionkey"))
    places = places.select(F.explode(F.array(edge(low("n_name"), low("r_name")), edge(low("r_name"), F.lit("place")))).alias("e")).select("e.*")
    markets = table(spark, sf_dir, "customer").select(low("c_mktsegment").alias("entity"), F.lit("market").alias("concept"))
    suppliers = table(spark, sf_dir, "supplier").select(low("s_name").alias("entity"), F.lit("supplier").alias("concept"))
    rows = parts.unionByName(places).unionByName(markets).unionByName(suppliers)
    return rows.groupBy("entity", "concept").agg(F.count("*").alias("n"))


def text_isa(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tokens of texts with their source and language as concepts."""
    docs = table(spark, sf_dir, "documents").select("lang", "source", F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))).alias("entity"))
    both = docs.select("entity", F.explode(F.array("lang", "source")).alias("concept")).where("concept is not null")
    return both.groupBy("entity", "concept").agg(F.count("*").alias("n"))


def merged(*sources: tuple[DataFrame, float]) -> DataFrame:
    """Edges from several evidence sources, each with a weight; n becomes the weighted sum."""
    out = None
    for edges, weight in sources:
        own = edges.select("entity", "concept", (F.col("n") * weight).alias("n"))
        out = own if out is None else out.unionByName(own)
    return out.groupBy("entity", "concept").agg(F.sum("n").alias("n"))


def lexicon(isa: DataFrame) -> DataFrame:
    """Terms of a taxonomy: term, n_tokens, freq, is_concept."""
    terms = isa.select(F.col("entity").alias("term"), "n", F.lit(False).alias("c")).unionByName(isa.select(F.col("concept").alias("term"), "n", F.lit(True).alias("c")))
    found = terms.groupBy("term").agg(F.sum("n").alias("freq"), F.bool_or("c").alias("is_concept"))
    return found.select("term", F.size(F.split("term", " ")).alias("n_tokens"), "freq", "is_concept")
