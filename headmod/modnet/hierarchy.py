"""Concept hierarchies from phrases, and modifier networks from hierarchies."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from headmod.sources.query_log import table


def part_phrases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """domain, phrase: 'adjective type brand noun' of every part; the noun is the domain."""
    words = F.split(F.lower("p_name"), " ")
    part = table(spark, sf_dir, "part").select(words.alias("w"), F.lower("p_type").alias("typ"), F.lower("p_brand").alias("br"))
    return part.select(F.element_at("w", 2).alias("domain"), F.concat_ws(" ", F.element_at("w", 1), "typ", "br", F.element_at("w", 2)).alias("phrase")).distinct()


def suffixes(phrases: DataFrame) -> DataFrame:
    """Every suffix of every phrase as domain, phrase: the hierarchy's nodes."""
    words = F.split("phrase", " ")
    cut = F.transform(F.sequence(F.lit(1), F.size(words)), lambda i: F.array_join(F.slice(words, i, F.size(words)), " "))
    return phrases.select("domain", F.explode(cut).alias("phrase")).distinct()


def derive_modifiers(nodes: DataFrame, same_domain: bool = True) -> DataFrame:
    """domain, parent, child, label: a known phrase whose leftmost word can go and leave a known phrase of its domain.

    Without the domain guard a step may cross domains (the trap of idioms).
    """
    rest = F.regexp_replace("phrase", r"^\S+\s*", "")
    steps = nodes.select("domain", F.col("phrase").alias("child"), rest.alias("parent"), F.element_at(F.split("phrase", " "), 1).alias("label")).where("parent <> ''")
    known = nodes.select(*(["domain"] if same_domain else []), F.col("phrase").alias("parent")).distinct()
    return steps.join(known, ["domain", "parent"] if same_domain else ["parent"], "left_semi").select("domain", "parent", "child", "label")


def left_position_stats(phrases: DataFrame) -> DataFrame:
    """Mean relative place of each modifier from the left (0 is leftmost); modifiers further left tend to be pure."""
    rows = phrases.select(F.split("phrase", " ").alias("w")).where(F.size("w") > 1).select(F.size("w").alias("n"), F.posexplode("w").alias("pos", "term")).where("pos < n - 1")
    return rows.groupBy("term").agg(F.avg(F.col("pos") / (F.col("n") - 1)).alias("mean_position"), F.count("*").alias("n"))


def modifier_network(hierarchy: DataFrame, directed: bool = False) -> DataFrame:
    """domain, src, dst: labels are nodes, consecutive labels are linked, the root keeps its name; no self-loops.

    Undirected networks hold each link once, with src < dst.
    """
    labels = hierarchy.select("domain", F.col("child").alias("parent"), F.col("label").alias("above"))
    linked = hierarchy.join(labels, ["domain", "parent"], "left").select("domain", F.coalesce("above", "parent").alias("src"), F.col("label").alias("dst")).where("src <> dst")
    if not directed:
        linked = linked.select("domain", F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"))
    return linked.distinct()
