"""Labelled test queries, click votes, judges' votes, and the truth of templates."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from headmod.functions.text import match_preposition
from headmod.patterns.conflicts import drop_conflicts
from headmod.patterns.instances import count_pairs, drop_noise, frequent
from headmod.sources.query_log import TEST, within


def auto_labels(log: DataFrame, period=TEST, preposition: str = "for", min_freq: int = 1) -> DataFrame:
    """head, modifier, n from the texts of later searches with one preposition, without pairs that occur in both orders."""
    rows = match_preposition(drop_noise(frequent(log.where(within("month", period)), min_freq)), (preposition,))
    return drop_conflicts(count_pairs(rows))


def test_queries(log: DataFrame, labels: DataFrame, n: int = 2, period=TEST) -> DataFrame:
    """query, month, a, b, head, modifier, extra, n: bare searches of two (or three) components that hold a labelled pair."""
    names = ("t_bare2", "t_bare2s") if n == 2 else ("t_bare3",)
    rows = log.where(F.col("template").isin(*names) & within("month", period)).groupBy("query", "month", "head", "modifier", "extra").agg(F.sum("n").alias("n"))
    pair = [F.least("head", "modifier").alias("a"), F.greatest("head", "modifier").alias("b")]
    known = labels.select(*pair, F.col("head").alias("label_head"))
    return rows.select("*", *pair).join(known, ["a", "b"]).select("query", "month", "a", "b", F.col("label_head").alias("head"), F.when(F.col("label_head") == F.col("a"), F.col("b")).otherwise(F.col("a")).alias("modifier"), "extra", "n")


def labelled_queries(log: DataFrame, period=TEST) -> DataFrame:
    """query, month, a, b, head, modifier, n: searches of two components whose roles the mined labels tell. All rates use these."""
    return test_queries(log, auto_labels(log, period), 2, period).groupBy("query", "month", "a", "b", "head", "modifier").agg(F.sum("n").alias("n"))


def truth_queries(log: DataFrame, period=TEST) -> DataFrame:
    """The same form with the template's own truth instead of mined labels: what the labels are checked against."""
    rows = log.where(F.col("template").isin("t_bare2", "t_bare2s") & within("month", period)).groupBy("query", "month", "head", "modifier").agg(F.sum("n").alias("n"))
    return rows.select("query", "month", F.least("head", "modifier").alias("a"), F.greatest("head", "modifier").alias("b"), "head", "modifier", "n")


def click_votes(clicks: DataFrame, pairs: DataFrame) -> DataFrame:
    """head votes of pairs (a, b): clicks of prepositional searches that share a clicked page with the bare query.

    clicks(query, template, head, modifier, url, clicks). The bare query's pages meet prepositional searches by
    equality of the page and the pair, so a page of any number of queries gives at most one row for each (a, b, url).
    """
    bare = clicks.where(F.col("template").isin("t_bare2", "t_bare2s")).select(F.least("head", "modifier").alias("a"), F.greatest("head", "modifier").alias("b"), "url").distinct().join(pairs.select("a", "b").distinct(), ["a", "b"])
    told = clicks.where(F.col("template").isin("t_for", "t_rev", "t_sup")).groupBy(F.least("head", "modifier").alias("a"), F.greatest("head", "modifier").alias("b"), "url").agg(
        F.sum(F.when(F.col("head") == F.least("head", "modifier"), F.col("clicks")).otherwise(0)).alias("for_a"), F.sum(F.when(F.col("head") == F.greatest("head", "modifier"), F.col("clicks")).otherwise(0)).alias("for_b")
    )
    votes = bare.join(told, ["a", "b", "url"]).groupBy("a", "b").agg(F.sum("for_a").alias("votes_a"), F.sum("for_b").alias("votes_b"))
    return votes.select("a", "b", "votes_a", "votes_b", F.when(F.col("votes_a") > F.col("votes_b"), F.col("a")).when(F.col("votes_b") > F.col("votes_a"), F.col("b")).alias("head"))


def vote(labels: DataFrame, item: str = "item", choice: str = "choice") -> DataFrame:
    """item, choice, votes, judges: the commonest choice of each item; ties go to the smaller."""
    counted = labels.groupBy(item, choice).agg(F.count("*").alias("votes"))
    best = counted.groupBy(item).agg(F.min(F.struct((-F.col("votes")).alias("v"), F.col(choice).alias("c"))).alias("x"), F.sum("votes").alias("judges"))
    return best.select(item, F.col("x.c").alias(choice), (-F.col("x.v")).alias("votes"), "judges")
