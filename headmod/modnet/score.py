"""Scores of pure modifiers over many networks, ranking, cutoff and reports."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import window as W

EPS = 1e-6


def normalise_log(g: DataFrame, eps: float = EPS) -> DataFrame:
    """domain, node, nl: log of the min-max normalised centrality, at least ln(eps); 0 throughout a network of ties."""
    own = W.Window.partitionBy("domain")
    low, high = F.min("g").over(own), F.max("g").over(own)
    spread = F.try_divide(F.col("g") - low, high - low)
    return g.select("domain", "node", F.when(high - low > 1e-12, F.ln(F.greatest(spread, F.lit(eps)))).otherwise(0.0).alias("nl"))


def pure_scores(nl: DataFrame, agg: str = "sum") -> DataFrame:
    """term, score, n_networks: low scores mark terms of little importance in many domains. Roots are left out."""
    how = {"sum": F.sum, "mean": F.avg}[agg]
    return nl.where("node <> domain").groupBy(F.col("node").alias("term")).agg(how("nl").alias("score"), F.count("*").alias("n_networks"))


def rank_pure(scores: DataFrame, n: int | None = None) -> DataFrame:
    """Ascending scores; ties by name. With n, the n purest (a top-k, not a full sort)."""
    order = scores.orderBy(F.round("score", 9), "term")
    return order if n is None else order.limit(n)


def bin_labels(scores: DataFrame, labels: DataFrame, width: float) -> DataFrame:
    """Mean label (0, 1, 2) of each interval of scores."""
    rows = scores.join(labels, "term").withColumn("bin", F.floor(F.round("score", 9) / width).cast("long"))
    return rows.groupBy("bin").agg(F.count("*").alias("n"), F.avg("label").alias("mean_label"))


def precision_curve(scores: DataFrame, labels: DataFrame) -> DataFrame:
    """For every labelled term as cutoff: precision of the terms up to it (labels 1 and 2 are right).

    The window covers labelled terms only, a few hundred by design.
    """
    rows = scores.join(labels, "term")
    up_to = W.Window.orderBy(F.round("score", 9), "term").rowsBetween(W.Window.unboundedPreceding, 0)
    return rows.select("term", "score", "label", F.row_number().over(W.Window.orderBy(F.round("score", 9), "term")).alias("n"), F.avg((F.col("label") > 0).cast("double")).over(up_to).alias("precision"))


def choose_cutoff(curve: DataFrame, min_precision: float = 0.9) -> DataFrame:
    """The largest cutoff whose precision is high enough, as one row: n, score, precision."""
    return curve.where(F.col("precision") >= min_precision - 1e-12).orderBy(F.desc("n")).limit(1).select("n", "score", "precision")


def pure_list(scores: DataFrame, labels: DataFrame, min_precision: float = 0.9, most: int = 100_000) -> list[str]:
    """The terms up to the cutoff, by name: the dictionary that mining and detection use. It is sent with each plan, so its
    size is checked."""
    cut = choose_cutoff(precision_curve(scores, labels), min_precision).first()
    if cut is None:
        return []
    terms = scores.where(F.col("score") <= cut["score"] + 1e-9).select("term").orderBy("term").limit(most + 1).collect()
    if len(terms) > most:
        raise ValueError(f"more than {most} pure modifiers")
    return [r.term for r in terms]
