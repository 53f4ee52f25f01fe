"""Priors of components that occur together, and heads of queries with several candidates."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def log_priors(comps: DataFrame, traffic: DataFrame, weight: str = "traffic") -> tuple[DataFrame, DataFrame, DataFrame]:
    """Pair counts (a, b, n), component counts (component, n) and the total (one row) of a parsed log.

    Pairs come from queries of exactly two components; ``weight`` counts traffic or distinct queries.
    """
    w = F.col("n") if weight == "traffic" else F.lit(1)
    counted = traffic.groupBy("query").agg(F.sum(w).alias("n"))
    names = comps.select("query", "component").distinct().join(counted, "query")
    two = names.groupBy("query").agg(F.array_sort(F.collect_set("component")).alias("c"), F.first("n").alias("n")).where(F.size("c") == 2)
    pairs = two.groupBy(F.col("c")[0].alias("a"), F.col("c")[1].alias("b")).agg(F.sum("n").alias("n"))
    singles = names.groupBy("component").agg(F.sum("n").alias("n"))
    return pairs, singles, counted.agg(F.sum("n").alias("n_all"))


def mod_prob(evidence: DataFrame, pairs: DataFrame, singles: DataFrame, total: DataFrame, prior: str = "log") -> DataFrame:
    """query, head, modifier, pm: evidence times how often the two make up a query.

    An unseen pair is smoothed by independence, c(a) c(b) / N; both forms carry the same factor 1 / N. ``none`` uses
    evidence alone.
    """
    if prior == "none":
        return evidence.select("query", "head", "modifier", F.col("f").alias("pm"))
    a, b = F.least("head", "modifier"), F.greatest("head", "modifier")
    rows = evidence.withColumn("a", a).withColumn("b", b).join(pairs.withColumnRenamed("n", "together"), ["a", "b"], "left")
    one = lambda c: singles.select(F.col("component").alias(c), F.col("n").alias(f"n_{c}"))
    rows = rows.join(one("head"), "head", "left").join(one("modifier"), "modifier", "left").join(total)  # one row
    smooth = F.coalesce(F.try_divide(F.col("n_head").cast("double") * F.col("n_modifier"), F.col("n_all")), F.lit(0.0))
    return rows.select("query", "head", "modifier", (F.col("f") * F.when(F.col("together") > 0, F.col("together").cast("double")).otherwise(smooth)).alias("pm"))


def resolve_heads(pm: DataFrame) -> DataFrame:
    """query, head, score: the component with the largest product of being modified by each other one.

    Products are sums of logs; one factor of 0 makes a product 0, and a query whose products are all 0 has no head.
    Ties go to the smaller name.
    """
    zero = F.count_if(F.col("pm") <= 0)
    rows = pm.groupBy("query", "head").agg(zero.alias("zeros"), F.sum(F.when(F.col("pm") > 0, F.ln("pm"))).alias("score"))
    ranked = rows.where("zeros = 0").groupBy("query").agg(F.min(F.struct((-F.round("score", 9)).alias("s"), F.col("head"), F.col("score"))).alias("x"))
    return rows.select("query").distinct().join(ranked, "query", "left").select("query", F.col("x.head").alias("head"), F.col("x.score").alias("score"))
