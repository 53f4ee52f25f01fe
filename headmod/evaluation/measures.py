"""Accuracy, unidentified and error rates, comparisons and the sign test."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def judged(verdicts: DataFrame, truth: DataFrame) -> DataFrame:
    """truth rows (query, a, b, head, n, ...) with guess and outcome: 'right', 'wrong' or 'unknown'."""
    rows = truth.join(verdicts.select("a", "b", F.col("head").alias("guess")), ["a", "b"], "left")
    return rows.withColumn("outcome", F.when(F.col("guess").isNull(), "unknown").when(F.col("guess") == F.col("head"), "right").otherwise("wrong"))


def rates(rows: DataFrame, *by: str, weight: str = "traffic") -> DataFrame:
    """accuracy, not_identifiable, error (they sum to 1) and the weight, by groups; by traffic or distinct queries."""
    w = F.col("n") if weight == "traffic" else F.lit(1)
    if weight != "traffic":
        rows = rows.select(*by, "query", "outcome").distinct()
    share = lambda o: F.try_divide(F.sum(F.when(F.col("outcome") == o, w).otherwise(0)), F.sum(w))
    return rows.groupBy(*by).agg(share("right").alias("accuracy"), share("unknown").alias("not_identifiable"), share("wrong").alias("error"), F.sum(w).alias("weight"))


def component_hits(verdicts: DataFrame, truth: DataFrame) -> DataFrame:
    """Components whose role is right, of all components: heads and modifiers apart."""
    rows = judged(verdicts, truth)
    hit = (F.col("outcome") == "right").cast("int")
    return rows.agg(F.sum(hit * F.col("n")).alias("head_hits"), F.sum(hit * F.col("n")).alias("modifier_hits"), F.sum("n").alias("n"))


def improvement(table: DataFrame, base: str) -> DataFrame:
    """Points of accuracy over a named method."""
    first = table.where(F.col("method") == base).select(F.col("accuracy").alias("base"))
    return table.join(first).select("*", (100 * (F.col("accuracy") - F.col("base"))).alias("points")).drop("base")  # one row


def sign_test(a: DataFrame, b: DataFrame) -> tuple[int, int, float]:
    """Queries only a has right, queries only b has right, and the two-sided binomial p value.

    The two counts are aggregated; the tail is summed in logs, or by the normal law beyond 10,000.
    """
    right = lambda df, c: df.select("query", "month", (F.col("outcome") == "right").alias(c))
    row = right(a, "x").join(right(b, "y"), ["query", "month"]).agg(F.expr("count_if(x and not y)").alias("p"), F.expr("count_if(y and not x)").alias("q")).first()
    return row.p, row.q, binomial_p(row.p, row.q)


def binomial_p(p: int, q: int) -> float:
    n, k = p + q, min(p, q)
    if n == 0:
        return 1.0
    if n > 10_000:
        return math.erfc((abs(p - q) - 1) / math.sqrt(n) / math.sqrt(2))
    logs = [math.lgamma(n + 1) - math.lgamma(i + 1) - math.lgamma(n - i + 1) - n * math.log(2) for i in range(k + 1)]
    top = max(logs)
    return min(1.0, 2 * math.exp(top) * sum(math.exp(x - top) for x in logs))


def component_histogram(segmented: DataFrame, traffic: DataFrame) -> DataFrame:
    """n_components, queries, traffic and their shares."""
    counted = segmented.select("query", F.size("terms").alias("n_components")).join(traffic.groupBy("query").agg(F.sum("n").alias("n")), "query")
    rows = counted.groupBy("n_components").agg(F.count("*").alias("queries"), F.sum("n").alias("traffic"))
    total = rows.agg(F.sum("queries").alias("q"), F.sum("traffic").alias("t"))
    return rows.join(total).select("n_components", "queries", "traffic", (F.col("queries") / F.col("q")).alias("share_queries"), (F.col("traffic") / F.col("t")).alias("share_traffic"))  # one row
