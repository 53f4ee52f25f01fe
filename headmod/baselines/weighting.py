"""Term weighting: corpus features, linear weights, and a linear support vector machine."""

from __future__ import annotations

from pyspark.ml.classification import LinearSVC
from pyspark.ml.feature import StandardScaler, VectorAssembler
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

COUNTS = ("n_corpus", "n_query_exact", "n_query_in", "n_title_exact", "n_title_in")
FEATURES = (*COUNTS, *(f"ratio{c[1:]}" for c in COUNTS))


def term_features(terms: DataFrame, corpus: DataFrame, log: DataFrame, titles: DataFrame) -> DataFrame:
    """Counts of terms (of one or two words) in texts, as queries and in queries, as titles and in titles.

    Every text is cut to its uni- and bigrams once and met by equality with the terms; a ratio is a bigram's
    count over the product of its words' counts in the same corpus (0 for single words, and where a word does not occur).
    """
    wanted = terms.select("term").distinct()
    words = lambda c: F.filter(F.split(F.lower(c), r"[^a-z#0-9]+"), lambda w: w != "")

    def grams(df, text, n):
        w = df.select(words(text).alias("w"), F.col(n).alias("n"))
        two = F.when(F.size("w") > 1, F.transform(F.sequence(F.lit(1), F.size("w") - 1), lambda i: F.array_join(F.slice("w", i, 2), " "))).otherwise(F.array().cast("array<string>"))
        return w.select(F.explode(F.concat("w", two)).alias("term"), "n")

    def inside(df, text, n, out):
        one = grams(df, text, n).groupBy("term").agg(F.sum("n").alias(out))
        return one

    def exact(df, text, n, out):
        return df.groupBy(F.array_join(words(text), " ").alias("term")).agg(F.sum(n).alias(out))

    docs, pages = corpus.withColumn("one", F.lit(1)), titles.withColumn("one", F.lit(1))
    counts = inside(docs, "text", "one", "n_corpus")
    parts = [
        counts, exact(log, "query", "n", "n_query_exact"), inside(log, "query", "n", "n_query_in"), exact(pages, "title", "one", "n_title_exact"), inside(pages, "title", "one", "n_title_in"),
    ]
    out = wanted
    for p in parts:
        out = out.join(p, "term", "left")
    two = F.size(F.split("term", " ")) == 2
    for i, name in ((1, "left"), (2, "right")):
        out = out.withColumn(name, F.element_at(F.split("term", " "), F.when(two, F.lit(i)).otherwise(1)))
        for c, part in zip(COUNTS, parts, strict=True):
            out = out.join(part.select(F.col("term").alias(name), F.col(c).alias(f"{c}_{name}")), name, "left")

    def ratio(c):
        whole = F.try_divide(F.col(c).cast("double"), F.col(f"{c}_left").cast("double") * F.col(f"{c}_right"))
        return F.when(two, F.coalesce(whole, F.lit(0.0))).otherwise(0.0).alias(f"ratio{c[1:]}")

    return out.select("term", *(F.coalesce(c, F.lit(0)).cast("long").alias(c) for c in COUNTS), *map(ratio, COUNTS))


def term_weight_detect(pairs: DataFrame, features: DataFrame, weights: dict[str, float]) -> DataFrame:
    """a, b, head: the term of larger weight (log counts in linear combination); a tie is not identifiable."""
    total = sum((F.log1p(F.col(c).cast("double")) * w for c, w in weights.items()), F.lit(0.0))
    score = features.select("term", total.alias("w"))
    side = lambda t: score.select(F.col("term").alias(t), F.col("w").alias(f"w_{t}"))
    rows = pairs.select("a", "b").distinct().join(side("a"), "a", "left").join(side("b"), "b", "left")
    a, b = F.coalesce("w_a", F.lit(0.0)), F.coalesce("w_b", F.lit(0.0))
    return rows.select("a", "b", F.when(a > b + 1e-9, F.col("a")).when(b > a + 1e-9, F.col("b")).alias("head"))


def _vectors(rows: DataFrame, features: DataFrame) -> DataFrame:
    numeric = features.select("term", *(F.log1p(F.col(c).cast("double")).alias(c) for c in FEATURES))
    return VectorAssembler(inputCols=list(FEATURES), outputCol="raw").transform(rows.join(numeric, "term"))


def svm_train(pairs: DataFrame, features: DataFrame):
    """A standardiser and a linear machine that tells heads (1) from modifiers (0) of training pairs."""
    rows = pairs.select(F.expr("inline(array(struct(head as term, 1.0d as label), struct(modifier as term, 0.0d as label)))"))
    x = _vectors(rows, features)
    scaler = StandardScaler(inputCol="raw", outputCol="features", withMean=True).fit(x)
    return scaler, LinearSVC(maxIter=20, regParam=0.01).fit(scaler.transform(x))


def svm_detect(pairs: DataFrame, features: DataFrame, model) -> DataFrame:
    """a, b, head: the term of larger margin."""
    from pyspark.ml.functions import vector_to_array

    scaler, machine = model
    terms = pairs.select(F.explode(F.array("a", "b")).alias("term")).distinct()
    margin = machine.transform(scaler.transform(_vectors(terms, features))).select("term", vector_to_array("rawPrediction")[1].alias("m"))
    side = lambda t: margin.select(F.col("term").alias(t), F.col("m").alias(f"m_{t}"))
    rows = pairs.select("a", "b").distinct().join(side("a"), "a", "left").join(side("b"), "b", "left")
    return rows.select("a", "b", F.when(F.col("m_a") > F.col("m_b"), F.col("a")).when(F.col("m_b") > F.col("m_a"), F.col("b")).alias("head"))
