"""Python and SQL functions for the places where expressions do not reach, and checkable twins."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def word_lengths():
    """Lengths by a Pandas UDF: a demonstration of the form only, the built-in function is faster."""

    @F.pandas_udf("long")
    def run(text: pd.Series) -> pd.Series:
        return text.fillna("").str.len()

    return run


def weighted_log():
    """Grouped aggregate: sum of w * ln(n); the built-in sum is its check."""

    @F.pandas_udf("double")
    def run(w: pd.Series, n: pd.Series) -> float:
        return float((w * np.log(n)).sum())

    return run


def ngram_table():
    """Table function: all word n-grams of a text with their length."""

    @F.udtf(returnType="term string, n int")
    class Ngrams:
        def eval(self, text: str, most: int):
            words = (text or "").split()
            for n in range(1, most + 1):
                for i in range(len(words) - n + 1):
                    yield " ".join(words[i : i + n]), n

    return Ngrams


def cycle_edges():
    """Table function: edges of a small graph, given as 'a>b,b>c', that lie on a cycle."""

    @F.udtf(returnType="src string, dst string")
    class Cycles:
        def eval(self, text: str):
            edges = [tuple(e.split(">")) for e in (text or "").split(",") if ">" in e]
            out: dict = {}
            for a, b in edges:
                out.setdefault(a, set()).add(b)

            def reach(v):
                seen, todo = set(), [v]
                while todo:
                    for x in out.get(todo.pop(), ()):
                        if x not in seen:
                            seen.add(x)
                            todo.append(x)
                return seen

            for a, b in edges:
                if a in reach(b) or a == b:
                    yield a, b

    return Cycles


def register_sql(spark: SparkSession) -> None:
    """SQL functions of the method: affinity, damped weight and canonical pairs."""
    spark.sql("create or replace temporary function affinity(p_c_e double, p_e_c double) returns double return p_c_e * p_e_c")
    spark.sql("create or replace temporary function damped(n bigint) returns double return ln(n)")
    spark.sql("create or replace temporary function canonical(a string, b string) returns struct<a: string, b: string> return named_struct('a', least(a, b), 'b', greatest(a, b))")
