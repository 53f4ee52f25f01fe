"""Text expressions: tokens, n-grams, prepositions, noise templates, pure modifiers."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from headmod.sources.query_log import PREPOSITIONS

#: Fixed templates of queries that only look prepositional: trailing and leading forms.
NOISE = (r" for sale$", r" for free$", r"^search for ", r"^looking for ")


def tokens(text: Column) -> Column:
    return F.filter(F.split(F.lower(text), r"\s+"), lambda t: t != "")


def ngrams(words: Column, most: int) -> Column:
    """All spans of up to ``most`` words: array of struct<start, stop, term>; stop is exclusive."""
    starts = F.when(F.size(words) > 0, F.sequence(F.lit(0), F.size(words) - 1)).otherwise(F.expr("cast(array() as array<int>)"))
    of = lambda i: F.transform(
        F.sequence(F.lit(1), F.least(F.lit(most), F.size(words) - i)),
        lambda n: F.struct(i.alias("start"), (i + n).cast("int").alias("stop"), F.array_join(F.slice(words, i + 1, n), " ").alias("term")),
    )
    return F.flatten(F.transform(starts, of))


def split_candidates(words: Column, prepositions=PREPOSITIONS) -> Column:
    """Every split at a preposition with words on both sides: array of struct<head, prep, modifier>."""
    at = lambda i: F.element_at(words, i)
    inner = F.when(F.size(words) > 2, F.sequence(F.lit(2), F.size(words) - 1)).otherwise(F.expr("cast(array() as array<int>)"))
    places = F.filter(inner, lambda i: at(i).isin(*prepositions))
    return F.transform(
        places,
        lambda i: F.struct(
            F.array_join(F.slice(words, F.lit(1), i - 1), " ").alias("head"), at(i).alias("prep"), F.array_join(F.slice(words, i + 1, F.size(words)), " ").alias("modifier")
        ),
    )


def match_preposition(log: DataFrame, prepositions=PREPOSITIONS) -> DataFrame:
    """query, head, prep, modifier, n: head left, modifier right of a preposition; each possible split is a candidate."""
    return log.select("query", "n", F.explode(split_candidates(tokens(F.col("query")), prepositions)).alias("s")).select("query", "s.head", "s.prep", "s.modifier", "n")


def is_noise(query: Column, rules=NOISE) -> Column:
    return query.rlike("|".join(rules))


def strip_pure(words: Column, pure: list[str] | None = None, pure_array: Column | None = None) -> Column:
    """Words without pure modifiers; a query of nothing else is left as it is."""
    listed = pure_array if pure_array is not None else F.array(*map(F.lit, pure or [])).cast("array<string>")
    left = F.filter(words, lambda w: ~F.array_contains(listed, w))
    return F.when(F.size(left) > 0, left).otherwise(words)
