"""Head/modifier instance pairs mined from prepositional queries."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from headmod.functions.text import is_noise, match_preposition, strip_pure, tokens
from headmod.patterns.conflicts import resolve_inner
from headmod.sources.query_log import LONG_TRAIN, TRAIN, within

#: Terms a lexicon may have to be broadcast (counted); a larger one is joined by shuffle.
LEXICON_BROADCAST = 200_000


def frequent(log: DataFrame, min_freq: int = 4) -> DataFrame:
    """Distinct queries of at least so much traffic, counted with partial sums before the shuffle."""
    return log.groupBy("query").agg(F.sum("n").alias("n")).where(F.col("n") >= min_freq)


def clean(pairs: DataFrame, lexicon: DataFrame) -> DataFrame:
    """Pairs whose head and modifier are both known terms (two semi-joins)."""
    terms = lexicon.select("term").distinct()
    small = terms.limit(LEXICON_BROADCAST + 1).count() <= LEXICON_BROADCAST
    side = lambda c: (F.broadcast(terms) if small else terms).select(F.col("term").alias(c))
    return pairs.join(side("head"), "head", "left_semi").join(side("modifier"), "modifier", "left_semi")


def drop_noise(log: DataFrame) -> DataFrame:
    return log.where(~is_noise(F.col("query")))


def without_pure(pairs: DataFrame, pure: list[str]) -> DataFrame:
    """Both sides without pure modifiers, counted again."""
    side = lambda c: F.array_join(strip_pure(tokens(F.col(c)), pure), " ").alias(c)
    return pairs.select(side("head"), side("modifier"), "prep", "n").groupBy("head", "modifier", "prep").agg(F.sum("n").alias("n"))


def count_pairs(pairs: DataFrame, by_prep: bool = False) -> DataFrame:
    keys = ["head", "modifier", *(["prep"] if by_prep else [])]
    return pairs.groupBy(*keys).agg(F.sum("n").alias("n"))


def mined(log: DataFrame, lexicon: DataFrame, min_freq: int = 4, pure: list[str] | None = None, min_gap: float | None = None) -> DataFrame:
    """The whole path from a log's texts to counted pairs: frequent, not noise, split, without pure modifiers where they are
    given, known, and without the rare directions of inner conflicts where a gap is given."""
    pairs = match_preposition(drop_noise(frequent(log, min_freq)))
    if pure:
        pairs = without_pure(pairs, pure)
    pairs = count_pairs(clean(pairs, lexicon), by_prep=True)
    return pairs if min_gap is None else resolve_inner(pairs, min_gap)


def training_rows(log: DataFrame) -> DataFrame:
    """Searches of the training months, whatever their form; the sparse supplier searches have a longer period."""
    return log.where(within("month", TRAIN) | ((F.col("template") == "t_sup") & within("month", LONG_TRAIN))).select("query", "n")


def training_mined(log: DataFrame, lexicon: DataFrame, min_freq: int = 2, pure: list[str] | None = None, min_gap: float = 10.0) -> DataFrame:
    """head, modifier, prep, n mined from the texts of the training months alone."""
    return mined(training_rows(log), lexicon, min_freq, pure, min_gap)


def training_pairs(log: DataFrame, lexicon: DataFrame, min_freq: int = 2, pure: list[str] | None = None) -> DataFrame:
    return count_pairs(training_mined(log, lexicon, min_freq, pure))


def mining_stats(log: DataFrame, lexicon: DataFrame, min_freq: int = 4) -> DataFrame:
    """By preposition and over all: matches and kept matches, total and distinct, distinct heads and modifiers.

    The total counts distinct pairs again, since a pair may occur with several prepositions.
    """
    pairs = match_preposition(frequent(log, min_freq)).withColumn("noise", is_noise(F.col("query"))).groupBy("prep", "head", "modifier", "noise").agg(F.sum("n").alias("n"))
    known = lexicon.select("term").distinct()
    marked = pairs.join(known.select(F.col("term").alias("head"), F.lit(True).alias("h")), "head", "left").join(known.select(F.col("term").alias("modifier"), F.lit(True).alias("m")), "modifier", "left")
    ok = F.col("h").isNotNull() & F.col("m").isNotNull() & ~F.col("noise")
    levels = marked.select(F.explode(F.array("prep", F.lit(None).cast("string"))).alias("prep"), "head", "modifier", "n", F.when(ok, F.col("n")).otherwise(0).alias("kept"))
    pair = levels.groupBy("prep", "head", "modifier").agg(F.sum("n").alias("n"), F.sum("kept").alias("kept"))  # twice the distinct pairs, in place of a rollup of distinct counts
    every = pair.groupBy("prep").agg(F.sum("n").alias("total_matches"), F.count("*").alias("unique_matches"), F.sum("kept").alias("kept_matches"), F.count_if(F.col("kept") > 0).alias("kept_unique"))
    side = lambda c, out: pair.where("kept > 0").select("prep", c).distinct().groupBy(F.col("prep").alias(f"p_{c}")).agg(F.count("*").alias(out))
    rows = every.join(side("head", "unique_heads"), F.col("prep").eqNullSafe(F.col("p_head")), "left").join(side("modifier", "unique_modifiers"), F.col("prep").eqNullSafe(F.col("p_modifier")), "left")
    return rows.select("prep", "total_matches", "unique_matches", "kept_matches", "kept_unique", *(F.coalesce(c, F.lit(0)).cast("long").alias(c) for c in ("unique_heads", "unique_modifiers")))
