"""Parsing queries: known terms, prepositions, semantic components."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from headmod.functions.text import ngrams, split_candidates, tokens

LEXICON_BROADCAST = 200_000


def _greedy(spans: Column) -> Column:
    """Left to right, longest first at a start: spans that do not touch the one before."""
    zero = F.struct(F.lit(0).alias("stop"), F.expr("cast(array() as array<struct<start: int, stop: int, term: string>>)").alias("out"))

    def step(acc, s):
        ok = s["start"] >= acc["stop"]
        return F.struct(F.when(ok, s["stop"]).otherwise(acc["stop"]).alias("stop"), F.when(ok, F.concat(acc["out"], F.array(s))).otherwise(acc["out"]).alias("out"))

    return F.aggregate(spans, zero, step, lambda acc: acc["out"])


def segment(queries: DataFrame, lexicon: DataFrame, most_words: int | None = None, rare_below: int = 0) -> DataFrame:
    """query, terms: array of struct<start, stop, term>, the longest known spans in order of place.

    A span inside a longer known span loses; partial overlaps go to the left. Terms rarer than ``rare_below`` do not
    hide the terms within them. Queries without a known term have an empty array. Spans are as long as the lexicon's longest
    term, and meet it by equality: broadcast while it is small (counted), else by shuffle on the term.
    """
    texts = queries.select("query").distinct()
    size = lexicon.agg(F.count_distinct("term").alias("n"), F.max(F.size(F.split("term", " "))).alias("most")).first()
    most_words = most_words or size["most"] or 1
    spans = texts.select("query", F.explode(ngrams(tokens(F.col("query")), most_words)).alias("s")).select("query", "s.*")
    known = lexicon.groupBy("term").agg(F.sum("freq").alias("freq"))
    found = spans.join(F.broadcast(known) if size["n"] <= LEXICON_BROADCAST else known, "term")
    row = F.struct("start", "stop", "term", "freq")
    gathered = found.groupBy("query").agg(F.array_sort(F.collect_list(row)).alias("all"))  # at most words * most_words spans
    inside = lambda s: F.exists("all", lambda o: (o["start"] <= s["start"]) & (o["stop"] >= s["stop"]) & (o["stop"] - o["start"] > s["stop"] - s["start"]) & (o["freq"] >= rare_below))
    kept = F.filter("all", lambda s: ~inside(s) & ((F.lit(rare_below) <= 0) | (s["freq"] >= rare_below) | ~F.exists("all", lambda o: (o["start"] >= s["start"]) & (o["stop"] <= s["stop"]) & (o["stop"] - o["start"] < s["stop"] - s["start"]))))
    plain = F.transform(kept, lambda s: F.struct(s["start"].alias("start"), s["stop"].alias("stop"), s["term"].alias("term")))
    done = gathered.select("query", _greedy(plain).alias("terms"))
    return texts.join(done, "query", "left").select("query", F.coalesce("terms", F.expr("cast(array() as array<struct<start: int, stop: int, term: string>>)")).alias("terms"))


def segment_udf(terms: list[str], most_words: int = 4):
    """A Pandas UDF that does the same with a set of terms sent to the workers; for lexicons of checked size."""
    known = set(terms)

    @F.pandas_udf("array<string>")
    def run(queries: pd.Series) -> pd.Series:
        def one(q):
            words, i, out = (q or "").lower().split(), 0, []
            while i < len(words):
                for n in range(min(most_words, len(words) - i), 0, -1):
                    if " ".join(words[i : i + n]) in known:
                        out.append(" ".join(words[i : i + n]))
                        i += n
                        break
                else:
                    i += 1
            return out

        return queries.map(one)

    return run


def by_preposition(queries: DataFrame, lexicon: DataFrame) -> DataFrame:
    """query, head, prep, modifier where both sides of a preposition are known; the first such split."""
    split = queries.select("query", F.posexplode(split_candidates(tokens(F.col("query")))).alias("at", "s")).select("query", "at", "s.*")
    known = lexicon.select("term").distinct()
    side = lambda c: known.select(F.col("term").alias(c))
    ok = split.join(side("head"), "head", "left_semi").join(side("modifier"), "modifier", "left_semi")
    return ok.groupBy("query").agg(F.min(F.struct("at", "head", "prep", "modifier")).alias("x")).select("query", "x.head", "x.prep", "x.modifier")


def components(segmented: DataFrame, concepts: DataFrame) -> DataFrame:
    """query, component, term, pos: terms of a query that share their closest concept form one component.

    Sharing a first concept is an equivalence, so the groups are disjoint cliques. A component is named by its
    first term; terms without a concept are alone.
    """
    terms = segmented.select("query", F.posexplode("terms").alias("pos", "t")).select("query", "pos", F.col("t.term").alias("term"))
    first = concepts.where("rank = 1").select(F.col("entity").alias("term"), F.col("concept").alias("c"))
    rows = terms.join(first, "term", "left").withColumn("c", F.coalesce("c", F.concat(F.lit("="), "term")))
    groups = rows.groupBy("query", "c").agg(F.min(F.struct("pos", "term")).alias("lead"), F.collect_set(F.struct("term", "pos")).alias("members"))
    return groups.select("query", F.col("lead.term").alias("component"), F.col("lead.pos").alias("place"), F.explode("members").alias("m")).select("query", "component", "place", "m.term", "m.pos")


def component_counts(comps: DataFrame) -> DataFrame:
    return comps.groupBy("query").agg(F.count_distinct("component").alias("n_components"))
