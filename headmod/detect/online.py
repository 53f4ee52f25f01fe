"""The whole detector: prepositions, one, two and more components."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from headmod.detect.graph import component_graph, decide_graphs
from headmod.detect.multi import mod_prob, resolve_heads
from headmod.detect.pair import evidence, verdict
from headmod.detect.parse import by_preposition, components, segment
from headmod.functions.text import tokens
from headmod.sources.folders import shared_dir


NONE = "cast(array() as array<string>)"


def without_pure_words(queries: DataFrame, pure: list[str] | None) -> DataFrame:
    """query, text (without pure modifiers; a query of nothing else is left), removed (the words that went, in order)."""
    words, listed = tokens(F.col("query")), F.array(*map(F.lit, pure or [])).cast("array<string>")
    left = F.filter(words, lambda w: ~F.array_contains(listed, w))
    gone = F.filter(words, lambda w: F.array_contains(listed, w))
    rows = queries.select("query").distinct()
    if not pure:
        return rows.select("query", F.col("query").alias("text"), F.expr(NONE).alias("removed"))
    some = F.size(left) > 0
    return rows.select("query", F.when(some, F.array_join(left, " ")).otherwise(F.col("query")).alias("text"), F.when(some, gone).otherwise(F.expr(NONE)).alias("removed"))


def detect(queries: DataFrame, lexicon: DataFrame, concepts: DataFrame, patterns: DataFrame, priors: tuple, pure: list[str] | None = None, edge_mode: str = "both") -> DataFrame:
    """query, head, heads, modifiers, removed, rule of every distinct query; status is null head.

    Pure modifiers go first. Branches: both sides of a preposition known; no component; one (several terms in it are
    several heads, a comparison); two by evidence; more by the graph, and by the product rule where several heads
    conflict. Work is on distinct texts; join traffic afterwards.
    """
    texts = without_pure_words(queries, pure)
    distinct = texts.select(F.col("text").alias("query")).distinct()
    prepositional = by_preposition(distinct, lexicon)
    rest = distinct.join(prepositional.select("query"), "query", "left_anti")
    shared_dir(queries.sparkSession)
    comps = components(segment(rest, lexicon), concepts).checkpoint()  # read by every branch
    names = comps.groupBy("query").agg(F.array_sort(F.collect_set("component")).alias("c"), F.array_sort(F.collect_set("term")).alias("t"))
    few = names.where(F.size("c") > 1).select("query")
    f = evidence(comps.join(few, "query", "left_semi"), concepts, patterns).checkpoint()
    one = names.where(F.size("c") == 1).select("query", F.col("c")[0].alias("head"), F.col("t").alias("heads"), F.lit("single").alias("rule"))
    pairs = names.where(F.size("c") == 2).select("query", F.col("c")[0].alias("a"), F.col("c")[1].alias("b"))
    ab = f.select("query", F.col("head").alias("a"), F.col("modifier").alias("b"), F.col("f").alias("f_ab"))
    ba = f.select("query", F.col("modifier").alias("a"), F.col("head").alias("b"), F.col("f").alias("f_ba"))
    two = pairs.join(ab, ["query", "a", "b"]).join(ba, ["query", "a", "b"]).select("query", verdict(F.col("f_ab"), F.col("f_ba")).alias("head"), F.lit("pair").alias("rule"))
    many = names.where(F.size("c") > 2).select("query")
    graphs = decide_graphs(component_graph(f.join(many, "query", "left_semi"), edge_mode), comps.join(many, "query", "left_semi"))
    product = resolve_heads(mod_prob(f.join(many, "query", "left_semi"), *priors))
    more = graphs.join(product.withColumnRenamed("head", "best"), "query", "left").select(
        "query", F.when(F.col("rule") == "multi_head", F.col("best")).when(F.size("heads") > 0, F.col("heads")[0]).alias("head"), "rule"
    )
    own = lambda df: df.select("query", "head", F.array_compact(F.array("head")).alias("heads"), "rule")
    found = one.unionByName(own(two)).unionByName(own(more))
    out = rest.join(names, "query", "left").join(found, "query", "left")
    general = out.select(
        "query", "head", F.coalesce("heads", F.expr(NONE)).alias("heads"), F.array_except(F.coalesce("c", F.expr(NONE)), F.array_compact(F.array("head"))).alias("modifiers"),
        F.coalesce("rule", F.lit("no_component")).alias("rule"),
    )
    short = prepositional.select("query", "head", F.array("head").alias("heads"), F.array("modifier").alias("modifiers"), F.lit("preposition").alias("rule"))
    verdicts = short.unionByName(general).withColumnRenamed("query", "text")
    return texts.join(verdicts, "text").select("query", "head", "heads", "modifiers", "removed", "rule")


def rewrite(verdicts: DataFrame) -> DataFrame:
    """query, rewritten: the head first, then the constraint modifiers; dropped words are gone."""
    return verdicts.select("query", F.concat_ws(" ", F.array_compact(F.concat(F.array("head"), F.array_sort("modifiers")))).alias("rewritten"))


def component_weights(verdicts: DataFrame, w_head: float = 0.7) -> DataFrame:
    """query, component, weight: the head's weight, the rest shared by the modifiers."""
    n = F.greatest(F.size("modifiers"), F.lit(1))
    rows = F.concat(F.array(F.struct(F.col("head").alias("component"), F.lit(w_head).alias("weight"))), F.transform("modifiers", lambda m: F.struct(m.alias("component"), ((1 - w_head) / n).alias("weight"))))
    return verdicts.where("head is not null").select("query", F.explode(rows).alias("r")).select("query", "r.*")


def structured_query(verdicts: DataFrame) -> DataFrame:
    return verdicts.select("query", F.struct("head", F.col("modifiers").alias("constraints"), F.col("removed").alias("pure")).alias("structure"))
