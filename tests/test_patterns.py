import pytest
from pyspark.sql import functions as F

from headmod.functions.text import match_preposition, strip_pure
from headmod.patterns import conflicts, instances, lift
from headmod.sources.isa import star_isa
from headmod.sources.query_log import TRAIN, sales_log, within
from headmod.taxonomy.conceptualize import conceptualize
from headmod.taxonomy.typicality import typicality

PAIRS = "head string, modifier string, prep string, n long"
TABLE = [
    ("cover", "ipad", "for", 2381), ("ipad", "cover", "for", 1), ("camera", "laptop", "for", 308), ("laptop", "camera", "for", 12),
    ("laptop", "camera", "with", 302), ("smartboard", "ipad", "for", 31), ("ipad", "smartboard", "with", 91),
]


def test_conflicts(spark):
    pairs = spark.createDataFrame(TABLE, PAIRS)
    inner = conflicts.conflict_ratio(pairs, "inner", unit="unordered", prep="for").first()
    assert (inner.conflicts, inner.pairs) == (2, 3)
    outer = {(r.head, r.n, r.n_reverse) for r in conflicts.conflicts(pairs, "outer", preps=("for", "with")).collect()}
    assert outer == {("camera", 308, 302), ("smartboard", 31, 91)}
    left = conflicts.resolve_inner(pairs)
    assert {(r.head, r.prep) for r in left.collect()} == {("cover", "for"), ("camera", "for"), ("laptop", "with"), ("smartboard", "for"), ("ipad", "with")}
    assert conflicts.drop_conflicts(pairs).count() == 0


def test_splits(spark):
    log = spark.createDataFrame([("cover for ipad in red", 5), ("for sale", 3), ("plain words", 2)], "query string, n long")
    got = {(r.head, r.prep, r.modifier) for r in match_preposition(log).collect()}
    assert got == {("cover", "for", "ipad in red"), ("cover for ipad", "in", "red")}


def test_strip_keeps_something(spark):
    df = spark.createDataFrame([("best cheap case",), ("best",)], "q string").select(F.array_join(strip_pure(F.split("q", " "), ["best", "cheap"]), " ").alias("s"))
    assert [r.s for r in df.collect()] == ["case", "best"]


def test_ambiguity_is_outvoted(spark):
    concepts = spark.createDataFrame(
        [("ceo", "officer", 1, 0.5), ("apple", "fruit", 1, 0.5), ("apple", "company", 2, 0.4), ("firm a", "company", 1, 0.5), ("firm b", "company", 1, 0.5)], "entity string, concept string, rank int, affinity double"
    )
    pairs = spark.createDataFrame([("ceo", m, 10) for m in ("apple", "firm a", "firm b")], "head string, modifier string, n long")
    got = {r.mod_concept: (r.score, r.support) for r in lift.score_patterns(lift.lift_pairs(pairs, concepts)).collect()}
    assert got["company"][0] > got["fruit"][0] and got["company"][1] == 3
    strong = lift.keep_strong(lift.score_patterns(lift.lift_pairs(pairs, concepts)), 0.0, 2)
    assert [r.mod_concept for r in strong.collect()] == ["company"]


def test_golden_patterns(spark):
    d = "/root/testdata/sf0.01"
    log = sales_log(spark, d)
    rows = log.where(F.col("template").isin("t_for", "t_sup") & within("month", TRAIN))
    pairs = instances.count_pairs(rows).where("n >= 4").persist()
    assert (pairs.count(), pairs.agg(F.sum("n")).first()[0]) == (358, 4632)
    concepts = conceptualize(typicality(star_isa(spark, d)), 2)
    naive, fact, salted = lift.score_patterns(lift.lift_pairs(pairs, concepts)), lift.score_patterns_factorised(pairs, concepts), lift.score_patterns_factorised(pairs, concepts, salts=3)
    key = lambda df: {(r.head_concept, r.mod_concept): (round(r.score, 9), r.support) for r in df.collect()}
    assert key(naive) == key(fact) == key(salted) and len(key(naive)) == 58
    best = lift.top_patterns(fact, 3).collect()
    assert [(r.head_concept, r.mod_concept, r.support) for r in best] == [("widget", "market", 40), ("rod", "market", 40), ("gear", "market", 40)]
    assert best[0].score == pytest.approx(0.899157, abs=1e-6)


def test_log_profile(spark):
    log = sales_log(spark, "/root/testdata/sf0.01").persist()
    got = {r.template: (r.p, r.n) for r in log.groupBy("template").agg(F.count_distinct("head", "modifier").alias("p"), F.sum("n").alias("n")).collect()}
    assert [got[t][0] for t in ("t_for", "t_of", "t_in", "t_on", "t_at", "t_outer", "t_rev", "t_sup")] == [320, 1130, 1600, 382, 1600, 320, 73, 6399]
    assert got["t_with"] == (4032, 100957) and got["t_outer"][1] == 2930 and got["t_rev"][1] == 81
