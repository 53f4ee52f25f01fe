"""The detector over dictionaries against the one over tables, and single cases of it."""

from pyspark.sql import functions as F

from headmod.detect import local, online
from headmod.plans import method_queries, study_queries
from headmod.sources.query_log import TEST, within


def test_same_verdicts_as_the_tables(spark, sf_dir):
    base, pure = method_queries.pure_base(spark, sf_dir), list(method_queries.mined_list(spark, sf_dir))
    want = {r.query: (r.head, sorted(r.heads), sorted(r.modifiers), r.removed, r.rule) for r in study_queries._detected(spark, sf_dir).collect()}
    detector = local.offline(base, pure, base.extra["priors"])
    got = {r.query: (r.head, sorted(r.heads), sorted(r.modifiers), r.removed, r.rule) for r in local.detect_rows(spark.createDataFrame([(q,) for q in want], "query string"), detector).collect()}
    assert got == want and len({v[-1] for v in want.values()}) >= 4
    cost = local.latency(detector, list(want))
    assert 0 < cost["p50_ms"] <= cost["p95_ms"] < 10 and cost["evidence_ms"] + cost["product_ms"] <= cost["mean_ms"]


def test_product_rule_and_both_edges(spark, sf_dir):
    base = method_queries.pure_base(spark, sf_dir)
    queries = base.log.where((F.col("template") == "t_bare3") & within("month", TEST)).select("query", "n")
    priors = local.no_priors(spark)
    from headmod.sources.isa import lexicon

    lex = lexicon(base.isa)
    want = {r.query: (r.head, r.rule) for r in online.detect(queries, lex, base.concepts, base.patterns, priors).collect()}
    detector = local.LocalDetector(lex, base.concepts, base.patterns, priors)
    assert {q: (v[0], v[4]) for q in want for v in [detector.detect(q)]} == want


def test_pure_words_and_comparisons(spark):
    kind = "entity string, concept string, rank int, affinity double"
    concepts = spark.createDataFrame([("iphone", "phone", 1, 0.5), ("galaxy", "phone", 1, 0.4), ("cover", "accessory", 1, 0.9)], kind)
    patterns = spark.createDataFrame([("accessory", "phone", 2.0, 1)], "head_concept string, mod_concept string, score double, support long")
    lexicon = spark.createDataFrame([(t, 1) for t in ("iphone", "galaxy", "cover")], "term string, freq long")
    queries = ["popular cover iphone", "iphone vs galaxy", "popular", "cover for galaxy", "nothing known", ""]
    detector = local.LocalDetector(lexicon, concepts, patterns, local.no_priors(spark), ["popular"])
    got = {q: detector.detect(q) for q in queries}
    assert got["popular cover iphone"] == ("cover", ["cover"], ["iphone"], ["popular"], "pair")
    assert got["iphone vs galaxy"][:2] == ("iphone", ["galaxy", "iphone"]) and got["cover for galaxy"][4] == "preposition"
    assert got["popular"] == (None, [], [], [], "no_component") and got[""][0] is None
    table = online.detect(spark.createDataFrame([(q,) for q in queries], "query string"), lexicon, concepts, patterns, local.no_priors(spark), ["popular"])
    for r in table.collect():
        assert (r.head, sorted(r.heads), r.modifiers, r.removed, r.rule) == (got[r.query][0], *got[r.query][1:]), r.query
