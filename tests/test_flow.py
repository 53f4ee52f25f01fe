"""From texts of a log to pairs, labels and rates, without the columns that made the texts."""

import datetime

from pyspark.sql import functions as F

from headmod.evaluation import labels, study
from headmod.patterns import instances
from headmod.plans import method_queries

KIND = "template string, query string, month date, n long"
TRAIN, TEST = datetime.date(1999, 2, 1), datetime.date(1999, 8, 1)


def test_pairs_are_mined_from_texts(spark):
    rows = [
        ("cover for ipad", 2381), ("ipad for cover", 12), ("red cover for ipad", 7), ("laptop with camera", 302), ("camera for laptop", 308), ("laptop for camera", 3),
        ("cover for sale", 900), ("search for cover", 500), ("cover for unknown", 50), ("cover ipad", 70), ("camera at ipad", 1), ("red for ipad", 9),
    ]
    log = spark.createDataFrame([("x", q, TRAIN, n) for q, n in rows] + [("x", "ipad for camera", TEST, 99)], KIND)
    lexicon = spark.createDataFrame([(t,) for t in ("cover", "ipad", "laptop", "camera", "red cover")], "term string")
    found = {(r.head, r.prep, r.modifier): r.n for r in instances.training_mined(log, lexicon).collect()}
    assert found == {("cover", "for", "ipad"): 2381, ("red cover", "for", "ipad"): 7, ("laptop", "with", "camera"): 302, ("camera", "for", "laptop"): 308}
    pure = {(r.head, r.modifier): r.n for r in instances.training_pairs(log, lexicon, pure=["red"]).collect()}
    assert pure == {("cover", "ipad"): 2388, ("laptop", "camera"): 302, ("camera", "laptop"): 308}  # a query of nothing but a pure word is left, and unknown


def test_labels_come_from_texts_without_conflicts(spark):
    rows = [("a", "cover for ipad", TEST, 9), ("b", "ipad for cover", TEST, 1), ("c", "camera for laptop", TEST, 4), ("d", "laptop for sale", TEST, 40), ("e", "pen for paper", TRAIN, 5), ("f", "pen with ink", TEST, 5)]
    got = [(r.head, r.modifier, r.n) for r in labels.auto_labels(spark.createDataFrame(rows, KIND)).collect()]
    assert got == [("camera", "laptop", 4)]


def test_mined_labels_agree_with_the_truth_of_the_templates(spark):
    log = study.shared_log(spark, "/root/testdata/sf0.01")
    told = labels.truth_queries(log).select("query", "month", F.col("head").alias("told"))
    rows = labels.labelled_queries(log).join(told, ["query", "month"])
    n, agree = rows.agg(F.count("*"), F.count_if(F.col("told") == F.col("head"))).first()
    assert n > 1000 and agree >= 0.98 * n


def test_the_mined_pure_list_holds_the_plain_adjectives(spark):
    d = "/root/testdata/sf0.01"
    mined = set(method_queries.mined_list(spark, d))
    assert {"red", "blue", "hot", "cold", "old", "new"} <= mined and not mined & {"small", "large", "ring", "bolt"}
    heads = {r.head for r in method_queries.pure_base(spark, d).pairs.select("head").collect()}
    assert "ring" in heads and "red ring" not in heads and "small ring" in heads


def test_forgetting_deletes_the_tables(spark):
    base = study.knowledge(spark, "/root/testdata/sf0.001", k=3)
    base.keep("some", lambda: base.pairs.limit(3))
    paths = [d.inputFiles() for d in base.tables()]
    assert all(paths) and study.knowledge(spark, "/root/testdata/sf0.001", k=3) is base
    study.forget()
    assert study.bases() == []
    import os

    assert not any(os.path.exists(p.removeprefix("file://")) for files in paths for p in files)
