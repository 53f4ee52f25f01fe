import math

import pytest
from pyspark.sql import functions as F

from headmod.sources.isa import star_isa
from headmod.taxonomy import clusters
from headmod.taxonomy.conceptualize import conceptualize
from headmod.taxonomy.typicality import concept_entropy, self_concepts, typical_entities, typicality

EDGES = "entity string, concept string, n long"


def test_typical_dog(spark):
    typ = typicality(spark.createDataFrame([("poodle", "dog", 8), ("pug", "dog", 2), ("poodle", "pet", 1)], EDGES))
    ranked = {(r.concept, r["rank"]): r.entity for r in typical_entities(typ, 2).collect()}
    assert ranked[("dog", 1)] == "poodle" and ranked[("dog", 2)] == "pug"
    p = {(r.entity, r.concept): (r.p_e_c, r.p_c_e) for r in typ.collect()}
    assert p[("poodle", "dog")] == (0.8, 8 / 9)


def test_sums_and_bounds(spark, sf_dir):
    typ = typicality(star_isa(spark, sf_dir))
    assert typ.groupBy("concept").agg(F.sum("p_e_c").alias("s")).where("abs(s - 1) > 1e-9").count() == 0
    assert typ.groupBy("entity").agg(F.sum("p_c_e").alias("s")).where("abs(s - 1) > 1e-9").count() == 0
    assert concept_entropy(typ).where("h < -1e-12 or h > ln(n_entities) + 1e-9").count() == 0


def test_self_concepts(spark):
    rows = [(f"firm{i}", "company", 10) for i in range(8)] + [("company", "organization", 5), ("club", "organization", 100)]
    isa = spark.createDataFrame(rows, EDGES)
    typ = typicality(isa)
    own = self_concepts(isa, concept_entropy(typ))
    assert "company" in {r.term for r in own.collect()}
    got = conceptualize(typ, 2, selves=own).where("entity = 'company'").orderBy("rank").collect()
    assert [(r.concept, r.affinity == 1.0) for r in got] == [("company", True), ("organization", False)]
    assert conceptualize(typ, 1, selves=own).where("entity = 'company'").count() == 1


def test_golden_profile(spark):
    isa = star_isa(spark, "/root/testdata/sf0.01")
    typ = typicality(isa)
    h = {r.concept: r.h for r in concept_entropy(typ).collect()}
    assert isa.count() == 1744 and len(h) == 49
    for c, v in (("part", 2.0787), ("ring", 2.0597), ("market", 1.6092), ("place", 1.6094), ("brand#2", 3.7656), ("supplier", 4.6052)):
        assert h[c] == pytest.approx(v, abs=6e-5)
    got = {r.concept: r.affinity for r in conceptualize(typ, 2).where("entity = 'small ring'").collect()}
    assert got == {"ring": pytest.approx(0.047043, abs=1e-6), "promo good": pytest.approx(0.002331, abs=1e-6)}


def test_clusters(spark):
    rows = [(i, [float(i % 2) * 10 + i * 0.01, 0.0]) for i in range(40)]
    points = spark.createDataFrame(rows, "item long, vec array<double>")
    got = clusters.k_medoids(points, 2).collect()
    assert len({(r.item % 2, r.medoid % 2) for r in got}) == 2  # two clean clusters
    truth = spark.createDataFrame([(i, i % 2) for i in range(40)], "item long, label long")
    assert clusters.purity(clusters.k_medoids(points, 2), truth).first().purity == 1.0


def test_concept_distance(spark):
    typ = typicality(spark.createDataFrame([("a", "x", 1), ("b", "x", 1), ("a", "y", 1), ("b", "y", 1), ("c", "z", 1)], EDGES))
    got = clusters.concept_distance(typ).collect()
    assert len(got) == 1 and math.isclose(got[0].cosine_distance, 0, abs_tol=1e-12) and got[0].jaccard_distance == 0
