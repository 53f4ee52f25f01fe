import math

import pytest

from headmod.modnet import centrality, hierarchy, score

NET = "domain string, src string, dst string"
GRAPHS = {
    "path": ([("a", "b"), ("b", "c"), ("c", "d")], {"a": 0, "b": 2, "c": 2, "d": 0}),
    "star": ([("h", x) for x in "abcde"], {"h": 10, "a": 0}),
    "cycle": ([("a", "b"), ("b", "c"), ("c", "d"), ("d", "e"), ("a", "e")], {"a": 1, "c": 1}),
    "full": ([("a", "b"), ("a", "c"), ("a", "d"), ("b", "c"), ("b", "d"), ("c", "d")], {"a": 0, "d": 0}),
    "parts": ([("a", "b"), ("b", "c"), ("x", "y")], {"b": 1, "x": 0}),
}


@pytest.fixture(scope="module")
def nets(spark):
    return spark.createDataFrame([(k, a, b) for k, (edges, _) in GRAPHS.items() for a, b in edges], NET)


@pytest.mark.parametrize("way", ["local", "relational", "sampled"])
def test_closed_forms(nets, way):
    run = {"local": centrality.betweenness, "relational": centrality.betweenness_relational, "sampled": lambda e: centrality.betweenness_sampled(e, 100)}[way]
    got = {(r.domain, r.node): r.g for r in run(nets).collect()}
    for name, (_, want) in GRAPHS.items():
        for node, g in want.items():
            assert got[(name, node)] == pytest.approx(g)


def test_tied_network_counts_nothing(nets):
    nl = score.normalise_log(centrality.betweenness(nets)).collect()
    assert all(r.nl == 0 for r in nl if r.domain in ("cycle", "full"))
    assert all(math.isfinite(r.nl) and r.nl <= 0 for r in nl)
    assert min(r.nl for r in nl) == pytest.approx(math.log(1e-6))


def test_golden_network(spark):
    phrases = hierarchy.part_phrases(spark, "/root/testdata/sf0.01")
    hier = hierarchy.derive_modifiers(hierarchy.suffixes(phrases))
    net = hierarchy.modifier_network(hier)
    assert net.where("domain = 'ring'").count() == 188
    assert hierarchy.modifier_network(hier, True).where("domain = 'ring'").count() == 189
    g = {r.node: r.g for r in centrality.betweenness(net).where("domain = 'ring'").collect()}
    assert len(g) == 38 and g["large"] == pytest.approx(92.832, abs=1e-3) and g["red"] == pytest.approx(0.290, abs=1e-3)
    scores = score.pure_scores(score.normalise_log(centrality.betweenness(net)))
    purest = [(r.term, round(r.score, 3)) for r in score.rank_pure(scores, 3).collect()]
    assert purest[:2] == [("new", -83.201), ("red", -83.157)]
    assert {r.term for r in score.rank_pure(scores, 6).collect()} == {"new", "red", "blue", "cold", "hot", "old"}


def test_domain_guard(spark):
    nodes = spark.createDataFrame([("food", "hot dog"), ("animal", "dog"), ("food", "big hot dog")], "domain string, phrase string")
    assert [(r.child, r.label) for r in hierarchy.derive_modifiers(nodes).collect()] == [("big hot dog", "big")]
    assert hierarchy.derive_modifiers(nodes, same_domain=False).count() == 2


def test_cutoff(spark):
    scores = spark.createDataFrame([(f"t{i}", float(i), 1) for i in range(20)], "term string, score double, n_networks long")
    labels = spark.createDataFrame([(f"t{i}", 2 if i < 9 else 0) for i in range(20)], "term string, label int")
    assert score.choose_cutoff(score.precision_curve(scores, labels)).first().n == 10
