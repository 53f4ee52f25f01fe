import pytest

from headmod.evaluation import measures, study


@pytest.fixture(scope="module")
def table(spark):
    base = study.knowledge(spark, "/root/testdata/sf0.01")
    return {r.method: r for r in study.compare_methods(base).collect()}


def test_rates_sum_to_one(table):
    assert all(abs(r.accuracy + r.not_identifiable + r.error - 1) < 1e-9 for r in table.values())


def test_patterns_win(table):
    """The order of the methods on unseen names: patterns first, entity pairs identify least, and err least."""
    a = {m: r.accuracy for m, r in table.items()}
    assert a["concept_pair"] >= a["concept_role"] and a["concept_pair"] > a["entity_role"] and a["concept_pair"] > a["entity_pair"]
    ni = {m: r.not_identifiable for m, r in table.items()}
    assert ni["concept_pair"] <= min(ni["entity_role"], ni["entity_pair"]) and table["entity_pair"].error <= 0.05


def test_larger_dictionaries_cover_more(spark):
    base = study.knowledge(spark, "/root/testdata/sf0.001")
    rows = study.size_sweep(base, (5, 50, None), ("concept_pair", "entity_pair")).collect()
    for m in ("concept_pair", "entity_pair"):
        ni = [r.not_identifiable for r in sorted((r for r in rows if r.method == m), key=lambda r: r.size or 10**9)]
        assert ni == sorted(ni, reverse=True)


def test_sign_test_values():
    assert measures.binomial_p(0, 0) == 1.0
    assert measures.binomial_p(10, 0) == pytest.approx(2 / 1024)
    assert measures.binomial_p(5, 5) == 1.0
    assert measures.binomial_p(9000, 8000) < 1e-10
