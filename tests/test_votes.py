"""Votes of pages with very many queries."""

from headmod.evaluation import labels


def test_pages_of_any_size_vote(spark):
    kind = "query string, template string, head string, modifier string, url string, clicks long"
    rows = [("a b", "t_bare2", "a", "b", "u", 1), ("a for b", "t_for", "a", "b", "u", 3), ("b for a", "t_rev", "b", "a", "u", 1)]
    many = spark.range(10_050).selectExpr("concat('q', id) as query", "'t_with' as template", "'x' as head", "'y' as modifier", "'u' as url", "1L as clicks")
    clicks = spark.createDataFrame(rows, kind).unionByName(many)
    got = labels.click_votes(clicks, spark.createDataFrame([("a", "b")], "a string, b string")).collect()
    assert [tuple(r) for r in got] == [("a", "b", 3, 1, "a")]
