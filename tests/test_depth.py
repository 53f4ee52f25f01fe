"""Networks with long paths."""

from headmod.modnet import centrality


def test_deep_networks_are_followed_to_the_end(spark):
    chain = spark.createDataFrame([("d", f"n{i:02}", f"n{i + 1:02}") for i in range(12)], "domain string, src string, dst string")
    want = {f"n{i:02}": float(i * (12 - i)) for i in range(13)}
    assert {r.node: r.g for r in centrality.betweenness_relational(chain).collect()} == want
    assert {r.node: r.g for r in centrality.betweenness(chain).collect()} == want
