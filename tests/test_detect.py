import pytest

from headmod.detect import graph, multi, pair, parse

CONCEPTS = "entity string, concept string, rank int, affinity double"


def test_chain():
    links = [("city", "brand", 1.0), ("brand", "device", 1.0), ("city", "device", 1.0), ("device", "cover", 1.0)]
    nodes = ["brand", "city", "cover", "device"]
    assert graph.decide(nodes, links)[:2] == ("chain", ["cover"])
    assert sorted(graph.chains(nodes, links, "cover")) == [["city", "brand", "device", "cover"], ["city", "device", "cover"]]


def test_cycle_with_a_head_outside_collapses():
    assert graph.decide(["x", "y", "z"], [("x", "y", 1.0), ("y", "x", 2.0), ("x", "z", 1.0), ("y", "z", 1.0)])[:2] == ("collapsed_cycle", ["z"])


@pytest.mark.parametrize(("weak", "head"), [("player", "player"), ("college", "college")])
def test_cycle_loses_its_weakest_edge(weak, head):
    links = [("football", "player", 1.0), ("football", "college", 1.0), ("player", "college", 0.1 if weak == "player" else 0.9), ("college", "player", 0.9 if weak == "player" else 0.1)]
    rule, heads, removed = graph.decide(["college", "football", "player"], links)
    assert rule == "broken_cycle" and heads == [head] and len(removed) == 1


def test_no_edges():
    assert graph.decide(["a", "b"], [])[0] == "no_evidence"


def test_several_heads_are_resolved(spark):
    rows = [("q", "desktop", "drive", 0.4), ("q", "desktop", "memory", 0.4), ("q", "drive", "desktop", 0.5), ("q", "memory", "desktop", 0.5), ("q", "drive", "memory", 0.2), ("q", "memory", "drive", 0.2)]
    ev = spark.createDataFrame(rows, "query string, head string, modifier string, f double")
    comps = spark.createDataFrame([("q", c, 0, c, 0) for c in ("desktop", "drive", "memory")], "query string, component string, place int, term string, pos int")
    assert graph.decide_graphs(graph.component_graph(ev, "strict"), comps).first().rule == "multi_head"
    pairs = spark.createDataFrame([("desktop", "drive", 100), ("desktop", "memory", 100)], "a string, b string, n long")
    singles = spark.createDataFrame([("desktop", 300), ("drive", 100), ("memory", 100)], "component string, n long")
    total = spark.createDataFrame([(100000,)], "n_all long")
    assert multi.resolve_heads(multi.mod_prob(ev, pairs, singles, total)).first().head == "desktop"
    zero = spark.createDataFrame([("q", "a", "b", 0.0), ("q", "b", "a", 0.0)], "query string, head string, modifier string, pm double")
    assert multi.resolve_heads(zero).first().head is None


def test_longest_terms(spark):
    lexicon = spark.createDataFrame([("new york", 5), ("new york times", 1), ("york", 9), ("times square", 3)], "term string, freq long")
    queries = spark.createDataFrame([("new york times square",), ("nothing known",), ("york",)], "query string")
    got = {r.query: [t.term for t in r.terms] for r in parse.segment(queries, lexicon).collect()}
    assert got == {"new york times square": ["new york times"], "nothing known": [], "york": ["york"]}
    rare = {r.query: [t.term for t in r.terms] for r in parse.segment(queries, lexicon, rare_below=2).collect()}
    assert rare["new york times square"] == ["new york", "times square"]


def test_components_and_affinity(spark):
    concepts = spark.createDataFrame([("apple", "firm", 1, 0.5), ("microsoft", "firm", 1, 0.4), ("ipad", "tablet", 1, 0.3), ("surface", "tablet", 1, 0.2)], CONCEPTS)
    lexicon = spark.createDataFrame([(t, 1) for t in ("apple", "ipad", "microsoft", "surface")], "term string, freq long")
    comps = parse.components(parse.segment(spark.createDataFrame([("apple ipad microsoft surface",)], "query string"), lexicon), concepts)
    assert {(r.component, r.term) for r in comps.collect()} == {("apple", "apple"), ("apple", "microsoft"), ("ipad", "ipad"), ("ipad", "surface")}
    w = {r.component: round(r.w, 6) for r in pair.component_affinity(comps, concepts).collect()}
    assert w == {"apple": 0.9, "ipad": 0.5}


def test_verdict_does_not_depend_on_order(spark):
    concepts = spark.createDataFrame([("smart cover", "accessory", 1, 0.5), ("iphone", "device", 1, 0.5)], CONCEPTS)
    patterns = spark.createDataFrame([("accessory", "device", 0.9, 3), ("device", "accessory", 0.1, 1)], "head_concept string, mod_concept string, score double, support long")
    pairs = spark.createDataFrame([("iphone", "smart cover"), ("smart cover", "iphone"), ("iphone", "unknown")], "a string, b string")
    assert {(r.a, r.b): r.head for r in pair.detect_pair(pairs, concepts, patterns).collect()} == {("iphone", "smart cover"): "smart cover", ("smart cover", "iphone"): "smart cover", ("iphone", "unknown"): None}
