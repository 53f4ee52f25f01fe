"""Physical plans that the methods rely on."""

import io
from contextlib import redirect_stdout

import __spark_entry__
from pyspark.sql import functions as F

from headmod.operators import joins
from headmod.sources.query_log import facts
from headmod.taxonomy.conceptualize import conceptualize
from headmod.taxonomy.typicality import typicality


def plan(df) -> str:
    out = io.StringIO()
    with redirect_stdout(out):
        df.explain("formatted")
    return out.getvalue()


def test_filters_and_columns_reach_the_scan(spark, sf_dir):
    text = plan(__spark_entry__.queries()["op_scan_filter"](spark, sf_dir))
    assert "PushedFilters: [" in text and "GreaterThanOrEqual(l_shipdate" in text and "l_comment" not in text
    assert "ReadSchema: struct<l_orderkey:bigint,l_partkey:bigint,l_quantity:double" in text


def test_no_cartesian_product(spark, sf_dir):
    for name in ("pattern_scores", "evidence", "conflict_any_instance", "segment_longest", "ads_match", "op_join_range", "op_join_interval"):
        assert "CartesianProduct" not in plan(__spark_entry__.queries()[name](spark, sf_dir)), name


def test_top_k_is_limited_before_the_shuffle(spark, sf_dir):
    isa = spark.createDataFrame([("a", "b", 1)], "entity string, concept string, n long")
    assert "WindowGroupLimit" in plan(conceptualize(typicality(isa), 5))


def test_log_is_one_scan_of_the_lines(spark, sf_dir):
    assert plan(facts(spark, sf_dir)).count("lineitem.parquet") == 1


def test_salted_and_asof_joins(spark):
    large = spark.createDataFrame([("a", i) for i in range(20)], "k string, v long")
    small = spark.createDataFrame([("a", 1), ("b", 2)], "k string, w long")
    assert joins.salted_join(large, small, "k", 4).count() == 20
    left = spark.createDataFrame([("a", 5, "x"), ("a", 1, "y"), ("b", 1, "z")], "k string, t long, name string")
    right = spark.createDataFrame([("a", 2, 20), ("a", 4, 40), ("a", 6, 60)], "k string, rt long, v long")
    got = {r.name: r.v for r in joins.asof_join(left, right, "k", "t", "rt", ["v"]).collect()}
    assert got == {"x": 40, "y": None, "z": None}
    assert F is not None


def test_entry(spark):
    assert __spark_entry__.entry(spark).count() > 0


def test_bucketed_tables_join_without_a_shuffle(spark, sf_dir):
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        text = plan(__spark_entry__.queries()["op_sink_bucketed"](spark, sf_dir))
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    assert "SortMergeJoin" in text and "Exchange" not in text.split("SortMergeJoin")[-1].split("(")[0] and text.count("Exchange hashpartitioning") == 0


def test_tail_queries_meet_ads(spark):
    for d in ("/root/testdata/sf0.001", "/root/testdata/sf0.01"):
        found = __spark_entry__.queries()["ads_match"](spark, d)
        assert found.count() > 0 and found.where("rank = 1 and cosine > 0").count() > 0


def test_numbered_rows(spark):
    rows = [((i * 7) % 50, f"r{i}") for i in range(50)]
    got = joins.numbered(spark.createDataFrame(rows, "k int, v string").repartition(5), ["k"], "n").collect()
    assert [r.k for r in sorted(got, key=lambda r: r.n)] == list(range(50)) and sorted(r.n for r in got) == list(range(1, 51))


def test_queries_meet_rows_in_blocks(spark):
    rows, queries = spark.range(30).withColumnRenamed("id", "a"), spark.range(11).withColumnRenamed("id", "b")
    assert joins.against_blocks(rows, queries, 4).distinct().count() == 330
