"""Cosines of all rows with the stated queries."""

import io
import math
from contextlib import redirect_stdout

import __spark_entry__
import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from headmod.functions import vectors
from headmod.operators import joins


@pytest.fixture(scope="module")
def many(spark, tmp_path_factory):
    """8,000 vectors of small numbers, with copies, a zero vector, a null vector, a null name and a repeated name."""
    folder = tmp_path_factory.mktemp("vectors")
    vecs = np.random.default_rng(5).integers(-3, 4, (8000, 3)).astype(float)
    vecs[1000:2000], vecs[40] = vecs[0], 0
    rows = [(None if i == 7 else 9 if i == 8 else i, None if i == 60 else v.tolist()) for i, v in enumerate(vecs)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>").write.parquet(f"{folder}/embeddings.parquet")
    return str(folder)


def test_cosines_against_sql(spark, many, tmp_path):
    __spark_entry__.queries()["op_vector_cosine"](spark, many).write.parquet(f"{tmp_path}/got")
    c = duckdb.connect()
    c.execute(f"create view embeddings as select * from '{many}/embeddings.parquet/*.parquet'")
    c.execute(f"create table want as {__spark_entry__.oracle_sql()['op_vector_cosine']}")
    c.execute(f"create table got as select * from '{tmp_path}/got/*.parquet'")
    assert c.execute("select count(*), count(*) filter (isnan(cosine)), count(*) filter (cosine is null) from got").fetchall() == c.execute("select count(*), count(*) filter (isnan(cosine)), count(*) filter (cosine is null) from want").fetchall()
    for x, y in (("got", "want"), ("want", "got")):
        assert c.execute(f"select count(*) from (select a, b, cosine + 0.0 as c from {x} except all select a, b, cosine + 0.0 from {y})").fetchone() == (0,)


def test_cosines_spread_over_tasks(spark, many):
    """Eight cells of 400 queries and 8,000 rows: the tasks follow the cells, not the few blocks of queries or the bytes."""
    got = __spark_entry__.queries()["op_vector_cosine"](spark, many)
    assert got.select(F.spark_partition_id()).distinct().count() > 4
    out = io.StringIO()
    with redirect_stdout(out):
        got.explain("formatted")
    assert out.getvalue().count("REPARTITION_BY_NUM") == 2 and out.getvalue().count("Exchange hashpartitioning") <= 4


def test_cosines_of_odd_vectors(spark):
    rows = [(1, [1.0, 0.0]), (2, [0.0, 0.0]), (3, []), (4, None), (5, [1.0, None]), (6, [1.0, 2.0, 3.0]), (7, [float("nan"), 1.0]), (8, [-1e-6, 1.0])]
    df = spark.createDataFrame(rows, "a long, v array<float>")
    got = {(r.a, r.b): r.cosine for r in vectors.cosines_of_blocks(joins.block_pairs(df, df.withColumnRenamed("a", "b"), 3), 5, most=4).collect()}
    assert len(got) == 64 and got[1, 1] == got[6, 6] == got[8, 8] == 1.0
    assert all(math.isnan(got[k]) for k in ((1, 2), (2, 1), (2, 2), (7, 1), (8, 7)))
    assert all(got[x, y] is None for x in (3, 4, 5) for y in range(1, 9)) and got[6, 1] is None and got[1, 6] is None
    assert math.copysign(1, got[8, 1]) == 1 and got[8, 1] == 0


def test_rounding_does_not_depend_on_the_matrix_product():
    """Cosines at halves of the last digit are those of sums in order."""
    rng = np.random.default_rng(8)
    x, y = rng.normal(size=(300, 64)), rng.normal(size=(200, 64))
    want = [[math.floor(abs(z := float(np.cumsum(a * b)[-1] / np.sqrt(np.cumsum(a * a)[-1] * np.cumsum(b * b)[-1])) * 10) + 0.5) * math.copysign(1, z) / 10 for b in y] for a in x]
    assert (vectors._cosines(x, y, 1) == np.array(want)).all()
    halves = np.array([[1.0, 0, 0, 0], [-1, 0, 0, 0]]), np.array([[1.0, 1, 1, 1], [7, 24, 0, 0], [3, 4, 0, 0]])  # 0.5, 0.28, 0.6
    assert vectors._cosines(*halves, 0).tolist() == [[1.0, 0.0, 1.0], [-1.0, 0.0, -1.0]]
