"""Shared pieces of the text operators: word rule, shared folder, written tables, components."""

from __future__ import annotations

import re
from urllib.parse import urlsplit

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from headmod.sources.folders import drop_folder, fresh_folder, shared_dir  # noqa: F401

#: Words of every contract: maximal runs without ASCII white space.
WORD_SQL = r"[^\x20\x09-\x0D]+"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def saved(df: DataFrame, name: str) -> DataFrame:
    """Write a table to the shared folder and read it again: cuts lineage and survives lost executors."""
    path = fresh_folder(df.sparkSession, name)
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def kept(df: DataFrame) -> DataFrame:
    """A table that is used more than once, kept by the executors in memory or on their disks.

    A lost part is made again from its inputs. It stays until the session clears its cache or ends.
    """
    return df.persist(StorageLevel.MEMORY_AND_DISK)


def written(df: DataFrame, name: str, rows_per_file: int = 250_000) -> DataFrame:
    """Like ``saved``, but made by all tasks first and then written in as few files as its rows need.

    For small tables between steps, which would else be thousands of tiny files.
    """
    own = kept(df)
    files = max(1, -(-own.count() // rows_per_file))
    out = saved(own.coalesce(files), name)
    own.unpersist()
    return out


def filesystem(location: str):
    """Arrow file system and path of a location; plain paths are local."""
    from pyarrow import fs

    parts = urlsplit(location)
    if parts.scheme in ("", "file"):
        return fs.LocalFileSystem(), parts.path
    return fs.FileSystem.from_uri(location)


def sliced(batches, rows: int = 1000):
    """Arrow batches cut to fewer rows, so that a worker holds the strings of a thousand texts at once."""
    for batch in batches:
        for a in range(0, batch.num_rows, rows):
            yield batch.slice(a, rows)


def unused(df: DataFrame, *names: str) -> list[str]:
    """The names, changed until the table has no such columns (Spark's names ignore case)."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in names:
        while name.lower() in taken:
            name = f"_{name}"
        out.append(name)
        taken.add(name.lower())
    return out


def word_count(text) -> F.Column:
    """Words of a text column; null counts as empty."""
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(WORD_SQL)).cast("long")


def hot_keys(counted: DataFrame, keys: list[str], share: int = 10_000, count: str = "n") -> DataFrame | None:
    """The keys with more than one in ``share`` of all counted rows, and into how many parts to cut each; None if there are none.

    There are fewer than ``share`` of them whatever the data, so their list may be broadcast.
    """
    total = counted.agg(F.coalesce(F.sum(count), F.lit(0))).first()[0]
    least = max(1000, total // share)
    hot = counted.where(F.col(count) > least).select(*keys, F.ceil(F.col(count) / least).cast("int").alias("_parts"))
    return written(hot, "hot") if hot.limit(1).count() else None


def split_join(rows: DataFrame, counted: DataFrame, keys: list[str], hot: DataFrame | None, how: str = "inner") -> DataFrame:
    """Inner or left join of rows with the few rows for each key of ``counted``, whose hot keys (``hot_keys``) are cut into parts.

    Rows of a hot key are salted by a hash of their other columns, and its counted rows are repeated for each salt.
    """
    if hot is None:
        return rows.join(counted, keys, how)
    hot, rest = F.broadcast(hot), [c for c in rows.columns if c not in keys]
    salted = rows.join(hot, keys, "left").withColumn("_salt", F.coalesce(F.pmod(F.xxhash64(*rest), "_parts"), F.lit(0)).cast("int")).drop("_parts")
    spread = counted.join(hot, keys, "left").withColumn("_salt", F.explode(F.sequence(F.lit(0), F.coalesce("_parts", F.lit(1)) - 1))).drop("_parts")
    return salted.join(spread, [*keys, "_salt"], how).drop("_salt")


def connected_components(edges: DataFrame) -> DataFrame:
    """Smallest reachable node of every node of an undirected graph.

    ``edges(a, b)`` of any orderable type gives ``(node, component)``. Each round every node points to its smallest
    neighbour's pointer (an aggregation with map-side partial minima), then pointers are shortened once, so rounds grow
    with the logarithm of the longest path. Both joins cut hot nodes into parts: hubs by their degree, known from the
    start, and pointers by how many nodes share them. Rounds end when no pointer moves; each is written to the shared
    folder. Nothing but the number of moved pointers reaches the driver.
    """
    both = written(
        edges.where("a is not null and b is not null and a <> b")
        .selectExpr("inline(array(struct(a as node, b as other), struct(b as node, a as other)))")
        .distinct(),
        "edges",
    )
    label = written(both.groupBy("node").agg(F.least(F.min("other"), F.col("node")).alias("component"), F.count("*").alias("n")), "labels")
    hubs = hot_keys(label.withColumnRenamed("node", "other"), ["other"])
    while True:
        near = split_join(both, label.select(F.col("node").alias("other"), F.col("component").alias("seen")), ["other"], hubs).groupBy("node").agg(F.min("seen").alias("seen"))
        step = written(label.join(near, "node", "left").select("node", "component", "n", F.least("component", F.coalesce("seen", "component")).alias("nearer")), "steps")
        shared = step.groupBy("nearer").agg(F.count("*").alias("m"))
        jump = written(shared.join(label.select(F.col("node").alias("nearer"), F.col("component").alias("further")), "nearer"), "jumps")
        moved = written(
            split_join(step, jump.drop("m"), ["nearer"], hot_keys(jump, ["nearer"], count="m")).select(
                "node", F.least("nearer", "further").alias("component"), "n", (F.least("nearer", "further") != F.col("component")).alias("moved")
            ),
            "labels",
        )
        label = moved.drop("moved")
        if not moved.where("moved").limit(1).count():
            return label.drop("n")
