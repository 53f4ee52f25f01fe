"""Concept vectors, distances between concepts, and k-medoids clusters."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import window as W

from headmod.sources.folders import shared_dir


def concept_distance(typ: DataFrame) -> DataFrame:
    """Cosine and Jaccard distance of concepts that share an entity (vectors of P(e|c)); others are at distance 1.

    An equality self-join on the entity: no pair without a common entity is made.
    """
    norm = typ.groupBy("concept").agg(F.sqrt(F.sum(F.col("p_e_c") ** 2)).alias("norm"), F.count("*").alias("size"))
    v = typ.select("entity", "concept", "p_e_c").join(norm, "concept")
    a, b = (v.select("entity", *(F.col(c).alias(f"{c}_{s}") for c in ("concept", "p_e_c", "norm", "size"))) for s in "ab")
    shared = a.join(b, "entity").where("concept_a < concept_b")
    dots = shared.groupBy("concept_a", "concept_b").agg(
        F.sum(F.col("p_e_c_a") * F.col("p_e_c_b")).alias("dot"), F.count("*").alias("common"), F.first("norm_a").alias("na"), F.first("norm_b").alias("nb"), F.first("size_a").alias("sa"), F.first("size_b").alias("sb")
    )
    return dots.select(
        "concept_a", "concept_b", "common", (1 - F.col("dot") / (F.col("na") * F.col("nb"))).alias("cosine_distance"), (1 - F.col("common") / (F.col("sa") + F.col("sb") - F.col("common"))).alias("jaccard_distance")
    )


def distance(a, b):
    """Euclidean distance of two array columns, in expressions only."""
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: F.pow(x.cast("double") - y.cast("double"), F.lit(2.0))), F.lit(0.0), lambda s, x: s + x))


def assign_medoids(points: DataFrame, medoids: DataFrame, item: str = "item", vec: str = "vec") -> DataFrame:
    """item, medoid, dist of the nearest of few medoids; ties go to the smaller medoid.

    The medoids (k rows) are one broadcast array, compared within each row.
    """
    few = medoids.agg(F.array_sort(F.collect_list(F.struct(F.col(item).alias("m"), F.col(vec).alias("v")))).alias("ms"))
    near = points.join(F.broadcast(few)).select(item, F.array_min(F.transform("ms", lambda m: F.struct(distance(F.col(vec), m["v"]).alias("dist"), m["m"].alias("medoid")))).alias("x"))
    return near.select(item, F.col("x.medoid").alias("medoid"), F.col("x.dist").alias("dist"))


def summed_distances(members: DataFrame, item: str, vec: str, block: int = 512) -> DataFrame:
    """medoid, item, cost: each member's summed distance to all members of its cluster.

    Candidates and members are packed in blocks of about ``block`` rows and meet block by block, so a cluster of n members
    makes (n / ``block``) ** 2 rows, not n * n; each meeting adds up its members before the shuffle.
    """
    size = members.groupBy("medoid").agg(F.ceil(F.count("*") / block).cast("long").alias("blocks"))
    packed = (
        members.join(F.broadcast(size), "medoid")  # k rows
        .groupBy("medoid", F.pmod(F.xxhash64(item), F.col("blocks")).alias("block"))
        .agg(F.array_sort(F.collect_list(F.struct(F.col(item).alias("item"), F.col(vec).cast("array<double>").alias("vec")))).alias("c"))
    )
    packs = (
        members.join(F.broadcast(size), "medoid")
        .groupBy("medoid", "blocks", F.pmod(F.xxhash64(F.lit(1), item), F.col("blocks")).alias("pack"))
        .agg(F.collect_list(F.col(vec).cast("array<double>")).alias("m"))
        .withColumn("block", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)))
    )

    def run(batches):
        for batch in batches:
            for medoid, c, m in zip(*(batch.column(i) for i in range(3)), strict=True):
                c = c.as_py()
                own, other = np.array([x["vec"] for x in c], float), np.array(m.as_py(), float)
                cost = sum(np.sqrt(((own - v) ** 2).sum(axis=1)) for v in other)
                yield pa.RecordBatch.from_arrays([pa.array([medoid.as_py()] * len(c), batch.column(0).type), pa.array([x["item"] for x in c], batch.column(0).type), pa.array(cost, pa.float64())], names=["medoid", "item", "cost"])

    kind = members.schema[item].dataType.simpleString()
    parts = packs.join(packed, ["medoid", "block"]).select("medoid", "c", "m").mapInArrow(run, f"medoid {kind}, item {kind}, cost double")
    return parts.groupBy("medoid", F.col("item").alias(item)).agg(F.sum("cost").alias("cost"))


def k_medoids(points: DataFrame, k: int, rounds: int = 10, item: str = "item", vec: str = "vec", sample: int | None = None) -> DataFrame:
    """item, medoid, dist after alternating assignment and medoid choice.

    Start: the k points with the smallest hash. A cluster's medoid is the member with the least summed distance to all of
    its members, whose CPU grows with the square of a cluster. With ``sample``, an approximation, candidates and the
    members they are held against are at most so many of each cluster, by hash.
    Only the k medoid names come to the driver, to see that nothing moved.
    """
    rank = W.Window.partitionBy("medoid").orderBy(F.xxhash64(item), item)
    medoids = points.orderBy(F.xxhash64(item), item).limit(k)
    names = None
    for _ in range(rounds):
        own = assign_medoids(points, medoids, item, vec)
        if sample is not None:
            own = own.withColumn("r", F.row_number().over(rank)).where(F.col("r") <= sample)
        some = own.join(points, item).select("medoid", item, vec)
        cost = summed_distances(some, item, vec)
        best = cost.groupBy("medoid").agg(F.min_by(item, F.struct(F.round("cost", 9), F.col(item))).alias(item))
        found = sorted(r[0] for r in best.select(item).collect())  # k names
        medoids = points.where(F.col(item).isin(found))
        if found == names:
            break
        names = found
    return assign_medoids(points, medoids, item, vec)


def k_medoids_sparse(distances: DataFrame, items: DataFrame, k: int, rounds: int = 3) -> DataFrame:
    """item, medoid, dist of k-medoids over items whose distances are 1 but for the listed pairs: concept vectors.

    ``distances(a, b, dist)`` holds pairs with a < b; ``items(item, weight)`` all items. Start: the k heaviest items, ties by
    name. Vectors are never made dense: an item joins the medoid it is listed with at the least distance (or the first
    medoid, at 1), and a cluster's medoid has the least sum, which is the cluster's size less what its listed pairs save.
    Rounds are fixed and each is written, so only the k medoids are ever broadcast.
    """
    shared_dir(items.sparkSession)
    both = distances.select("a", "b", "dist").unionByName(distances.select(F.col("b").alias("a"), F.col("a").alias("b"), "dist")).checkpoint()
    medoids = items.orderBy(F.desc("weight"), "item").limit(k).select(F.col("item").alias("medoid"))
    out = None
    for i in range(rounds):
        near = both.join(F.broadcast(medoids), F.col("b") == F.col("medoid")).select(F.col("a").alias("item"), "medoid", "dist")
        own = medoids.select(F.col("medoid").alias("item"), "medoid", F.lit(0.0).alias("dist"))
        first = F.broadcast(medoids.agg(F.min("medoid").alias("first")))
        best = near.unionByName(own).groupBy("item").agg(F.min(F.struct(F.round("dist", 9).alias("r"), "medoid", "dist")).alias("x"))
        out = items.join(first).join(best, "item", "left").select("item", F.coalesce("x.medoid", "first").alias("medoid"), F.coalesce("x.dist", F.lit(1.0)).alias("dist"))
        out = out.checkpoint()
        if i + 1 < rounds:
            side = lambda c: out.select(F.col("item").alias(c), F.col("medoid").alias(f"m_{c}"))  # noqa: E731, B023
            saved = both.join(side("a"), "a").join(side("b"), "b").where("m_a = m_b").groupBy(F.col("a").alias("item")).agg(F.sum(1 - F.col("dist")).alias("saved"))
            rows = out.join(saved, "item", "left").withColumn("saved", F.round(F.coalesce("saved", F.lit(0.0)), 9))
            medoids = rows.groupBy("medoid").agg(F.min(F.struct((-F.col("saved")).alias("s"), "item")).alias("x")).select(F.col("x.item").alias("medoid"))
    return out


def concept_clusters(typ: DataFrame, k: int, rounds: int = 3) -> DataFrame:
    """concept, medoid: k-medoids of concepts by cosine distance of their entity vectors."""
    distances = concept_distance(typ).select(F.col("concept_a").alias("a"), F.col("concept_b").alias("b"), F.col("cosine_distance").alias("dist"))
    items = typ.groupBy(F.col("concept").alias("item")).agg(F.sum("n").alias("weight"))
    return k_medoids_sparse(distances, items, k, rounds).select(F.col("item").alias("concept"), "medoid")


def load_clusters(clusters: DataFrame) -> DataFrame:
    """Supplied clusters as concept, cluster (named by its medoid)."""
    return clusters.select("concept", F.col("medoid").alias("cluster")).dropDuplicates(["concept"])


def domain_of(terms: DataFrame, clusters: DataFrame) -> DataFrame:
    """Terms with the domain (cluster) of their concept; unclustered concepts are their own domain."""
    return terms.join(clusters, "concept", "left").withColumn("domain", F.coalesce("cluster", "concept")).drop("cluster")


def purity(assigned: DataFrame, truth: DataFrame, item: str = "item") -> DataFrame:
    """Share of items whose cluster's commonest label is their own."""
    counts = assigned.join(truth, item).groupBy("medoid", "label").count()
    return counts.groupBy("medoid").agg(F.max("count").alias("top"), F.sum("count").alias("all")).agg((F.sum("top") / F.sum("all")).alias("purity"), F.count("*").alias("n_clusters"))
