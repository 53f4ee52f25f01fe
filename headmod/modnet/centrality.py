"""Betweenness and degree centrality of modifier networks."""

from __future__ import annotations

from collections import deque

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import window as W

from headmod.sources.folders import shared_dir


def brandes(nodes: list, edges: list[tuple], directed: bool, sources: list | None = None) -> dict:
    """Dependency sums over shortest paths from the given sources (all by default); undirected pairs count once."""
    near: dict = {v: [] for v in nodes}
    for a, b in edges:
        near[a].append(b)
        if not directed:
            near[b].append(a)
    total = dict.fromkeys(nodes, 0.0)
    for s in nodes if sources is None else sources:
        order, before, paths, depth = [], {v: [] for v in nodes}, dict.fromkeys(nodes, 0), {s: 0}
        paths[s] = 1
        queue = deque([s])
        while queue:
            v = queue.popleft()
            order.append(v)
            for w in near[v]:
                if w not in depth:
                    depth[w] = depth[v] + 1
                    queue.append(w)
                if depth[w] == depth[v] + 1:
                    paths[w] += paths[v]
                    before[w].append(v)
        credit = dict.fromkeys(nodes, 0.0)
        for w in reversed(order):
            for v in before[w]:
                credit[v] += paths[v] / paths[w] * (1 + credit[w])
            if w != s:
                total[w] += credit[w]
    half = 1 if directed else 2
    return {v: x / half for v, x in total.items()}


def betweenness(edges: DataFrame, directed: bool = False) -> DataFrame:
    """domain, node, g: one network is one group, small by nature; giant ones go to ``betweenness_sampled``."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        nodes = sorted({*pdf["src"], *pdf["dst"]})
        g = brandes(nodes, list(zip(pdf["src"], pdf["dst"], strict=True)), directed)
        return pd.DataFrame({"domain": pdf["domain"].iloc[0], "node": nodes, "g": [g[v] for v in nodes]})

    return edges.groupBy("domain").applyInPandas(run, "domain string, node string, g double")


def betweenness_sampled(edges: DataFrame, pivots: int, directed: bool = False) -> DataFrame:
    """domain, node, g estimated from pivot sources, one task for each (domain, pivot block); all pivots give the exact value."""
    ends = edges.select("domain", F.explode(F.array("src", "dst")).alias("node")).distinct()
    order = W.Window.partitionBy("domain").orderBy(F.xxhash64("node"), "node")
    chosen = ends.withColumn("r", F.row_number().over(order)).withColumn("n", F.count("*").over(W.Window.partitionBy("domain")))
    blocks = chosen.where(F.col("r") <= pivots).groupBy("domain", (F.col("r") % 8).alias("block")).agg(F.collect_list("node").alias("pivots"), F.first("n").alias("n"))
    tasks = edges.join(blocks, "domain")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        nodes = sorted({*pdf["src"], *pdf["dst"]})
        g = brandes(nodes, list(zip(pdf["src"], pdf["dst"], strict=True)), directed, list(pdf["pivots"].iloc[0]))
        scale = pdf["n"].iloc[0] / min(pivots, pdf["n"].iloc[0])
        return pd.DataFrame({"domain": pdf["domain"].iloc[0], "node": nodes, "g": [g[v] * scale for v in nodes]})

    parts = tasks.groupBy("domain", "block").applyInPandas(run, "domain string, node string, g double")
    return parts.groupBy("domain", "node").agg(F.sum("g").alias("g"))


def betweenness_relational(edges: DataFrame, directed: bool = False) -> DataFrame:
    """domain, node, g by joins: shortest path counts level by level, then the share of paths through each node.

    V * V rows a network; the twin of the kernel for checks, and for networks that are better spread than local. Each
    level is a checkpoint in the shared folder, so plans do not grow with depth; levels end when no new pair is reached.
    """
    shared_dir(edges.sparkSession)
    step = edges.select("domain", F.col("src").alias("a"), F.col("dst").alias("b"))
    if not directed:
        step = step.unionByName(edges.select("domain", F.col("dst").alias("a"), F.col("src").alias("b"))).distinct()
    nodes = step.select("domain", F.explode(F.array("a", "b")).alias("s")).distinct()
    known = nodes.select("domain", "s", F.col("s").alias("t"), F.lit(0).alias("d"), F.lit(1.0).alias("paths"))
    front, d = known, 0
    while True:
        d += 1
        reached = front.join(step.withColumnRenamed("a", "t"), ["domain", "t"]).groupBy("domain", "s", F.col("b").alias("t")).agg(F.sum("paths").alias("paths"))
        new = reached.join(known.select("domain", "s", "t"), ["domain", "s", "t"], "left_anti")
        front = new.select("domain", "s", "t", F.lit(d).alias("d"), "paths").checkpoint()
        if not front.limit(1).count():
            break
        known = known.unionByName(front)
    known = known.checkpoint()
    first = known.select("domain", "s", F.col("t").alias("v"), F.col("d").alias("d1"), F.col("paths").alias("p1")).where("d1 > 0")
    second = known.select("domain", F.col("s").alias("v"), "t", F.col("d").alias("d2"), F.col("paths").alias("p2")).where("d2 > 0")
    whole = known.select("domain", "s", "t", "d", "paths").where("d > 0")
    through = first.join(second, ["domain", "v"]).where("s <> t").join(whole, ["domain", "s", "t"]).where("d1 + d2 = d")
    g = through.groupBy("domain", "v").agg((F.sum(F.col("p1") * F.col("p2") / F.col("paths")) / (1 if directed else 2)).alias("g"))
    return nodes.select("domain", F.col("s").alias("node")).join(g.withColumnRenamed("v", "node"), ["domain", "node"], "left").select("domain", "node", F.coalesce("g", F.lit(0.0)).alias("g"))


def degree_centrality(edges: DataFrame) -> DataFrame:
    """domain, node, g: number of links."""
    ends = edges.select("domain", F.explode(F.array("src", "dst")).alias("node"))
    return ends.groupBy("domain", "node").agg(F.count("*").cast("double").alias("g"))
