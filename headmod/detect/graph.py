"""Component graphs of a query: chains, cycles, several heads."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def component_graph(evidence: DataFrame, edge_mode: str = "both", margin: float = 0.0) -> DataFrame:
    """query, modifier, head, weight: edges from modifier to head.

    ``strict`` keeps the stronger direction of a pair (none for a tie); ``both`` keeps each direction with evidence
    of at least ``margin`` times the other's.
    """
    back = evidence.select("query", F.col("modifier").alias("head"), F.col("head").alias("modifier"), F.col("f").alias("g"))
    rows = evidence.join(back, ["query", "head", "modifier"])
    keep = F.col("f") > F.col("g") if edge_mode == "strict" else F.col("f") >= margin * F.col("g")
    return rows.where((F.col("f") > 0) & keep).select("query", "modifier", "head", F.col("f").alias("weight"))


def reachable(nodes: list, edges: dict) -> dict:
    out = {}
    for v in nodes:
        seen, todo = set(), [v]
        while todo:
            for h in edges.get(todo.pop(), {}):
                if h not in seen:
                    seen.add(h)
                    todo.append(h)
        out[v] = seen
    return out


def decide(nodes: list, links: list[tuple]) -> tuple[str, list, list]:
    """(rule, heads, removed edges) of one small graph of (modifier, head, weight).

    While there is a cycle: if it leads to a component outside of it, the cycle is a modifier as a whole (its inner
    edges go); otherwise its weakest edge goes (ties by names). Then the sinks are the heads: one by a chain, or
    several in conflict. A graph without edges is not identifiable.
    """
    edges: dict = {}
    for m, h, w in links:
        edges.setdefault(m, {})[h] = w
    if not edges:
        return "no_evidence", [], []
    removed, rule = [], "chain"
    while True:
        reach = reachable(nodes, edges)
        cyclic = sorted(v for v in nodes if v in reach[v])
        if not cyclic:
            break
        group = sorted(v for v in reach[cyclic[0]] if cyclic[0] in reach[v])
        outside = {h for v in group for h in edges.get(v, {}) if h not in group}
        inner = [(w, m, h) for m in group for h, w in edges.get(m, {}).items() if h in group]
        gone = inner if outside else [min(inner)]
        rule = "collapsed_cycle" if outside else "broken_cycle"
        for _, m, h in gone:
            del edges[m][h]
            removed.append((m, h))
    touched = {m for m, h in edges.items() if h} | {x for h in edges.values() for x in h}
    sinks = sorted(v for v in touched if not edges.get(v))
    if len(sinks) > 1:
        return "multi_head", sinks, removed
    return rule, sinks, removed


def chains(nodes: list, links: list[tuple], head: str) -> list[list]:
    """All paths of an acyclic graph that end at the head, from their first modifier."""
    before: dict = {}
    for m, h, _ in links:
        before.setdefault(h, []).append(m)

    def paths(v):
        own = sorted(before.get(v, []))
        return [[*p, v] for m in own for p in paths(m)] if own else [[v]]

    return paths(head)


def decide_graphs(graph: DataFrame, comps: DataFrame) -> DataFrame:
    """query, rule, heads and chains (modifiers in the order in which they modify, up to a head) of every query; one packed row
    per query goes to the kernel, in Arrow batches."""
    nodes = comps.groupBy("query").agg(F.array_sort(F.collect_set("component")).alias("nodes"))
    edges = graph.groupBy("query").agg(F.array_sort(F.collect_list(F.struct("modifier", "head", "weight"))).alias("edges"))  # n * (n - 1) of a short query
    packed = nodes.join(edges, "query", "left")

    def run(batches):
        for pdf in batches:
            links = [[] if e is None else [(x["modifier"], x["head"], x["weight"]) for x in e] for e in pdf["edges"]]
            out = [decide(list(n), e) for n, e in zip(pdf["nodes"], links, strict=True)]
            left = [[e for e in own if (e[0], e[1]) not in set(gone)] for own, (_, _, gone) in zip(links, out, strict=True)]
            orders = [[" > ".join(p) for h in heads for p in chains(n, own, h)] for n, own, (_, heads, _) in zip(pdf["nodes"], left, out, strict=True)]
            yield pd.DataFrame({"query": pdf["query"], "rule": [x[0] for x in out], "heads": [x[1] for x in out], "chains": orders})

    return packed.mapInPandas(run, "query string, rule string, heads array<string>, chains array<string>")
