"""The detector over dictionaries held in memory: for single queries, streams and measures of cost.

It gives the verdicts of ``online.detect``. The dictionaries are collected behind a check of their rows and broadcast, so it
serves a knowledge base that fits a process; a larger one is served by the joins of ``online.detect``.
"""

from __future__ import annotations

import math
import time
from collections import defaultdict

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from headmod.detect.graph import decide
from headmod.detect.pair import TIE
from headmod.sources.query_log import PREPOSITIONS

MOST_ROWS = 5_000_000
SCHEMA = "query string, head string, heads array<string>, modifiers array<string>, removed array<string>, rule string"


def _rows(df: DataFrame, *columns: str) -> list:
    found = df.select(*columns).limit(MOST_ROWS + 1).collect()
    if len(found) > MOST_ROWS:
        raise ValueError(f"more than {MOST_ROWS} rows: use online.detect")
    return found


class LocalDetector:
    """Verdicts on one query at a time by dictionary lookups."""

    def __init__(self, lexicon: DataFrame, concepts: DataFrame, patterns: DataFrame, priors: tuple, pure: list[str] | None = None, edge_mode: str = "both"):
        self.terms = {r[0] for r in _rows(lexicon, "term")}
        self.most_words = max((t.count(" ") + 1 for t in self.terms), default=1)
        self.concepts, self.first = defaultdict(list), {}
        for r in _rows(concepts, "entity", "concept", "affinity", "rank"):
            self.concepts[r[0]].append((r[1], r[2]))
            if r[3] == 1:
                self.first[r[0]] = r[1]
        self.patterns = defaultdict(dict)
        for r in _rows(patterns, "head_concept", "mod_concept", "score"):
            self.patterns[r[0]][r[1]] = r[2]
        pairs, singles, total = priors
        self.together, self.single = {(r[0], r[1]): r[2] for r in _rows(pairs, "a", "b", "n")}, {r[0]: r[1] for r in _rows(singles, "component", "n")}
        self.total, self.pure, self.edge_mode = total.first()[0], set(pure or []), edge_mode

    def split(self, words: list[str]) -> tuple[str, str] | None:
        """Head and modifier at the first preposition between known terms."""
        for i in range(1, len(words) - 1):
            if words[i] in PREPOSITIONS:
                head, modifier = " ".join(words[:i]), " ".join(words[i + 1 :])
                if head in self.terms and modifier in self.terms:
                    return head, modifier
        return None

    def segment(self, words: list[str]) -> list[str]:
        """The longest known spans from left to right."""
        spans = [(i, j) for i in range(len(words)) for j in range(i + 1, min(len(words), i + self.most_words) + 1) if " ".join(words[i:j]) in self.terms]
        own = [(i, j) for i, j in spans if not any(a <= i and j <= b and b - a > j - i for a, b in spans)]
        out, stop = [], 0
        for i, j in sorted(own):
            if i >= stop:
                out.append(" ".join(words[i:j]))
                stop = j
        return out

    def components(self, terms: list[str]) -> dict[str, list[str]]:
        """Terms by component, which the first term of an equal first concept names."""
        lead: dict[str, str] = {}
        groups = defaultdict(list)
        for t in terms:
            groups[lead.setdefault(self.first.get(t, f"={t}"), t)].append(t)
        return groups

    def evidence(self, groups: dict[str, list[str]]) -> dict[tuple[str, str], float]:
        """Pattern evidence of every ordered pair of components."""
        weight = {}
        for name, terms in groups.items():
            w = weight[name] = defaultdict(float)
            for t in terms:
                for concept, affinity in self.concepts.get(t, ()):
                    w[concept] += affinity
        out = {}
        for h in groups:
            for m in groups:
                if h != m:
                    out[h, m] = sum(wh * sum(wm * row.get(c, 0.0) for c, wm in weight[m].items()) for ch, wh in weight[h].items() if (row := self.patterns.get(ch)))
        return out

    def product(self, names: list[str], f: dict[tuple[str, str], float]) -> str | None:
        """The head by evidence times priors."""
        best = None
        for h in names:
            pm = []
            for m in names:
                if m != h:
                    n = self.together.get((min(h, m), max(h, m)), 0) or (self.single.get(h, 0) * self.single.get(m, 0) / self.total if self.total else 0)
                    pm.append(f[h, m] * n)
            if pm and min(pm) > 0:
                best = min(best or (math.inf, h), (-round(sum(map(math.log, pm)), 9), h))
        return best[1] if best else None

    def detect(self, query: str, cost: dict | None = None) -> tuple:
        """head, heads, modifiers, removed, rule; ``cost`` gathers seconds of the evidence and of the product rule."""
        words = (query or "").lower().split()
        left = [w for w in words if w not in self.pure]
        removed = [w for w in words if w in self.pure] if left else []
        words = left or words
        found = self.split(words)
        if found:
            return found[0], [found[0]], [found[1]], removed, "preposition"
        groups = self.components(self.segment(words))
        names = sorted(groups)
        if not names:
            return None, [], [], removed, "no_component"
        if len(names) == 1:
            return names[0], sorted(set(groups[names[0]])), [], removed, "single"
        began = time.perf_counter()
        f = self.evidence(groups)
        if cost is not None:
            cost["evidence"] = cost.get("evidence", 0.0) + time.perf_counter() - began
        if len(names) == 2:
            a, b = names
            head, rule = (a if f[a, b] > f[b, a] + TIE else b if f[b, a] > f[a, b] + TIE else None), "pair"
        else:
            keep = (lambda h, m: f[h, m] > f[m, h]) if self.edge_mode == "strict" else (lambda h, m: True)
            rule, heads, _ = decide(names, sorted((m, h, w) for (h, m), w in f.items() if w > 0 and keep(h, m)))
            head = heads[0] if heads else None
            if rule == "multi_head":
                began = time.perf_counter()
                head = self.product(names, f)
                if cost is not None:
                    cost["product"] = cost.get("product", 0.0) + time.perf_counter() - began
        return head, [head] if head is not None else [], [n for n in names if n != head], removed, rule


def detect_rows(queries: DataFrame, detector: LocalDetector) -> DataFrame:
    """Verdicts of a table or a stream of queries; the detector is broadcast once, rows stay where they are."""
    sent = queries.sparkSession.sparkContext.broadcast(vars(detector))  # plain dictionaries, so workers need no package

    def run(batches):
        own = object.__new__(LocalDetector)
        for pdf in batches:
            vars(own).update(sent.value)
            out = [(q, *own.detect(q)) for q in pdf["query"]]
            yield pd.DataFrame(out, columns=["query", "head", "heads", "modifiers", "removed", "rule"])

    return queries.select("query").mapInPandas(run, SCHEMA)


def latency(detector: LocalDetector, queries: list[str]) -> dict[str, float]:
    """Milliseconds of single queries: mean, median and 95th percentile, and the mean of the evidence and of the product rule apart."""
    times, cost = [], {"evidence": 0.0, "product": 0.0}
    for q in queries:
        began = time.perf_counter()
        detector.detect(q, cost)
        times.append(1000 * (time.perf_counter() - began))
    times.sort()
    at = lambda p: times[min(len(times) - 1, int(p * len(times)))]
    return {"mean_ms": sum(times) / len(times), "p50_ms": at(0.5), "p95_ms": at(0.95), **{f"{k}_ms": 1000 * v / len(times) for k, v in cost.items()}}


def offline(base, pure: list[str], priors: tuple, edge_mode: str = "strict") -> LocalDetector:
    """A detector of a learnt base (``study.Base``)."""
    from headmod.sources.isa import lexicon

    return LocalDetector(lexicon(base.isa), base.concepts, base.patterns, priors, pure, edge_mode)


def no_priors(spark) -> tuple:
    """Priors of an unknown log: every pair is unseen."""
    return spark.createDataFrame([], "a string, b string, n long"), spark.createDataFrame([], "component string, n long"), spark.range(1).select(F.lit(0).cast("long").alias("n_all"))
