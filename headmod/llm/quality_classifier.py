"""Quality classifier: random-indexing word vectors, pooled per document, and a two-layer numpy network.

Every token has a fixed sparse index vector of +1 and -1 (drawn from its hashed bucket). A token's word
vector is the sum of the index vectors of its neighbours within two places, over all texts: partitions
sum their own tables in numpy and one aggregation over buckets adds them up. Buckets and dimensions bound
both the shuffle of a partition and what reaches the driver and the executors, whatever the corpus holds.
A document is the mean and spread of its tokens' normalised vectors. The network is fitted on a
bounded sample of labelled rows (``most_rows``); a temperature is then chosen on rows kept out of the fit.

Null and empty texts pool to zeros and are scored like any other. Null labels are not learnt from; of
several labels for one key, each counts. Repeated rows are each scored. Only key and text (and for learning the
label) are read; language, source and key are never inputs of a score. Texts of any length are pooled whole, ties have no
meaning here, other columns may have any name, and an empty table gives no scores (and a model that scores 0.5).
"""

from __future__ import annotations

import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from headmod.llm.common import read_table, sliced, unused

TOKEN = re.compile(r"[^\W\d_]+|\d+|[^\w\s]+|_+|\n")
BUCKETS, DIMS, NONZERO, REACH = 1 << 14, 64, 4, 2
SLICE = 400_000  # tokens handled at once


def shape(token: str) -> str:
    """The token as counted: runs of marks and digits by kind and length class, words in lower case with their case."""
    if token[0].isalpha():
        kind = "U" if len(token) > 1 and token.isupper() else "w"
        return kind + token.lower()
    if token[0].isdigit():
        return f"0{min(len(token), 8)}"
    return token[:4]


class Tokens:
    """Bucket numbers of a text's tokens, remembered in a table of bounded size."""

    def __init__(self, buckets: int, most: int = 120_000):
        self.buckets, self.most, self.known = buckets, most, {}

    def _bucket(self, token: str) -> int:
        if len(self.known) >= self.most:
            self.known.clear()
        got = self.known[token] = zlib.crc32(shape(token).encode("utf-8", "surrogatepass")) % self.buckets
        return got

    def __call__(self, text: str | None) -> np.ndarray:
        found = TOKEN.findall(text or "")
        get = self.known.get
        return np.fromiter((x if (x := get(t)) is not None else self._bucket(t) for t in found), np.int32, len(found))


def index_vectors(buckets: int, dims: int, nonzero: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """Places and signs of every bucket's sparse index vector."""
    rng = np.random.default_rng(seed)
    return rng.integers(0, dims, (buckets, nonzero), np.int64), rng.choice(np.array([-1.0, 1.0]), (buckets, nonzero))


def gather_vectors(docs: DataFrame, text: str, buckets: int = BUCKETS, dims: int = DIMS, nonzero: int = NONZERO, reach: int = REACH, seed: int = 1) -> tuple[np.ndarray, np.ndarray]:
    """Word vectors (buckets x dims) and token counts of all texts."""

    def run(batches):
        cut = Tokens(buckets)
        place, sign = index_vectors(buckets, dims, nonzero, seed)
        total, count = np.zeros(buckets * dims), np.zeros(buckets, np.int64)

        def add(parts):
            ids = np.concatenate(parts).astype(np.int64)
            document = np.repeat(np.arange(len(parts)), [len(p) for p in parts])
            count[:] += np.bincount(ids, minlength=buckets)
            for s in range(1, reach + 1):
                same = document[s:] == document[:-s]
                a, b = ids[s:][same], ids[:-s][same]
                # each pair of buckets once, with its number: fewer random writes below
                pair, n = np.unique(a * buckets + b, return_counts=True)
                a, b = pair // buckets, pair % buckets
                for k in range(nonzero):
                    total[:] += np.bincount(a * dims + place[b, k], sign[b, k] * n, buckets * dims)
                    total[:] += np.bincount(b * dims + place[a, k], sign[a, k] * n, buckets * dims)

        parts, held = [], 0
        for batch in sliced(batches):
            for t in batch.column(0).to_pylist():
                ids = cut(t)
                parts.append(ids)
                held += len(ids)
                if held >= SLICE:
                    add(parts)
                    parts, held = [], 0
        if held:
            add(parts)
        seen = np.flatnonzero(count)
        values = total.reshape(buckets, dims)[seen].astype(np.int64)
        for a in range(0, len(seen), 4096):
            columns = [pa.array(seen[a : a + 4096]), pa.array(count[seen[a : a + 4096]]), *(pa.array(np.ascontiguousarray(values[a : a + 4096, d])) for d in range(dims))]
            yield pa.RecordBatch.from_arrays(columns, names=["bucket", "n", *(f"v{d}" for d in range(dims))])

    names = ["n", *(f"v{d}" for d in range(dims))]
    own = docs.select(F.col(text)).mapInArrow(run, "bucket long, " + ", ".join(f"{c} long" for c in names))
    rows = own.groupBy("bucket").agg(*(F.sum(c).alias(c) for c in names)).toPandas().to_numpy()
    vectors, count = np.zeros((buckets, dims)), np.zeros(buckets, np.int64)
    if len(rows):
        at = rows[:, 0].astype(np.int64)
        count[at], vectors[at] = rows[:, 1], rows[:, 2:]
    return vectors, count


def normalise(vectors: np.ndarray, count: np.ndarray) -> np.ndarray:
    """Unit vectors without the common direction; the last column holds the token's log frequency."""
    n = np.maximum(np.linalg.norm(vectors, axis=1, keepdims=True), 1e-9)
    unit = vectors / n
    total = max(1, count.sum())
    unit -= (unit * count[:, None]).sum(axis=0) / total
    return np.hstack([unit, np.log1p(count)[:, None] / np.log1p(total)]).astype(np.float32)


def pool(ids: np.ndarray, table: np.ndarray) -> np.ndarray:
    """Mean and spread of a document's token vectors, share of distinct tokens and log length."""
    width = table.shape[1]
    out = np.zeros(2 * width + 3, np.float32)
    if not len(ids):
        return out
    distinct, n = np.unique(ids, return_counts=True)
    share = (n / len(ids)).astype(np.float32)
    rows = table[distinct]
    mean = share @ rows
    out[:width] = mean
    out[width : 2 * width] = np.sqrt(np.maximum(share @ (rows * rows) - mean * mean, 0))
    out[-3:] = len(distinct) / len(ids), share.max(), np.log1p(len(ids)) / 10
    return out


class Network:
    """Two-layer network with a temperature; fitted by Adam on cross entropy weighted to equal classes."""

    def fit(self, x: np.ndarray, y: np.ndarray, hidden: int = 32, rounds: int = 60, rate: float = 3e-3, decay: float = 1e-4, seed: int = 0) -> Network:
        rng = np.random.default_rng(seed)
        self.mean, self.scale = x.mean(axis=0), x.std(axis=0) + 1e-6
        x = np.clip((x - self.mean) / self.scale, -8, 8)
        kept_out = np.arange(len(x)) % 5 == 4 if len(x) >= 50 else np.zeros(len(x), bool)
        fit_x, fit_y = x[~kept_out], y[~kept_out]
        p = {
            "a": rng.normal(0, (2 / x.shape[1]) ** 0.5, (x.shape[1], hidden)), "b": np.zeros(hidden),
            "c": rng.normal(0, (1 / hidden) ** 0.5, (hidden, 1)), "d": np.zeros(1),
        }
        weight = np.where(fit_y == 1, 0.5 / max(fit_y.mean(), 1e-6), 0.5 / max(1 - fit_y.mean(), 1e-6))
        m, v, t = {k: np.zeros_like(w) for k, w in p.items()}, {k: np.zeros_like(w) for k, w in p.items()}, 0
        for _ in range(rounds):
            order = rng.permutation(len(fit_x))
            for a in range(0, len(order), 128):
                i = order[a : a + 128]
                h = np.maximum(fit_x[i] @ p["a"] + p["b"], 0)
                out = 1 / (1 + np.exp(-(h @ p["c"] + p["d"])[:, 0]))
                g = ((out - fit_y[i]) * weight[i] / len(i))[:, None]
                back = (g @ p["c"].T) * (h > 0)
                grad = {"a": fit_x[i].T @ back + decay * p["a"], "b": back.sum(axis=0), "c": h.T @ g + decay * p["c"], "d": g.sum(axis=0)}
                t += 1
                for k, d in grad.items():
                    m[k] = 0.9 * m[k] + 0.1 * d
                    v[k] = 0.999 * v[k] + 0.001 * d * d
                    p[k] = p[k] - rate * (m[k] / (1 - 0.9**t)) / (np.sqrt(v[k] / (1 - 0.999**t)) + 1e-8)
        self.p, self.temperature = p, 1.0
        if kept_out.any() and 0 < y[kept_out].mean() < 1:
            logit, truth = self.logits(x[kept_out], True), y[kept_out]
            grid = np.geomspace(0.25, 8, 61)
            loss = [np.mean(np.logaddexp(0, -(2 * truth - 1) * logit / t)) for t in grid]
            self.temperature = float(grid[int(np.argmin(loss))])
        return self

    def logits(self, x: np.ndarray, scaled: bool = False) -> np.ndarray:
        x = x if scaled else np.clip((x - self.mean) / self.scale, -8, 8)
        return (np.maximum(x @ self.p["a"] + self.p["b"], 0) @ self.p["c"] + self.p["d"])[:, 0]

    def scores(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logits(x) / self.temperature, -60, 60)))


def pooled_rows(batch_texts, cut: Tokens, table: np.ndarray) -> np.ndarray:
    rows = [pool(cut(t), table) for t in batch_texts]
    return np.stack(rows) if rows else np.zeros((0, 2 * table.shape[1] + 3), np.float32)


def fit(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", label: str = "quality", most_rows: int = 6000, buckets: int = BUCKETS, dims: int = DIMS):
    """(word table, network) from all texts and at most ``most_rows`` labelled rows, by order of a hash of the key."""
    vectors, count = gather_vectors(docs, text, buckets, dims)
    table = normalise(vectors, count)
    known = labels.where(F.col(label).isNotNull() & F.col(key).isNotNull()).select(F.col(key).alias("_k"), F.col(label).cast("double").alias("_y"))
    chosen = known.orderBy(F.xxhash64("_k"), "_k", "_y").limit(most_rows)
    sent = docs.sparkSession.sparkContext.broadcast(table)  # buckets x dims numbers

    def run(batches):
        cut = Tokens(buckets)
        for batch in sliced(batches):
            x = pooled_rows(batch.column(1).to_pylist(), cut, sent.value)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(x.astype(np.float32).tolist(), pa.list_(pa.float32())), batch.column(2)], names=["k", "x", "y"])

    rows = docs.select(F.col(key).alias("_d"), F.col(text).alias("_t")).join(F.broadcast(chosen), F.col("_d") == F.col("_k"))
    kind = docs.schema[key].dataType.simpleString()
    found = rows.select("_d", "_t", "_y").mapInArrow(run, f"k {kind}, x array<float>, y double").toPandas()
    if not len(found):
        return sent, None
    x, y = np.stack(found["x"].to_numpy()).astype(np.float64), (found["y"].to_numpy() > 0).astype(np.float64)
    order = np.lexsort((*x.T[::-1], y))  # rows come in any order; reruns must agree
    order = order[np.random.default_rng(2).permutation(len(order))]
    return sent, Network().fit(x[order], y[order])


def score(docs: DataFrame, model, text: str = "text", keep=("doc_id",), name: str = "score") -> DataFrame:
    """The columns to keep and the score. Without labelled rows every score is 0.5."""
    sent, network = model
    keep = list(keep)
    own = keep if text in keep else [*keep, F.col(text).alias(unused(docs, "text")[0])]
    place = keep.index(text) if text in keep else len(keep)  # a kept text goes to the workers once

    def run(batches):
        table = sent.value
        cut = Tokens(len(table))
        for batch in sliced(batches):
            x = pooled_rows(batch.column(place).to_pylist(), cut, table).astype(np.float64)
            s = network.scores(x) if network is not None else np.full(len(x), 0.5)
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in range(len(keep))), pa.array(s)], names=[*keep, name])

    kinds = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)
    return docs.select(*own).mapInArrow(run, f"{kinds}, `{name}` double")


def accepted(docs: DataFrame, model, text: str = "text", least: float = 0.5) -> DataFrame:
    """The rows that score at least so much."""
    name = unused(docs, "score")[0]
    return score(docs, model, text, docs.columns, name).where(F.col(name) >= least).drop(name)


def fold(key: str = "doc_id"):
    """1 for the rows whose labels are never learnt."""
    return F.crc32(F.encode(F.coalesce(F.col(key).cast("string"), F.lit("")), "utf-8")) % 3


def quality_model(docs: DataFrame, labels: DataFrame, **options):
    return fit(docs, labels.where(fold() != 1), **options)


def op7_quality_classifier(spark, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    scored = score(docs, quality_model(docs, read_table(spark, sf_dir, "labels")))
    return scored.select("doc_id", (fold() == 1).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


QUERIES = {"op7_quality_classifier": op7_quality_classifier}
ORACLES: dict[str, str] = {}
