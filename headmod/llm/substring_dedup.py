"""Substring deduplication by content-defined chunks.

A gear rolling hash over UTF-8 bytes cuts every whole text after each byte whose hash (of the last 32 bytes) is the
least within ``reach`` bytes on both sides, so a cut depends on nearby bytes only and an insertion moves none but the
cuts near it (periodic bytes, whose hashes tie, are cut once a period or after ``low`` bytes). From every chunk on, the shortest stretch of neighbouring chunks with at least ``least_words`` words is a
unit; units are deduplicated by digest. Units that occur in more than one place are joined back, and a repeated passage is
what overlapping recurring units of a text cover. A unit's first occurrence (smallest key, then place) is the one
that is kept.

Two Arrow passes over the texts: one counts 64 bits of the units' digests with map-side partial sums, one joins the units back.
Candidates are then counted again by all 128 bits, so equal halves make no passage. Digests that are hot are known
from the counts and their rows are split by ``split_join``. Nothing is gathered to the driver.

The hash is computed for all bytes at once: sums over 32 bytes and minima over the neighbourhood are built by doubling.
A passage of 51 words holds a whole unit in nearly every case; up to the words of one chunk at its ends stay outside of it.

Null or empty texts have no chunks, texts of fewer than ``least_words`` words no units; a text of any length is read whole.
Rows that repeat both key and text are no repetition of each other and give one result, but count in n_occurrences.
Of texts that tie for a unit's smallest key, the one with the smaller hash of the text holds the first occurrence; null
keys come first. An empty table gives no rows. Other columns are not read, whatever their names.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import window as W

from headmod.llm.common import hot_keys, read_table, saved, sliced, split_join, unused

MIN_BYTES, REACH_BYTES, MAX_BYTES, LEAST_WORDS = 8, 20, 256, 20
GEAR = np.random.default_rng(17).integers(0, 2**32, 256, np.uint32)


def gear_hashes(data: np.ndarray, gear: np.ndarray = GEAR) -> np.ndarray:
    """Rolling hash after each byte: the byte's number plus twice the hash before, in 32 bits."""
    h = gear[data]
    width = 1
    while width < 32:
        shifted = h[:-width] << np.uint32(width) if len(h) > width else h[:0]
        h = h.copy()
        h[width:] += shifted
        width *= 2
    return h


def least_of(h: np.ndarray, width: int) -> np.ndarray:
    """Least of each stretch of ``width`` neighbours."""
    out, n = h, 1
    while n < width:
        step = min(n, width - n)
        out = np.minimum(out[:-step], out[step:])
        n += step
    return out


def cuts(data: np.ndarray, reach: int = REACH_BYTES, high: int = MAX_BYTES, low: int = MIN_BYTES) -> np.ndarray:
    """Ends of a text's chunks; every byte is in exactly one chunk of at most ``high`` bytes."""
    n = len(data)
    if not n:
        return np.zeros(0, np.int64)
    marks = np.zeros(0, np.int64)
    if n > 2 * reach:
        h = gear_hashes(data)
        side, mid = least_of(h, reach), h[reach : n - reach]
        marks = np.flatnonzero((mid <= side[: n - 2 * reach]) & (mid <= side[reach + 1 : n - reach + 1])) + reach + 1
        if len(marks) and np.diff(marks).min(initial=low) < low:  # periodic text, whose hashes tie
            own, last = [], 0
            for m in marks.tolist():
                if m - last >= low:
                    own.append(m)
                    last = m
            marks = np.array(own, np.int64)
    ends = np.append(marks[marks < n], n)
    gaps = np.diff(ends, prepend=0)
    more = (gaps - 1) // high  # further cuts in a stretch without a mark
    if not more.any():
        return ends
    first = np.repeat(ends - gaps, more + 1)
    step = np.arange(len(first)) - np.repeat(np.cumsum(more + 1) - more - 1, more + 1) + 1
    return np.minimum(first + step * high, np.repeat(ends, more + 1))


def unit_places(text: str, reach: int, high: int, least_words: int):
    """The text's bytes, and for each unit: first and last byte, first and last code point, number of its first word and of words.

    A word that the first chunk begins inside of counts, so a unit's number of words depends on its own bytes only. The
    last unit is lengthened to the end of the text.
    """
    raw = text.encode("utf-8", "surrogatepass")
    data = np.frombuffer(raw, np.uint8)
    edge = np.concatenate([[0], cuts(data, reach, high)])
    solid = ~((data == 32) | ((data >= 9) & (data <= 13)))
    begins = solid.copy()
    begins[1:] &= ~solid[:-1]
    words = np.concatenate([[0], np.cumsum(begins)])[edge]
    start = edge[:-1]
    inner = np.zeros(len(start), np.int64)
    inner[1:] = solid[start[1:]] & solid[start[1:] - 1]
    stop = np.searchsorted(words, words[:-1] - inner + least_words, "left")
    own = np.flatnonzero(stop < len(edge))
    stop = stop[own]
    if len(own) and stop[-1] < len(edge) - 1:
        own, stop = np.append(own, own[-1]), np.append(stop, len(edge) - 1)
    points = edge if len(raw) == len(text) else np.concatenate([[0], np.cumsum((data & 0xC0) != 0x80)])[edge]
    return raw, edge[own], edge[stop], points[own], points[stop], words[own] - inner[own], words[stop] - words[own] + inner[own]


def units(docs: DataFrame, key: str, text: str, reach: int, high: int, least_words: int, whole: bool) -> DataFrame:
    """digest of every unit; with ``whole`` also k, h (hash of the text), the digest's second half, place (first and last code
    point in 32 bits each) and word (its number and the unit's words, likewise), so that a row is small in a shuffle."""

    def run(batches):
        for batch in sliced(batches):
            at, raw_digests, place, word = [], [], [], []
            for i, t in enumerate(batch.column(0).to_pylist()):
                if not t:
                    continue
                raw, a, z, p, q, w, n = unit_places(t, reach, high, least_words)
                raw_digests += [hashlib.blake2b(raw[x:y], digest_size=16).digest() for x, y in zip(a.tolist(), z.tolist(), strict=True)]
                if whole:
                    at.append(np.full(len(a), i))
                    place.append(p << 32 | q)
                    word.append(w << 32 | n)
            halves = np.frombuffer(b"".join(raw_digests), np.int64).reshape(-1, 2)
            if not len(halves):
                continue
            if not whole:
                yield pa.RecordBatch.from_arrays([pa.array(halves[:, 0].copy())], names=["digest"])
                continue
            rows = pa.array(np.concatenate(at))
            parts = [batch.column(1).take(rows), batch.column(2).take(rows), *(pa.array(x) for x in (halves[:, 0].copy(), halves[:, 1].copy(), np.concatenate(place), np.concatenate(word)))]
            yield pa.RecordBatch.from_arrays(parts, names=["k", "h", "digest", "check", "place", "word"])

    if not whole:
        return docs.select(F.col(text).alias("t")).mapInArrow(run, "digest long")
    rows = docs.select(F.col(text).alias("t"), F.col(key).alias("k"), F.xxhash64(text).alias("h"))
    return rows.mapInArrow(run, f"k {docs.schema[key].dataType.simpleString()}, h long, digest long, check long, place long, word long")


def repeated_passages(docs: DataFrame, key: str = "doc_id", text: str = "text", least_words: int = LEAST_WORDS, reach: int = REACH_BYTES, high: int = MAX_BYTES) -> DataFrame:
    """One row for each repeated passage of each document, first occurrences included.

    key, start, stop (code points), n_words, n_units, n_occurrences (most of any unit), first_key (smallest key
    that holds one of its units), kept (whether all of its units occur here first), text_hash.
    """
    of = lambda whole: units(docs, key, text, reach, high, least_words, whole)
    seen = saved(of(False).groupBy("digest").agg(F.count("*").alias("n")).where("n > 1"), "seen")
    found = saved(split_join(of(True), seen.drop("n"), ["digest"], hot_keys(seen, ["digest"])), "units")
    spot = F.struct("k", "h", "place")
    again = found.groupBy("digest", "check").agg(F.min(spot).alias("first"), F.max(spot).alias("last"), F.count("*").alias("n"))
    again = saved(again.where(~F.col("first").eqNullSafe(F.col("last"))).drop("last"), "again")
    hits = split_join(found, again, ["digest", "check"], hot_keys(again, ["digest", "check"])).select(
        "k", "h", "place", F.shiftright("place", 32).alias("start"), F.col("place").bitwiseAND(F.lit(2**32 - 1)).alias("stop"), F.shiftright("word", 32).alias("word"),
        F.col("word").bitwiseAND(F.lit(2**32 - 1)).alias("words"), "n", F.col("first.k").alias("head"), F.struct("k", "h", "place").eqNullSafe(F.col("first")).alias("own"),
    ).dropDuplicates(["k", "h", "place"])
    order = W.Window.partitionBy("k", "h").orderBy("start", "stop")
    hits = hits.withColumn("reach", F.max("stop").over(order.rowsBetween(W.Window.unboundedPreceding, -1)))
    hits = hits.withColumn("passage", F.sum(F.coalesce((F.col("start") >= F.col("reach")).cast("int"), F.lit(1))).over(order.rowsBetween(W.Window.unboundedPreceding, 0)))
    spans = hits.groupBy("k", "h", "passage").agg(
        F.min("start").cast("int").alias("start"), F.max("stop").cast("int").alias("stop"), (F.max(F.col("word") + F.col("words")) - F.min("word")).alias("n_words"),
        F.count("*").alias("n_units"), F.max("n").alias("n_occurrences"), F.min("head").alias("first_key"), F.bool_and("own").alias("kept"),
    )
    return spans.select(F.col("k").alias(key), "start", "stop", "n_words", "n_units", "n_occurrences", "first_key", "kept", F.col("h").alias("text_hash"))


def without_repeats(docs: DataFrame, key: str = "doc_id", text: str = "text", least_words: int = LEAST_WORDS, **sizes) -> DataFrame:
    """The documents with every repeated passage but its first occurrence cut out of the text. Columns keep their names and order."""
    spans = saved(repeated_passages(docs, key, text, least_words, **sizes).where("not kept"), "passages")
    own = unused(docs, "k", "h", "gone")
    gone = spans.groupBy(F.col(key).alias(own[0]), F.col("text_hash").alias(own[1])).agg(F.array_sort(F.collect_list(F.struct("start", "stop"))).alias(own[2]))  # spans of one text do not overlap
    cut = F.col(own[2])
    rows = docs.join(gone, F.col(key).eqNullSafe(F.col(own[0])) & (F.xxhash64(text) == F.col(own[1])), "left")
    edges = F.transform(F.concat(F.array(F.lit(0)), cut["stop"]), lambda s, i: F.struct(s.alias("a"), F.coalesce(F.get(cut["start"], i), F.length(text)).alias("b")))
    parts = F.transform(edges, lambda e: F.substring(F.col(text), e["a"] + 1, e["b"] - e["a"]))
    return rows.withColumn(text, F.when(cut.isNull(), F.col(text)).otherwise(F.array_join(parts, ""))).select(*docs.columns)


def op3_substring_dedup(spark, sf_dir: str) -> DataFrame:
    return repeated_passages(read_table(spark, sf_dir, "documents")).drop("text_hash")


QUERIES = {"op3_substring_dedup": op3_substring_dedup}
ORACLES: dict[str, str] = {}
