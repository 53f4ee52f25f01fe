"""Mixing sources to target weights with a multivariate-hypergeometric splitting tree.

Documents are cut into blocks of words. Every source's blocks are put in a random order by a seeded
hash; its target fixes how many whole passes and how long a prefix of one more pass are drawn. The
sources' exact block quotas are then split among output shards: at each node of a binary tree the left
half's draw is multivariate hypergeometric, so shards are random samples of the mix without losing
or repeating a block. The draws are exact at any size; the driver splits the tree down to groups of shards, tasks split
the groups. A shard owns a disjoint stretch of each source's order and shuffles it locally.

Block ranks come from two levels: counts by (source, hash range), whose running sums are small, and a
window within one range of about ``range_blocks`` blocks, so a source with a third of all rows is many
small windows. To the driver come one row for each source and no more than that.

Null texts and texts without words have no blocks and are taken 0 times. Null sources form a source of
their own, last in order. Repeated rows count as separate documents. An empty table gives an empty mix.
"""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql import window as W

from headmod.llm.common import WORD_SQL, read_table, saved, unused, word_count

WEIGHTS = (5, 2, 1)


def targets(sizes: list[tuple[str | None, int]], weights=WEIGHTS, most_passes: float = 3.0, share: float = 1.0) -> dict:
    """Words to take of each source: weights in code point order (null last), never above ``most_passes`` sizes."""
    order = sorted(sizes, key=lambda s: (s[0] is None, s[0] or ""))
    weight = dict(zip([s for s, _ in order], itertools.cycle(weights)))
    cap = {s: most_passes * n for s, n in order}
    left, open_ = share * sum(n for _, n in order), {s for s, _ in order}
    out = {s: 0.0 for s, _ in order}
    while open_:
        unit = left / sum(weight[s] for s in open_)
        over = {s for s in open_ if unit * weight[s] > cap[s]}
        if not over:
            return out | {s: unit * weight[s] for s in open_}
        out |= {s: cap[s] for s in over}
        left -= sum(cap[s] for s in over)
        open_ -= over
    return out


def hypergeometric(rng, good: int, bad: int, n: int) -> int:
    """Exact draw of how many of ``n`` blocks, taken without repetition, are among the ``good`` ones.

    Inversion of the probabilities around the mode, each from its neighbour by their ratio; what lies beyond twelve
    deviations is less than a double can tell. The same at every size.
    """
    low, high = max(0, n - bad), min(n, good)
    if low == high:
        return low
    total = good + bad
    mode = min(high, max(low, (n + 1) * (good + 1) // (total + 2)))
    reach = int(12 * (n / total * good * (bad / total) * ((total - n) / max(1, total - 1))) ** 0.5) + 40
    up, down = np.arange(mode, min(high, mode + reach), dtype=np.float64), np.arange(mode, max(low, mode - reach), -1, dtype=np.float64)
    rises = np.log(good - up) + np.log(n - up) - np.log(up + 1) - np.log(bad - n + up + 1)
    falls = np.log(down) + np.log(bad - n + down) - np.log(good - down + 1) - np.log(n - down + 1)
    mass = np.exp(np.concatenate([np.cumsum(falls)[::-1], [0.0], np.cumsum(rises)]))
    ends = np.cumsum(mass)
    return mode - len(falls) + min(len(ends) - 1, int(np.searchsorted(ends, rng.random() * ends[-1], "right")))


def draw_colors(rng, colors: np.ndarray, n: int) -> np.ndarray:
    """Multivariate hypergeometric draw of ``n`` blocks, one source after the other."""
    out, rest = np.zeros_like(colors), int(colors.sum())
    for i, c in enumerate(map(int, colors)):
        rest -= c
        out[i] = hypergeometric(rng, c, rest, n)
        n -= int(out[i])
    return out


def split(own: np.ndarray, a: int, b: int, total: int, shards: int, seed: int, width: int = 1) -> list[tuple[int, int, np.ndarray]]:
    """The tree below the node of shards a to b, which holds the blocks ``own`` of each source: nodes of at most ``width`` shards.

    Every node's draw has a seed of its own, so a subtree is the same wherever it is split.
    """
    if b - a <= width:
        return [(a, b, own)]
    mid = (a + b) // 2
    left = draw_colors(np.random.default_rng([seed, a, b]), own, total * mid // shards - total * a // shards)
    return split(left, a, mid, total, shards, seed, width) + split(own - left, mid, b, total, shards, seed, width)


def split_quotas(quotas: np.ndarray, shards: int, seed: int) -> np.ndarray:
    """shards x sources: each shard's blocks of each source; rows sum to near-equal totals, columns to the quotas."""
    quotas = np.asarray(quotas, np.int64)
    return np.stack([own for _, _, own in split(quotas, 0, shards, int(quotas.sum()), shards, seed)])


def shard_ends(spark, quotas: np.ndarray, shards: int, seed: int, most_cells: int) -> tuple[DataFrame, DataFrame]:
    """Where each source's draws end: (s_no, tops) by groups of shards, and (s_no, part, first, ends) by the shards of a group.

    The upper tree is split here down to groups, at most ``most_cells`` numbers in all; tasks split the groups on.
    """
    total = int(quotas.sum())
    width = -(-shards // max(1, min(1024, most_cells // max(1, len(quotas)))))
    nodes = split(quotas, 0, shards, total, shards, seed, width)
    tops = np.cumsum([own for _, _, own in nodes], axis=0)
    upper = spark.createDataFrame([(i, tops[:, i].tolist()) for i in range(len(quotas))], "s_no int, tops array<long>")
    starts = np.concatenate([np.zeros((1, len(quotas)), np.int64), tops[:-1]])
    groups = spark.createDataFrame(
        [(g, a, b, own.tolist(), at.tolist()) for g, ((a, b, own), at) in enumerate(zip(nodes, starts, strict=True))], "part int, a long, b long, own array<long>, at array<long>"
    )

    def run(batches):
        for batch in batches:
            for row in batch.to_pylist():
                ends = np.array(row["at"]) + np.cumsum([x for _, _, x in split(np.array(row["own"], np.int64), row["a"], row["b"], total, shards, seed)], axis=0)
                n = ends.shape[1]
                columns = [pa.array(range(n), pa.int32()), pa.array([row["part"]] * n, pa.int32()), pa.array([row["a"]] * n, pa.int64()), pa.array(ends.T.tolist(), pa.list_(pa.int64()))]
                yield pa.RecordBatch.from_arrays(columns, names=["s_no", "part", "first", "ends"])

    return upper, saved(groups.mapInArrow(run, "s_no int, part int, first long, ends array<long>"), "shards")


def _source_key(c) -> list:
    return [F.coalesce(F.col(c), F.lit("")).alias("s_name"), F.col(c).isNull().alias("s_null")]


def mix(
    docs: DataFrame, key: str = "doc_id", source: str = "source", text: str = "text", weights=WEIGHTS, most_passes: int = 3, share: float = 1.0,
    block_words: int = 128, range_blocks: int = 4096, shard_blocks: int = 65_536, seed: int = 7, most_sources: int = 100_000, most_cells: int = 2_000_000,
) -> tuple[DataFrame, DataFrame]:
    """Documents and draws of a mix.

    documents: key, source, size, copy (number of a repeated row), source_size, target, taken.
    draws: key, source, size, copy, block, words, turn (pass), shard, place (position within the shard).

    A shard has about ``shard_blocks`` blocks, so there are as many as the mix needs. Weights are dealt to sources in order,
    so the driver holds them all: more than ``most_sources`` are an error.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col(key).alias("k"), F.col(source).alias("s"), word_count(F.col(text)).alias("size")).groupBy("k", "s", "size").count()
    rows = rows.select("k", "s", "size", F.explode(F.sequence(F.lit(1).cast("long"), F.col("count"))).alias("copy"))
    rows = saved(rows, "rows")
    n_blocks = F.ceil(F.col("size") / block_words)
    sources = rows.groupBy("s").agg(F.sum("size").alias("size"), F.sum(n_blocks).alias("blocks")).limit(most_sources + 1).collect()  # one row for each source
    if len(sources) > most_sources:
        raise ValueError(f"more than {most_sources} sources")
    goal = targets([(r.s, r.size) for r in sources], weights, most_passes, share)
    order = sorted(sources, key=lambda r: (r.s is None, r.s or ""))
    kind = T.StructType(
        [T.StructField("s_name", T.StringType()), T.StructField("s_null", T.BooleanType()), T.StructField("s_no", T.IntegerType()), T.StructField("ranges", T.LongType()),
         T.StructField("source_size", T.LongType()), T.StructField("target", T.DoubleType()), T.StructField("passes", T.LongType()), T.StructField("rest", T.DoubleType())]
    )
    plan = []
    for i, r in enumerate(order):
        passes = int(min(most_passes, goal[r.s] // r.size)) if r.size else 0
        rest = goal[r.s] - passes * r.size if passes < most_passes else 0.0
        plan.append((r.s or "", r.s is None, i, max(1, -(-int(r.blocks) // range_blocks)), int(r.size), float(goal[r.s]), passes, float(rest)))
    small = F.broadcast(spark.createDataFrame(plan, kind))  # bounded by the number of sources
    known = rows.select("*", *_source_key("s")).join(small, ["s_name", "s_null"]).drop("s_name", "s_null")

    blocks = known.where("size > 0").select(
        "k", "s", "size", "copy", "s_no", "ranges", "passes", "rest", F.explode(F.sequence(F.lit(0).cast("long"), n_blocks - 1)).alias("block")
    )
    hash_ = F.shiftrightunsigned(F.xxhash64(F.lit(seed), "k", "s", "size", "copy", "block"), 1)
    blocks = blocks.select(
        "*", F.least(F.lit(block_words), F.col("size") - F.col("block") * block_words).cast("long").alias("words"), hash_.alias("h")
    ).withColumn("range", F.least(F.col("ranges") - 1, F.floor(F.col("h") / 2.0**63 * F.col("ranges"))).cast("long"))
    before = W.Window.partitionBy("s_no").orderBy("range").rowsBetween(W.Window.unboundedPreceding, -1)
    offsets = (
        blocks.groupBy("s_no", "range")
        .agg(F.count("*").alias("n"), F.sum("words").alias("w"))
        .select("s_no", "range", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("n0"), F.coalesce(F.sum("w").over(before), F.lit(0)).alias("w0"))
    )
    inside = W.Window.partitionBy("s_no", "range").orderBy("h", "k", "size", "copy", "block")
    running = inside.rowsBetween(W.Window.unboundedPreceding, -1)
    ranked = (
        blocks.withColumn("rn", F.row_number().over(inside) - 1)
        .withColumn("rw", F.coalesce(F.sum("words").over(running), F.lit(0)))
        .join(offsets, ["s_no", "range"])
        .select(
            "k", "s", "size", "copy", "block", "words", "s_no", "passes", "h", (F.col("n0") + F.col("rn")).alias("rank"),
            ((F.col("w0") + F.col("rw") + F.col("words") / 2.0) <= F.col("rest")).alias("extra"),
        )
    )
    ranked = saved(ranked, "ranked")

    drawn = {r.s_no: r for r in ranked.groupBy("s_no").agg(F.count("*").alias("n"), F.count_if("extra").alias("m")).collect()}
    quotas = np.array([plan[i][6] * drawn[i].n + drawn[i].m if i in drawn else 0 for i in range(len(plan))], np.int64)
    shards = max(1, -(-int(quotas.sum()) // shard_blocks))
    upper, lower = shard_ends(spark, quotas, shards, seed, most_cells)
    counts = spark.createDataFrame([(i, int(drawn[i].n)) for i in drawn], "s_no int, n_source long")
    upper = upper.join(counts, "s_no")  # at most most_cells numbers
    turns = F.col("passes") + F.col("extra").cast("long")
    parts = max(1, shard_blocks // range_blocks)
    dealt = (
        ranked.where(turns > 0)
        .withColumn("turn", F.explode(F.sequence(F.lit(0).cast("long"), turns - 1)))
        .join(F.broadcast(upper), "s_no")
        .withColumn("draw", F.col("turn") * F.col("n_source") + F.col("rank"))
        .withColumn("part", F.size(F.filter("tops", lambda e: e <= F.col("draw"))))
        .drop("tops")
        .join(F.broadcast(lower) if len(quotas) * shards <= most_cells else lower, ["s_no", "part"])  # beyond it, a hot source has a thousand parts
        .withColumn("shard", F.col("first") + F.size(F.filter("ends", lambda e: e <= F.col("draw"))))
        .withColumn("_h", F.xxhash64(F.lit(seed + 1), "h", "turn"))
        .withColumn("_part", F.least(F.lit(parts - 1), F.floor((F.col("_h") / 2.0**64 + 0.5) * parts)).cast("long"))
        .drop("ends", "part", "first", "n_source", "passes", "rank", "extra", "h")
    )
    earlier = W.Window.partitionBy("shard").orderBy("_part").rowsBetween(W.Window.unboundedPreceding, -1)
    firsts = dealt.groupBy("shard", "_part").agg(F.count("*").alias("_n")).select("shard", "_part", F.coalesce(F.sum("_n").over(earlier), F.lit(0)).alias("_n0"))
    own = W.Window.partitionBy("shard", "_part").orderBy("_h", "s_no", "draw")
    draws = dealt.withColumn("_r", F.row_number().over(own) - 1).join(firsts, ["shard", "_part"]).withColumn("place", F.col("_n0") + F.col("_r"))
    draws = draws.select(F.col("k").alias(key), F.col("s").alias(source), "size", "copy", "block", "words", "turn", "shard", "place")
    return known.select(F.col("k").alias(key), F.col("s").alias(source), "size", "copy", "source_size", "target"), draws


def mixed_documents(docs: DataFrame, key: str = "doc_id", source: str = "source", **options) -> DataFrame:
    """One row for each document: key, source, size, copy, source_size, target, taken, and where its draws were dealt to:
    n_draws, n_shards, and dealt (a digest of the block, turn, shard and place of every draw; 0 without draws)."""
    known, draws = mix(docs, key, source, **options)
    each = F.xxhash64("block", "turn", F.col("shard").cast("long"), F.col("place").cast("long"))
    taken = draws.groupBy(key, source, "size", "copy").agg(
        F.sum("words").alias("taken"), F.count("*").alias("n_draws"), F.count_distinct("shard").alias("n_shards"), F.bit_xor(each).alias("dealt")
    )
    a, b = known.alias("a"), taken.alias("b")
    same = [F.col(f"a.{c}").eqNullSafe(F.col(f"b.{c}")) for c in (key, source, "size", "copy")]
    return a.join(b, same[0] & same[1] & same[2] & same[3], "left").select("a.*", *(F.coalesce(f"b.{c}", F.lit(0)).cast("long").alias(c) for c in ("taken", "n_draws", "n_shards", "dealt")))


def blocks_of(text, block_words: int = 128):
    """The blocks of a text as an array; joined they are the text again (if it has words)."""
    space = r"[\x20\x09-\x0D]"
    return F.regexp_extract_all(text, F.lit(rf"(?:^{space}++)?(?:{WORD_SQL}+{space}*+){{1,{block_words}}}"), F.lit(0))


def mixed_rows(docs: DataFrame, key: str = "doc_id", source: str = "source", text: str = "text", block_words: int = 128, **options) -> DataFrame:
    """The rows that the mix takes, each with the words drawn from it and no others.

    The text is the drawn blocks in order of pass and block (a block drawn twice is there twice), with an empty line where
    two do not follow each other, so it has ``taken`` words. Added are size (words before), source_size, target, taken and
    draws: turn, block, shard and place of each block, in the same order, for ``dealt_blocks`` (clashing columns are replaced).
    """
    known, draws = mix(docs, key, source, text, block_words=block_words, **options)
    k, s, n, c, src, cut = unused(docs, "k", "s", "n", "c", "src", "cut")
    found = draws.groupBy(key, source, "size", "copy").agg(
        F.sum("words").cast("long").alias("taken"),
        F.array_sort(F.collect_list(F.struct("turn", "block", F.col("shard").cast("long").alias("shard"), F.col("place").cast("long").alias("place")))).alias("draws"),  # at most a draw per block and pass of one text
    ).select(F.col(key).alias(k), F.col(source).alias(s), F.col("size").alias(n), F.col("copy").alias(c), "taken", "draws")
    totals = known.select(F.col(source).alias(src), "source_size", "target").distinct()  # one row a source
    own = [x for x in docs.columns if x.lower() not in ("size", "source_size", "target", "taken", "draws")]
    rows = docs.select(*own).withColumn("size", word_count(F.col(text)))
    rows = rows.withColumn(cut, F.row_number().over(W.Window.partitionBy(key, source, "size").orderBy(F.xxhash64(text), text)).cast("long"))
    rows = rows.join(found, F.col(key).eqNullSafe(F.col(k)) & F.col(source).eqNullSafe(F.col(s)) & (F.col("size") == F.col(n)) & (F.col(cut) == F.col(c)))
    rows = rows.join(F.broadcast(totals), F.col(source).eqNullSafe(F.col(src))).withColumn(cut, blocks_of(F.col(text), block_words))
    follows = lambda d, i: (d["turn"] == F.get("draws", i - 1)["turn"]) & (d["block"] == F.get("draws", i - 1)["block"] + 1)
    pieces = F.transform("draws", lambda d, i: F.concat(F.when((i == 0) | follows(d, i), F.lit("")).otherwise(F.lit("\n\n")), F.get(cut, d["block"].cast("int"))))
    return rows.withColumn(text, F.array_join(pieces, "")).select(*own, "size", "source_size", "target", "taken", "draws")


def dealt_blocks(rows: DataFrame, text: str = "text", block_words: int = 128) -> DataFrame:
    """One row for each draw of ``mixed_rows``: its columns with the text of the block, and turn, block, shard and place."""
    words = F.regexp_extract_all(F.col(text), F.lit(rf"{WORD_SQL}[\x20\x09-\x0D]*+"), F.lit(0))
    last = F.ceil(F.col("size") / block_words) - 1
    n = lambda d: F.when(d["block"] < last, F.lit(block_words)).otherwise(F.col("size") - last * block_words).cast("int")
    starts = F.transform("draws", lambda d, i: F.aggregate(F.slice("draws", 1, i), F.lit(0), lambda a, e: a + n(e)))
    out = rows.withColumn("_words", words).withColumn("_starts", starts).select("*", F.posexplode("draws").alias("_i", "_d"))
    piece = F.array_join(F.slice("_words", F.get("_starts", F.col("_i")) + 1, n(F.col("_d"))), "")
    return out.withColumn(text, piece).select(*(c for c in rows.columns if c != "draws"), "_d.turn", "_d.block", "_d.shard", "_d.place")


def op9_source_mixing(spark, sf_dir: str) -> DataFrame:
    return mixed_documents(read_table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken", "n_draws", "n_shards", "dealt", "source")


QUERIES = {"op9_source_mixing": op9_source_mixing}
ORACLES: dict[str, str] = {}
