"""Cases of the round's findings: each failed before its fix."""

import itertools
import random

import corpus_pipeline
import numpy as np
from pyspark.sql import functions as F

from headmod.llm import decontaminate, mixing, substring_dedup
from headmod.llm.common import read_table, word_count


def test_masks_cover_the_rule():
    assert decontaminate.covering_masks(16, 12) == decontaminate.MASKS
    for n in range(1, 17):
        least = decontaminate.least_equal(n, 16, 0.75)
        masks = decontaminate.covering_masks(n, least)
        for unequal in itertools.combinations(range(n), n - least):
            equal = set(range(n)) - set(unequal)
            assert any({o + i for i, c in enumerate(m) if c == "1"} <= equal for m in masks for o in range(n - len(m) + 1)), (n, unequal)


def test_every_fifth_token_replaced(spark):
    long = [f"w{i}" for i in range(60)]
    copy = lambda w: " ".join(t if i % 5 != 4 else f"other{i}" for i, t in enumerate(w))
    short = [f"s{i}" for i in range(10)]
    docs = spark.createDataFrame([(1, f"pad {copy(long)} pad"), (2, f"pad {copy(short)} pad"), (3, "pad " + " ".join(long[::2]))], "doc_id long, text string")
    bench = spark.createDataFrame([(1, " ".join(long)), (2, " ".join(short))], "item_id long, text string")
    assert {(r.doc_id, r.item_id) for r in decontaminate.find_overlaps(docs, bench).collect()} == {(1, 1), (2, 2)}
    assert [r.doc_id for r in decontaminate.without_overlaps(docs, bench).collect()] == [3]


def test_random_windows_of_the_rule_are_found():
    rng = np.random.default_rng(3)
    item = [f"w{i}" for i in range(16)]
    index = decontaminate.SeedIndex([(1, " ".join(item))])
    for unequal in itertools.combinations(range(16), 4):
        if rng.random() < 0.3:
            text = " ".join("x" if i in unequal else t for i, t in enumerate(item))
            assert decontaminate.text_overlaps(index, f"a {text} b", 16, 0.75)


def test_shuffled_join_gives_the_rows_of_the_broadcast(spark):
    docs, bench = (read_table(spark, "/root/testdata/sf0.01", t) for t in ("documents", "benchmark"))
    docs = docs.unionByName(docs.where("doc_id < 40")).unionByName(spark.createDataFrame([(None, None, "en", "a", 0), (5, "", "en", "a", 0)], docs.schema))
    rng = random.Random(2)
    items = [[w.lower() for w in r.text.split()] for r in bench.collect()]
    made = []
    for i in range(300):
        w = list(rng.choice(items))
        for k in range(len(w)):
            if rng.random() < 0.2:
                w[k] = f"other{rng.randrange(999)}"
        made.append((100_000 + i, " ".join(w + ["tail"] * rng.randrange(5) + w[: rng.randrange(20)]), "en", "a", 0))
    docs = docs.unionByName(spark.createDataFrame(made, docs.schema)).repartition(5)
    more = bench.unionByName(spark.createDataFrame([(900, "a tail tail"), (901, "tail tail tail tail"), (901, None), (902, "the")], bench.schema))
    text_ = lambda df: sorted(str((r.doc_id, r.item_id, r.item_tokens, r.matched_tokens, round(r.similarity, 9), r.first_token, r.last_token)) for r in df.collect())
    a, b = (text_(decontaminate.find_overlaps(docs, more, broadcast_chars=n)) for n in (10**7, 1))
    assert a == b and len(a) > 300
    left = [sorted(str(r) for r in decontaminate.without_overlaps(docs, more, broadcast_chars=n).select("doc_id").collect()) for n in (10**7, 1)]
    assert left[0] == left[1] and left[0]


def test_mix_emits_the_drawn_words(spark, sf_dir):
    docs = read_table(spark, sf_dir, "documents")
    rows = corpus_pipeline.mix(spark, docs, sf_dir).withColumn("words", word_count(F.col("text"))).persist()
    assert rows.where("words <> taken or n_chars <> length(text)").count() == 0
    by = rows.groupBy("source").agg(F.sum("words").alias("words"), F.first("target").alias("target")).collect()
    assert by and all(abs(r.words - r.target) <= 128 for r in by)
    whole = rows.alias("r").join(docs.alias("d"), "doc_id").where("r.taken = r.size and r.draws[size(r.draws) - 1].turn = 0")
    assert whole.count() and whole.where("r.text <> d.text").count() == 0
    dealt = mixing.dealt_blocks(rows.drop("words")).toPandas()
    _, draws = mixing.mix(docs)
    want = draws.toPandas()
    cols = ["doc_id", "block", "turn", "shard", "place"]
    assert sorted(map(tuple, dealt[cols].values.tolist())) == sorted(map(tuple, want[cols].values.tolist()))
    n = want.groupby("doc_id").words.sum()
    assert dealt.text.map(lambda t: len(t.split())).groupby(dealt.doc_id).sum().to_dict() == n.to_dict()


def test_mix_reports_where_draws_go(spark, sf_dir):
    docs = read_table(spark, sf_dir, "documents")
    found = mixing.mixed_documents(docs, shard_blocks=100)
    one, other = (mixing.mixed_documents(docs, shard_blocks=n).agg(F.bit_xor("dealt").alias("x"), F.max("n_shards").alias("n")).first() for n in (100, 200))
    assert one.x != other.x and one.n > 1
    assert found.where("(taken = 0) <> (n_draws = 0)").count() == 0


def test_chunks_shared_with_different_documents_are_no_passage(spark):
    rng = random.Random(6)
    word = lambda: "".join(rng.choice("abcdefghijklmnop") for _ in range(5))
    text = " ".join(word() for _ in range(400))
    ends = substring_dedup.cuts(np.frombuffer(text.encode(), np.uint8))
    noise = lambda: " ".join(word() for _ in range(40))
    rows = [(0, text)]
    for i in range(3, len(ends)):  # enough text before a chunk to cut it the same way, and under 20 words in all
        rows.append((i, f"{noise()} {text[max(ends[i - 1] - 48, 0) : ends[i]][-100:]} {noise()}"))
    docs = spark.createDataFrame(rows, "doc_id long, text string")

    def pieces(t):
        ends_ = [0, *substring_dedup.cuts(np.frombuffer(t.encode(), np.uint8)).tolist()]
        return [t.encode()[a:b] for a, b in zip(ends_, ends_[1:])]  # noqa: B905

    shared = {d for i, t in rows[1:] for d in pieces(t)}
    own = pieces(text)
    assert sum(d in shared for d in own) > len(own) / 2
    assert not substring_dedup.repeated_passages(docs).collect()
    copies = docs.unionByName(spark.createDataFrame([(9000, text)], docs.schema))
    assert {r.doc_id: (r.start, r.stop) for r in substring_dedup.repeated_passages(copies).collect()} == {0: (0, len(text)), 9000: (0, len(text))}
