"""Results on the given tables: SQL twins, brute force, held-out accuracy and round trips."""

import math
import os
import random
import re
from collections import defaultdict

import corpus_pipeline
import duckdb
import numpy as np
import pandas as pd
import pytest
import zstandard
from pyspark.sql import functions as F

from headmod.llm import decontaminate, mixing, near_duplicates, quality_classifier, registry, secrets, substring_dedup, warc_bundles
from headmod.llm.common import connected_components, fresh_folder, hot_keys, read_table, split_join

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def text(v) -> str:
    if v is None or v is pd.NA or v is pd.NaT or (isinstance(v, float) and math.isnan(v)):
        return "~"
    return f"{float(v):.6g}" if "float" in type(v).__name__ else str(v)


def rows(df) -> list[str]:
    return sorted("|".join(map(text, r)) for r in df[sorted(df.columns)].itertuples(index=False, name=None))


@pytest.mark.parametrize("name", sorted(registry.oracles()))
def test_twin(spark, sf_dir, name):
    c = duckdb.connect()
    for t in ("documents", "pages", "conversations", "labels", "benchmark"):
        c.execute(f"create view {t} as select * from '{os.path.join(sf_dir, t)}.parquet'")
    got, want = registry.queries()[name](spark, sf_dir).toPandas(), c.execute(registry.oracles()[name]).df()
    assert sorted(got.columns) == sorted(want.columns) and rows(got) == rows(want)


def base_spans(t: str):
    """Straight reading of the base patterns."""
    assign = re.compile(r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
    out = [(m.start(), 0, m.end()) for m in assign.finditer(t) if len(m[2]) >= 12]
    out += [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 18]
    out += [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 16]
    return sorted(out)


def test_secret_spans(spark):
    rng = random.Random(3)
    pieces = ["token", "Secret: ", "api_key='", "passwd = ", "token=secret=", "AKIA", "AKIAAKIA", "0123456789abcdef", "é", " ", "=", '"', "Xy9/kQ2+", "Z" * 13, "words here", "A1" * 9, "\n"]
    texts = ["".join(rng.choice(pieces) for _ in range(rng.randrange(1, 14))) for _ in range(300)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for r in secrets.scan(df, secrets.train(secrets.labelled_samples(spark))).collect():
        assert sorted((s.start, s.kind, s.stop) for s in r.base) == base_spans(texts[r.doc_id]), texts[r.doc_id]


def test_secret_model(spark):
    table = secrets.train(secrets.labelled_samples(spark))
    random_ones = ["kJ8sQz0XvT4mLp9RbW2yNc7HdGf3", "9fK2xPq7ZtR4vB8nM1wL6yC3sD5h"]
    plain = ["userConfigFileReaderBuffer2", "release_version_table_index_10", "thereandthentionateringhand", "https://section/article/page/12"]
    df = spark.createDataFrame([(i, f"see {t} here.") for i, t in enumerate(random_ones + plain)], "doc_id long, text string")
    assert {r.doc_id: len(r.extra) for r in secrets.scan(df, table).collect()} == {0: 1, 1: 1, 2: 0, 3: 0, 4: 0, 5: 0}


def test_components(spark):
    rng = random.Random(1)
    pairs = [(rng.randrange(400), rng.randrange(400)) for _ in range(330)] + [(1000 + i, 1001 + i) for i in range(40)]
    got = {r.node: r.component for r in connected_components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    near = defaultdict(set)
    for a, b in pairs:
        near[a].add(b)
        near[b].add(a)
    for v in got:
        seen, todo = {v}, [v]
        while todo:
            new = near[todo.pop()] - seen
            seen |= new
            todo += new
        assert got[v] == min(seen)


def test_near_duplicate_links_by_brute_force(spark):
    """A group of close variants in several tiles, and unrelated texts: no link is lost and none is made up."""
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(5))
    base = [word() for _ in range(120)]
    texts = []
    for i in range(160):
        w = list(base) if i % 4 else [word() for _ in range(120)]
        for _ in range(rng.randrange(6)):
            w[rng.randrange(120)] = word()
        texts.append(" ".join(w))
    texts += texts[:7]
    sets = [{tuple(t.split()[k : k + 5]) for k in range(116)} for t in texts]
    links = [sum(i != j and len(a & b) >= 0.8 * len(a | b) for j, b in enumerate(sets)) for i, a in enumerate(sets)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for options in ({}, {"tile": 16}, {"tile_shingles": 1500}, {"tile": 16, "side": 2}):
        got = {r.doc_id: r.n_links for r in near_duplicates.near_duplicates(df, **options).collect()}
        assert [got[i] for i in range(len(texts))] == links


def test_planted_near_copies_are_found(spark):
    """Of near copies with few to many changed words, those at the threshold share a class, the others do not count."""
    rng = random.Random(11)
    word = lambda: "".join(rng.choice("abcdefghijklmnop") for _ in range(6))
    texts, over, below = [], [], []
    for i in range(400):
        base = [word() for _ in range(rng.randrange(60, 400))]
        copy = [w if rng.random() > (i % 8) * 0.006 else word() for w in base]
        a, b = ({tuple(w[k : k + 5]) for k in range(len(w) - 4)} for w in (base, copy))
        (over if len(a & b) >= 0.8 * len(a | b) else below).append(i)
        texts += [" ".join(base), " ".join(copy)]
    got = {r.doc_id: r.class_id for r in near_duplicates.near_duplicates(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert len(over) > 200 and len(below) > 30
    assert sum(got[2 * i + 1] == 2 * i for i in over) >= 0.995 * len(over) and not any(got[2 * i + 1] == 2 * i for i in below)


def test_hot_keys_are_cut(spark):
    rows = spark.range(40_000).select(F.when(F.col("id") % 2 == 0, 7).otherwise(F.col("id")).alias("k"), F.col("id").alias("v"))
    counted = rows.groupBy("k").agg(F.count("*").alias("n")).withColumn("w", F.col("k") + 1)
    hot = hot_keys(counted, ["k"], share=20)
    assert [r.k for r in hot.collect()] == [7]
    assert split_join(rows, counted, ["k"], hot).agg(F.count("*").alias("n"), F.count_if(F.col("w") == F.col("k") + 1).alias("m")).first() == (40_000, 40_000)
    assert split_join(rows, counted.limit(0), ["k"], hot).count() == 0 and hot_keys(counted.where("n = 1"), ["k"]) is None


def test_keep_one_tells_rows_of_a_key_apart(spark):
    a, b, c = (" ".join(f"{x}{i}" for i in range(40)) for x in "abc")
    rows = [(1, a), (7, a), (7, b), (7, b), (None, c), (None, c), (None, c + " tail"), (9, None), (9, None), (None, None)]
    df = spark.createDataFrame([(k, t, 0, 1, 2) for k, t in rows], "doc_id long, text string, k int, t int, _gone int")
    kept = near_duplicates.keep_one(df)
    got = sorted((str(r.doc_id), str(r.text)) for r in kept.collect())
    assert kept.columns == df.columns and got[:2] == [("1", a), ("7", b)] and len(got) == 5
    assert {g for g in got if g[1] == "None"} == {("9", "None"), ("None", "None")} and sum(g[1].startswith("c") for g in got) == 1


def test_bands():
    for recall in (0.9, 0.99, 0.999):
        bands, per = near_duplicates.choose_bands(0.8, recall)
        assert 1 - (1 - 0.8**per) ** bands >= recall and bands * per <= near_duplicates.MOST_HASHES


def test_gear_hash_and_cuts():
    data = np.frombuffer(random.Random(2).randbytes(3000), np.uint8)
    got, h = substring_dedup.gear_hashes(data), 0
    for i, b in enumerate(data):
        h = (2 * h + int(substring_dedup.GEAR[b])) % 2**32
        assert got[i] == h
    ends = substring_dedup.cuts(data)
    sizes = np.diff([0, *ends])
    assert ends[-1] == 3000 and sizes.max() <= substring_dedup.MAX_BYTES and sizes[:-1].min() > substring_dedup.REACH_BYTES >= substring_dedup.MIN_BYTES
    moved = np.concatenate([data[:500], np.frombuffer(b"an insertion", np.uint8), data[500:]])
    assert len({e for e in ends if e > 700} - {e - 12 for e in substring_dedup.cuts(moved)}) <= 1  # cuts come back after an insertion


def test_repeated_passages_by_brute_force(spark):
    d = "/root/testdata/sf0.01"
    docs = read_table(spark, d, "documents")
    texts = {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}
    found = {r.doc_id for r in substring_dedup.repeated_passages(docs).collect()}

    def repeated(k):
        seen = defaultdict(set)
        for i, t in texts.items():
            w = WORD.findall(t)
            for j in range(len(w) - k + 1):
                seen[tuple(w[j : j + k])].add((i, j))
        return {i for s in seen.values() if len(s) > 1 for i, _ in s}

    assert repeated(50) <= found <= repeated(15)  # all long passages, and nothing without a repetition


def plain_units(t: str, least_words: int = substring_dedup.LEAST_WORDS):
    """Straight reading of the rule: bytes, first and last code point, first word and words of every unit of a text."""
    raw = t.encode()
    edges = [0, *(int(e) for e in substring_dedup.cuts(np.frombuffer(raw, np.uint8)))]
    words = lambda a, b: len(re.findall(rb"[^\x20\x09-\x0D]+", raw[a:b]))
    out = []
    for i, a in enumerate(edges[:-1]):
        for b in edges[i + 1 :]:
            if words(a, b) >= least_words:
                out.append((a, b))
                break
    if out and out[-1][1] < len(raw):
        out.append((out[-1][0], len(raw)))
    before = lambda a: words(0, a) - (a > 0 and words(a - 1, a) == words(a, a + 1) == 1)
    point = lambda a: sum(b & 0xC0 != 0x80 for b in raw[:a])
    return [(raw[a:b], point(a), point(b), before(a), words(a, b)) for a, b in out]


def test_passages_by_brute_force(spark, sf_dir):
    docs = read_table(spark, sf_dir, "documents")
    texts = {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}
    texts[10_000], texts[10_001] = "é" + texts[0][:900] + " tail", "x " + texts[0][300:1500]
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    every, places = {i: plain_units(t) for i, t in texts.items()}, defaultdict(list)
    for i in sorted(every):
        for u in every[i]:
            places[u[0]].append((i, u[1]))
    want = []
    for i, found in every.items():
        groups: list[list] = []
        for u in sorted((u for u in found if len(places[u[0]]) > 1), key=lambda u: (u[1], u[2])):
            if groups and u[1] < max(x[2] for x in groups[-1]):
                groups[-1].append(u)
            else:
                groups.append([u])
        for g in groups:
            firsts = [min(places[u[0]]) for u in g]
            want.append((
                i, g[0][1], max(u[2] for u in g), max(u[3] + u[4] for u in g) - min(u[3] for u in g), len(g), max(len(places[u[0]]) for u in g),
                min(f[0] for f in firsts), all(f == (i, u[1]) for f, u in zip(firsts, g, strict=True)),
            ))
    got = [tuple(r)[:-1] for r in substring_dedup.repeated_passages(docs).collect()]
    assert sorted(got) == sorted(want) and len(want) > 20
    left = {r.doc_id: r.text for r in substring_dedup.without_repeats(docs).collect()}
    for i, t in texts.items():
        for start, stop in sorted(((w[1], w[2]) for w in want if w[0] == i and not w[-1]), reverse=True):
            t = t[:start] + t[stop:]
        assert left[i] == t


def test_planted_passages_are_found():
    """Passages of 51 words between different texts share a unit."""
    rng = random.Random(4)
    word = lambda: "".join(rng.choice("abcdefghijklmnoprstu") for _ in range(rng.randrange(2, 10)))
    text_ = lambda n: " ".join(word() for _ in range(n))
    of = lambda t: {u[0] for u in plain_units(t)}
    hits = 0
    for _ in range(200):
        p = text_(51)
        hits += bool(of(f"{text_(60)} {p} {text_(60)}") & of(f"{text_(60)} {p} {text_(60)}"))
    assert hits >= 196


def test_overlaps_by_brute_force(spark, sf_dir):
    docs, bench = read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "benchmark")
    texts, items = ({r[0]: decontaminate.tokens(r[1]) for r in t.collect()} for t in (docs.select("doc_id", "text"), bench))
    want = set()
    for k, item in items.items():
        for i, w in texts.items():
            for shift in range(-len(item), len(w)):
                same = [0 <= p + shift < len(w) and w[p + shift] == item[p] for p in range(len(item))]
                n = min(16, len(item))
                if any(sum(same[a : a + n]) >= 0.75 * n and 0 <= a + shift and a + n + shift <= len(w) for a in range(len(item) - n + 1)):
                    want.add((i, k))
                    break
    got = {(r.doc_id, r.item_id) for r in decontaminate.find_overlaps(docs, bench).collect()}
    assert got == want and want


def test_overlap_bears_substitutions(spark):
    rng = random.Random(8)
    item = [f"word{rng.randrange(5000)}" for _ in range(50)]
    rows_, hit = [], 0
    for i in range(60):
        copy = [w if rng.random() > 0.15 else f"other{rng.randrange(5000)}" for w in item]
        rows_.append((i, " ".join(f"pad{rng.randrange(9999)}" for _ in range(40)) + " " + " ".join(copy)))
    bench = spark.createDataFrame([(1, " ".join(item))], "item_id long, text string")
    hit = decontaminate.find_overlaps(spark.createDataFrame(rows_, "doc_id long, text string"), bench).count()
    assert hit >= 59


def test_classifier_on_held_out_rows(spark):
    d = "/root/testdata/sf0.1"
    found = registry.queries()["op7_quality_classifier"](spark, d).join(read_table(spark, d, "labels"), "doc_id").where("held_out").toPandas()
    good, bad = (found[found.quality == q].score.to_numpy() for q in (1, 0))
    assert (good[:, None] > bad[None, :]).mean() > 0.99
    assert (found.predicted == found.quality).mean() > 0.97 and (good >= 0.5).mean() > 0.99
    scores = lambda: {r.doc_id: r.score for r in registry.queries()["op7_quality_classifier"](spark, d).collect()}
    once, again = scores(), scores()
    assert once.keys() == again.keys() and max(abs(once[k] - again[k]) for k in once) < 1e-6


def test_mix(spark):
    d = "/root/testdata/sf0.01"
    docs = read_table(spark, d, "documents")
    known, draws = mixing.mix(docs, shard_blocks=300)
    found = draws.toPandas()
    assert not found.duplicated(["doc_id", "copy", "block", "turn"]).any()
    sizes = found.groupby("shard").size()
    assert len(sizes) == math.ceil(len(found) / 300) and sizes.max() - sizes.min() <= 1
    assert all(sorted(g.place) == list(range(len(g))) for _, g in found.groupby("shard"))
    by = mixing.mixed_documents(docs).toPandas()
    source = by.groupby("source").agg(target=("target", "first"), taken=("taken", "sum"), size=("size", "sum"), source_size=("source_size", "first"))
    assert (source["size"] == source.source_size).all() and ((source.taken - source.target).abs() <= 128).all()
    assert (by.taken <= 3 * by["size"]).all() and source.target.sum() == pytest.approx(source["size"].sum())
    assert by.sort_values("doc_id").taken.tolist() == mixing.mixed_documents(docs).toPandas().sort_values("doc_id").taken.tolist()


def test_targets():
    got = mixing.targets([("b", 10), ("a", 100), (None, 10), ("c", 80)])
    assert got == {"a": 300 if 200 * 5 / 13 > 300 else got["a"], "b": got["b"], "c": got["c"], None: got[None]}
    assert sum(got.values()) == pytest.approx(200) and got["b"] == 30 and got[None] <= 30
    assert got["a"] / 5 == pytest.approx(got["c"] / 1)  # the reshared rest keeps the weights


def test_quota_tree():
    quotas = np.array([7, 0, 1000, 250])
    split = mixing.split_quotas(quotas, 13, 1)
    assert (split.sum(axis=0) == quotas).all() and split.sum(axis=1).max() - split.sum(axis=1).min() <= 1 and (split >= 0).all()
    rng = np.random.default_rng(9)
    for good, bad, n in ((5, 9, 6), (400, 30, 100), (10**6, 10**7, 3000), (3 * 10**11, 10**12, 10**9)):
        mine = np.array([mixing.hypergeometric(rng, good, bad, n) for _ in range(2000 if n < 10**6 else 200)])
        mean, var = n * good / (good + bad), n * good * bad * (good + bad - n) / (good + bad) ** 2 / (good + bad - 1)
        assert abs(mine.mean() - mean) < 5 * (var / len(mine)) ** 0.5 and 0.6 < mine.var() / var < 1.5 and mine.min() >= max(0, n - bad) and mine.max() <= min(good, n)
    assert [mixing.hypergeometric(rng, 0, 5, 3), mixing.hypergeometric(rng, 5, 0, 3), mixing.hypergeometric(rng, 5, 2, 7)] == [0, 3, 5]
    large = mixing.split_quotas(np.array([3 * 10**9, 10**9]), 4, 1)
    assert (large.sum(axis=0) == [3 * 10**9, 10**9]).all() and (large >= 0).all()


def test_shards_are_split_in_groups(spark):
    """The tree split by tasks below groups is the tree; every draw is in the shard whose stretch holds it."""
    quotas, shards = np.array([300, 0, 5000, 77]), 90
    whole = np.cumsum(mixing.split_quotas(quotas, shards, 3), axis=0)
    for cells in (10**6, 40):
        upper, lower = mixing.shard_ends(spark, quotas, shards, 3, cells)
        tops = {r.s_no: r.tops for r in upper.collect()}
        found = lower.collect()
        assert len(tops[0]) == len(found) // 4 and (len(tops[0]) < shards) == (cells == 40)
        for s in range(4):
            assert [e for r in sorted((r for r in found if r.s_no == s), key=lambda r: r.first) for e in r.ends] == whole[:, s].tolist()


def test_mix_comes_through_the_tree(spark):
    docs = read_table(spark, "/root/testdata/sf0.01", "documents")
    by = lambda **o: mixing.mixed_documents(docs, shard_blocks=200, **o).agg(F.bit_xor(F.xxhash64("doc_id", "dealt")).alias("x"), F.sum("taken").alias("t")).first()
    assert by() == by() == by(most_cells=100) and by().x != by(seed=8).x
    known, draws = mixing.mix(docs, shard_blocks=200)
    drawn = draws.toPandas()
    assert drawn.groupby("doc_id").words.sum().to_dict() == {r.doc_id: r.taken for r in mixing.mixed_documents(docs, shard_blocks=200).where("taken > 0").collect()}
    size = known.toPandas().set_index("doc_id")["size"]
    assert (drawn.words == np.minimum(128, drawn.doc_id.map(size) - 128 * drawn.block)).all()
    rank = drawn.groupby(["source", "turn"]).size().unstack(fill_value=0)  # whole passes hold every block of their source
    n = known.toPandas().assign(blocks=lambda d: -(-d["size"] // 128)).groupby("source").blocks.sum()
    assert all(rank.loc[s, t] == n[s] for s in rank.index for t in rank.columns if t + 1 in rank.columns and rank.loc[s, t + 1] > 0)


def test_revisits_name_the_record_of_their_response(spark):
    rows = [(i % 50, f"u{i}", f"p{i % 7}" if i % 3 else None) for i in range(400)]
    folder = fresh_folder(spark, "warc")
    manifest = warc_bundles.write_bundles(spark.createDataFrame(rows, "page_id long, url string, html string").repartition(4), folder, frame_bytes=5000)
    found = [warc_bundles.read_record(folder, e.asDict())[0] for e in manifest.collect()]
    by = {h["WARC-Record-ID"]: h for h in found}
    assert len(by) == len(rows) and {r.record_id for r in manifest.collect()} == set(by)
    for h in found:
        if h["WARC-Type"] == "revisit":
            to = by[h["WARC-Refers-To"]]
            assert to["WARC-Type"] == "response" and to["WARC-Payload-Digest"] == h["WARC-Payload-Digest"] and to["X-Record-Key"] == h["X-Refers-To-Key"]
    assert warc_bundles.read_bundles(manifest, folder).rdd.getNumPartitions() > 1


def test_bundles_are_seekable(spark, sf_dir, tmp_path):
    pages = read_table(spark, sf_dir, "pages")
    folder = fresh_folder(spark, "warc")
    manifest = warc_bundles.write_bundles(pages, folder, frame_bytes=20_000, bundle_bytes=60_000)
    entries = [r.asDict() for r in manifest.collect()]
    texts = {str(r.page_id): r.html for r in pages.collect()}
    assert len(entries) == len(texts) and len({e["bundle"] for e in entries}) > 1
    for e in random.Random(1).sample(entries, 10):
        head, body = warc_bundles.read_record(folder, e)
        assert body.decode() == texts[e["key"]] and head["WARC-Record-ID"] == e["record_id"]
    system, base = warc_bundles.filesystem(folder)
    path = f"{base}/bundles/{entries[0]['bundle']}"
    size = os.path.getsize(path)
    with open(path, "rb") as f:
        frames = warc_bundles.seek_table(f, size)
        f.seek(0)
        data = f.read()
    own = {(e["frame"], e["frame_offset"], e["plain_bytes"]) for e in entries if e["bundle"] == entries[0]["bundle"]}
    assert {(i, a, n) for i, (a, _, n) in enumerate(frames)} == own
    plain = b"".join(zstandard.ZstdDecompressor().decompress(data[a : a + c], max_output_size=n) for a, c, n in frames)
    assert plain.count(b"WARC/1.1\r\n") == sum(e["bundle"] == entries[0]["bundle"] for e in entries)


def test_pipeline_stages(spark, sf_dir):
    docs = read_table(spark, sf_dir, "documents")
    whole = docs.count()
    names, kept = docs.columns, docs
    labels = read_table(spark, sf_dir, "labels")
    for name, stage in corpus_pipeline.STAGES:
        before = kept
        kept = stage(spark, kept, sf_dir).persist()
        if name != "source_mixing":
            assert kept.columns == names
        if name == "quality_classifier":
            good = docs.join(labels.where("quality = 1"), "doc_id", "left_semi").count()
            assert kept.join(labels.where("quality = 1"), "doc_id", "left_semi").count() >= 0.95 * good
        if name == "ngram_jaccard_join":
            assert near_duplicates.near_duplicates(kept).where("n_links > 0").count() <= 1
        if name == "benchmark_decontamination":
            leaks = {r.doc_id for r in decontaminate.find_overlaps(before, read_table(spark, sf_dir, "benchmark")).collect()}
            assert {r.doc_id for r in before.collect()} - {r.doc_id for r in kept.collect()} == leaks
        if name == "secret_scan":
            assert kept.count() == before.count() and all(not base_spans(r.text) for r in kept.collect())
    assert 0 < kept.count() < whole and kept.where("taken <= 0").count() == 0
