"""Every operator over nulls, empty and long texts, repeated rows, empty tables and clashing columns."""

import hashlib
import os
from pathlib import Path

import corpus_pipeline
import pytest

from headmod.llm import chat_format, decontaminate, licenses, mixing, near_duplicates, quality_classifier, quality_rules, secrets, substring_dedup, warc_bundles
from headmod.llm.common import fresh_folder

LONG = "Lorem words of a long text go on. " * 20_000
KIND = "doc_id long, text string, lang string, source string, n_chars long, k string, digest string, node long, score double"
ROWS = [
    (1, None, None, None, None, "x", "y", 0, None),
    (None, "a null key has some words here.", "en", "b", 3, None, None, None, 0.5),
    (2, "", "en", "a", 0, "x", "y", 0, 0.1),
    (3, " \t\n ", "en", "a", 4, "x", "y", 0, 0.1),
    (4, "one two", "en", "a", 7, "x", "y", 0, 0.1),
    (4, "one two", "en", "a", 7, "x", "y", 0, 0.1),
    (5, LONG, "en", None, len(LONG), "x", "y", 0, 0.1),
    (6, LONG + "tail", "en", "b", len(LONG) + 4, "x", "y", 0, 0.1),
    (7, "\U0001f600 é token = 'abcdef0123456789abcdef'", "fr", "b", 1, "x", "y", 0, 0.1),
]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(ROWS, KIND)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], KIND)


@pytest.fixture(scope="module")
def table(spark):
    return secrets.train(secrets.labelled_samples(spark))


def test_secret_scan(docs, none, table):
    found = {r.doc_id: r for r in secrets.scan(docs, table).collect()}
    assert secrets.scan(docs, table).count() == len(ROWS) and secrets.scan(none, table).count() == 0
    assert found[1].base == [] and found[2].extra == []
    assert [(s.start, s.kind, s.stop) for s in found[7].base] == [(4, 0, 35), (13, 2, 35)]  # code points
    redacted = {r.doc_id: r.text for r in secrets.redact(docs, table).collect()}
    assert redacted[1] is None and redacted[7] == "\U0001f600 é token = '<SECRET>'" and redacted[5] == LONG


def test_near_duplicates(docs, none):
    got = near_duplicates.near_duplicates(docs).collect()
    by = {r.doc_id: r for r in got}
    assert len(got) == len(ROWS) and near_duplicates.near_duplicates(none).count() == 0
    assert by[1].class_id == 1 and by[1].n_links == 0 and by[2].n_links == 0
    assert [r.n_links for r in got if r.doc_id == 4] == [1, 1]  # repeated rows are copies
    assert by[5].class_id == by[6].class_id == 5 and by[5].n_links == 1
    kept = near_duplicates.keep_one(docs)
    assert sorted(str(r.doc_id) for r in kept.collect()) == ["1", "2", "3", "4", "5", "7", "None"] and kept.columns == docs.columns


def test_substring_dedup(docs, none):
    got = substring_dedup.repeated_passages(docs).collect()
    assert {r.doc_id for r in got} == {5, 6} and substring_dedup.repeated_passages(none).count() == 0
    kept = {r.doc_id: r.text for r in substring_dedup.without_repeats(docs).collect()}
    assert kept[1] is None and kept[2] == "" and len(kept[6]) < 2000 and kept[4] == "one two"


def test_chat_format(spark):
    kind = "conv_id long, turn long, role string, text string, chosen string"
    rows = [(1, None, "user", "hi", "c"), (1, 1, None, None, "c"), (1, 2, "assistant", "<|end|> no", "c"), (None, 0, "user", "x", "c"), (2, 0, "user", "", "c"), (2, 1, "assistant", "b", "c"), (2, 1, "assistant", "b", "c")]
    got = {r.pair_id: r for r in chat_format.format_preferences(chat_format.swapped_answers(spark.createDataFrame(rows, kind))).collect()}
    assert got[1].n_prompt_turns == 2 and got[1].prompt == "<|user|>\nhi<|end|>\n<|>\n<|end|>\n".replace("<|>", "<||>")
    assert got[1].chosen == "<|assistant|>\n< |end|> no<|end|>\n" and got[1].rejected == "<|assistant|>\nb<|end|>\n"
    span = got[1].chosen_mask[0]
    assert got[1].chosen[span.start : span.stop] == "< |end|> no<|end|>"
    assert got[2].n_prompt_turns == 2 and got[2].rejected == "" and set(got) == {1, 2}  # no pair without a conversation
    assert chat_format.format_preferences(chat_format.swapped_answers(spark.createDataFrame([], kind))).count() == 0


def test_decontamination(spark, docs, none):
    bench = spark.createDataFrame([(1, None), (2, ""), (3, "one two"), (4, " ".join(f"w{i}" for i in range(30)))], "item_id long, text string")
    got = decontaminate.find_overlaps(docs, bench).collect()
    assert [(r.doc_id, r.item_id, r.matched_tokens) for r in got] == [(4, 3, 2), (4, 3, 2)]
    assert decontaminate.find_overlaps(none, bench).count() == 0 and decontaminate.find_overlaps(docs, bench.limit(0)).count() == 0
    left = decontaminate.without_overlaps(docs, bench)
    assert left.count() == len(ROWS) - 2 and left.columns == docs.columns


def test_decontamination_in_blocks(spark, docs):
    bench = spark.createDataFrame([(i, f"one two{' x' * i}") for i in range(6)], "item_id long, text string")
    whole = decontaminate.find_overlaps(docs, bench).collect()
    assert sorted(map(str, whole)) == sorted(map(str, decontaminate.find_overlaps(docs, bench, broadcast_chars=10).collect()))


def test_quality_rules(docs, none):
    got = quality_rules.apply_rules(docs).collect()
    by = {r.doc_id: r for r in got}
    assert len(got) == len(ROWS) and quality_rules.apply_rules(none).count() == 0
    assert (by[1].n_words, by[2].n_words, by[3].n_words, by[4].n_words) == (0, 0, 0, 2) and by[1].base_failed and not by[1].kept
    assert by[5].n_words == 160_000 and by[5].n_repeat_words == 160_000


def test_quality_classifier(spark, docs, none):
    labels = spark.createDataFrame([(4, 0), (5, 1), (5, None), (None, 1)], "doc_id long, quality int")
    model = quality_classifier.fit(docs, labels)
    got = quality_classifier.score(docs, model).collect()
    assert len(got) == len(ROWS) and all(0 <= r.score <= 1 for r in got)
    assert quality_classifier.score(none, model).count() == 0
    assert {r.score for r in quality_classifier.score(docs, quality_classifier.fit(docs, labels.limit(0))).collect()} == {0.5}
    assert quality_classifier.accepted(docs, model).columns == docs.columns
    clash = docs.withColumnsRenamed({"k": "_score", "digest": "_text", "node": "_gone"})
    assert quality_classifier.accepted(clash, model).columns == clash.columns
    assert substring_dedup.without_repeats(clash).columns == clash.columns and near_duplicates.keep_one(clash).columns == clash.columns
    assert mixing.mixed_rows(clash.withColumn("_k", clash.doc_id)).columns[: len(clash.columns) + 1] == [*clash.columns, "_k"]
    assert quality_classifier.fit(none, labels)[1] is None


def test_a_kept_text_goes_to_the_workers_once(spark, docs):
    labels = spark.createDataFrame([(4, 0), (5, 1)], "doc_id long, quality int")
    model = quality_classifier.fit(docs, labels)

    def sent(df):
        plan = df._jdf.queryExecution().optimizedPlan()
        while plan.nodeName() != "MapInArrow":
            plan = plan.children().head()
        return [plan.children().head().output().apply(i).name() for i in range(plan.children().head().output().size())]

    assert sent(quality_classifier.accepted(docs, model)) == docs.columns
    assert sent(quality_classifier.score(docs, model)) == ["doc_id", "_text"]
    by_key = sorted((str(r.doc_id), r.score) for r in quality_classifier.score(docs, model).collect())
    whole = quality_classifier.score(docs, model, keep=docs.columns, name="_score").collect()
    assert sorted((str(r.doc_id), r._score) for r in whole) == by_key
    assert sorted(map(str, (r[:-1] for r in whole))) == sorted(map(str, (tuple(r) for r in docs.collect())))
    late = docs.select("lang", "doc_id", "text")
    assert sorted((str(r.doc_id), r.score) for r in quality_classifier.score(late, model, keep=("text", "doc_id")).collect()) == by_key


def test_licenses(spark, docs, none):
    known = licenses.known_licenses(spark)
    got = {r.doc_id: r for r in licenses.match_licenses(docs, known).collect()}
    assert got[1].digest is None and got[3].digest is None and got[4].license_id is None
    assert licenses.match_licenses(none, known).count() == 0
    text = licenses.KNOWN[0][1].replace("<year> <holders>", "2001 Some One").upper().replace("SUBLICENSE", "sub-license")
    found = licenses.match_licenses(spark.createDataFrame([(1, text), (2, text + " more")], "doc_id long, text string"), known).collect()
    assert {r.doc_id: r.license_id for r in found} == {1: "MIT", 2: None}


def test_full_licence_texts(spark):
    """Full texts as a system keeps them, in changed case, spacing and marks, are found; other long texts are not."""
    folder = "/usr/share/common-licenses"
    names = {"Apache-2.0": "Apache-2.0", "GPL-2": "GPL-2.0", "GPL-3": "GPL-3.0", "LGPL-2.1": "LGPL-2.1", "MPL-2.0": "MPL-2.0", "CC0-1.0": "CC0-1.0"}
    if not os.path.isdir(folder):
        pytest.skip("no licence texts on this machine")
    rows = []
    for i, n in enumerate(names):
        text = Path(folder, n).read_text(encoding="utf-8", errors="replace")
        rows += [(3 * i, text), (3 * i + 1, "\n".join(f"  * {line.strip().upper()}" for line in text.split("\n"))), (3 * i + 2, text + " and more")]
    df = spark.createDataFrame([*rows, (100, LONG * 3)], "doc_id long, text string")
    got = {r.doc_id: r.license_id for r in licenses.match_licenses(df, licenses.known_licenses(spark)).collect()}
    for i, n in enumerate(names.values()):
        assert (got[3 * i], got[3 * i + 1], got[3 * i + 2]) == (n, n, None)
    assert got[100] is None


def test_mixing(docs, none):
    got = mixing.mixed_documents(docs).collect()
    assert len(got) == len(ROWS) and mixing.mixed_documents(none).count() == 0
    assert all(r.taken <= 3 * r.size for r in got) and sum(r.source_size for r in got if r.source is None) == 2 * 160_000
    rows = mixing.mixed_rows(docs)
    assert set(docs.columns) < set(rows.columns) and rows.where("taken = 0").count() == 0


def test_warc(spark):
    kind = "page_id long, url string, html string, key string, _n long"
    rows = [(1, "http://a/é?q=1 2", "x", "k", 1), (2, None, "x", "k", 1), (3, "", None, "k", 1), (4, "u", "", None, 1), (None, "u", "y\r\n\r\nz", "k", 1), (2, None, "x", "k", 1)]
    folder = fresh_folder(spark, "warc")
    got = warc_bundles.read_bundles(warc_bundles.write_bundles(spark.createDataFrame(rows, kind), folder), folder).collect()
    assert sorted((r.key or "", r.record_type, r.refers_to, r.payload_bytes) for r in got) == sorted(
        [("1", "revisit", "2", 1), ("2", "response", None, 1), ("2", "response", None, 1), ("3", "revisit", "4", 0), ("4", "response", None, 0), ("", "response", None, 6)]
    )
    assert {r.payload for r in got if r.key is None} == {b"y\r\n\r\nz"}
    assert len({r.record_id for r in got}) == len(rows)  # also of rows that repeat
    empty = fresh_folder(spark, "warc")
    assert warc_bundles.read_bundles(warc_bundles.write_bundles(spark.createDataFrame([], kind), empty), empty).count() == 0


def test_digests_are_of_the_contract(spark):
    assert warc_bundles.payload_digest(b"") == "3I42H3S6NNFQ2MSVX7XZKYAYSCX5QBYJ"
    assert hashlib.sha256(b"").hexdigest() == spark.sql("select sha2('', 256) as h").first().h


def test_pipeline_stages_take_every_case(spark, sf_dir):
    kind = "doc_id long, text string, lang string, source string, n_chars long, _score double, _gone long, h long, k string"
    rows = [(i, t, lang, src, n, 0.5, i, 1, "x") for i, t, lang, src, n, *_ in ROWS]
    for docs in (spark.createDataFrame(rows, kind), spark.createDataFrame([], kind)):
        for name, stage in corpus_pipeline.STAGES:
            out = stage(spark, docs, sf_dir)
            found = out.collect()
            assert out.columns == docs.columns or name == "source_mixing"
            assert len(found) <= len(rows) and (docs.limit(1).count() or not found)
            if name == "ngram_jaccard_join" and found:
                assert sorted(str(r.doc_id) for r in found) == ["1", "2", "3", "4", "5", "7", "None"]
            if name == "source_mixing" and found:
                assert all(r.text and r.taken > 0 for r in found)


def test_long_texts(spark):
    """Whole texts of millions of characters pass through the operators that hold a row each."""
    known = licenses.known_licenses(spark)
    licence = licenses.KNOWN[1][1]
    rows = [(1, licence + " " * 2_000_000), (2, licence + LONG * 3)]
    assert {r.doc_id: r.license_id for r in licenses.match_licenses(spark.createDataFrame(rows, "doc_id long, text string"), known).collect()} == {1: "MIT", 2: None}
    turns = spark.createDataFrame([(1, 0, "user", LONG), (1, 1, "assistant", "a"), (2, 0, "user", "x"), (2, 1, "assistant", LONG)], "conv_id long, turn long, role string, text string")
    got = {r.pair_id: r for r in chat_format.format_preferences(chat_format.swapped_answers(turns)).collect()}
    assert LONG in got[1].prompt and LONG in got[1].rejected and got[1].rejected_mask[0].stop - got[1].rejected_mask[0].start == len(LONG) + len("<|end|>")
    folder = fresh_folder(spark, "warc")
    pages = spark.createDataFrame([(1, "u", LONG * 3), (2, "v", "x")], "page_id long, url string, html string")
    read = warc_bundles.read_bundles(warc_bundles.write_bundles(pages, folder, frame_bytes=1000), folder).collect()
    assert {r.key: len(r.payload) for r in read} == {"1": 3 * len(LONG), "2": 1}
