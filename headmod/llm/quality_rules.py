"""Quality rules, line first: drop bad lines, then reject documents that lost too much.

Works on whole texts in one Arrow pass, without a shuffle. A null or empty text has
no words: its counts are 0, it fails the base rule and is not kept. Repeated rows
give repeated results, equal lines after the first of a text count as repeated; an empty table gives no rows and a text of any
length is read whole. Columns of the input besides ``text`` and the named keys are ignored, so clashing names do no harm.
Sentences may end in Latin or East Asian marks, and the boilerplate phrases are of four languages.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from headmod.llm.common import WORD, read_table, sliced

#: Fixed phrases that mark a boilerplate line.
BOILERPLATE = (
    "all rights reserved", "cookie policy", "privacy policy", "terms of use", "terms of service",
    "click here", "sign in", "log in", "subscribe to", "enable javascript", "lorem ipsum", "share this",
    "tous droits réservés", "mentions légales", "politique de confidentialité", "cliquez ici",
    "alle rechte vorbehalten", "datenschutzerklärung", "nutzungsbedingungen", "hier klicken",
    "todos los derechos reservados", "aviso legal", "política de privacidad", "haga clic aquí",
)
#: Closing characters that may follow the end mark of a sentence, and the marks.
SENTENCE_END = r"[.!?…:;。！？：；][\"'»”’)\]」』]*$"
#: A sentence's end within a line; a long line that has one is prose, even if its own end was cut off.
INNER_END, PROSE_WORDS = r"([.!?…][ \t]|[。！？])", 20
#: Two or more end marks or symbols in a row at a word's end, as in noise lines.
NOISY_WORD = r"(!!+|\?\?+|[#*$%&|<>]+)$"
SYMBOLS = "#*$%&|<>"
NAVIGATION = "|›»·•"

FIELDS = [
    ("n_words", pa.int64()), ("word_chars", pa.int64()), ("n_symbols", pa.int64()), ("n_dup_lines", pa.int64()),
    ("n_repeat_words", pa.int64()), ("base_failed", pa.bool_()), ("kept", pa.bool_()), ("n_lines", pa.int64()),
    ("n_bad_lines", pa.int64()), ("lost_words", pa.int64()), ("cleaned", pa.string()),
]
SCHEMA = (
    "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean,"
    " kept boolean, n_lines long, n_bad_lines long, lost_words long, cleaned string"
)


def repeated_words(words: list[str]) -> int:
    """Words that lie in a 3-word window which occurs twice or more."""
    n = len(words)
    if n < 4:
        return 0
    seen: dict[str, int] = {}
    ids = np.fromiter((seen.setdefault(w, len(seen)) for w in words), np.int64, n)
    size = len(seen)
    pair = ids[:-1] * size + ids[1:]
    if size >= 2_000_000:  # three ids no longer fit in 63 bits
        pair = np.unique(pair, return_inverse=True)[1]
    code = pair[:-1] * size + ids[2:]
    order = np.argsort(code, kind="stable")
    ranked = code[order]
    same = ranked[1:] == ranked[:-1]
    twice = np.zeros(len(code), bool)
    twice[order[1:]] |= same
    twice[order[:-1]] |= same
    covered = np.zeros(n, bool)
    for k in range(3):
        covered[k : k + len(twice)] |= twice
    return int(covered.sum())


def line_rules(boilerplate=BOILERPLATE):
    """A function that says whether a line (with its words) breaks a rule."""
    end, inner, noisy = re.compile(SENTENCE_END), re.compile(INNER_END), re.compile(NOISY_WORD)

    def bad(line: str, words: list[str]) -> bool:
        if not end.search(line.rstrip(" \t\r\n\v\f")) and not (len(words) >= PROSE_WORDS and inner.search(line)):
            return True
        if 3 * sum(1 for w in words if noisy.search(w)) > len(words):
            return True
        marks = sum(line.count(c) for c in NAVIGATION)
        if marks >= 3 and 4 * marks >= len(words):
            return True
        low = line.lower()
        return any(p in low for p in boilerplate)

    return bad


def judge(text: str | None, bad, most_lost: float) -> tuple:
    """All measures of one text, in the order of ``FIELDS``."""
    text = text or ""
    words = WORD.findall(text)
    n, repeat = len(words), repeated_words(words)
    symbols = sum(text.count(c) for c in SYMBOLS)
    lines, seen, dup, n_lines, n_bad, lost, clean = text.split("\n"), set(), 0, 0, 0, 0, []
    for line in lines:
        own = WORD.findall(line)
        if not own:
            clean.append(line)
            continue
        n_lines += 1
        dup += line in seen
        seen.add(line)
        if bad(line, own):
            n_bad += 1
            lost += len(own)
        else:
            clean.append(line)
    failed = n < 50 or 100 * repeat > 50 * n
    return n, sum(map(len, words)), symbols, dup, repeat, failed, not failed and lost <= most_lost * n, n_lines, n_bad, lost, "\n".join(clean)


def apply_rules(docs: DataFrame, keys=("doc_id",), text: str = "text", most_lost: float = 0.5, with_text: bool = True) -> DataFrame:
    """Key columns, the measures of ``FIELDS`` and the cleaned text of every row."""
    keys = list(keys)
    fields = FIELDS if with_text else FIELDS[:-1]

    def run(batches):
        bad = line_rules()
        for batch in sliced(batches):
            found = [judge(t, bad, most_lost)[: len(fields)] for t in batch.column(len(keys)).to_pylist()]
            columns = list(zip(*found, strict=True)) or [[] for _ in fields]
            arrays = [batch.column(i) for i in range(len(keys))]
            arrays += [pa.array(list(c), kind) for c, (_, kind) in zip(columns, fields, strict=True)]
            yield pa.RecordBatch.from_arrays(arrays, names=[*keys, *(n for n, _ in fields)])

    schema = SCHEMA if with_text else SCHEMA.rsplit(",", 1)[0]
    head = ", ".join(f"{k} {docs.schema[k].dataType.simpleString()}" for k in keys)
    return docs.select(*keys, F.col(text)).mapInArrow(run, f"{head}, {schema}")


def op6_quality_rules(spark, sf_dir: str) -> DataFrame:
    return apply_rules(read_table(spark, sf_dir, "documents"), with_text=False)


_PHRASES = " or ".join(f"contains(lower(line), '{p}')" for p in BOILERPLATE)
ORACLE = rf"""
with d as (select doc_id, coalesce(text, '') as t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') as w,
    row_number() over () as r from documents),
grams as (select r, i, w[i] || ' ' || w[i+1] || ' ' || w[i+2] as g from (select r, w, unnest(range(1, len(w) - 1)) as i from d)),
twice as (select r, i, count(*) over (partition by r, g) as n from grams),
covered as (select r, count(distinct p) as n from (select r, unnest([i, i + 1, i + 2]) as p from twice where n > 1) group by r),
ln as (select r, pos, line, regexp_extract_all(line, '[^\x20\x09-\x0D]+') as w from
    (select r, unnest(string_split(t, chr(10))) as line, generate_subscripts(string_split(t, chr(10)), 1) as pos from d)),
ruled as (select r, line, len(w) as n, row_number() over (partition by r, line order by pos) > 1 as dup,
    (not regexp_matches(rtrim(line, chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), '[.!?…:;。！？：；]["''»”’)\]」』]*$') and not (len(w) >= 20 and regexp_matches(line, '([.!?…][ \t]|[。！？])')))
    or 3 * len(list_filter(w, lambda x: regexp_matches(x, '(!!+|\?\?+|[#*$%&|<>]+)$'))) > len(w)
    or (len(regexp_extract_all(line, '[|›»·•]')) >= 3 and 4 * len(regexp_extract_all(line, '[|›»·•]')) >= len(w))
    or {_PHRASES} as bad from ln where len(w) > 0),
by_doc as (select r, count(*) as n_lines, sum(dup::int) as n_dup, sum(bad::int) as n_bad, sum(case when bad then n else 0 end) as lost from ruled group by r),
m as (select doc_id, len(w)::bigint as n_words, coalesce(list_sum(list_transform(w, lambda x: length(x))), 0)::bigint as word_chars,
    len(regexp_extract_all(t, '[#*$%&|<>]'))::bigint as n_symbols, coalesce(n_dup, 0)::bigint as n_dup_lines, coalesce(c.n, 0)::bigint as n_repeat_words,
    coalesce(n_lines, 0)::bigint as n_lines, coalesce(n_bad, 0)::bigint as n_bad_lines, coalesce(lost, 0)::bigint as lost_words
    from d left join covered c using (r) left join by_doc using (r))
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (n_words < 50 or 100 * n_repeat_words > 50 * n_words) as base_failed,
    not (n_words < 50 or 100 * n_repeat_words > 50 * n_words) and lost_words <= 0.5 * n_words as kept, n_lines, n_bad_lines, lost_words
from m
"""
QUERIES = {"op6_quality_rules": op6_quality_rules}
ORACLES = {"op6_quality_rules": ORACLE}
