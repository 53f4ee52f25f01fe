"""Secret scans in DataFrame expressions only: fixed patterns, and two character Markov models.

A first-order model of random strings and one of ordinary identifiers are counted from labelled
samples (text, is_random). A token's log-likelihood ratio is summed over its transitions from a table
of whole thousandths, bounded by the square of the ASCII range, which is all that reaches the driver
or the executors. Scanning is local to a row: no shuffle, whatever the text's length.

Tokens are runs of at least 20 of the characters of base64 and identifiers; shorter ones have too few transitions to tell.

A null text is read as empty and has no spans; an empty table gives none. Repeated rows are each reported. Only the named
key and text columns are read, so other columns may carry any name or value. Spans are code points, end exclusive;
spans that tie for a start are ordered by kind.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from headmod.llm.common import read_table

#: Fixed patterns of the three base kinds; the second group of the first is the value.
ASSIGN = (
    r"""([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|"""
    r"""[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
)
ACCESS = r"AKIA[A-Z0-9]{14,}"  # the same matches as one or more, of 18 characters or more
HEX = r"[0-9a-f]{16,}"  # the same matches as one or more, of 16 characters or more
TOKEN = r"[A-Za-z0-9+/_-]{20,}"
KINDS = ("assign", "access", "hex", "markov")

#: Fixed parts of ordinary identifiers; samples are all pairs of them in four spellings.
PARTS = (
    "config", "value", "user", "name", "file", "path", "index", "count", "total", "buffer", "stream", "reader", "writer",
    "parser", "string", "number", "length", "width", "first", "last", "next", "start", "size", "limit", "cache", "table",
    "column", "key", "node", "graph", "model", "train", "test", "data", "page", "image", "article", "section", "version",
    "release",
)
#: Fixed words and endings of four languages; samples are all pairs of them, as in long compound words.
PROSE = (
    "about", "and", "house", "people", "school", "ship", "some", "there", "then", "water", "work", "beenst", "chaft", "ein", "haus", "heit",
    "keit", "lichen", "schau", "stein", "ungen", "wasser", "zeit", "aient", "ement", "maison", "porte", "tion", "toujours", "ville", "aciones",
    "casa", "ciudad", "donde", "mente", "siempre", "trabajo",
)
RANDOM_SAMPLES = 1500
MIN_MEAN = 400  # thousandths of a nat for each transition


def labelled_samples(spark: SparkSession, parts=PARTS, n_random: int = RANDOM_SAMPLES, prose=PROSE) -> DataFrame:
    """Rule-made samples: digests as hexadecimal and base64 (random), joined words with small numbers and compounds (ordinary)."""
    digest = F.sha2(F.concat(F.lit("sample"), F.col("id").cast("string")), 256)
    words = F.array(*map(F.lit, parts))
    random = spark.range(n_random).select(
        F.explode(F.array(F.substring(digest, 1, 40), F.translate(F.base64(F.unhex(digest)), "=", ""))).alias("text"), F.lit(True).alias("is_random")
    )
    pairs = spark.range(1).select(F.explode(words).alias("a")).select("a", F.explode(words).alias("b"))
    capital = F.concat(F.upper(F.substring("b", 1, 1)), F.expr("substr(b, 2)"))
    ordinary = pairs.select(
        F.explode(
            F.array(
                F.concat_ws("_", "a", "b"), F.concat("a", capital), F.upper(F.concat_ws("_", "a", "b")),
                F.concat(F.col("a"), F.lit("-"), F.col("b"), F.lit("/"), (F.length("a") + 10 * F.length("b")).cast("string")),
            )
        ).alias("text"),
        F.lit(False).alias("is_random"),
    )
    stems = F.array(*map(F.lit, prose))
    compound = spark.range(1).select(F.explode(stems).alias("a")).select("a", F.explode(stems).alias("b")).select(F.concat("a", "b").alias("text"), F.lit(False).alias("is_random"))
    return random.unionByName(ordinary).unionByName(compound)


def train(samples: DataFrame) -> list[int]:
    """Log-likelihood ratios in thousandths, at place 128 * first + second character code.

    Add-one smoothing over the 96 printable codes; other characters of a sample are skipped.
    Null texts and labels are ignored. Without samples every ratio is 0.
    """
    codes = samples.where("text is not null and is_random is not null").select(
        "is_random", F.transform(F.split("text", ""), lambda c: F.ascii(c)).alias("c")
    )
    pairs = codes.select("is_random", F.explode(F.zip_with("c", F.expr("slice(c, 2, size(c))"), lambda x, y: F.struct(x.alias("x"), y.alias("y")))).alias("p"))
    counted = (
        pairs.where("p.x between 32 and 127 and p.y between 32 and 127")
        .groupBy("p.x", "p.y")
        .agg(F.count_if("is_random").alias("r"), F.count_if(~F.col("is_random")).alias("o"))
    )
    cell = {(row.x, row.y): (row.r, row.o) for row in counted.collect()}  # at most 96 * 96 rows
    import math

    rows = {x: [sum(v[k] for (a, _), v in cell.items() if a == x) for k in (0, 1)] for x in range(128)}
    table = [0] * (128 * 128)
    for x in range(32, 128):
        for y in range(32, 128):
            r, o = cell.get((x, y), (0, 0))
            table[128 * x + y] = math.floor(1000 * math.log(((r + 1) * (rows[x][1] + 96)) / ((o + 1) * (rows[x][0] + 96))) + 0.5)
    return table


def token_score(token: Column, table: list[int]) -> Column:
    """Sum of a token's log-likelihood ratios in thousandths; linear in its length."""
    model = F.split(F.lit(",".join(map(str, table))), ",").cast("array<int>")
    chars = F.split(token, "")
    zero = F.struct(F.lit(0).alias("before"), F.lit(0).cast("long").alias("total"))

    def step(acc, c):
        at = F.ascii(c)
        ratio = F.when(acc["before"] > 0, F.get(model, acc["before"] * 128 + at)).otherwise(0)
        return F.struct(at.alias("before"), (acc["total"] + F.coalesce(ratio, F.lit(0))).cast("long").alias("total"))

    return F.aggregate(chars, zero, step, lambda acc: acc["total"])


def is_random(token: Column, table: list[int], min_mean: int = MIN_MEAN) -> Column:
    return token_score(token, table) >= (F.length(token) - 1) * min_mean


def _tests(table: list[int], min_mean: int):
    """For each kind: its number, pattern and the test that a match must pass."""
    yes = lambda m: F.lit(True)
    return (
        (0, ASSIGN, lambda m: F.length(F.regexp_extract(m, ASSIGN, 2)) >= 12),
        (1, ACCESS, yes),
        (2, HEX, yes),
        (3, TOKEN, lambda m: is_random(m, table, min_mean)),
    )


def _pieces(text: Column, pattern: str) -> Column:
    """Alternating text between matches and matches (the last match null)."""
    return F.arrays_zip(F.split(text, pattern, -1).alias("gap"), F.regexp_extract_all(text, F.lit(pattern), F.lit(0)).alias("hit"))


def spans_of(text: Column, kind: int, pattern: str, test) -> Column:
    """Passing matches of one kind as array<struct<start, kind, stop>>; running lengths give places."""
    empty = F.expr("cast(array() as array<struct<start: int, kind: int, stop: int>>)")
    zero = F.struct(F.lit(0).alias("at"), empty.alias("found"))

    def step(acc, x):
        start = acc["at"] + F.length(x["gap"])
        stop = start + F.coalesce(F.length(x["hit"]), F.lit(0))
        one = F.array(F.struct(start.alias("start"), F.lit(kind).alias("kind"), stop.alias("stop")))
        grown = F.when(x["hit"].isNotNull() & test(x["hit"]), F.concat(acc["found"], one)).otherwise(acc["found"])
        return F.struct(stop.alias("at"), grown.alias("found"))

    found = F.aggregate(_pieces(text, pattern), zero, step, lambda acc: acc["found"])
    return F.when(text.rlike(pattern), found).otherwise(empty)


def written(spans: Column) -> Column:
    name = lambda k: F.element_at(F.array(*map(F.lit, KINDS)), k + 1)
    return F.array_join(F.transform(F.array_sort(spans), lambda s: F.concat_ws(":", name(s["kind"]), s["start"], s["stop"])), ",")


def scan(docs: DataFrame, table: list[int], key: str = "doc_id", text: str = "text", min_mean: int = MIN_MEAN) -> DataFrame:
    """Base and model spans of every row: key, base and extra (array of start, kind, stop).

    Model spans that touch a base span are left out: the secret is found already.
    """
    rows = docs.select(F.col(key).alias(key), F.coalesce(F.col(text), F.lit("")).alias("_t"))
    tests = _tests(table, min_mean)
    rows = rows.select(key, F.concat(*(spans_of(F.col("_t"), *t) for t in tests[:3])).alias("base"), spans_of(F.col("_t"), *tests[3]).alias("_m"))
    apart = lambda m: ~F.exists("base", lambda b: (b["start"] < m["stop"]) & (m["start"] < b["stop"]))
    return rows.select(key, "base", F.filter("_m", apart).alias("extra"))


def _marker(kind: int, test, mark: str):
    """Function of a piece of text: the piece with its match, if it passes, replaced by the mark."""

    def put(x: Column) -> Column:
        hit, new = x["hit"], F.lit(mark)
        if kind == 0:
            new = F.concat(F.substring(hit, F.lit(1), F.length(hit) - F.length(F.regexp_extract(hit, ASSIGN, 2))), new)
        return F.concat(x["gap"], F.coalesce(F.when(test(hit), new).otherwise(hit), F.lit("")))

    return put


def redact(docs: DataFrame, table: list[int], text: str = "text", mark: str = "<SECRET>", min_mean: int = MIN_MEAN) -> DataFrame:
    """The same rows with every secret replaced by a mark (of an assignment, only its value). Null stays null."""
    for kind, pattern, test in _tests(table, min_mean):
        out = F.array_join(F.transform(_pieces(F.col(text), pattern), _marker(kind, test, mark)), "")
        docs = docs.withColumn(text, F.when(F.col(text).rlike(pattern), out).otherwise(F.col(text)))
    return docs


def op1_secret_scan(spark, sf_dir: str) -> DataFrame:
    table = train(labelled_samples(spark))
    found = scan(read_table(spark, sf_dir, "documents"), table)
    n = lambda k: F.size(F.filter("base", lambda s: s["kind"] == k)).cast("long")
    return found.select(
        "doc_id", n(0).alias("n_assign"), n(1).alias("n_access"), n(2).alias("n_hex"), F.sha2(written(F.col("base")), 256).alias("base_sha256"),
        written(F.concat("base", "extra")).alias("spans"), F.size("extra").cast("long").alias("n_markov"),
    )


def _oracle() -> str:
    parts, prose = (", ".join(f"'{p}'" for p in words) for words in (PARTS, PROSE))
    assign = ASSIGN.replace("'", "''")

    def place(kind: int, pattern: str) -> str:
        return f"""select r, {kind} as kind, unnest(list_transform(range(1, len(h) + 1), lambda i: struct_pack(
    a := list_sum(list_transform(g[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(h[1:i-1], lambda x: length(x))), 0), m := h[i]))) as s
    from (select r, regexp_split_to_array(t, '{pattern}') as g, regexp_extract_all(t, '{pattern}') as h from d where regexp_matches(t, '{pattern}'))"""

    return rf"""
with w as (select unnest([{parts}]) as x),
pairs as (select p.x as a, q.x as b from w p, w q),
samples as (select unnest([substr(h, 1, 40), replace(to_base64(unhex(h)), '=', '')]) as text, true as is_random
    from (select sha256('sample' || i) as h from range({RANDOM_SAMPLES}) t(i))
    union all select unnest([a || '_' || b, a || upper(substr(b, 1, 1)) || substr(b, 2), upper(a || '_' || b),
        a || '-' || b || '/' || (length(a) + 10 * length(b))]), false from pairs
    union all select p.x || q.x, false from (select unnest([{prose}]) as x) p, (select unnest([{prose}]) as x) q),
steps as (select is_random, ascii(text[i]) as x, ascii(text[i + 1]) as y from (select *, unnest(range(1, length(text))) as i from samples)),
cells as (select x, y, count(*) filter (is_random) as r, count(*) filter (not is_random) as o from steps group by x, y),
sums as (select x, sum(r) as r, sum(o) as o from cells group by x),
codes as (select i as c from range(32, 128) t(i)),
model as (select p.c * 128 + q.c as cell, floor(1000 * ln(((coalesce(k.r, 0) + 1) * (coalesce(s.o, 0) + 96)) / ((coalesce(k.o, 0) + 1) * (coalesce(s.r, 0) + 96))) + 0.5)::bigint as v
    from codes p cross join codes q left join cells k on k.x = p.c and k.y = q.c left join sums s on s.x = p.c),
d as (select row_number() over () as r, doc_id, coalesce(text, '') as t from documents),
places as ({place(0, assign)} union all {place(1, ACCESS)} union all {place(2, HEX)} union all {place(3, TOKEN)}),
base as (select r, kind, s.a as a, s.a + length(s.m) as b from places where kind < 3 and (kind > 0 or length(regexp_extract(s.m, '{assign}', 2)) >= 12)),
tok as (select r, kind, s.a as a, s.a + length(s.m) as b, s.m as m, row_number() over () as k from places where kind = 3),
tok_steps as (select k, ascii(m[i]) * 128 + ascii(m[i + 1]) as cell from (select k, m, unnest(range(1, length(m))) as i from tok)),
scored as (select k, sum(v) as v from tok_steps join model using (cell) group by k),
extra as (select r, kind, a, b from tok join scored using (k) where v >= (length(m) - 1) * {MIN_MEAN}
    and not exists (select 1 from base where base.r = tok.r and base.a < tok.b and tok.a < base.b)),
named as (select r, kind, a, (['assign', 'access', 'hex', 'markov'])[kind + 1] || ':' || a::bigint || ':' || b::bigint as s from (from base union all from extra)),
by_doc as (select r, count(*) filter (kind = 0) as n0, count(*) filter (kind = 1) as n1, count(*) filter (kind = 2) as n2, count(*) filter (kind = 3) as n3,
    string_agg(s, ',' order by a, kind) filter (kind < 3) as base, string_agg(s, ',' order by a, kind) as every from named group by r)
select doc_id, coalesce(n0, 0)::bigint as n_assign, coalesce(n1, 0)::bigint as n_access, coalesce(n2, 0)::bigint as n_hex,
    sha256(coalesce(base, '')) as base_sha256, coalesce(every, '') as spans, coalesce(n3, 0)::bigint as n_markov
from d left join by_doc using (r)
"""


QUERIES = {"op1_secret_scan": op1_secret_scan}
ORACLES = {"op1_secret_scan": _oracle()}
