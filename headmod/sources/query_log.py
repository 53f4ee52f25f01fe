"""Query logs: a templated search log over the star tables, and natural logs from texts.

One search per line item and template. All templates of a line are made in one pass (an array of structs that is
exploded) and counted by their parts in one aggregation with map-side partial sums; texts are put together after it. Only
co-ordered parts need a second pass.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

PREPOSITIONS = ("for", "of", "with", "in", "on", "at")
#: Training months, test months, and the longer training months of the sparse supplier template.
TRAIN, TEST, LONG_TRAIN = ("1999-01-01", "1999-06-30"), ("1999-07-01", "1999-12-31"), ("1995-01-01", "1999-06-30")
PREPOSITIONAL = ("t_for", "t_of", "t_in", "t_on", "t_at", "t_with", "t_rev", "t_outer")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def facts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per line item with the words that templates use. Dimensions join by equality; their size decides how."""
    t = lambda n: table(spark, sf_dir, n)
    low = lambda c: F.lower(F.col(c))
    part = t("part").select(
        F.col("p_partkey").alias("l_partkey"), low("p_name").alias("name"), low("p_type").alias("typ"), low("p_brand").alias("br"),
        F.element_at(F.split(low("p_name"), " "), 1).alias("adj"), F.element_at(F.split(low("p_name"), " "), 2).alias("noun"),
    )
    buyer = t("customer").join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).select(
        F.col("c_custkey").alias("o_custkey"), low("c_mktsegment").alias("seg"), low("n_name").alias("nat")
    )
    orders = t("orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey", F.to_date(F.date_trunc("month", "o_orderdate")).alias("month"))
    supplier = t("supplier").select(F.col("s_suppkey").alias("l_suppkey"), low("s_name").alias("sup"))
    lines = t("lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_tax", "l_discount", "l_linestatus", "l_returnflag")
    return lines.join(part, "l_partkey").join(supplier, "l_suppkey").join(orders, "l_orderkey").join(buyer, "o_custkey").withColumn("url", F.concat(F.lit("part/"), "l_partkey"))


def _row(template: str, head=None, prep: str = "", modifier=None, extra=None, form: Column | None = None, when: Column | None = None) -> tuple[str, Column]:
    """What a search of a template consists of; ``form`` numbers the orders its words may come in."""
    as_col = lambda c: F.lit(None).cast("string") if c is None else F.col(c)
    row = F.struct(
        F.lit(template).alias("template"), as_col(head).alias("head"), F.lit(prep).alias("prep"), as_col(modifier).alias("modifier"), as_col(extra).alias("extra"),
        (F.lit(0) if form is None else form).cast("int").alias("form"),
    )
    return template, row if when is None else F.when(when, row)


def _rows() -> list[tuple[str, Column]]:
    even, third = F.col("l_linenumber") % 2, F.col("l_linenumber") % 3
    returned = F.col("l_returnflag") == "R"
    return [
        _row("t_for", "name", "for", "seg"),
        _row("t_of", "name", "of", "br"),
        _row("t_in", "name", "in", "nat"),
        _row("t_on", "name", "on", "typ"),
        _row("t_at", "name", "at", "nat", when=F.col("l_linestatus") == "F"),
        _row("t_rev", "seg", "for", "name", when=(F.col("l_quantity") == 50) & (F.round("l_tax", 2) == 0.08)),
        _row("t_outer", "seg", "with", "name", when=F.round("l_discount", 2) == 0.1),
        _row("t_bare1", "name"),
        _row("t_bare2", "name", "", "seg", form=even),
        _row("t_bare3", "name", "", "seg", "nat", third),
        _row("t_sup", "sup", "for", "name"),
        _row("t_bare2s", "sup", "", "name", form=even),
        _row("t_noise", None, "for", None, "name", F.lit(0), returned),
        _row("t_noise", None, "for", None, "name", F.lit(1), returned),
    ]


def _text() -> Column:
    """The words of a counted search, put together once for each distinct one."""
    words = lambda *c: F.concat_ws(" ", *(F.lit(x[1:]) if x[0] == "'" else F.col(x) for x in c))
    form, template = F.col("form"), F.col("template")
    bare3 = F.when(form == 0, words("extra", "modifier", "head")).when(form == 1, words("modifier", "head", "extra")).otherwise(words("head", "extra", "modifier"))
    noise = F.when(form == 0, words("extra", "'for sale")).otherwise(words("'search for", "extra"))
    bare2 = F.when(form == 0, words("head", "modifier")).otherwise(words("modifier", "head"))
    text = F.when(template == "t_noise", noise).when(template == "t_bare3", bare3).when(template.isin("t_bare2", "t_bare2s"), bare2)
    return text.when(template == "t_bare1", F.col("head")).otherwise(words("head", "prep", "modifier"))


def searches(lines: DataFrame, *keep: str, templates: tuple[str, ...] | None = None) -> DataFrame:
    """Counted searches (n) of all lines by month and the kept columns; co-ordered parts included. Only named templates are
    made, if any are named.

    Rows are counted by their parts and the order of these; texts are put together after the count, which so moves no text.
    """
    wanted = [s for name, s in _rows() if templates is None or name in templates]
    keys = ["template", "head", "prep", "modifier", "extra", "form", "month", *keep]
    made = lines.select("month", *keep, F.explode(F.filter(F.array(*wanted), lambda s: s.isNotNull())).alias("s")).select("s.*", "month", *keep) if wanted else None
    if templates is None or "t_with" in templates:
        a = lines.select("l_orderkey", F.col("l_linenumber").alias("i"), F.col("name").alias("head"), "month", *keep)
        b = lines.select("l_orderkey", F.col("l_linenumber").alias("j"), F.col("name").alias("modifier"))
        both = a.join(b, "l_orderkey").where("i < j and head <> modifier")  # at most seven lines an order
        both = both.select(
            F.lit("t_with").alias("template"), "head", F.lit("with").alias("prep"), "modifier", F.lit(None).cast("string").alias("extra"), F.lit(0).alias("form"), "month", *keep
        )
        made = both if made is None else made.unionByName(both)
    counted = made.groupBy(*keys).agg(F.count("*").alias("n")).withColumn("query", _text())
    lost = F.col("template") == "t_noise"  # noise has no parts but its text
    counted = counted.withColumn("extra", F.when(~lost, F.col("extra")))
    return counted.select("template", "head", "prep", "modifier", "extra", "query", "month", *keep, "n")


def sales_log(spark: SparkSession, sf_dir: str, templates: tuple[str, ...] | None = None) -> DataFrame:
    """The templated log with traffic: template, head, prep, modifier, extra, query, month, n."""
    return searches(facts(spark, sf_dir), templates=templates)


def click_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """query, template, head, modifier, url, clicks."""
    return searches(facts(spark, sf_dir), "url").groupBy("query", "template", "head", "modifier", "url").agg(F.sum("n").alias("clicks"))


def within(column: str, period: tuple[str, str]) -> Column:
    return F.col(column).between(F.lit(period[0]).cast("date"), F.lit(period[1]).cast("date"))


def text_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Natural log of English texts: prepositional word triples (head, prep, modifier), one row a match."""
    docs = table(spark, sf_dir, "documents").where(F.col("lang") == "en")
    pattern = rf"([a-z]+) ({'|'.join(PREPOSITIONS)}) ([a-z]+)"
    hits = docs.select("doc_id", F.explode(F.regexp_extract_all(F.lower("text"), F.lit(pattern), F.lit(0))).alias("hit"))
    parts = hits.select("doc_id", F.split("hit", " ").alias("w"))
    return parts.select("doc_id", F.col("w")[0].alias("head"), F.col("w")[1].alias("prep"), F.col("w")[2].alias("modifier"))


def chat_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What users say in conversations, as queries."""
    turns = table(spark, sf_dir, "conversations").where(F.col("role") == "user")
    return turns.groupBy(F.lower("text").alias("query")).agg(F.count("*").alias("n"))


def title_corpus(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Titles of web pages: a corpus of short texts that stands for an encyclopaedia's titles."""
    title = F.regexp_extract("html", r"<title>([^<]*)</title>", 1)
    return table(spark, sf_dir, "pages").select("page_id", F.lower(title).alias("title"))
