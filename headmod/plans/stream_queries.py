"""Streaming queries, run to the end of what is there, and sources and sinks; with their batch twins."""

from __future__ import annotations

from pyspark.sql import functions as F

from headmod.detect import local
from headmod.evaluation import study
from headmod.plans import twins as t
from headmod.plans.rounding import rounded
from headmod.sources import files, kb
from headmod.sources.folders import fresh_folder
from headmod.sources.isa import star_isa
from headmod.sources.query_log import table
from headmod.streaming import windows
from headmod.taxonomy.typicality import typicality

QUERIES, ORACLES = {}, {}
TIME = "yyyy-MM-dd HH:mm:ss"


def query(oracle: str | None = None):
    def add(f):
        key = f"op_{f.__name__}"
        QUERIES[key] = lambda spark, sf_dir: rounded(f(spark, sf_dir))
        if oracle is not None:
            ORACLES[key] = oracle
        return f

    return add


def _text(df, c="start"):
    return df.withColumn(c, F.date_format(c, TIME))


@query("select strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') as start, event_type, count(*) as n, round(sum(value), 4) as total from events group by 1, 2")
def stream_tumbling(s, d):
    return _text(windows.finished(windows.tumbling(windows.event_stream(s, d)), "complete")).withColumn("total", F.round("total", 4))


@query("select strftime(h, '%Y-%m-%d %H:%M:%S') as start, count(*) as n from (select unnest([date_trunc('hour', ts), date_trunc('hour', ts) - interval 1 hour]) as h from events) group by 1")
def stream_sliding(s, d):
    return _text(windows.finished(windows.sliding(windows.event_stream(s, d)), "complete"))


@query("""with g as (select user_id, ts, case when ts >= lag(ts) over (partition by user_id order by ts) + interval 30 minute or lag(ts) over (partition by user_id order by ts) is null then 1 else 0 end as new from events),
x as (select user_id, ts, sum(new) over (partition by user_id order by ts range unbounded preceding) as k from g)
select user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') as start, count(*) as n from x group by user_id, k""")
def stream_session(s, d):
    return _text(windows.finished(windows.sessions(windows.event_stream(s, d)), "complete"))


@query("select distinct user_id, event_type from events")
def stream_dedup(s, d):
    return windows.finished(windows.first_seen(windows.event_stream(s, d), ["user_id", "event_type"]))


@query("select event_type, p_brand, count(*) as n from events join part on p_partkey = event_id % 64 + 1 group by 1, 2")
def stream_static_join(s, d):
    part = table(s, d, "part").select("p_partkey", "p_brand")
    rows = windows.event_stream(s, d).withColumn("p_partkey", F.col("event_id") % 64 + 1).join(part, "p_partkey")
    return windows.finished(rows.select("event_type", "p_brand")).groupBy("event_type", "p_brand").agg(F.count("*").alias("n"))


@query("select v.event_id as view_id, c.event_id as click_id from events v join events c on v.user_id = c.user_id and v.event_type = 'view' and c.event_type = 'click' and c.ts between v.ts and v.ts + interval 3600 second")
def stream_interval_join(s, d):
    return windows.finished(windows.click_pairs(windows.event_stream(s, d)))


@query()
def stream_late(s, d):
    """Closed windows only (append): rows behind the watermark are dropped and counted by the engine."""
    return _text(windows.finished(windows.tumbling(windows.event_stream(s, d), "1 hour", "10 minutes"), "append"))


@query("select user_id, count(*) as n from events group by 1")
def stream_state(s, d):
    return windows.finished(windows.running_counts(windows.event_stream(s, d)), "update").groupBy("user_id").agg(F.max("n").alias("n"))


MARKETS = ("automobile", "building", "furniture", "machinery", "household")
_MARKET_SQL = ", ".join(f"'{x}'" for x in MARKETS)


@query(t.with_(t.BASE, f"""ev as (select event_id, lower(p_name) as name, ([{_MARKET_SQL}])[(event_id % 5 + 1)::int] as market from events join part on p_partkey = event_id % 64 + 1),
test_pairs as (select distinct least(name, market) as a, greatest(name, market) as b from ev)""", t.evidence()) + """select case when f_ab > f_ba + 1e-12 then a when f_ba > f_ab + 1e-12 then b end as head, count(*) as n
from ev join f on a = least(name, market) and b = greatest(name, market) group by 1""")
def stream_detect(s, d):
    """Bare searches of a stream, decided by the detector as they come."""
    market = F.element_at(F.array(*map(F.lit, MARKETS)), (F.col("event_id") % 5 + 1).cast("int"))
    part = table(s, d, "part").select("p_partkey", F.lower("p_name").alias("name"))
    q = windows.event_stream(s, d).withColumn("p_partkey", F.col("event_id") % 64 + 1).join(part, "p_partkey").select(F.concat_ws(" ", "name", market).alias("query"))
    detector = local.offline(study.knowledge(s, d), [], local.no_priors(s))
    return windows.finished(local.detect_rows(q, detector)).groupBy("head").agg(F.count("*").alias("n"))


# Sources and sinks

_LOG_TWIN = "select lower(p_name) as query, count(*) as freq, '1999-01-01' as month from part group by 1"


def _small_log(s, d):
    return table(s, d, "part").groupBy(F.lower("p_name").alias("query")).agg(F.count("*").alias("freq")).withColumn("month", F.lit("1999-01-01").cast("date"))


def _round_trip(s, d, form, by=()):
    folder = fresh_folder(s, f"log-{form}")
    files.write_log(_small_log(s, d), folder, form, by)
    return files.read_log(s, folder, form).withColumn("month", F.date_format("month", "yyyy-MM-dd"))


def _source(form):
    QUERIES[f"op_source_{form}"] = lambda s, d: _round_trip(s, d, form)
    ORACLES[f"op_source_{form}"] = _LOG_TWIN


for _form in ("csv", "json", "orc", "parquet"):
    _source(_form)


@query(_LOG_TWIN)
def sink_partitioned(s, d):
    return _round_trip(s, d, "parquet", ("month",)).select("query", "freq", "month")


@query("select distinct lower(p_name) as query, 1::bigint as freq from part")
def source_text(s, d):
    folder = fresh_folder(s, "log-text")
    table(s, d, "part").select(F.lower("p_name").alias("value")).distinct().write.text(folder)
    return files.read_log(s, folder, "text").select("query", "freq")


@query("select lower(p_name) as entity, split_part(lower(p_name), ' ', 2) as concept, count(*) as n from part group by 1, 2")
def kb_round_trip(s, d):
    folder = fresh_folder(s, "kb")
    isa = star_isa(s, d)
    kb.write_kb(folder, 1, isa=isa)
    kb.write_kb(folder, 2, isa=isa, concepts=typicality(isa))
    tables = kb.load_kb(s, folder)
    kb.register(s, tables)
    nouns = table(s, d, "part").select(F.element_at(F.split(F.lower("p_name"), " "), 2).alias("noun")).distinct()
    return s.sql("select entity, concept, n from isa").join(nouns, F.col("concept") == F.col("noun")).select("entity", "concept", "n")


@query(t.with_(t.ISA) + "select a.entity, count(*) as n_pairs, sum(a.n * b.n)::bigint as weight from isa a join isa b using (entity) group by 1")
def sink_bucketed(s, d):
    """Two bucketed tables of the knowledge base, joined on their key without a shuffle."""
    isa, names = star_isa(s, d), []
    for side in ("left", "right"):
        folder = fresh_folder(s, f"bucketed-{side}")
        names.append(f"kb_{side}_{folder[-8:]}")
        kb.write_bucketed(isa.select("entity", "concept", F.col("n").alias(f"n_{side}")), names[-1], "entity", 4, folder)
    a, b = (s.read.table(n) for n in names)
    return a.join(b.drop("concept"), "entity").groupBy("entity").agg(F.count("*").alias("n_pairs"), F.sum(F.col("n_left") * F.col("n_right")).alias("weight"))


@query("select 1 as version, 'isa' as name, '/kb/v1/isa' as path union all select 2, 'patterns', '/kb/v2/patterns'")
def python_source(s, d):
    s.dataSource.register(kb.ManifestSource)
    lines = '{"version": 1, "name": "isa", "path": "/kb/v1/isa"}\n{"version": 2, "name": "patterns", "path": "/kb/v2/patterns"}'
    return s.read.format("kb_manifest").option("lines", lines).load()
