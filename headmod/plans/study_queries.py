"""Queries of the detectors, baselines, measures and experiments, with their twins."""

from __future__ import annotations

from pyspark.sql import functions as F

from headmod.apps import ads
from headmod.baselines import position, roles, weighting
from headmod.detect import graph, multi, online, pair, parse
from headmod.evaluation import labels, measures, study
from headmod.operators import joins
from headmod.plans import twins as t
from headmod.functions.text import strip_pure, tokens
from headmod.plans import method_queries as m
from headmod.plans.method_queries import LEX_SQL
from headmod.plans.rounding import rounded
from headmod.sources.isa import lexicon, star_isa
from headmod.sources.query_log import TEST, click_log, table, title_corpus, within
from headmod.taxonomy import conceptualize

QUERIES, ORACLES = {}, {}


def _months(df):
    """Months as text, which every engine writes alike."""
    return df.withColumn("month", F.date_format("month", "yyyy-MM")) if "month" in df.columns else df


MONTH = "strftime(month, '%Y-%m') as month"


def query(oracle: str | None = None, name: str | None = None):
    def add(f):
        key = name or f.__name__
        QUERIES[key] = lambda spark, sf_dir: rounded(_months(f(spark, sf_dir)))
        if oracle is not None:
            ORACLES[key] = oracle
        return f

    return add


# Parsing

LEX = f"{t.SELVES},\n{LEX_SQL}"
SEGMENT_SQL = """grams as (select query, i as a, i + n as b, array_to_string(w[i + 1:i + n], ' ') as term from (select query, w, i, unnest(range(1, least(4, len(w) - i) + 1)) as n from
    (select query, w, unnest(range(0, len(w))) as i from (select query, string_split(query, ' ') as w from qs)))),
spans as (select g.* from grams g join lex using (term)),
kept as (select * from spans s where not exists (select 1 from spans o where o.query = s.query and o.a <= s.a and o.b >= s.b and o.b - o.a > s.b - s.a))"""
BARE_SQL = "qs as (select distinct query from log where template in ('t_bare1', 't_bare2', 't_bare3', 't_bare2s', 't_noise'))"


def _bare(log):
    return log.where(F.col("template").isin("t_bare1", "t_bare2", "t_bare3", "t_bare2s", "t_noise"))


@query(t.with_(t.LOG, LEX, BARE_SQL, SEGMENT_SQL) + "select query, coalesce(string_agg(term, '|' order by a), '') as terms, count(term) as n_terms from qs left join kept using (query) group by query")
def segment_longest(s, d):
    rows = parse.segment(_bare(study.shared_log(s, d)), lexicon(star_isa(s, d)))
    return rows.select("query", F.array_join(F.transform("terms", lambda x: x["term"]), "|").alias("terms"), F.size("terms").cast("long").alias("n_terms"))


@query(t.with_(t.LOG, LEX, BARE_SQL, SEGMENT_SQL) + "select query, coalesce(string_agg(term, '|' order by a), '') as terms from qs left join kept using (query) group by query")
def segment_pandas_udf(s, d):
    """The same with a Pandas UDF; its lexicon is collected after a check of its size."""
    lex = lexicon(star_isa(s, d))
    few = [r.term for r in lex.select("term").limit(parse.LEXICON_BROADCAST + 1).collect()]
    if len(few) > parse.LEXICON_BROADCAST:
        raise ValueError("lexicon too large for workers; use segment")
    return _bare(study.shared_log(s, d)).select("query").distinct().select("query", F.array_join(parse.segment_udf(few)(F.col("query")), "|").alias("terms"))


FIRST_SQL = "first_ as (select entity, concept from concepts where rank = 1)"
COMP_SQL = f"""{SEGMENT_SQL},
{FIRST_SQL},
terms as (select query, term, row_number() over (partition by query order by a) - 1 as pos, coalesce(concept, '=' || term) as c from kept left join first_ on entity = term),
comps as (select query, first_value(term) over w as component, first_value(pos) over w as place, term, pos from terms window w as (partition by query, c order by pos rows between unbounded preceding and unbounded following))"""
MANY_SQL = f"qs as (select distinct query from log where template in ('t_bare2', 't_bare3', 't_bare2s') and {t.between(TEST)})"


def _comps(s, d, log, concepts, lex):
    rows = log.where(F.col("template").isin("t_bare2", "t_bare3", "t_bare2s") & within("month", TEST))
    return parse.components(parse.segment(rows, lex), concepts)


@query(t.with_(t.LOG, LEX, t.concepts(), MANY_SQL, COMP_SQL) + "select distinct query, component, place, term, pos from comps")
def components(s, d):
    base = study.knowledge(s, d)
    return _comps(s, d, base.log, base.concepts, lexicon(base.isa)).select("query", "component", F.col("place").cast("long").alias("place"), "term", F.col("pos").cast("long").alias("pos"))


# Detection

PAIR_BASE = (t.BASE, t.TRUTH, t.evidence())


@query(t.with_(*PAIR_BASE) + "select a, b, round(f_ab, 6) as f_ab, round(f_ba, 6) as f_ba from f")
def evidence(s, d):
    base = study.knowledge(s, d)
    return pair.pair_evidence(labels.labelled_queries(base.log), base.concepts, base.patterns)


@query(t.with_(t.LOG, LEX, t.concepts(), "qs as (select distinct query from log where template = 't_bare1')", COMP_SQL) + "select query, min(component) as head from comps group by query having count(distinct component) = 1")
def detect1(s, d):
    log, isa = study.shared_log(s, d), star_isa(s, d)
    comps = parse.components(parse.segment(log.where("template = 't_bare1'"), lexicon(isa)), study.knowledge(s, d).concepts)
    return pair.single(comps).select("query", "head")


@query(t.with_(*PAIR_BASE) + "select a, b, case when f_ab > f_ba + 1e-12 then a when f_ba > f_ab + 1e-12 then b end as head from f")
def detect2(s, d):
    base = study.knowledge(s, d)
    return pair.detect_pair(labels.labelled_queries(base.log), base.concepts, base.patterns).select("a", "b", "head")


EVID3_SQL = """aff as (select query, component, concept, sum(affinity) as w from (select distinct query, component, term from comps) c join concepts on entity = term group by all),
names as (select distinct query, component from comps),
ordered as (select x.query, x.component as head, y.component as modifier from names x join names y on x.query = y.query and x.component <> y.component),
ev as (select o.query, o.head, o.modifier, coalesce(sum(h.w * m.w * p.score), 0) as f from ordered o left join aff h on h.query = o.query and h.component = o.head
    left join aff m on m.query = o.query and m.component = o.modifier left join patterns p on p.head_concept = h.concept and p.mod_concept = m.concept group by all)"""
Q3_SQL = f"qs as (select distinct query from log where template = 't_bare3' and {t.between(TEST)})"
BASE3 = (t.LOG, LEX, t.concepts(), t.PAIRS, t.patterns(), Q3_SQL, COMP_SQL, EVID3_SQL)


def _three(s, d):
    base = study.knowledge(s, d)
    lex = lexicon(base.isa)
    comps = base.keep("comps3", lambda: parse.components(parse.segment(base.log.where((F.col("template") == "t_bare3") & within("month", TEST)), lex), base.concepts))
    return base, lex, comps, base.keep("evidence3", lambda: pair.evidence(comps, base.concepts, base.patterns))


@query(t.with_(*BASE3) + "select query, head, modifier, round(f, 6) as f from ev")
def evidence3(s, d):
    return _three(s, d)[3]


@query(t.with_(*BASE3) + "select x.query, x.modifier, x.head, round(x.f, 6) as weight from ev x join ev y on y.query = x.query and y.head = x.modifier and y.modifier = x.head where x.f > 0 and x.f >= 0 * y.f")
def component_graph(s, d):
    return graph.component_graph(_three(s, d)[3])


@query(t.with_(*BASE3) + "select x.query, x.modifier, x.head, round(x.f, 6) as weight from ev x join ev y on y.query = x.query and y.head = x.modifier and y.modifier = x.head where x.f > 0 and x.f > y.f")
def component_graph_strict(s, d):
    return graph.component_graph(_three(s, d)[3], "strict")


def graph_sql(where: str = "true") -> str:
    """Verdicts of strict graphs of at most three components: a cycle then holds all of them and loses its weakest edge."""
    return f"""ge as (select x.query, x.modifier, x.head, x.f as weight from ev x join ev y on y.query = x.query and y.head = x.modifier and y.modifier = x.head where x.f > 0 and x.f > y.f and {where}),
gn as (select query, count(*) as n_edges, count(distinct modifier) as n_out, count(distinct head) as n_in from ge group by query),
gcycle as (select query from gn where n_edges = 3 and n_out = 3 and n_in = 3),
gweak as (select query, modifier, head from (select *, row_number() over (partition by query order by weight, modifier, head) as r from ge where query in (select query from gcycle)) where r = 1),
gkept as (select g.* from ge g where not exists (select 1 from gweak w where w.query = g.query and w.modifier = g.modifier and w.head = g.head)),
gsinks as (select distinct query, head from gkept k where not exists (select 1 from gkept o where o.query = k.query and o.modifier = k.head)),
gv as (select q.query, case when n.query is null then 'no_evidence' when s.n > 1 then 'multi_head' when c.query is not null then 'broken_cycle' else 'chain' end as rule, coalesce(s.heads, []) as heads
    from (select distinct query from ev x where {where}) q left join gn n using (query) left join gcycle c using (query) left join (select query, count(*) as n, list(head order by head) as heads from gsinks group by query) s using (query))"""


@query(t.with_(*BASE3, graph_sql()) + "select query, rule, array_to_string(heads, '|') as heads from gv")
def detect_graph(s, d):
    base, lex, comps, f = _three(s, d)
    return graph.decide_graphs(graph.component_graph(f, "strict"), comps).select("query", "rule", F.array_join("heads", "|").alias("heads"))


@query(t.with_(*BASE3, graph_sql(), """paths as (select query, modifier as last, modifier as path from gkept k where not exists (select 1 from gkept o where o.query = k.query and o.head = k.modifier)
    union select p.query, k.head, p.path || ' > ' || k.head from paths p join gkept k on k.query = p.query and k.modifier = p.last)""") + """select p.query, p.path as chain from (select distinct query, last, path from paths) p
    where not exists (select 1 from gkept o where o.query = p.query and o.modifier = p.last)""")
def detect_chains(s, d):
    """The order in which modifiers modify, from the outermost to a head: every chain of the graph."""
    base, lex, comps, f = _three(s, d)
    return graph.decide_graphs(graph.component_graph(f, "strict"), comps).select("query", F.explode("chains").alias("chain"))


PRIOR_SQL = f"""pq as (select query, sum(n) as n from log where template in ('t_bare1', 't_bare2', 't_bare2s') and {t.between(TEST)} group by query)"""
PRIOR_COMPS = """prior_names as (select distinct query, component from comps join pq using (query)),
two as (select query, min(component) as a, max(component) as b from prior_names group by query having count(*) = 2),
prior_pairs as (select a, b, sum(n) as n from two join pq using (query) group by a, b),
prior_one as (select component, sum(n) as n from prior_names join pq using (query) group by component),
prior_all as (select sum(n) as n_all from pq)"""
PQ_SQL = f"qs as (select query from pq union select query from log where template = 't_bare3' and {t.between(TEST)})"
PM_SQL = """pm as (select e.query, e.head, e.modifier, e.f * case when p.n > 0 then p.n else coalesce(h.n * m.n / n_all, 0) end as pm from ev e left join prior_pairs p on p.a = least(e.head, e.modifier) and p.b = greatest(e.head, e.modifier)
    left join prior_one h on h.component = e.head left join prior_one m on m.component = e.modifier cross join prior_all where e.query in (select query from log where template = 't_bare3'))"""
PRIORS = (t.LOG, LEX, t.concepts(), t.PAIRS, t.patterns(), PRIOR_SQL, PQ_SQL, COMP_SQL, PRIOR_COMPS)


def _priors(base, lex):
    rows = base.log.where(F.col("template").isin("t_bare1", "t_bare2", "t_bare2s") & within("month", TEST))
    return base.keep("priors", lambda: multi.log_priors(base.keep("prior_comps", lambda: parse.components(parse.segment(rows, lex), base.concepts)), rows))


@query(t.with_(*PRIORS) + "select a, b, n::bigint as n from prior_pairs")
def log_priors(s, d):
    base = study.knowledge(s, d)
    return _priors(base, lexicon(base.isa))[0]


@query(t.with_(*PRIORS) + "select component, n::bigint as n from prior_one")
def log_priors_single(s, d):
    base = study.knowledge(s, d)
    return _priors(base, lexicon(base.isa))[1]


@query(t.with_(*PRIORS, EVID3_SQL, PM_SQL) + "select query, head, modifier, round(pm, 6) as pm from pm")
def mod_prob(s, d):
    base, lex, comps, f = _three(s, d)
    return multi.mod_prob(f, *_priors(base, lex))


HEADS_SQL = """heads as (select query, head, sum(case when pm > 0 then ln(pm) end) as score from pm group by query, head having count(*) filter (pm <= 0) = 0),
best as (select query, head, score from (select *, row_number() over (partition by query order by round(score, 9) desc, head) as r from heads) where r = 1)"""


@query(t.with_(*PRIORS, EVID3_SQL, PM_SQL, HEADS_SQL) + "select q.query, head, round(score, 6) as score from (select distinct query from pm) q left join best using (query)")
def resolve_heads(s, d):
    base, lex, comps, f = _three(s, d)
    return multi.resolve_heads(multi.mod_prob(f, *_priors(base, lex)))


@query(t.with_(*BASE3, "pm as (select query, head, modifier, f as pm from ev)", HEADS_SQL) + "select q.query, head, round(score, 6) as score from (select distinct query from pm) q left join best using (query)")
def resolve_heads_evidence_only(s, d):
    f = _three(s, d)[3]
    return multi.resolve_heads(multi.mod_prob(f, None, None, None, prior="none"))


@query(t.with_(*PRIORS, EVID3_SQL, PM_SQL, HEADS_SQL) + f"""select {MONTH}, round(avg((b.head is not null and b.head = l.head)::int), 6) as accuracy, round(avg((b.head is null)::int), 6) as not_identifiable, count(*) as n
    from (select distinct query, month, head from log where template = 't_bare3' and {t.between(TEST)}) l left join best b using (query) group by 1""")
def detect3(s, d):
    """Accuracy of the product rule on three-component searches by month."""
    base, lex, comps, f = _three(s, d)
    best = multi.resolve_heads(multi.mod_prob(f, *_priors(base, lex))).select("query", F.col("head").alias("guess"))
    truth = base.log.where((F.col("template") == "t_bare3") & within("month", TEST)).select("query", "month", "head").distinct()
    return truth.join(best, "query", "left").groupBy("month").agg(
        F.avg(F.coalesce(F.col("guess") == F.col("head"), F.lit(False)).cast("int")).alias("accuracy"), F.avg(F.col("guess").isNull().cast("int")).alias("not_identifiable"), F.count("*").alias("n")
    )


ALL_TEMPLATES = ("t_for", "t_bare1", "t_bare2", "t_bare3", "t_bare2s")
_ALL = ", ".join(f"'{x}'" for x in ALL_TEMPLATES)
DETECT_SQL = t.with_(
    t.LOG, LEX, t.concepts(), m.PURE_SQL, m.PURE_PAIRS_SQL, t.patterns(),
    f"""dq as (select distinct query, {m.strip_sql('query')} as text, list_filter(string_split(query, ' '), lambda w: list_contains(ps, w)) as gone from log, pure_list where template in ({_ALL}) and {t.between(TEST)}),
dprep as (select query, head, modifier from (select *, row_number() over (partition by query order by strpos(query, ' ' || prep || ' ')) as r from ({t.split_sql("(select distinct text as query, 1 as n from dq)")})
    where head in (select term from lex) and modifier in (select term from lex)) where r = 1),
pq as (select {m.strip_sql('query')} as query, sum(n) as n from log, pure_list where template in ('t_bare1', 't_bare2', 't_bare2s') and {t.between(TEST)} group by 1),
qs as (select query from pq union select text from dq where text not in (select query from dprep))""",
    COMP_SQL, PRIOR_COMPS, EVID3_SQL,
    f"""dn as (select query, count(*) as n, list(component order by component) as c from names group by query),
{graph_sql("x.query in (select query from dn where n > 2)")},
pm as (select e.query, e.head, e.modifier, e.f * case when p.n > 0 then p.n else coalesce(h.n * m.n / n_all, 0) end as pm from ev e left join prior_pairs p on p.a = least(e.head, e.modifier) and p.b = greatest(e.head, e.modifier)
    left join prior_one h on h.component = e.head left join prior_one m on m.component = e.modifier cross join prior_all where e.query in (select query from dn where n > 2))""",
    HEADS_SQL,
    """dv as (select query, head, [modifier] as modifiers, 'preposition' as rule from dprep
    union all select n.query, n.c[1], [], 'single' from dn n where n.n = 1 and n.query not in (select query from dprep)
    union all select n.query, case when x.f > y.f + 1e-12 then n.c[1] when y.f > x.f + 1e-12 then n.c[2] end, n.c, 'pair' from dn n join ev x on x.query = n.query and x.head = n.c[1] and x.modifier = n.c[2] join ev y on y.query = n.query and y.head = n.c[2] and y.modifier = n.c[1] where n.n = 2
    union all select n.query, case when g.rule = 'multi_head' then b.head else g.heads[1] end, n.c, g.rule from dn n join gv g using (query) left join best b using (query) where n.n > 2
    union all select text, null, [], 'no_component' from (select distinct text from dq) where text not in (select query from dprep) and text not in (select query from dn)),
detected as (select dq.query, v.head, list_sort(list_filter(v.modifiers, lambda m: m is distinct from v.head)) as modifiers, case when text <> dq.query then gone else [] end as removed, v.rule from dq join dv v on v.query = dq.text)""",
)


def _detected(s, d):
    """Verdicts of all test searches by the whole detector: mined pure list, mined pairs, strict graphs."""
    base = m.pure_base(s, d)

    def make():
        lex, pure = lexicon(base.isa), list(m.mined_list(s, d))
        cut = online.without_pure_words(base.log, pure).select("query", "text")
        single = base.log.where(F.col("template").isin("t_bare1", "t_bare2", "t_bare2s") & within("month", TEST))
        rows = single.join(cut, "query").select(F.col("text").alias("query"), "n").groupBy("query").agg(F.sum("n").alias("n"))
        priors = base.keep("priors", lambda: multi.log_priors(base.keep("prior_comps", lambda: parse.components(parse.segment(rows, lex), base.concepts)), rows))
        q = base.log.where(F.col("template").isin(*ALL_TEMPLATES) & within("month", TEST))
        return online.detect(q, lex, base.concepts, base.patterns, priors, pure, "strict")

    return base.keep("detected", make)


@query(DETECT_SQL + "select query, head, array_to_string(modifiers, '|') as modifiers, array_to_string(removed, '|') as removed, rule from detected")
def detect_all(s, d):
    return _detected(s, d).select("query", "head", F.array_join(F.array_sort("modifiers"), "|").alias("modifiers"), F.array_join("removed", "|").alias("removed"), "rule")


@query(DETECT_SQL + "select query, array_to_string(list_filter(list_prepend(head, modifiers), lambda x: x is not null), ' ') as rewritten from detected")
def rewrite(s, d):
    return online.rewrite(_detected(s, d))


@query(DETECT_SQL + """select component, count(*) as n, round(avg(weight), 6) as mean_weight from (select head as component, 0.7::double as weight from detected where head is not null
    union all select unnest(modifiers), (1 - 0.7::double) / len(modifiers) from detected where head is not null and len(modifiers) > 0) group by 1""")
def component_weights(s, d):
    return online.component_weights(_detected(s, d)).groupBy("component").agg(F.count("*").alias("n"), F.avg("weight").alias("mean_weight"))


@query(DETECT_SQL + "select query, head, array_to_string(modifiers, '|') as constraints, array_to_string(removed, '|') as pure from detected")
def structured_query(s, d):
    v = online.structured_query(_detected(s, d)).select("query", "structure.*")
    return v.select("query", "head", F.array_join(F.array_sort("constraints"), "|").alias("constraints"), F.array_join("pure", "|").alias("pure"))


LABELLED_SQL = f"""lq as (select query, 2 as n_labelled, u.head, u.modifier from log l join auto u on least(u.head, u.modifier) = least(l.head, l.modifier) and greatest(u.head, u.modifier) = greatest(l.head, l.modifier)
    where template in ('t_bare2', 't_bare3', 't_bare2s') and {t.between(TEST)} group by all),
lab as (select distinct query, {m.strip_sql('head')} as head, {m.strip_sql('modifier')} as modifier from lq, pure_list)"""


def _labelled(s, d, base):
    """query, head, modifier of all labelled searches of two and three components, without pure modifiers."""
    auto, pure = labels.auto_labels(base.log), list(m.mined_list(s, d))
    rows = labels.test_queries(base.log, auto, 2).unionByName(labels.test_queries(base.log, auto, 3))
    side = lambda c: F.array_join(strip_pure(tokens(F.col(c)), pure), " ").alias(c)
    return rows.select("query", side("head"), side("modifier")).distinct()


@query(DETECT_SQL.rstrip() + f""",
{t.AUTO},
{LABELLED_SQL}
select 1 + len(modifiers) as n_components, count(*) as n, round(avg((d.head is not distinct from l.head)::int), 6) as accuracy, round(avg((d.head is null)::int), 6) as not_identifiable
    from detected d join lab l using (query) where d.head is not null or len(modifiers) > 0 group by 1""")
def detect_by_components(s, d):
    """Accuracy of the whole detector by number of components, against the mined labels."""
    base = m.pure_base(s, d)
    rows = _detected(s, d).join(_labelled(s, d, base).withColumnRenamed("head", "truth"), "query").where("head is not null or size(modifiers) > 0")
    right = F.col("head").eqNullSafe(F.col("truth")).cast("int")
    return rows.groupBy((F.size("modifiers") + 1).cast("long").alias("n_components")).agg(F.count("*").alias("n"), F.avg(right).alias("accuracy"), F.avg(F.col("head").isNull().cast("int")).alias("not_identifiable"))


@query(DETECT_SQL.rstrip() + f""",
{t.AUTO},
{LABELLED_SQL}
select count(*) filter (d.head = l.head) as head_hits, count(*) filter (d.head is not null and list_contains(modifiers, l.modifier)) as modifier_hits, count(*) as n from detected d join lab l using (query)""")
def component_hits_all(s, d):
    """Heads and modifiers whose role is right, each judged by itself, over searches of two and three components."""
    base = m.pure_base(s, d)
    rows = _detected(s, d).join(_labelled(s, d, base).withColumnsRenamed({"head": "truth", "modifier": "less"}), "query")
    return rows.agg(F.count_if(F.col("head") == F.col("truth")).alias("head_hits"), F.count_if(F.col("head").isNotNull() & F.array_contains("modifiers", F.col("less"))).alias("modifier_hits"), F.count("*").alias("n"))


COMPARE_SQL = f"qs as (select distinct head || ' ' || modifier as query from log where template = 't_with' and {t.between(TEST)})"


@query(t.with_(t.LOG, LEX, t.concepts(), COMPARE_SQL, COMP_SQL) + "select query, string_agg(distinct term, '|' order by term) as heads from comps group by query having count(distinct component) = 1 and count(distinct term) > 1")
def detect_comparison(s, d):
    """Searches that compare things of one kind: one component with several heads."""
    base = study.knowledge(s, d)
    pairs = base.log.where((F.col("template") == "t_with") & within("month", TEST)).select(F.concat_ws(" ", "head", "modifier").alias("query")).distinct()
    none = s.createDataFrame([], "a string, b string, n long"), s.createDataFrame([], "component string, n long"), s.createDataFrame([(0,)], "n_all long")
    found = online.detect(pairs.withColumn("n", F.lit(1)), lexicon(base.isa), base.concepts, base.patterns, none)
    return found.where("rule = 'single' and size(heads) > 1").select("query", F.array_join("heads", "|").alias("heads"))


ATTR_SQL = "attr as (select head, modifier, ln(1 + sum(n)) as strength from log where template = 't_of' group by all), ap as (select distinct least(head, modifier) as a, greatest(head, modifier) as b from attr)"


@query(t.with_(t.BASE, ATTR_SQL, "test_pairs as (select a, b from ap)", t.evidence()) + """select a, b, round(f_ab + 0.1 * coalesce(x.strength, 0), 6) as f_ab, round(f_ba + 0.1 * coalesce(y.strength, 0), 6) as f_ba
    from f left join attr x on x.head = a and x.modifier = b left join attr y on y.head = b and y.modifier = a""")
def evidence_with_attributes(s, d):
    """Pattern evidence with that of a second relation: what brands are attributes of."""
    base = study.knowledge(s, d)
    attr = base.log.where("template = 't_of'").groupBy("head", "modifier").agg(F.log1p(F.sum("n")).alias("strength"))
    pairs = attr.select(F.least("head", "modifier").alias("a"), F.greatest("head", "modifier").alias("b")).distinct()
    return pair.with_relations(pair.pair_evidence(pairs, base.concepts, base.patterns), attr, 0.1)


UNSEEN_SQL = """seen as (select * from concepts where entity not in (select term from unseen)),
fallback as (select term as entity, concept, rank, affinity from unseen join seen on seen.entity = list_last(string_split(term, ' ')) where term not in (select entity from seen)),
wide as (select * from seen union all select * from fallback)"""


@query(t.with_(t.BASE, t.TRUTH, UNSEEN_SQL, t.evidence("seen", "patterns", "f0"), t.evidence("wide", "patterns", "f1"), """v0 as (select a, b, case when f_ab > f_ba + 1e-12 then a when f_ba > f_ab + 1e-12 then b end as guess from f0),
v1 as (select a, b, case when f_ab > f_ba + 1e-12 then a when f_ba > f_ab + 1e-12 then b end as guess from f1)""") + """select 'without' as variant, round(sum(case when guess is null then n else 0 end) / sum(n), 6) as not_identifiable, round(sum(case when guess = head then n else 0 end) / sum(n), 6) as accuracy from truth left join v0 using (a, b)
union all select 'with', round(sum(case when guess is null then n else 0 end) / sum(n), 6), round(sum(case when guess = head then n else 0 end) / sum(n), 6) from truth left join v1 using (a, b)""")
def unseen_entities(s, d):
    """Rates where the taxonomy lacks a fifth of the names, without and with concepts taken from their last word."""
    base = study.knowledge(s, d)
    unseen = study.unseen_names(s, d)
    seen = base.concepts.join(unseen.withColumnRenamed("term", "entity"), "entity", "left_anti")
    truth, out = base.keep("truth", lambda: labels.labelled_queries(base.log)), None
    for name, table_ in (("without", seen), ("with", conceptualize.with_unseen(seen, unseen))):
        verdicts = pair.detect_pair(truth.select("a", "b").distinct(), table_, base.patterns)
        row = measures.rates(measures.judged(verdicts, truth)).select(F.lit(name).alias("variant"), "not_identifiable", "accuracy")
        out = row if out is None else out.unionByName(row)
    return out


# Baselines

def _guess(s, d, method):
    base = study.knowledge(s, d)
    return study.run_method(method, base, labels.labelled_queries(base.log).select("a", "b").distinct())


for _m in study.METHODS:
    query(t.with_(t.BASE, t.TRUTH, t.methods()) + f"select a, b, guess as head from guesses where method = '{_m}'", _m)(lambda s, d, m=_m: _guess(s, d, m))


@query(t.with_(t.BASE, t.TRUTH, t.methods()) + "select term, score::bigint as score from er")
def entity_role_dictionary(s, d):
    return roles.entity_role_train(study.knowledge(s, d).pairs)


@query(t.with_(t.BASE, t.TRUTH, t.methods()) + "select a, b, score::bigint as score from ep")
def entity_pair_dictionary(s, d):
    return roles.entity_pair_train(study.knowledge(s, d).pairs)


@query(t.with_(t.BASE, t.TRUTH, t.methods()) + "select concept, round(score, 6) + 0.0 as score from cr")
def concept_role_dictionary(s, d):
    base = study.knowledge(s, d)
    return roles.concept_role_train(base.pairs, base.concepts)


@query(t.with_(t.LOG, t.TRUTH) + """select round(avg(ends_with(query, head)::int), 6) as rate_unique, round(sum(ends_with(query, head)::int * n) / sum(n), 6) as rate_traffic, count(*) as n_queries
    from (select query, head, modifier, sum(n) as n from truth group by all)""")
def position_rate(s, d):
    return position.position_rate(labels.labelled_queries(study.shared_log(s, d)))


@query(t.with_(t.LOG, t.TRUTH) + "select query, case when ends_with(query, a) and not ends_with(query, b) then a when strpos(query, a) > strpos(query, b) then a else b end as head, count(*) as n from (select distinct query, a, b from truth) group by all")
def position_last(s, d):
    return position.position_detect(labels.labelled_queries(study.shared_log(s, d)).select("query", "a", "b").distinct()).groupBy("query", "head").agg(F.count("*").alias("n"))


TERMS_SQL = "want as (select distinct name as term from facts union select distinct seg from facts union select distinct sup from facts)"
_W = lambda x: f"list_filter(regexp_split_to_array(lower({x}), '[^a-z#0-9]+'), lambda w: w <> '')"
_G = lambda src, x, n: f"select unnest(w || list_transform(range(1, greatest(len(w), 1)), lambda i: w[i] || ' ' || w[i + 1])) as term, n from (select {_W(x)} as w, {n} as n from {src})"
_NAMES = dict(zip(weighting.COUNTS, ("c1", "c2", "c3", "c4", "c5")))
_RATIOS = ", ".join(f"case when len(string_split(want.term, ' ')) = 2 then coalesce({c}.v::double / (x{c}.v::double * y{c}.v), 0) else 0 end as ratio{n[1:]}" for n, c in _NAMES.items())
_SIDES = " ".join(f"left join {c} x{c} on x{c}.term = split_part(want.term, ' ', 1) left join {c} y{c} on y{c}.term = split_part(want.term, ' ', 2)" for c in _NAMES.values())
FEATURE_SQL = f"""titles as (select regexp_extract(html, '<title>([^<]*)</title>', 1) as title from pages),
c1 as (select term, sum(n) as v from ({_G("documents", "text", "1")}) group by term),
c2 as (select array_to_string({_W("query")}, ' ') as term, sum(n) as v from log group by 1),
c3 as (select term, sum(n) as v from ({_G("log", "query", "n")}) group by term),
c4 as (select array_to_string({_W("title")}, ' ') as term, count(*) as v from titles group by 1),
c5 as (select term, sum(n) as v from ({_G("titles", "title", "1")}) group by term),
feats as (select want.term, coalesce(c1.v, 0)::bigint as n_corpus, coalesce(c2.v, 0)::bigint as n_query_exact, coalesce(c3.v, 0)::bigint as n_query_in, coalesce(c4.v, 0)::bigint as n_title_exact, coalesce(c5.v, 0)::bigint as n_title_in,
    {_RATIOS} from want left join c1 using (term) left join c2 using (term) left join c3 using (term) left join c4 using (term) left join c5 using (term)
    {_SIDES})"""


def _features(s, d, log=None):
    log = study.shared_log(s, d) if log is None else log
    terms = log.where(F.col("template").isin("t_for", "t_sup")).select(F.explode(F.array("head", "modifier")).alias("term")).distinct()
    return weighting.term_features(terms, table(s, d, "documents"), log, title_corpus(s, d))


_THOUSANDS = [c for c in weighting.FEATURES if c.startswith("ratio")]


@query(t.with_(t.LOG, TERMS_SQL, FEATURE_SQL) + f"select term, {', '.join(weighting.COUNTS)}, {', '.join(f'round({c} * 1000, 6) as {c}_thousand' for c in _THOUSANDS)} from feats")
def term_features(s, d):
    return _features(s, d).select("term", *weighting.COUNTS, *((F.col(c) * 1000).alias(f"{c}_thousand") for c in _THOUSANDS))


_WEIGHTS = {"n_query_exact": 0.5, "n_query_in": 0.3, "n_corpus": -0.2}


@query(t.with_(t.LOG, t.TRUTH, TERMS_SQL, FEATURE_SQL) + """, w as (select term, ln(1 + n_query_exact) * 0.5 + ln(1 + n_query_in) * 0.3 + ln(1 + n_corpus) * -0.2 as w from feats)
select a, b, case when coalesce(x.w, 0) > coalesce(y.w, 0) + 1e-9 then a when coalesce(y.w, 0) > coalesce(x.w, 0) + 1e-9 then b end as head from test_pairs left join w x on x.term = a left join w y on y.term = b""")
def term_weight_linear(s, d):
    log = study.shared_log(s, d)
    return weighting.term_weight_detect(labels.labelled_queries(log).select("a", "b").distinct(), _features(s, d, log), _WEIGHTS)


@query()
def svm_detect(s, d):
    base = study.knowledge(s, d)
    features = base.keep("features", lambda: _features(s, d, base.log))
    model = weighting.svm_train(base.pairs, features)
    truth = labels.labelled_queries(base.log)
    return measures.rates(measures.judged(weighting.svm_detect(truth.select("a", "b").distinct(), features, model), truth)).withColumn("method", F.lit("svm"))


# Labels and measures

@query(t.with_(t.LOG, t.AUTO) + "select head, modifier, n::bigint as n from auto")
def auto_labels(s, d):
    return labels.auto_labels(study.shared_log(s, d))


def _test_sql(names: str) -> str:
    return t.with_(t.LOG, t.AUTO) + f"""select query, {MONTH}, least(l.head, l.modifier) as a, greatest(l.head, l.modifier) as b, u.head, u.modifier, extra, n::bigint as n
    from (select query, month, head, modifier, extra, sum(n) as n from log where template in ({names}) and {t.between(TEST)} group by all) l join (select head, modifier from auto) u on least(u.head, u.modifier) = least(l.head, l.modifier) and greatest(u.head, u.modifier) = greatest(l.head, l.modifier)"""


@query(_test_sql("'t_bare2', 't_bare2s'"))
def test2(s, d):
    log = study.shared_log(s, d)
    return labels.test_queries(log, labels.auto_labels(log))


@query(_test_sql("'t_bare3'"))
def test3(s, d):
    log = study.shared_log(s, d)
    return labels.test_queries(log, labels.auto_labels(log), 3)


EVAL = (t.BASE, t.TRUTH, t.methods())


@query(t.with_(*EVAL) + "select * replace (strftime(month, '%Y-%m') as month) from (" + t.rates("month", "(select * from judged where method = 'concept_pair')") + ")")
def accuracy_month(s, d):
    base = study.knowledge(s, d)
    return measures.rates(study.outcomes(base, ("concept_pair",)), "month")


@query(t.with_(*EVAL) + t.rates("method"))
def compare_methods(s, d):
    return study.compare_methods(study.knowledge(s, d))


@query(t.with_(*EVAL) + t.rates("method", "(select distinct method, query, outcome, 1 as n from judged)"))
def compare_methods_unique(s, d):
    return study.compare_methods(study.knowledge(s, d), weight="unique")


@query(t.with_(*EVAL) + "select * replace (strftime(month, '%Y-%m') as month) from (" + t.rates("method, month") + ")")
def compare_month(s, d):
    return study.compare_methods(study.knowledge(s, d), "month")


@query(t.with_(*EVAL) + f"select method, not_identifiable from ({t.rates('method')})")
def not_identifiable(s, d):
    return study.compare_methods(study.knowledge(s, d)).select("method", "not_identifiable")


@query(t.with_(*EVAL) + f"select method, round(accuracy + not_identifiable + error, 4) as total from ({t.rates('method')})")
def error_identity(s, d):
    rows = study.compare_methods(study.knowledge(s, d))
    return rows.select("method", F.round(F.col("accuracy") + F.col("not_identifiable") + F.col("error"), 4).alias("total"))


@query(t.with_(*EVAL) + f"select r.method, r.accuracy, r.not_identifiable, r.error, r.weight, round(100 * (r.accuracy - e.accuracy), 3) as points from ({t.rates('method')}) r, (select * from ({t.rates('method')}) where method = 'entity_role') e")
def improvement(s, d):
    rows = measures.improvement(rounded(study.compare_methods(study.knowledge(s, d))), "entity_role")
    return rows.withColumn("points", F.round("points", 3))


@query(t.with_(*EVAL) + "select sum(case when outcome = 'right' then n else 0 end)::bigint as head_hits, sum(case when outcome = 'right' then n else 0 end)::bigint as modifier_hits, sum(n)::bigint as n from judged where method = 'concept_pair'")
def component_hits(s, d):
    base = study.knowledge(s, d)
    truth = labels.labelled_queries(base.log)
    return measures.component_hits(study.run_method("concept_pair", base, truth.select("a", "b").distinct()), truth)


@query(t.with_(*EVAL) + """select count(*) filter (x.outcome = 'right' and y.outcome <> 'right') as only_concept_pair, count(*) filter (y.outcome = 'right' and x.outcome <> 'right') as only_entity_role
    from (select * from judged where method = 'concept_pair') x join (select * from judged where method = 'entity_role') y using (query, month)""")
def sign_test(s, d):
    base = study.knowledge(s, d)
    rows = study.outcomes(base, ("concept_pair", "entity_role"))
    a, b = (rows.where(F.col("method") == m).select("query", "month", (F.col("outcome") == "right").alias(c)) for m, c in (("concept_pair", "x"), ("entity_role", "y")))
    return a.join(b, ["query", "month"]).agg(F.expr("count_if(x and not y)").alias("only_concept_pair"), F.expr("count_if(y and not x)").alias("only_entity_role"))


@query(t.with_(*EVAL, """sides as (select count(*) filter (x.outcome = 'right' and y.outcome <> 'right') as p, count(*) filter (y.outcome = 'right' and x.outcome <> 'right') as q
    from (select * from judged where method = 'concept_pair') x join (select * from judged where method = 'entity_role') y using (query, month))""") + """select p as only_concept_pair, q as only_entity_role,
    case when p + q = 0 then 1.0::double else round(least(1, 2 * list_sum(list_transform(range(0, least(p, q) + 1), lambda i: exp(lgamma(p + q + 1) - lgamma(i + 1) - lgamma(p + q - i + 1) - (p + q) * ln(2))))), 6) + 0.0 end as p from sides""")
def sign_test_p(s, d):
    base = study.knowledge(s, d)
    rows = study.outcomes(base, ("concept_pair", "entity_role"))
    p, q, value = measures.sign_test(rows.where("method = 'concept_pair'"), rows.where("method = 'entity_role'"))
    return s.createDataFrame([(p, q, value)], "only_concept_pair long, only_entity_role long, p double")


def _cv_sql() -> str:
    code = lambda c: f"(length({c}) * 7 + ascii(substr({c}, 1, 1)) + ascii(substr({c}, -1, 1)) * 3)"
    fold = lambda a, b: f"(({code(a)} * 5 + {code(b)}) % 5)"
    parts = [t.LOG, t.CONCEPTS, t.PAIRS, t.TRUTH, f"fp as (select *, {fold('least(head, modifier)', 'greatest(head, modifier)')} as fold from pairs)", f"ft as (select *, {fold('a', 'b')} as fold from truth)"]
    unions = []
    for i in range(5):
        parts += [f"pairs{i} as (select head, modifier, n from fp where fold <> {i})", t.patterns("concepts", f"pairs{i}", f"patterns{i}"), t.methods(None, str(i), f"pairs{i}", "concepts", f"patterns{i}")]
        unions.append(t.rates("method", f"(select j.* from judged{i} j join (select distinct a, b, fold from ft) using (a, b) where fold = {i} and method in ('entity_role', 'concept_pair'))"))
    return t.with_(*parts) + "select method, round(avg(accuracy), 5) as accuracy, round(avg(not_identifiable), 5) as not_identifiable, count(*) as folds from (" + " union all ".join(unions) + ") group by method"


@query(_cv_sql())
def cv_accuracy(s, d):
    rows = study.cross_validate(study.knowledge(s, d))
    return rows.select("method", F.round("accuracy", 5).alias("accuracy"), F.round("not_identifiable", 5).alias("not_identifiable"), "folds")


SIZES = (5, 10, 50, 100, None)


def _sweep_sql() -> str:
    parts, unions = [t.BASE, t.TRUTH], []
    for i, size in enumerate(SIZES):
        parts.append(t.methods(size, str(i)))
        unions.append(f"select method, accuracy, not_identifiable, error, weight, {'null' if size is None else size}::bigint as size from ({t.rates('method', f'judged{i}')})")
    return t.with_(*parts) + " union all ".join(unions)


@query(_sweep_sql())
def size_sweep(s, d):
    return study.size_sweep(study.knowledge(s, d), SIZES)


def _ablate(s, d, variants):
    out = None
    for name, k, mode in variants:
        rows = measures.rates(study.outcomes(study.knowledge(s, d, k, mode), ("concept_pair",))).withColumn("variant", F.lit(name))
        out = rows if out is None else out.unionByName(rows)
    return out


def _ablate_sql(variants) -> str:
    parts, unions = [t.LOG, t.SELVES, t.PAIRS, t.TRUTH], []
    for i, (name, k, mode) in enumerate(variants):
        parts += [t.concepts(k, mode, f"con{i}"), t.patterns(f"con{i}", "pairs", f"pat{i}"), t.methods(None, str(i), "pairs", f"con{i}", f"pat{i}")]
        unions.append(f"select accuracy, not_identifiable, error, weight, '{name}' as variant from ({t.rates('', f'(select * from judged{i} where method = ' + chr(39) + 'concept_pair' + chr(39) + ')')})")
    return t.with_(*parts) + " union all ".join(unions)


AFFINITIES = (("joint", 10, "joint"), ("general", 10, "concept_given_entity"), ("specific", 10, "entity_given_concept"))
DEPTHS = (("top1", 1, "joint"), ("top2", 2, "joint"), ("top5", 5, "joint"), ("top10", 10, "joint"))
query(_ablate_sql(AFFINITIES), "ablate_affinity")(lambda s, d: _ablate(s, d, AFFINITIES))
query(_ablate_sql(DEPTHS), "ablate_k")(lambda s, d: _ablate(s, d, DEPTHS))


@query(t.with_(t.LOG, t.TRUTH) + """, clicks as (select query, template, head, modifier, url, count(*) as clicks from searches group by all),
bare as (select distinct least(head, modifier) as a, greatest(head, modifier) as b, url from clicks where template in ('t_bare2', 't_bare2s')),
told as (select least(head, modifier) as a, greatest(head, modifier) as b, head, url, clicks from clicks where template in ('t_for', 't_rev', 't_sup')),
votes as (select a, b, sum(case when head = a then clicks else 0 end)::bigint as votes_a, sum(case when head = b then clicks else 0 end)::bigint as votes_b from bare join test_pairs using (a, b) join told using (a, b, url) group by a, b)
select a, b, votes_a, votes_b, case when votes_a > votes_b then a when votes_b > votes_a then b end as head from votes""")
def click_votes(s, d):
    return labels.click_votes(click_log(s, d), labels.labelled_queries(study.shared_log(s, d)))


@query(t.with_(*EVAL, """x as (select a || '|' || b as item, guess as choice from guesses where guess is not null), c as (select item, choice, count(*) as votes from x group by all)""") + """select item, choice, votes, judges::bigint as judges
    from (select *, sum(votes) over (partition by item) as judges, row_number() over (partition by item order by votes desc, choice) as r from c) where r = 1""")
def annotator_votes(s, d):
    """The commonest head of each test pair, the four methods being its judges."""
    base = study.knowledge(s, d)
    pairs, out = base.keep("truth", lambda: labels.labelled_queries(base.log)).select("a", "b").distinct(), None
    for method in study.METHODS:
        rows = study.run_method(method, base, pairs).where("head is not null").select(F.concat_ws("|", "a", "b").alias("item"), F.col("head").alias("choice"))
        out = rows if out is None else out.unionByName(rows)
    return labels.vote(out)


HIST_SQL = "qs as (select distinct query from log)"


def _histogram(s, d):
    log = study.shared_log(s, d)
    return measures.component_histogram(parse.segment(log, lexicon(star_isa(s, d))), log)


_HIST = t.with_(t.LOG, LEX, HIST_SQL, SEGMENT_SQL, "cnt as (select query, count(term) as n_components from qs left join kept using (query) group by query)", "tr as (select query, sum(n) as n from log group by query)")


@query(_HIST + "select n_components::int as n_components, sum(n)::bigint as traffic, round(sum(n) / (select sum(n) from tr), 6) as share from cnt join tr using (query) group by n_components")
def component_histogram_traffic(s, d):
    return _histogram(s, d).select("n_components", "traffic", F.col("share_traffic").alias("share"))


@query(_HIST + "select n_components::int as n_components, count(*) as queries, round(count(*) / (select count(*) from tr), 6) as share from cnt join tr using (query) group by n_components")
def component_histogram_distinct(s, d):
    return _histogram(s, d).select("n_components", "queries", F.col("share_queries").alias("share"))


# Ads

ADS_SQL = f"""{m.PURE_SQL},
traffic as (select query, modifier in (select lower(c_mktsegment) from customer) or head in (select lower(c_mktsegment) from customer) as market, sum(n) as t from truth group by all),
rare as (select market, quantile_cont(t, 0.05) as t0 from traffic group by market),
q as (select distinct query, {m.strip_sql('head')} as head, {m.strip_sql('modifier')} as modifier from truth, pure_list where query in (select query from traffic join rare using (market) where t <= t0)),
kw as (select name, seg from facts group by all),
ad as (select row_number() over (order by name, seg) as ad_id, {m.strip_sql('name')} as head, seg as modifier from kw, pure_list),
side as (select 'q' as kind, query as id, head, modifier from q union all select 'a', ad_id::varchar, head, modifier from ad),
term as (select kind, id, head as entity, 'head' as role, 0.7::double as weight from side union all select kind, id, modifier, 'modifier', 1 - 0.7::double from side),
vec as (select kind, id, role, concept, sum(w) as w from (select kind, id, role, concept, weight * affinity as w from term join concepts using (entity) union all select kind, id, role, '=' || entity, weight * 0.1 from term) group by all),
size as (select kind, id, sqrt(sum(w * w)) as norm from vec group by all),
sim as (select x.id as query, y.id::bigint as ad_id, sum(x.w * y.w) / (any_value(sx.norm) * any_value(sy.norm)) as cosine from vec x join vec y on x.kind = 'q' and y.kind = 'a' and x.role = y.role and x.concept = y.concept
    join size sx on sx.kind = 'q' and sx.id = x.id join size sy on sy.kind = 'a' and sy.id = y.id group by 1, 2)"""


def _ads(s, d):
    """Tail queries and ad keywords (every part for every market), both without the mined pure modifiers.

    The tail is taken of market searches and of others apart, so that the many rare ones of one kind do not hide the other's.
    """
    base, pure = study.knowledge(s, d), list(m.mined_list(s, d))
    truth = base.keep("truth", lambda: labels.labelled_queries(base.log))
    markets = table(s, d, "customer").select(F.lower("c_mktsegment").alias("term")).distinct()
    own = F.broadcast(markets.agg(F.collect_set("term").alias("ms")))  # one row of market names
    traffic = truth.join(own).groupBy("query", (F.array_contains("ms", F.col("head")) | F.array_contains("ms", F.col("modifier"))).alias("market")).agg(F.sum("n").alias("t"))
    rare = traffic.groupBy("market").agg(F.percentile("t", 0.05).alias("rare"))  # two rows
    tail = traffic.join(F.broadcast(rare), "market").where("t <= rare").select("query")
    side = lambda c: F.array_join(strip_pure(tokens(F.col(c)), pure), " ")
    q = truth.join(tail, "query", "left_semi").select("query", side("head").alias("head"), F.array(side("modifier")).alias("modifiers")).distinct()
    a = table(s, d, "part").select(F.lower("p_name").alias("head")).distinct()
    a = base.log.where("template = 't_for'").select("head", "modifier").distinct().join(a, "head", "left_semi")
    a = joins.numbered(a, ["head", "modifier"], "ad_id")
    return q, a.select("ad_id", side("head").alias("head"), F.array("modifier").alias("modifiers")), base.concepts


@query(t.with_(t.LOG, t.CONCEPTS, t.TRUTH, ADS_SQL) + "select query, ad_id, rank, round(cosine, 6) as cosine from (select *, row_number() over (partition by query order by round(cosine, 9) desc, ad_id) as rank from sim) where rank <= 3")
def ads_match(s, d):
    return ads.match_ads(*_ads(s, d), n=3).select("query", "ad_id", "rank", "cosine")


@query(t.with_(t.LOG, t.CONCEPTS, t.TRUTH, ADS_SQL) + """, m as (select * from (select *, row_number() over (partition by query order by round(cosine, 9) desc, ad_id) as rank from sim) where rank <= 3)
select case when q.head = ad.head and q.modifier = ad.modifier then 2 when list_last(string_split(q.head, ' ')) = list_last(string_split(ad.head, ' ')) then 1 else 0 end as grade, count(*) as n from m join q using (query) join ad using (ad_id) group by 1""")
def ads_grades(s, d):
    q, a, concepts = _ads(s, d)
    top = ads.match_ads(q, a, concepts, n=3).select("query", "ad_id")
    rows = top.join(q, "query").join(a.select("ad_id", F.col("head").alias("ah"), F.col("modifiers").alias("am")), "ad_id")
    return ads.grade_histogram(rows.select(ads.grade_pair(F.col("head"), F.col("modifiers"), F.col("ah"), F.col("am")).alias("grade")))


@query(t.with_(t.LOG, t.CONCEPTS, t.TRUTH, ADS_SQL, FIRST_SQL) + """select query, ad_id, score, rank::int as rank from (select *, row_number() over (partition by query order by score desc, ad_id) as rank from (
    select q.query, ad.ad_id::bigint as ad_id, ((q.head = ad.head)::int * 2 + (q.modifier = ad.modifier)::int) as score from q join first_ x on x.entity = q.head join first_ y on y.concept = x.concept join ad on ad.head = y.entity)) where rank <= 3""")
def ads_heads_first(s, d):
    return ads.match_heads_first(*_ads(s, d), n=3).select("query", "ad_id", "score", "rank")


@query(t.with_(t.LOG, t.TRUTH) + f"""select count(*) as n, count(*) filter (t.head = l.head) as agree from truth t join (select query, month, head, modifier, sum(n) as n from log where template in ('t_bare2', 't_bare2s') and {t.between(TEST)} group by all) l using (query, month)""")
def label_agreement(s, d):
    """Labelled searches, and how many of the labels agree with the truth of the templates."""
    log = study.shared_log(s, d)
    truth = labels.truth_queries(log).select("query", "month", F.col("head").alias("told"))
    return labels.labelled_queries(log).join(truth, ["query", "month"]).agg(F.count("*").alias("n"), F.count_if(F.col("told") == F.col("head")).alias("agree"))
