"""Queries of the methods over the given tables, with their twins."""

from __future__ import annotations

from pyspark.sql import functions as F

from headmod.evaluation import study
from headmod.evaluation.labels import labelled_queries
from headmod.functions.text import match_preposition, strip_pure, tokens
from headmod.modnet import centrality, hierarchy, score
from headmod.patterns import compress, conflicts, instances, lift
from headmod.plans import twins as t
from headmod.plans.rounding import rounded
from headmod.sources.isa import lexicon, merged, star_isa, text_isa
from headmod.sources.query_log import PREPOSITIONAL, chat_log, table, text_log
from headmod.taxonomy import clusters, conceptualize, typicality as ty

QUERIES, ORACLES = {}, {}


def query(oracle: str | None = None, name: str | None = None):
    def add(f):
        key = name or f.__name__
        QUERIES[key] = lambda spark, sf_dir: rounded(f(spark, sf_dir))
        if oracle is not None:
            ORACLES[key] = oracle
        return f

    return add


# Taxonomy

@query(t.with_(t.ISA) + "select entity, concept, n from isa")
def isa_edges(s, d):
    return star_isa(s, d)


@query("""with w as (select lang, source, unnest(regexp_extract_all(lower(text), '[a-z]+')) as entity from documents)
select entity, concept, count(*) as n from (select entity, lang as concept from w union all select entity, source from w) where concept is not null group by all""")
def isa_edges_text(s, d):
    return text_isa(s, d)


@query(t.with_(t.TYP) + "select entity, concept, n, round(p_e_c, 6) as p_e_c, round(p_c_e, 6) as p_c_e from typ")
def typicality(s, d):
    return ty.typicality(star_isa(s, d))


@query(t.with_(t.TYP) + "select concept, entity, rank, round(p_e_c, 6) as p_e_c from (select *, row_number() over (partition by concept order by p_e_c desc, entity) as rank from typ) where rank <= 3")
def typical_entities(s, d):
    return ty.typical_entities(ty.typicality(star_isa(s, d)), 3)


@query(t.with_(t.ENTROPY) + "select concept, round(h, 6) + 0.0 as h, n_entities, freq::bigint as freq from entropy")
def concept_entropy(s, d):
    return ty.concept_entropy(ty.typicality(star_isa(s, d)))


@query(t.with_(t.SELVES) + "select term, round(h, 6) as h, round(parent_h, 6) as parent_h, freq::bigint as freq from selves")
def self_concepts(s, d):
    isa = star_isa(s, d)
    return ty.self_concepts(isa, ty.concept_entropy(ty.typicality(isa)))


def _concepts(s, d, k=10, mode="joint"):
    isa = star_isa(s, d)
    typ = ty.typicality(isa)
    return conceptualize.conceptualize(typ, k, mode, ty.self_concepts(isa, ty.concept_entropy(typ)))


def _concept_query(name, k, mode):
    sql = t.with_(t.SELVES, t.concepts(k, mode)) + "select entity, concept, rank, round(affinity, 6) as affinity from concepts"
    query(sql, name)(lambda s, d: _concepts(s, d, k, mode))


for _n, _k, _m in (("conceptualize_top10", 10, "joint"), ("conceptualize_top5", 5, "joint"), ("conceptualize_top1", 1, "joint"), ("conceptualize_by_generality", 10, "concept_given_entity"), ("conceptualize_by_specificity", 10, "entity_given_concept")):
    _concept_query(_n, _k, _m)


@query(t.with_(t.ISA) + "select distinct entity, entity as concept, 1 as rank, 1.0::double as affinity from isa")
def conceptualize_identity(s, d):
    return conceptualize.conceptualize(ty.typicality(star_isa(s, d)), mode="identity")


@query(t.with_(t.ISA) + "select distinct entity, 'object' as concept, 1 as rank, 1.0::double as affinity from isa")
def conceptualize_root(s, d):
    return conceptualize.conceptualize(ty.typicality(star_isa(s, d)), mode="root")


@query(t.with_(t.TYP) + """, v as (select entity, concept, p_e_c, sqrt(sum(p_e_c * p_e_c) over (partition by concept)) as norm, count(*) over (partition by concept) as size from typ)
select a.concept as concept_a, b.concept as concept_b, count(*) as common, round(1 - sum(a.p_e_c * b.p_e_c) / (any_value(a.norm) * any_value(b.norm)), 6) as cosine_distance,
    round(1 - count(*) / (any_value(a.size) + any_value(b.size) - count(*)), 6) as jaccard_distance from v a join v b on a.entity = b.entity and a.concept < b.concept group by 1, 2""")
def concept_distance(s, d):
    return clusters.concept_distance(ty.typicality(star_isa(s, d)))


@query("""select item, medoid, round(dist, 6) as dist from (select p.vec_id as item, m.vec_id as medoid, list_distance(p.embedding::double[], m.embedding::double[]) as dist,
    row_number() over (partition by p.vec_id order by list_distance(p.embedding::double[], m.embedding::double[]), m.vec_id) as r from embeddings p join embeddings m on m.vec_id % 20 = 0) where r = 1""")
def medoid_assign(s, d):
    points = table(s, d, "embeddings").select(F.col("vec_id").alias("item"), F.col("embedding").alias("vec"))
    return clusters.assign_medoids(points, points.where("item % 20 = 0"))


@query()
def kmedoids_purity(s, d):
    points = table(s, d, "embeddings").select(F.col("vec_id").alias("item"), F.col("embedding").alias("vec"), "label")
    return clusters.purity(clusters.k_medoids(points.select("item", "vec"), 10), points.select("item", "label"))


def _medoids_sql(k: int = 8, rounds: int = 3) -> str:
    """k-medoids of concepts by cosine distance, its fixed rounds one after the other."""
    parts = ["""cvec as (select entity, concept, p_e_c, sqrt(sum(p_e_c * p_e_c) over (partition by concept)) as norm from typ),
cdist as (select a.concept as a, b.concept as b, 1 - sum(a.p_e_c * b.p_e_c) / (any_value(a.norm) * any_value(b.norm)) as dist from cvec a join cvec b on a.entity = b.entity and a.concept <> b.concept group by 1, 2),
citems as (select concept as item, sum(n) as weight from typ group by 1)""", f"m0 as (select item as medoid from citems order by weight desc, item limit {k})"]
    for i in range(rounds):
        parts.append(f"""near{i} as (select d.a as item, m.medoid, d.dist from cdist d join m{i} m on d.b = m.medoid union all select medoid, medoid, 0.0 from m{i}),
out{i} as (select it.item, coalesce(x.medoid, (select min(medoid) from m{i})) as medoid from citems it left join (select * from (select *, row_number() over (partition by item order by round(dist, 9), medoid) as r from near{i}) where r = 1) x using (item)),
saved{i} as (select d.a as item, sum(1 - d.dist) as s from cdist d join out{i} x on x.item = d.a join out{i} y on y.item = d.b where x.medoid = y.medoid group by 1),
m{i + 1} as (select item as medoid from (select o.item, row_number() over (partition by o.medoid order by round(coalesce(s, 0), 9) desc, o.item) as r from out{i} o left join saved{i} using (item)) where r = 1)""")
    parts.append(f"clusters as (select item as concept, medoid as cluster from out{rounds - 1})")
    return ",\n".join(parts)


CLUSTERS_SQL = _medoids_sql()


def _concept_clusters(s, d):
    return clusters.concept_clusters(ty.typicality(star_isa(s, d)), 8)


@query(t.with_(t.SELVES, CLUSTERS_SQL) + "select concept, cluster as medoid from clusters")
def kmedoids_clusters(s, d):
    return _concept_clusters(s, d)


@query(t.with_(t.SELVES, t.concepts(1), CLUSTERS_SQL) + "select c.entity, c.concept, coalesce(k.cluster, c.concept) as domain from concepts c left join clusters k using (concept)")
def kmedoids_concepts(s, d):
    return clusters.domain_of(_concepts(s, d, 1).select("entity", "concept"), clusters.load_clusters(_concept_clusters(s, d)))


def _supplied_clusters(s, d):
    """Concepts of one kind as a supplied cluster table: a brand, a type of good, a noun."""
    c = star_isa(s, d).select("concept").distinct()
    kind = F.when(F.col("concept").startswith("brand#"), "brand").when(F.col("concept").endswith(" good"), "good").when(F.col("concept").isin("ring", "bolt", "anvil", "widget", "gear", "gizmo", "plate", "rod"), "part")
    return c.select("concept", F.coalesce(kind, "concept").alias("medoid"))


SUPPLIED_SQL = """clusters as (select distinct concept, case when starts_with(concept, 'brand#') then 'brand' when ends_with(concept, ' good') then 'good'
    when concept in ('ring', 'bolt', 'anvil', 'widget', 'gear', 'gizmo', 'plate', 'rod') then 'part' else concept end as cluster from isa)"""


@query(t.with_(t.SELVES, t.concepts(1), SUPPLIED_SQL) + "select c.entity, c.concept, coalesce(k.cluster, c.concept) as domain from concepts c left join clusters k using (concept)")
def domains_supplied(s, d):
    return clusters.domain_of(_concepts(s, d, 1).select("entity", "concept"), clusters.load_clusters(_supplied_clusters(s, d)))


@query(t.with_(t.ISA) + """, doc as (select lang, source, unnest(regexp_extract_all(lower(text), '[a-z]+')) as entity from documents), text_isa as (select entity, concept, count(*) as n from (select entity, unnest([lang, source]) as concept from doc) where concept is not null group by all)
select entity, concept, round(sum(n), 6) + 0.0 as n from (select entity, concept, n::double as n from isa union all select entity, concept, n * 0.5 from text_isa) group by all""")
def isa_merged(s, d):
    """Edges of two evidence sources, the texts at half weight."""
    return merged((star_isa(s, d), 1.0), (text_isa(s, d), 0.5))


# Modifier networks

PHRASES_SQL = "phrases as (select distinct split_part(lower(p_name), ' ', 2) as domain, split_part(lower(p_name), ' ', 1) || ' ' || lower(p_type) || ' ' || lower(p_brand) || ' ' || split_part(lower(p_name), ' ', 2) as phrase from part)"
HIER_SQL = f"""{PHRASES_SQL},
nodes as (select distinct domain, array_to_string(string_split(phrase, ' ')[i:], ' ') as phrase from (select domain, phrase, unnest(range(1, len(string_split(phrase, ' ')) + 1)) as i from phrases)),
hier as (select n.domain, substr(n.phrase, strpos(n.phrase, ' ') + 1) as parent, n.phrase as child, split_part(n.phrase, ' ', 1) as label from nodes n where strpos(n.phrase, ' ') > 0
    and exists (select 1 from nodes m where m.domain = n.domain and m.phrase = substr(n.phrase, strpos(n.phrase, ' ') + 1)))"""
_LINKS = "select h.domain, coalesce(p.label, h.parent) as src, h.label as dst from hier h left join hier p on p.domain = h.domain and p.child = h.parent"
NET_SQL = f"{HIER_SQL},\nnet as (select distinct domain, least(src, dst) as src, greatest(src, dst) as dst from ({_LINKS}) where src <> dst)"
DNET_SQL = f"{HIER_SQL},\nnet as (select distinct domain, src, dst from ({_LINKS}) where src <> dst)"


def _between_sql(directed: bool, depth: int = 5) -> str:
    """Shortest path counts by levels, then the share of paths through each node."""
    step = "step as (select domain, src as a, dst as b from net" + ("" if directed else " union select domain, dst, src from net") + ")"
    parts = [DNET_SQL if directed else NET_SQL, step, "vs as (select distinct domain, a as v from step union select distinct domain, b from step)", "k0 as (select domain, v as s, v as t, 0 as d, 1.0::double as p from vs)"]
    for i in range(1, depth + 1):
        parts.append(f"""k{i} as (select * from k{i - 1} union all select x.domain, x.s, e.b, {i}, sum(x.p) from k{i - 1} x join step e on e.domain = x.domain and e.a = x.t
    where x.d = {i - 1} and not exists (select 1 from k{i - 1} y where y.domain = x.domain and y.s = x.s and y.t = e.b) group by 1, 2, 3)""")
    k = f"k{depth}"
    parts.append(f"""thr as (select x.domain, x.t as v, sum(x.p * y.p / w.p) as g from {k} x join {k} y on y.domain = x.domain and y.s = x.t and y.d > 0
    join {k} w on w.domain = x.domain and w.s = x.s and w.t = y.t and w.d = x.d + y.d where x.d > 0 and x.s <> y.t group by 1, 2)""")
    parts.append(f"g as (select vs.domain, vs.v as node, coalesce(thr.g, 0) / {1 if directed else 2} as g from vs left join thr using (domain, v))")
    return ",\n".join(parts)


BETWEEN_SQL = _between_sql(False)
NL_SQL = f"""{BETWEEN_SQL},
nl as (select domain, node, case when hi - lo > 1e-12 then ln(greatest((g - lo) / (hi - lo), 1e-6)) else 0 end as nl from (select *, min(g) over (partition by domain) as lo, max(g) over (partition by domain) as hi from g))"""
SCORES_SQL = f"{NL_SQL},\nscores as (select node as term, sum(nl) as score, count(*) as n_networks from nl where node <> domain group by node)"
LABELS_SQL = "labels_ as (select term, label from (values " + ", ".join(f"('{w}', 2)" for w in ("red", "blue", "hot", "cold", "old", "new")) + ", ('small', 1), ('large', 1), " + ", ".join(f"('{w}', 0)" for w in ("promo", "economy", "standard", "medium", "brand#1", "brand#2", "brand#3", "brand#11", "brand#12", "brand#13")) + ") v(term, label))"


def pure_labels(s):
    rows = [(w, 2) for w in ("red", "blue", "hot", "cold", "old", "new")] + [("small", 1), ("large", 1)]
    rows += [(w, 0) for w in ("promo", "economy", "standard", "medium", "brand#1", "brand#2", "brand#3", "brand#11", "brand#12", "brand#13")]
    return s.createDataFrame(rows, "term string, label int")


def _hier(s, d):
    return hierarchy.derive_modifiers(hierarchy.suffixes(hierarchy.part_phrases(s, d)))


def _net(s, d, directed=False):
    return hierarchy.modifier_network(_hier(s, d), directed)


@query(t.with_(HIER_SQL) + "select domain, parent, child, label from hier")
def hierarchy_edges(s, d):
    return _hier(s, d)


@query(t.with_(NET_SQL) + "select domain, src, dst from net")
def modifier_network(s, d):
    return _net(s, d)


@query(t.with_(PHRASES_SQL) + """select w[i + 1] as term, round(avg(i / (len(w) - 1)), 6) as mean_position, count(*) as n from (select string_split(phrase, ' ') as w, unnest(range(0, len(string_split(phrase, ' ')) - 1)) as i from phrases) group by 1""")
def left_position(s, d):
    return hierarchy.left_position_stats(hierarchy.part_phrases(s, d))


@query(t.with_(BETWEEN_SQL) + "select domain, node, round(g, 6) as g from g")
def betweenness_undirected(s, d):
    return centrality.betweenness(_net(s, d))


@query(t.with_(_between_sql(True)) + "select domain, node, round(g, 6) as g from g")
def betweenness_directed(s, d):
    return centrality.betweenness(_net(s, d, True), True)


@query(ORACLES["betweenness_undirected"])
def betweenness_relational(s, d):
    return centrality.betweenness_relational(_net(s, d))


@query()
def betweenness_sampled(s, d):
    return centrality.betweenness_sampled(_net(s, d), 16)


@query(t.with_(NET_SQL) + "select domain, node, count(*)::double as g from (select domain, src as node from net union all select domain, dst from net) group by all")
def degree_centrality(s, d):
    return centrality.degree_centrality(_net(s, d))


def _nl(s, d):
    return score.normalise_log(centrality.betweenness(_net(s, d)))


def _pure(s, d):
    return score.pure_scores(_nl(s, d))


@query(t.with_(NL_SQL) + "select domain, node, round(nl, 6) + 0.0 as nl from nl")
def modifier_norm(s, d):
    return _nl(s, d)


@query(t.with_(SCORES_SQL) + "select term, round(score, 6) as score, n_networks from scores")
def pure_scores(s, d):
    return _pure(s, d)


@query(t.with_(NL_SQL) + "select node as term, round(avg(nl), 6) as score, count(*) as n_networks from nl where node <> domain group by node")
def pure_scores_mean(s, d):
    return score.pure_scores(_nl(s, d), "mean")


@query(t.with_(SCORES_SQL) + "select term, round(score, 6) as score, n_networks from scores order by round(score, 9), term limit 10")
def pure_top(s, d):
    return score.rank_pure(_pure(s, d), 10)


@query(t.with_(SCORES_SQL, LABELS_SQL) + "select floor(round(score, 9) / 10)::bigint as bin, count(*) as n, round(avg(label), 6) as mean_label from scores join labels_ using (term) group by 1")
def pure_bins(s, d):
    return score.bin_labels(_pure(s, d), pure_labels(s), 10)


@query(t.with_(SCORES_SQL, LABELS_SQL) + """select term, round(score, 6) as score, label, row_number() over (order by round(score, 9), term) as n,
    round(avg((label > 0)::int) over (order by round(score, 9), term rows between unbounded preceding and current row), 6) as precision from scores join labels_ using (term)""")
def pure_precision(s, d):
    return score.precision_curve(_pure(s, d), pure_labels(s))


@query(t.with_(SCORES_SQL, LABELS_SQL) + """select n, round(score, 6) as score, round(precision, 6) as precision from (select score, row_number() over (order by round(score, 9), term) as n,
    avg((label > 0)::int) over (order by round(score, 9), term rows between unbounded preceding and current row) as precision from scores join labels_ using (term)) where precision >= 0.9 - 1e-12 order by n desc limit 1""")
def pure_cutoff(s, d):
    return score.choose_cutoff(score.precision_curve(_pure(s, d), pure_labels(s)))


PURE_SQL = f"""{SCORES_SQL},
{LABELS_SQL},
curve as (select term, score, row_number() over (order by round(score, 9), term) as n, avg((label > 0)::int) over (order by round(score, 9), term rows between unbounded preceding and current row) as precision from scores join labels_ using (term)),
pure as (select term from scores where score <= (select score from curve where precision >= 0.9 - 1e-12 order by n desc limit 1) + 1e-9),
pure_list as (select coalesce(list(term), []) as ps from pure)"""


def strip_sql(c: str) -> str:
    """A text without pure modifiers (``ps`` of pure_list must be joined); one of nothing else is left."""
    left = f"list_filter(string_split({c}, ' '), lambda w: not list_contains(ps, w))"
    return f"(case when len({left}) > 0 then array_to_string({left}, ' ') else {c} end)"


_PURE: dict = {}


def forget() -> None:
    _PURE.clear()


def mined_list(s, d) -> tuple[str, ...]:
    """The pure modifiers below the cutoff of the labelled ranking, as mining and detection use them."""
    key = (s.sparkContext.applicationId, d)
    if key not in _PURE:
        _PURE[key] = tuple(score.pure_list(_pure(s, d), pure_labels(s)))
    return _PURE[key]


@query(t.with_(PURE_SQL) + "select term from pure")
def pure_mined(s, d):
    return s.createDataFrame([(x,) for x in mined_list(s, d)], "term string")


@query(t.with_(PURE_SQL) + f"select distinct lower(p_name) as query, {strip_sql('lower(p_name)')} as stripped from part, pure_list", "strip_pure")
def _stripped(s, d):
    q = table(s, d, "part").select(F.lower("p_name").alias("query")).distinct()
    return q.select("query", F.array_join(strip_pure(tokens(F.col("query")), list(mined_list(s, d))), " ").alias("stripped"))


# Instance pairs

SPLIT_SQL = f"""freq as (select query, sum(n) as n from log group by query having sum(n) >= 4),
split as ({t.split_sql('freq')})"""
NOISE_SQL = t.NOISE
LEX_SQL = "lex as (select term, sum(n) as freq, bool_or(c) as is_concept from (select entity as term, n, false as c from isa union all select concept, n, true from isa) group by term)"
TYP_LEX = f"{t.ISA},\n{LEX_SQL}"
MINED_SQL = f"mined as (select head, modifier, prep, sum(n) as n from split where not {NOISE_SQL} and head in (select term from lex) and modifier in (select term from lex) group by all)"


@query(t.with_(t.LOG, SPLIT_SQL) + "select query, head, prep, modifier, n::bigint as n from split", "match_preposition")
def _match(s, d):
    return match_preposition(instances.frequent(study.shared_log(s, d)))


@query(t.with_(t.LOG, SPLIT_SQL, TYP_LEX, MINED_SQL) + "select head, modifier, sum(n)::bigint as n from mined group by all")
def instance_pairs(s, d):
    return instances.count_pairs(instances.mined(study.shared_log(s, d), lexicon(star_isa(s, d))))


@query(t.with_(t.LOG, SPLIT_SQL, TYP_LEX, MINED_SQL) + "select head, modifier, prep, n::bigint as n from mined")
def instance_pairs_by_prep(s, d):
    return instances.mined(study.shared_log(s, d), lexicon(star_isa(s, d)))


@query("""with w as (select regexp_extract_all(lower(text), '([a-z]+) (for|of|with|in|on|at) ([a-z]+)') as h from documents where lang = 'en'), x as (select string_split(unnest(h), ' ') as p from w)
select p[1] as head, p[2] as prep, p[3] as modifier, count(*) as n from x group by all""")
def instance_pairs_text(s, d):
    return text_log(s, d).groupBy("head", "prep", "modifier").agg(F.count("*").alias("n"))


@query(t.with_(t.LOG, SPLIT_SQL, TYP_LEX) + f"""select prep, sum(n)::bigint as total_matches, count(distinct (head, modifier)) as unique_matches, coalesce(sum(case when ok then n end), 0)::bigint as kept_matches,
    count(distinct case when ok then (head, modifier) end) as kept_unique, count(distinct case when ok then head end) as unique_heads, count(distinct case when ok then modifier end) as unique_modifiers
    from (select *, not {NOISE_SQL} and head in (select term from lex) and modifier in (select term from lex) as ok from split) group by rollup(prep)""")
def mining_stats(s, d):
    return instances.mining_stats(study.shared_log(s, d), lexicon(star_isa(s, d)))


@query(t.with_(t.LOG) + f"select query, sum(n)::bigint as n from log where not {NOISE_SQL} and prep <> '' group by query")
def noise_filtered(s, d):
    return instances.drop_noise(study.shared_log(s, d).where("prep <> ''")).groupBy("query").agg(F.sum("n").alias("n"))


PURE_PAIRS_SQL = f"""train_q as (select query, sum(n) as n from log where {t.between(t.TRAIN)} or (template = 't_sup' and {t.between(t.LONG_TRAIN)}) group by query having sum(n) >= 2),
train_lex as (select entity as term from isa union select concept from isa),
train_cut as (select {strip_sql('head')} as head, {strip_sql('modifier')} as modifier, prep, sum(n) as n from ({t.split_sql('train_q')}), pure_list where not {NOISE_SQL} group by all),
train_all as (select * from train_cut where head in (select term from train_lex) and modifier in (select term from train_lex)),
train_prep as (select head, modifier, prep, n from (select *, max(n) over (partition by prep, least(head, modifier), greatest(head, modifier)) as most from train_all) where n * 10.0 > most),
pairs as (select head, modifier, sum(n) as n from train_prep group by all)"""


def pure_base(s, d):
    return study.knowledge(s, d, hold_out=False, pure=mined_list(s, d))


@query(t.with_(t.LOG, t.CONCEPTS, PURE_SQL, PURE_PAIRS_SQL) + "select head, modifier, n::bigint as n from pairs")
def instance_pairs_pure(s, d):
    """Training pairs without the mined pure modifiers."""
    return pure_base(s, d).pairs


@query(t.with_(t.LOG, t.CONCEPTS, PURE_SQL, PURE_PAIRS_SQL, t.patterns()) + "select head_concept, mod_concept, round(score, 6) as score, support::bigint as support from patterns")
def pattern_scores_pure(s, d):
    return pure_base(s, d).patterns


CONF_SQL = f"cp as (select head, modifier, prep, sum(n) as n from log where template in ({', '.join(repr(x) for x in PREPOSITIONAL)}) group by all)"


def _conf_pairs(s, d):
    return instances.count_pairs(study.shared_log(s, d).where(F.col("template").isin(*PREPOSITIONAL)), by_prep=True)


def _ratio_sql(where: str, label: str) -> str:
    ways = f"(select distinct head, modifier from cp {where})"
    return f"""select {label} as scope, count(*) filter (r) as conflicts, count(*) as pairs, round(count(*) filter (r) / nullif(count(*), 0), 6) as ratio
    from (select head, modifier, exists (select 1 from {ways} y where y.head = x.modifier and y.modifier = x.head) as r from {ways} x)"""


@query(t.with_(t.LOG, CONF_SQL) + " union all ".join(_ratio_sql(f"where prep = '{p}'", f"'{p}'") for p in ("for", "of", "with", "in", "on", "at")))
def conflict_inner(s, d):
    pairs, out = _conf_pairs(s, d), None
    for p in ("for", "of", "with", "in", "on", "at"):
        row = conflicts.conflict_ratio(pairs, "inner", prep=p).select(F.lit(p).alias("scope"), "*")
        out = row if out is None else out.unionByName(row)
    return out


@query(t.with_(t.LOG, CONF_SQL) + """, o as (select head, modifier, sum(n) as n from cp where prep = 'for' group by all), w as (select modifier as head, head as modifier, sum(n) as n_reverse from cp where prep = 'with' group by all)
select head, modifier, n::bigint as n, n_reverse::bigint as n_reverse from o join w using (head, modifier)""")
def conflict_outer(s, d):
    return conflicts.conflicts(_conf_pairs(s, d), "outer", preps=("for", "with"))


@query(t.with_(t.LOG, CONF_SQL) + _ratio_sql("", "'all'"))
def conflict_any_instance(s, d):
    return conflicts.conflict_ratio(_conf_pairs(s, d)).select(F.lit("all").alias("scope"), "*")


_UNORDERED = "select least(head, modifier) as a, greatest(head, modifier) as b, sum(n) as n, count(distinct head) as ways from cp where head <> modifier group by 1, 2"


@query(t.with_(t.LOG, CONF_SQL) + f"""select 'unordered' as scope, count(*) filter (ways = 2) as conflicts, count(*) as pairs, round(count(*) filter (ways = 2) / count(*), 6) as ratio from ({_UNORDERED})
union all select 'traffic', sum(case when ways = 2 then n else 0 end)::bigint, sum(n)::bigint, round(sum(case when ways = 2 then n else 0 end) / sum(n), 6) from ({_UNORDERED})""")
def conflict_units(s, d):
    """The same ratio over unordered pairs, and by traffic."""
    pairs = _conf_pairs(s, d)
    rows = conflicts.conflict_ratio(pairs, unit="unordered").select(F.lit("unordered").alias("scope"), "*")
    return rows.unionByName(conflicts.conflict_ratio(pairs, weighted=True).select(F.lit("traffic").alias("scope"), "*"))


@query("select lower(text) as query, count(*) as n from conversations where role = 'user' group by 1")
def chat_queries(s, d):
    return chat_log(s, d)


@query(t.with_(t.LOG, CONF_SQL) + """select head, modifier, n::bigint as n, n_reverse::bigint as n_reverse from (select head, modifier, sum(n) as n from cp group by all) a
    join (select modifier as head, head as modifier, sum(n) as n_reverse from cp group by all) b using (head, modifier) order by n - n_reverse desc, head, modifier limit 10""")
def conflict_examples(s, d):
    return conflicts.conflicts(_conf_pairs(s, d)).orderBy(F.desc(F.col("n") - F.col("n_reverse")), "head", "modifier").limit(10)


@query(t.with_(t.LOG, CONF_SQL.replace("cp as", "cp0 as"), t.SELVES, t.concepts(1), "cp as (select h.concept as head, m.concept as modifier, sum(n) as n from cp0 join concepts h on h.entity = head join concepts m on m.entity = modifier where h.concept <> m.concept group by all)") + _ratio_sql("", "'concept'"))
def conflict_concept(s, d):
    return conflicts.conflict_ratio(conflicts.concept_conflicts(_conf_pairs(s, d), _concepts(s, d, 1))).select(F.lit("concept").alias("scope"), "*")


@query(t.with_(t.LOG, CONF_SQL) + "select head, modifier, prep, n::bigint as n from (select *, max(n) over (partition by prep, least(head, modifier), greatest(head, modifier)) as most from cp) where n * 10.0 > most")
def conflict_resolved(s, d):
    return conflicts.resolve_inner(_conf_pairs(s, d))


@query(t.with_(t.LOG, CONF_SQL) + "select head, modifier, prep, n::bigint as n from cp x where head = modifier or not exists (select 1 from cp y where y.head = x.modifier and y.modifier = x.head)")
def conflict_dropped(s, d):
    return conflicts.drop_conflicts(_conf_pairs(s, d))


# Patterns

BASE_ALL = f"{t.LOG},\n{t.CONCEPTS},\n{t.PAIRS_ALL},\npairs as (select * from all_pairs),\n{t.patterns()}"


def _base(s, d):
    return study.knowledge(s, d, hold_out=False)


@query(t.with_(BASE_ALL) + """select p.head, p.modifier, h.concept as head_concept, m.concept as mod_concept, round(h.affinity * m.affinity * ln(p.n), 6) as value
    from pairs p join concepts h on h.entity = p.head join concepts m on m.entity = p.modifier""")
def lifted_pairs(s, d):
    b = _base(s, d)
    return lift.lift_pairs(b.pairs, b.concepts)


PATTERN_SQL = t.with_(BASE_ALL) + "select head_concept, mod_concept, round(score, 6) as score, support::bigint as support from patterns"


@query(PATTERN_SQL)
def pattern_scores(s, d):
    return _base(s, d).patterns


@query(PATTERN_SQL)
def pattern_scores_naive(s, d):
    b = _base(s, d)
    return lift.score_patterns(lift.lift_pairs(b.pairs, b.concepts))


@query(PATTERN_SQL)
def pattern_scores_factorised(s, d):
    b = _base(s, d)
    return lift.score_patterns_factorised(b.pairs, b.concepts, salts=4)


@query(t.with_(BASE_ALL) + "select head_concept, mod_concept, round(score, 6) as score, support::bigint as support, round(case when sum(score) over w <> 0 then score / sum(score) over w end, 6) as share from patterns window w as (partition by least(head_concept, mod_concept), greatest(head_concept, mod_concept))")
def pattern_relative(s, d):
    return lift.relative_weight(_base(s, d).patterns)


@query(t.with_(BASE_ALL) + "select head_concept, mod_concept, round(score, 6) as score, support::bigint as support from patterns where score > 0.05 and support >= 5")
def pattern_support(s, d):
    return lift.keep_strong(_base(s, d).patterns, 0.05, 5)


CLUSTERED_SQL = """clustered as (select coalesce(x.cluster, p.head_concept) as head_cluster, coalesce(y.cluster, p.mod_concept) as mod_cluster, sum(score) as score, sum(support) as support, count(*) as size,
    max(struct_pack(s := round(score, 9), h := head_concept, m := mod_concept)) as b from strong p left join clusters x on x.concept = p.head_concept left join clusters y on y.concept = p.mod_concept group by 1, 2)"""
STRONG_SQL = "strong as (select * from patterns where score > 0.001)"


@query(t.with_(BASE_ALL, CLUSTERS_SQL, STRONG_SQL, CLUSTERED_SQL) + "select head_cluster, mod_cluster, round(score, 6) as score, support::bigint as support, size, b.h as head_concept, b.m as mod_concept from clustered")
def pattern_clusters(s, d):
    return compress.cluster_patterns(lift.keep_strong(_base(s, d).patterns, 0.001), clusters.load_clusters(_concept_clusters(s, d)))


@query(t.with_(BASE_ALL, CLUSTERS_SQL, STRONG_SQL, CLUSTERED_SQL) + """select stage, name, n, round(n / (select count(*) from pairs), 6) as share from (select 0 as stage, 'instance_pairs' as name, count(*) as n from pairs
    union all select 1, 'concept_pairs', count(*) from patterns union all select 2, 'strong_patterns', count(*) from strong union all select 3, 'clustered_patterns', count(*) from clustered)""")
def kb_sizes(s, d):
    b = _base(s, d)
    strong = lift.keep_strong(b.patterns, 0.001)
    return compress.size_report(b.pairs, b.patterns, strong, compress.cluster_patterns(strong, clusters.load_clusters(_concept_clusters(s, d))))


@query(t.with_(BASE_ALL) + "select head_concept, mod_concept, round(score, 6) as score, support::bigint as support from patterns order by round(score, 9) desc, head_concept, mod_concept limit 10")
def pattern_top(s, d):
    return lift.top_patterns(_base(s, d).patterns, 10)


PREP_SQL = f"""{t.PAIRS_ALL},
pp as (select * from train_prep),
by_prep as (select p.prep, h.concept as head_concept, m.concept as mod_concept, sum(h.affinity * m.affinity * ln(p.n)) as score, count(*) as support from pp p join concepts h on h.entity = p.head join concepts m on m.entity = p.modifier group by 1, 2, 3)"""


def _by_prep(s, d):
    base = _base(s, d)
    return compress.patterns_by_prep(instances.training_mined(base.log, lexicon(base.isa)), base.concepts)


@query(t.with_(t.LOG, t.CONCEPTS, PREP_SQL) + "select prep, head_concept, mod_concept, round(score, 6) as score, support, rank from (select *, row_number() over (partition by prep order by round(score, 9) desc, head_concept, mod_concept) as rank from by_prep) where rank <= 5")
def pattern_top_by_prep(s, d):
    return compress.top_by_prep(_by_prep(s, d), 5)


@query(t.with_(t.LOG, t.CONCEPTS, PREP_SQL) + """select prep, sum(n)::bigint as n_patterns, count(*) as n_head_concepts, round(coalesce(sum(case when p > 0 then -p * ln(p) end), 0), 6) as head_entropy
    from (select prep, head_concept, count(*) as n, case when sum(sum(score)) over (partition by prep) <> 0 then sum(score) / sum(sum(score)) over (partition by prep) end as p from by_prep group by 1, 2) group by prep""")
def pattern_diversity(s, d):
    return compress.diversity(_by_prep(s, d))


@query(t.with_(BASE_ALL) + """select p.head_concept, count(*) as n_patterns, count(q.head_concept) as n_reversed, round(any_value(e.h), 6) as h, any_value(e.n_entities) as n_entities from patterns p
    left join patterns q on q.head_concept = p.mod_concept and q.mod_concept = p.head_concept left join entropy e on e.concept = p.head_concept group by p.head_concept""")
def granularity_report(s, d):
    b = _base(s, d)
    return ty.granularity_report(b.patterns, ty.concept_entropy(b.typ))


@query(t.with_(t.LOG, t.CONCEPTS, PREP_SQL, t.TRUTH) + """, ways as (select a, b, a as head, x.concept as hc, y.concept as mc, x.affinity * y.affinity as w from test_pairs join concepts x on x.entity = a join concepts y on y.entity = b
    union all select a, b, b, y.concept, x.concept, x.affinity * y.affinity from test_pairs join concepts x on x.entity = a join concepts y on y.entity = b),
ev as (select a, b, head, prep, sum(w * score) as e from ways join by_prep on head_concept = hc and mod_concept = mc group by all)
select a, b, prep, head, round(e, 6) as evidence from (select *, row_number() over (partition by a, b order by round(e, 12) desc, prep desc, head desc) as r from ev where e > 0) where r = 1""")
def predict_preposition(s, d):
    base = _base(s, d)
    return compress.predict_preposition(labelled_queries(base.log).select("a", "b").distinct(), base.concepts, _by_prep(s, d))
