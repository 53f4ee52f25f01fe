"""DuckDB twins of shared inputs, as common table expressions that query twins build on."""

from __future__ import annotations

from headmod.sources.query_log import LONG_TRAIN, TEST, TRAIN


def between(period) -> str:
    return f"month between date '{period[0]}' and date '{period[1]}'"


FACTS = """facts as (select lower(p_name) as name, split_part(lower(p_name), ' ', 1) as adj, split_part(lower(p_name), ' ', 2) as noun, lower(p_type) as typ, lower(p_brand) as br,
    lower(c_mktsegment) as seg, lower(n_name) as nat, lower(s_name) as sup, date_trunc('month', o_orderdate)::date as month, 'part/' || l_partkey as url, l_orderkey, l_linenumber as ln,
    l_quantity, l_tax, l_discount, l_linestatus, l_returnflag
    from lineitem join part on l_partkey = p_partkey join supplier on l_suppkey = s_suppkey join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey)"""
SEARCHES = f"""{FACTS},
searches as (
    select 't_for' as template, name as head, 'for' as prep, seg as modifier, null::varchar as extra, name || ' for ' || seg as query, month, url from facts
    union all select 't_of', name, 'of', br, null, name || ' of ' || br, month, url from facts
    union all select 't_in', name, 'in', nat, null, name || ' in ' || nat, month, url from facts
    union all select 't_on', name, 'on', typ, null, name || ' on ' || typ, month, url from facts
    union all select 't_at', name, 'at', nat, null, name || ' at ' || nat, month, url from facts where l_linestatus = 'F'
    union all select 't_rev', seg, 'for', name, null, seg || ' for ' || name, month, url from facts where l_quantity = 50 and round(l_tax, 2) = 0.08
    union all select 't_outer', seg, 'with', name, null, seg || ' with ' || name, month, url from facts where round(l_discount, 2) = 0.1
    union all select 't_bare1', name, '', null, null, name, month, url from facts
    union all select 't_bare2', name, '', seg, null, case when ln % 2 = 0 then name || ' ' || seg else seg || ' ' || name end, month, url from facts
    union all select 't_bare3', name, '', seg, nat, case ln % 3 when 0 then nat || ' ' || seg || ' ' || name when 1 then seg || ' ' || name || ' ' || nat else name || ' ' || nat || ' ' || seg end, month, url from facts
    union all select 't_sup', sup, 'for', name, null, sup || ' for ' || name, month, url from facts
    union all select 't_bare2s', sup, '', name, null, case when ln % 2 = 0 then sup || ' ' || name else name || ' ' || sup end, month, url from facts
    union all select 't_noise', null, 'for', null, null, unnest([name || ' for sale', 'search for ' || name]), month, url from facts where l_returnflag = 'R'
    union all select 't_with', a.name, 'with', b.name, null, a.name || ' with ' || b.name, a.month, a.url from facts a join facts b on a.l_orderkey = b.l_orderkey and a.ln < b.ln and a.name <> b.name)"""
LOG = f"""{SEARCHES},
log as (select template, head, prep, modifier, extra, query, month, count(*) as n from searches group by all)"""
ISA = """isa_rows as (
    select lower(p_name) as entity, split_part(lower(p_name), ' ', 2) as concept from part
    union all select lower(p_name), lower(p_type) || ' good' from part union all select lower(p_name), lower(p_brand) from part
    union all select split_part(lower(p_name), ' ', 2), 'part' from part union all select lower(p_brand), 'brand' from part
    union all select lower(n_name), lower(r_name) from nation join region on n_regionkey = r_regionkey
    union all select lower(r_name), 'place' from nation join region on n_regionkey = r_regionkey
    union all select lower(c_mktsegment), 'market' from customer union all select lower(s_name), 'supplier' from supplier),
isa as (select entity, concept, count(*) as n from isa_rows group by all)"""
TYP = f"""{ISA},
typ as (select entity, concept, n, n / sum(n) over (partition by concept) as p_e_c, n / sum(n) over (partition by entity) as p_c_e from isa)"""
ENTROPY = f"""{TYP},
entropy as (select concept, sum(-p_e_c * ln(p_e_c)) as h, count(*) as n_entities, sum(n) as freq from typ group by concept)"""
SELVES = f"""{ENTROPY},
selves as (select e.concept as term, any_value(e.h) as h, max(p.h) as parent_h, any_value(e.freq) as freq from entropy e left join isa i on i.entity = e.concept left join entropy p on p.concept = i.concept
    group by e.concept having any_value(e.freq) >= 10 and (max(p.h) is null or any_value(e.h) > max(p.h) + 1e-9))"""
AFFINITY = {"joint": "p_c_e * p_e_c", "concept_given_entity": "p_c_e", "entity_given_concept": "p_e_c"}


def concepts(k: int = 10, mode: str = "joint", name: str = "concepts") -> str:
    return f"""{name} as (select entity, concept, rank, affinity from (select *, row_number() over (partition by entity order by later, round(affinity, 12) desc, concept) as rank from
    (select entity, concept, {AFFINITY[mode]} as affinity, 1 as later from typ where entity <> concept union all select term, term, 1.0, 0 from selves)) where rank <= {k})"""


CONCEPTS = f"{SELVES},\n{concepts()}"
NOISE = "regexp_matches(query, ' for sale$| for free$|^search for |^looking for ')"


def split_sql(source: str, preps: str = "'for', 'of', 'with', 'in', 'on', 'at'") -> str:
    """Rows of query and n cut at every preposition with words on both sides."""
    return f"""select query, array_to_string(w[1:i-1], ' ') as head, w[i] as prep, array_to_string(w[i+1:], ' ') as modifier, n from
    (select query, n, string_split(query, ' ') as w, unnest(range(2, len(string_split(query, ' ')))) as i from {source}) where w[i] in ({preps})"""


PAIRS_ALL = f"""train_q as (select query, sum(n) as n from log where {between(TRAIN)} or (template = 't_sup' and {between(LONG_TRAIN)}) group by query having sum(n) >= 2),
train_lex as (select entity as term from isa union select concept from isa),
train_all as (select head, modifier, prep, sum(n) as n from ({split_sql('train_q')}) where not {NOISE} and head in (select term from train_lex) and modifier in (select term from train_lex) group by all),
train_prep as (select head, modifier, prep, n from (select *, max(n) over (partition by prep, least(head, modifier), greatest(head, modifier)) as most from train_all) where n * 10.0 > most),
all_pairs as (select head, modifier, sum(n) as n from train_prep group by all)"""
PAIRS = f"""{PAIRS_ALL},
unseen as (select lower(p_name) as term from part group by 1 having min(p_partkey) % 5 = 0),
pairs as (select * from all_pairs where head not in (select term from unseen) and modifier not in (select term from unseen))"""


def patterns(concept_table: str = "concepts", pair_table: str = "pairs", name: str = "patterns") -> str:
    return f"""{name} as (select h.concept as head_concept, m.concept as mod_concept, sum(h.affinity * m.affinity * ln(p.n)) as score, count(*) as support
    from {pair_table} p join {concept_table} h on h.entity = p.head join {concept_table} m on m.entity = p.modifier group by 1, 2)"""


BASE = f"{LOG},\n{CONCEPTS},\n{PAIRS},\n{patterns()}"
AUTO = f"""later_q as (select query, sum(n) as n from log where {between(TEST)} group by query),
later as (select head, modifier, sum(n) as n from ({split_sql('later_q', "'for'")}) where not {NOISE} group by all),
auto as (select * from later x where head = modifier or not exists (select 1 from later y where y.head = x.modifier and y.modifier = x.head))"""
TRUTH = f"""{AUTO},
truth as (select query, month, least(l.head, l.modifier) as a, greatest(l.head, l.modifier) as b, u.head, u.modifier, sum(l.n) as n from log l
    join auto u on least(u.head, u.modifier) = least(l.head, l.modifier) and greatest(u.head, u.modifier) = greatest(l.head, l.modifier) where template in ('t_bare2', 't_bare2s') and {between(TEST)} group by all),
test_pairs as (select distinct a, b from truth)"""


def evidence(concept_table: str = "concepts", pattern_table: str = "patterns", name: str = "f") -> str:
    return f"""{name} as (select a, b, sum(coalesce(x.affinity * y.affinity * p.score, 0)) as f_ab, sum(coalesce(x.affinity * y.affinity * q.score, 0)) as f_ba
    from test_pairs left join {concept_table} x on x.entity = a left join {concept_table} y on y.entity = b
    left join {pattern_table} p on p.head_concept = x.concept and p.mod_concept = y.concept left join {pattern_table} q on q.head_concept = y.concept and q.mod_concept = x.concept group by a, b)"""


def top(source: str, score: str, keys: str, size: int | None) -> str:
    return f"(select * from {source} order by abs(round({score}, 9)) desc, {keys} limit {size})" if size is not None else source


def methods(size: int | None = None, tag: str = "", pair_table: str = "pairs", concept_table: str = "concepts", pattern_table: str = "patterns") -> str:
    """Verdicts (method, a, b, guess) of the four dictionaries, cut to a size."""
    return f"""er{tag} as (select term, sum(s) as score from (select head as term, n as s from {pair_table} union all select modifier, -n from {pair_table}) group by term),
erk{tag} as (select * from {top(f"er{tag}", "score", "term", size)}),
ep{tag} as (select least(head, modifier) as a, greatest(head, modifier) as b, sum(case when head <= modifier then n else -n end) as score from {pair_table} group by 1, 2),
epk{tag} as (select * from {top(f"ep{tag}", "score", "a, b", size)}),
cr{tag} as (select concept, sum(role * affinity) as score from (select distinct head as entity, -1 as role from {pair_table} union all select distinct modifier, 1 from {pair_table}) join {concept_table} using (entity) group by concept),
crk{tag} as (select * from {top(f"cr{tag}", "score", "concept", size)}),
cre{tag} as (select entity, sum(affinity * score) as s from {concept_table} join crk{tag} using (concept) group by entity),
cpk{tag} as (select * from {top(pattern_table, "score", "head_concept, mod_concept", size)}),
{evidence(concept_table, f"cpk{tag}", f"f{tag}")},
guesses{tag} as (
    select 'entity_role' as method, t.a, t.b, case when x.score > 0 and y.score < 0 then t.a when y.score > 0 and x.score < 0 then t.b end as guess from test_pairs t left join erk{tag} x on x.term = t.a left join erk{tag} y on y.term = t.b
    union all select 'entity_pair', t.a, t.b, case when k.score > 0 then t.a when k.score < 0 then t.b end from test_pairs t left join epk{tag} k on k.a = t.a and k.b = t.b
    union all select 'concept_role', t.a, t.b, case when coalesce(x.s, 0) < coalesce(y.s, 0) - 1e-12 then t.a when coalesce(y.s, 0) < coalesce(x.s, 0) - 1e-12 then t.b end
        from test_pairs t left join cre{tag} x on x.entity = t.a left join cre{tag} y on y.entity = t.b
    union all select 'concept_pair', a, b, case when f_ab > f_ba + 1e-12 then a when f_ba > f_ab + 1e-12 then b end from f{tag}),
judged{tag} as (select g.method, t.*, g.guess, case when g.guess is null then 'unknown' when g.guess = t.head then 'right' else 'wrong' end as outcome from truth t join guesses{tag} g on g.a = t.a and g.b = t.b)"""


def rates(by: str, source: str = "judged", extra: str = "") -> str:
    share = lambda o: f"round(sum(case when outcome = '{o}' then n else 0 end) / sum(n), 6)"
    return f"select {by}{',' if by else ''} {share('right')} as accuracy, {share('unknown')} as not_identifiable, {share('wrong')} as error, sum(n)::bigint as weight{extra} from {source} {'group by ' + by if by else ''}"


def with_(*parts: str) -> str:
    return "with recursive " + ",\n".join(parts) + "\n"
