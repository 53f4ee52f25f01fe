"""Queries of the operators around the methods, with their twins."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql import window as W

from headmod.functions import udfs, vectors
from headmod.operators import joins, sampling
from headmod.plans.rounding import rounded
from headmod.sources.query_log import table

QUERIES, ORACLES = {}, {}


def query(oracle: str | None = None, edge=rounded):
    def add(f):
        key = f"op_{f.__name__.rstrip(chr(95))}"
        QUERIES[key] = lambda spark, sf_dir: edge(f(spark, sf_dir))
        if oracle is not None:
            ORACLES[key] = oracle
        return f

    return add


DAY = "strftime({}, '%Y-%m-%d')"


@query("select l_orderkey, l_partkey, l_quantity from lineitem where l_shipdate >= timestamp '1998-01-01' and l_discount between 0.05 and 0.07 and l_quantity < 24 and l_returnflag in ('A', 'R') and l_linestatus is not null")
def scan_filter(s, d):
    t = table(s, d, "lineitem")
    return t.where((F.col("l_shipdate") >= F.lit("1998-01-01").cast("timestamp_ntz")) & F.col("l_discount").between(0.05, 0.07) & (F.col("l_quantity") < 24) & F.col("l_returnflag").isin("A", "R") & F.col("l_linestatus").isNotNull()).select("l_orderkey", "l_partkey", "l_quantity")


@query("select event_id, event_type, cast(json_extract_string(props, '$.k') as bigint) as k from events where event_type like 'c%' and not (user_id is not distinct from 3)")
def project_nested(s, d):
    e = table(s, d, "events").withColumn("p", F.from_json("props", "k bigint"))
    return e.where(F.col("event_type").like("c%") & ~F.col("user_id").eqNullSafe(3)).select("event_id", "event_type", "p.k")


@query("select p_brand, count(*) as n, round(sum(l_extendedprice), 2) as total from lineitem join part on l_partkey = p_partkey group by p_brand")
def join_inner(s, d):
    return table(s, d, "lineitem").join(table(s, d, "part").select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count("*").alias("n"), F.round(F.sum("l_extendedprice"), 2).alias("total"))


@query("select c_custkey, count(o_orderkey) as n from customer left join orders on o_custkey = c_custkey group by c_custkey")
def join_left(s, d):
    return table(s, d, "customer").join(table(s, d, "orders").hint("merge"), F.col("o_custkey") == F.col("c_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@query("select coalesce(l.doc_id, d.doc_id) as doc_id, l.quality, d.lang from labels l full join (select * from documents where lang <> 'en') d on l.doc_id = d.doc_id")
def join_full(s, d):
    return table(s, d, "labels").join(table(s, d, "documents").where("lang <> 'en'").select("doc_id", "lang"), "doc_id", "full").select("doc_id", "quality", "lang")


@query("select doc_id, lang from documents where exists (select 1 from labels where labels.doc_id = documents.doc_id and quality = 0)")
def join_semi(s, d):
    return table(s, d, "documents").join(table(s, d, "labels").where("quality = 0"), "doc_id", "left_semi").select("doc_id", "lang")


@query("select doc_id, lang from documents where not exists (select 1 from labels where labels.doc_id = documents.doc_id)")
def join_anti(s, d):
    return table(s, d, "documents").join(table(s, d, "labels"), "doc_id", "left_anti").select("doc_id", "lang")


@query("select a.n_name as a, b.n_name as b from nation a join nation b on a.n_regionkey < b.n_regionkey and a.n_nationkey > b.n_nationkey")
def join_theta(s, d):
    n = table(s, d, "nation")  # 25 rows: a nested loop over two small sides
    a, b = n.alias("a"), F.broadcast(n).alias("b")
    return a.join(b, (F.col("a.n_regionkey") < F.col("b.n_regionkey")) & (F.col("a.n_nationkey") > F.col("b.n_nationkey"))).select(F.col("a.n_name").alias("a"), F.col("b.n_name").alias("b"))


@query("select bin, count(*) as n from part join (select i as bin, 900.0 + i * 50 as low, 950.0 + i * 50 as high from range(24) t(i)) on p_retailprice >= low and p_retailprice < high group by bin")
def join_range(s, d):
    bins = s.range(24).select(F.col("id").alias("bin"), (F.lit(900.0) + F.col("id") * 50).alias("low"), (F.lit(950.0) + F.col("id") * 50).alias("high"))
    return joins.range_join(table(s, d, "part"), bins, "p_retailprice", "low", "high", 50.0).groupBy("bin").agg(F.count("*").alias("n"))


@query("""select v.event_id as view_id, c.event_id as click_id from events v join events c on v.user_id = c.user_id and v.event_type = 'view' and c.event_type = 'click' and c.ts between v.ts and v.ts + interval 3600 second""")
def join_interval(s, d):
    e = table(s, d, "events")
    v = e.where("event_type = 'view'").select("user_id", F.col("event_id").alias("view_id"), F.col("ts").alias("vt"))
    c = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click_id"), F.col("ts").alias("ct"))
    return joins.interval_join(v, c, "user_id", "vt", "ct", 3600).select("view_id", "click_id")


@query("""select p.event_id, (select max(c.ts) from events c where c.user_id = p.user_id and c.event_type = 'click' and c.ts <= p.ts)::varchar as last_click from events p where p.event_type = 'purchase'""")
def join_asof(s, d):
    e = table(s, d, "events")
    left = e.where("event_type = 'purchase'").select("user_id", "ts", "event_id")
    right = e.where("event_type = 'click'").select("user_id", F.col("ts").alias("click_ts"))
    text = F.regexp_replace(F.col("click_ts").cast("string"), r"(\.\d*?)0+$", "$1")
    return joins.asof_join(left, right, "user_id", "ts", "click_ts", ["click_ts"]).select("event_id", text.alias("last_click"))


@query("""with p as (select distinct a.l_partkey as a, b.l_partkey as b from lineitem a join lineitem b on a.l_orderkey = b.l_orderkey and a.l_linenumber < b.l_linenumber where a.l_partkey <> b.l_partkey)
select p.a, p.b from p join (select b as a, a as b from p) q on q.a = p.a and q.b = p.b""")
def join_self_swap(s, d):
    t = table(s, d, "lineitem").select("l_orderkey", "l_partkey", "l_linenumber")
    a, b = t.alias("a"), t.alias("b")
    pairs = a.join(b, (F.col("a.l_orderkey") == F.col("b.l_orderkey")) & (F.col("a.l_linenumber") < F.col("b.l_linenumber")) & (F.col("a.l_partkey") != F.col("b.l_partkey"))).select(F.col("a.l_partkey").alias("a"), F.col("b.l_partkey").alias("b"))
    return joins.swapped(pairs, "a", "b")


@query("select e.event_type, count(*) as n, count(*) filter (value > mean) as above from events e join (select event_type, avg(value) as mean from events group by 1) g using (event_type) group by 1")
def join_salted(s, d):
    """Few hot keys: every event against the mean of its type."""
    e = table(s, d, "events")
    mean = e.groupBy("event_type").agg(F.avg("value").alias("mean"))
    return joins.salted_join(e.select("event_type", "value"), mean, "event_type", 8).groupBy("event_type").agg(F.count("*").alias("n"), F.count_if(F.col("value") > F.col("mean")).alias("above"))


@query("select n_name, c.c_custkey from nation, lateral (select c_custkey from customer where c_nationkey = n_nationkey order by c_acctbal desc, c_custkey limit 2) c")
def join_lateral(s, d):
    table(s, d, "nation").createOrReplaceTempView("nation_v")
    table(s, d, "customer").createOrReplaceTempView("customer_v")
    return s.sql("select n_name, c.c_custkey from nation_v, lateral (select c_custkey from customer_v where c_nationkey = n_nationkey order by c_acctbal desc, c_custkey limit 2) c")


@query("select l_returnflag, l_linestatus, sum(l_quantity) as sum_qty, round(sum(l_extendedprice * (1 - l_discount)), 2) as revenue, round(avg(l_discount), 6) as avg_disc, min(l_tax) as min_tax, max(l_tax) as max_tax, count(*) as n from lineitem group by all")
def agg_basic(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(
        F.sum("l_quantity").alias("sum_qty"), F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"), F.avg("l_discount").alias("avg_disc"), F.min("l_tax").alias("min_tax"), F.max("l_tax").alias("max_tax"), F.count("*").alias("n")
    )


@query("select l_returnflag, count(distinct l_partkey) as parts, count(distinct l_suppkey) as suppliers, sum(distinct l_linenumber)::bigint as lines from lineitem group by 1")
def agg_distinct(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"), F.sum_distinct("l_linenumber").alias("lines"))


@query()
def agg_approx(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"), F.percentile_approx("l_quantity", 0.5, 1000).alias("median"))


@query("select o_orderstatus, o_orderpriority, count(*) as n from orders group by grouping sets ((o_orderstatus, o_orderpriority), (o_orderstatus), ())")
def agg_grouping_sets(s, d):
    o = table(s, d, "orders")
    return o.groupingSets([["o_orderstatus", "o_orderpriority"], ["o_orderstatus"], []], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@query("select o_orderstatus, o_orderpriority, count(*) as n, round(sum(o_totalprice), 2) as total from orders group by cube (o_orderstatus, o_orderpriority)")
def agg_cube(s, d):
    return table(s, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query("select year(o_orderdate)::int as y, month(o_orderdate)::int as m, count(*) as n from orders group by rollup (year(o_orderdate), month(o_orderdate))")
def agg_rollup(s, d):
    return table(s, d, "orders").rollup(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count("*").alias("n"))


@query("select o_orderpriority, count(*) filter (o_orderstatus = 'F') as f, count(*) filter (o_totalprice > 100000) as large, bool_or(o_totalprice > 400000) as any_huge, bool_and(o_totalprice > 0) as all_paid from orders group by 1")
def agg_filter(s, d):
    return table(s, d, "orders").groupBy("o_orderpriority").agg(F.count_if(F.col("o_orderstatus") == "F").alias("f"), F.count_if(F.col("o_totalprice") > 100000).alias("large"), F.bool_or(F.col("o_totalprice") > 400000).alias("any_huge"), F.bool_and(F.col("o_totalprice") > 0).alias("all_paid"))


@query("select o_orderpriority, count(*) filter (o_orderstatus = 'F') as \"F\", count(*) filter (o_orderstatus = 'O') as \"O\", count(*) filter (o_orderstatus = 'P') as \"P\" from orders group by 1")
def agg_pivot(s, d):
    return table(s, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).count().na.fill(0)


@query("select l_returnflag, round(quantile_cont(l_extendedprice, 0.5), 6) as median, round(quantile_cont(l_extendedprice, 0.9), 6) as p90, round(stddev_samp(l_quantity), 6) as sd, round(corr(l_quantity, l_extendedprice), 6) as r from lineitem group by 1")
def agg_percentile(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").agg(F.percentile("l_extendedprice", 0.5).alias("median"), F.percentile("l_extendedprice", 0.9).alias("p90"), F.stddev_samp("l_quantity").alias("sd"), F.corr("l_quantity", "l_extendedprice").alias("r"))


@query("select n_regionkey, string_agg(n_name, ',' order by n_name) as names, count(distinct n_nationkey) as n from nation group by 1")
def agg_collect(s, d):
    return table(s, d, "nation").groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_set("n_name")), ",").alias("names"), F.size(F.collect_set("n_nationkey")).cast("long").alias("n"))


@query("select c_mktsegment, arg_max(c_custkey, c_acctbal * 100000 + c_custkey) as richest, arg_min(c_custkey, c_acctbal * 100000 + c_custkey) as poorest from customer group by 1")
def agg_maxby(s, d):
    k = F.col("c_acctbal") * 100000 + F.col("c_custkey")
    return table(s, d, "customer").groupBy("c_mktsegment").agg(F.max_by("c_custkey", k).alias("richest"), F.min_by("c_custkey", k).alias("poorest"))


@query("select n_regionkey, c_mktsegment, n from (select *, row_number() over (partition by n_regionkey order by n desc, c_mktsegment) as r from (select n_regionkey, c_mktsegment, count(*) as n from customer join nation on c_nationkey = n_nationkey group by all)) where r = 1")
def agg_mode(s, d):
    rows = table(s, d, "customer").join(table(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_regionkey", "c_mktsegment").agg(F.count("*").alias("n"))
    return rows.groupBy("n_regionkey").agg(F.min(F.struct((-F.col("n")).alias("k"), "c_mktsegment", "n")).alias("x")).select("n_regionkey", "x.c_mktsegment", "x.n")


_WIN = "partition by c_mktsegment order by c_acctbal, c_custkey"


@query(f"select c_custkey, row_number() over w as rn, rank() over w as r, dense_rank() over w as dr, round(percent_rank() over w, 6) as pr, round(cume_dist() over w, 6) as cd from customer window w as ({_WIN})")
def win_rank(s, d):
    w = W.Window.partitionBy("c_mktsegment").orderBy("c_acctbal", "c_custkey")
    return table(s, d, "customer").select("c_custkey", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.percent_rank().over(w).alias("pr"), F.cume_dist().over(w).alias("cd"))


@query("select conv_id, turn, lag(role) over w as before, lead(role) over w as after, first_value(role) over w as first, nth_value(role, 2) over (partition by conv_id order by turn rows between unbounded preceding and unbounded following) as second from conversations window w as (partition by conv_id order by turn)")
def win_lag(s, d):
    w = W.Window.partitionBy("conv_id").orderBy("turn")
    whole = w.rowsBetween(W.Window.unboundedPreceding, W.Window.unboundedFollowing)
    return table(s, d, "conversations").select("conv_id", "turn", F.lag("role").over(w).alias("before"), F.lead("role").over(w).alias("after"), F.first("role").over(w).alias("first"), F.nth_value("role", 2).over(whole).alias("second"))


@query("select o_orderkey, round(sum(o_totalprice) over (partition by o_custkey order by o_orderdate, o_orderkey rows between unbounded preceding and current row), 2) as running from orders")
def win_running(s, d):
    w = W.Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(W.Window.unboundedPreceding, 0)
    return table(s, d, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(w), 2).alias("running"))


@query("select p_partkey, count(*) over (partition by p_brand order by p_size range between 5 preceding and 5 following) as near from part")
def win_range(s, d):
    return table(s, d, "part").select("p_partkey", F.count("*").over(W.Window.partitionBy("p_brand").orderBy("p_size").rangeBetween(-5, 5)).alias("near"))


@query("select s_suppkey, ntile(4) over (partition by s_nationkey order by s_acctbal, s_suppkey)::int as quarter from supplier")
def win_ntile(s, d):
    return table(s, d, "supplier").select("s_suppkey", F.ntile(4).over(W.Window.partitionBy("s_nationkey").orderBy("s_acctbal", "s_suppkey")).alias("quarter"))


@query("select m, round(avg(n) over (order by m rows between 2 preceding and current row), 6) as mean3 from (select strftime(o_orderdate, '%Y-%m') as m, count(*) as n from orders group by 1)")
def win_moving(s, d):
    months = table(s, d, "orders").groupBy(F.date_format("o_orderdate", "yyyy-MM").alias("m")).agg(F.count("*").alias("n"))  # a few dozen months
    return months.select("m", F.avg("n").over(W.Window.orderBy("m").rowsBetween(-2, 0)).alias("mean3"))


@query("select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 25")
def topk(s, d):
    return table(s, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25)


@query("select o_orderpriority, o_orderkey from (select *, row_number() over (partition by o_orderpriority order by o_totalprice desc, o_orderkey) as r from orders) where r <= 3")
def topk_group(s, d):
    w = W.Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return table(s, d, "orders").withColumn("r", F.row_number().over(w)).where("r <= 3").select("o_orderpriority", "o_orderkey")


@query("select p_brand, n from (select p_brand, count(*) as n from part group by 1) where n >= (select n from (select count(*) as n from part group by p_brand order by n desc limit 1 offset 4))")
def topk_ties(s, d):
    b = table(s, d, "part").groupBy("p_brand").agg(F.count("*").alias("n"))
    limit = b.select("n").orderBy(F.desc("n")).offset(4).limit(1).select(F.col("n").alias("least"))
    return b.join(limit).where("n >= least").select("p_brand", "n")  # one row


@query("select c_custkey, c_name from customer order by c_acctbal desc, c_custkey limit 20 offset 10")
def sort_limit(s, d):
    return table(s, d, "customer").orderBy(F.desc("c_acctbal"), "c_custkey").offset(10).limit(20).select("c_custkey", "c_name")


@query("select n_name as name, 'nation' as kind, n_regionkey as region from nation union all select r_name, 'region', null from region")
def union(s, d):
    a = table(s, d, "nation").select(F.col("n_name").alias("name"), F.lit("nation").alias("kind"), F.col("n_regionkey").alias("region"))
    return a.unionByName(table(s, d, "region").select(F.col("r_name").alias("name"), F.lit("region").alias("kind")), allowMissingColumns=True)


@query("select l_partkey from lineitem where l_returnflag = 'R' intersect select l_partkey from lineitem where l_returnflag = 'A'")
def intersect(s, d):
    t = table(s, d, "lineitem")
    return t.where("l_returnflag = 'R'").select("l_partkey").intersect(t.where("l_returnflag = 'A'").select("l_partkey"))


@query("select p_partkey from part except select l_partkey from lineitem where l_quantity > 45")
def except_(s, d):
    return table(s, d, "part").select("p_partkey").exceptAll(table(s, d, "lineitem").where("l_quantity > 45").select(F.col("l_partkey").alias("p_partkey")).distinct())


@query("""select p_partkey, upper(p_name) as up, length(p_name) as len, replace(p_name, ' ', '_') as snake, substr(p_brand, 7) as num, split_part(p_name, ' ', 2) as noun, strpos(p_name, ' ')::int as gap,
    levenshtein(p_name, 'small ring')::int as dist, regexp_replace(p_name, '[aeiou]', '', 'g') as consonants, p_name || '/' || p_type as path, trim('  ' || p_brand || ' ') as brand, regexp_matches(p_name, '^s.*g$') as s_g from part""")
def str_funcs(s, d):
    return table(s, d, "part").select(
        "p_partkey", F.upper("p_name").alias("up"), F.length("p_name").cast("long").alias("len"), F.translate("p_name", " ", "_").alias("snake"), F.substr("p_brand", F.lit(7)).alias("num"), F.split_part("p_name", F.lit(" "), F.lit(2)).alias("noun"),
        F.instr("p_name", " ").alias("gap"), F.levenshtein("p_name", F.lit("small ring")).alias("dist"), F.regexp_replace("p_name", "[aeiou]", "").alias("consonants"), F.concat_ws("/", "p_name", "p_type").alias("path"),
        F.trim(F.concat(F.lit("  "), "p_brand", F.lit(" "))).alias("brand"), F.col("p_name").rlike("^s.*g$").alias("s_g"),
    )


@query("""select o_orderkey, year(o_orderdate)::int as y, quarter(o_orderdate)::int as q, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') as month, strftime(o_orderdate + interval 1 month, '%Y-%m-%d') as next_month,
    date_diff('day', timestamp '1995-01-01', date_trunc('day', o_orderdate))::int as days, isodow(o_orderdate)::int as dow from orders""")
def date_funcs(s, d):
    day = lambda c: F.date_format(c, "yyyy-MM-dd")
    return table(s, d, "orders").select(
        "o_orderkey", F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q"), day(F.date_trunc("month", "o_orderdate")).alias("month"), day(F.add_months("o_orderdate", 1)).alias("next_month"),
        F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")).alias("days"), (F.weekday("o_orderdate") + 1).alias("dow"),
    )


@query("""select l_orderkey, l_linenumber, l_partkey, l_suppkey, round(ln(l_extendedprice), 6) as ln, round(exp(l_discount), 6) as e, round(sqrt(l_quantity), 6) as root, round(pow(l_quantity, 2), 6) as sq, floor(l_extendedprice)::bigint as fl,
    greatest(l_tax, l_discount) as big, least(l_tax, l_discount) as small, (case when l_quantity < 1 then 0 when l_quantity >= 51 then 11 else floor((l_quantity - 1) / 5) + 1 end)::bigint as bucket, round(case when l_tax = 0 then null else l_discount / l_tax end, 6) as ratio from lineitem""")
def math_funcs(s, d):
    return table(s, d, "lineitem").select(
        "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.ln("l_extendedprice").alias("ln"), F.exp("l_discount").alias("e"), F.sqrt("l_quantity").alias("root"), F.pow("l_quantity", F.lit(2)).alias("sq"), F.floor("l_extendedprice").alias("fl"),
        F.greatest("l_tax", "l_discount").alias("big"), F.least("l_tax", "l_discount").alias("small"), F.width_bucket("l_quantity", F.lit(1.0), F.lit(51.0), F.lit(10)).alias("bucket"), F.try_divide("l_discount", "l_tax").alias("ratio"),
    )


@query("""select p_partkey, len(w) as n, array_to_string(list_transform(w, lambda x: upper(x)), ' ') as up, array_to_string(list_filter(w, lambda x: length(x) > 3), ' ') as long, list_sum(list_transform(w, lambda x: length(x)))::bigint as chars,
    list_contains(w, 'ring') as ring, list_position(w, 'ring')::bigint as place, array_to_string(list_sort(w), ' ') as sorted, array_to_string(w[1:1], ' ') as head from (select p_partkey, string_split(p_name, ' ') as w from part)""")
def array_funcs(s, d):
    w = table(s, d, "part").select("p_partkey", F.split("p_name", " ").alias("w"))
    j = lambda c: F.array_join(c, " ")
    return w.select(
        "p_partkey", F.size("w").cast("long").alias("n"), j(F.transform("w", F.upper)).alias("up"), j(F.filter("w", lambda x: F.length(x) > 3)).alias("long"), F.aggregate(F.transform("w", lambda x: F.length(x).cast("long")), F.lit(0).cast("long"), lambda a, x: a + x).alias("chars"),
        F.exists("w", lambda x: x == "ring").alias("ring"), F.when(F.array_contains("w", "ring"), F.array_position("w", "ring")).alias("place"), j(F.array_sort("w")).alias("sorted"), j(F.slice("w", 1, 1)).alias("head"),
    )


@query("""select o_custkey, string_agg(o_orderpriority || '=' || n, ',' order by o_orderpriority) as counts, max(n) filter (o_orderpriority = '1-URGENT')::bigint as urgent from (select o_custkey, o_orderpriority, count(*) as n from orders group by all) group by 1""")
def map_funcs(s, d):
    n = table(s, d, "orders").groupBy("o_custkey", "o_orderpriority").agg(F.count("*").alias("n"))
    m = n.groupBy("o_custkey").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("o_orderpriority", "n")))).alias("m"))
    return m.select("o_custkey", F.array_join(F.transform(F.map_entries("m"), lambda e: F.concat_ws("=", e["key"], e["value"].cast("string"))), ",").alias("counts"), F.try_element_at("m", F.lit("1-URGENT")).alias("urgent"))


@query("select event_id, cast(json_extract_string(props, '$.k') as bigint) as k, json_extract_string(props, '$.k') as k_text, json_extract_string(props, '$.none') as missing from events")
def json_funcs(s, d):
    return table(s, d, "events").select("event_id", F.try_variant_get(F.parse_json("props"), "$.k", "bigint").alias("k"), F.get_json_object("props", "$.k").alias("k_text"), F.get_json_object("props", "$.none").alias("missing"))


@query("select a.vec_id as a, b.vec_id as b, round(list_cosine_similarity(a.embedding::double[], b.embedding::double[]), 5) as cosine from embeddings a join embeddings b on b.vec_id % 20 = 0", edge=lambda df: df)  # rounded where it is made
def vector_cosine(s, d):
    e = table(s, d, "embeddings")
    cells = joins.block_pairs(e.select(F.col("vec_id").alias("a"), "embedding"), e.where("vec_id % 20 = 0").select(F.col("vec_id").alias("b"), "embedding"))  # stated queries
    return vectors.cosines_of_blocks(cells, 5)


@query("select page_id, regexp_extract(html, '<title>([^<]*)</title>', 1) as title, length(regexp_replace(html, '<[^>]*>', ' ', 'g'))::bigint as plain, regexp_extract(url, '^[a-z]+://([^/]+)', 1) as host from pages")
def html_title(s, d):
    return table(s, d, "pages").select("page_id", F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"), F.length(F.regexp_replace("html", "<[^>]*>", " ")).cast("long").alias("plain"), F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host"))


@query("select min(doc_id) as doc_id, count(*) as copies from documents group by text having count(*) > 1")
def dedup_exact(s, d):
    docs = table(s, d, "documents").select("doc_id", F.sha2("text", 256).alias("h"))
    return docs.groupBy("h").agg(F.min("doc_id").alias("doc_id"), F.count("*").alias("copies")).where("copies > 1").drop("h")


@query("select c_custkey from customer where c_acctbal > (select avg(c_acctbal) from customer) and exists (select 1 from orders where o_custkey = c_custkey and o_orderstatus = 'F') and c_nationkey in (select n_nationkey from nation where n_regionkey = 1)")
def subquery_exists(s, d):
    for n in ("customer", "orders", "nation"):
        table(s, d, n).createOrReplaceTempView(f"{n}_v")
    return s.sql("""with rich as (select * from customer_v where c_acctbal > (select avg(c_acctbal) from customer_v))
        select c_custkey from rich where exists (select 1 from orders_v where o_custkey = c_custkey and o_orderstatus = 'F') and c_nationkey in (select n_nationkey from nation_v where n_regionkey = 1)""")


@query("with recursive up as (select n_nationkey as k, n_name as path, 0 as d from nation where n_regionkey = 0 union all select n.n_nationkey, up.path || '>' || n.n_name, d + 1 from up join nation n on n.n_regionkey = up.d + 1 and n.n_nationkey = up.k + 1 where d < 4) select k, path, d from up")
def recursive_cte(s, d):
    table(s, d, "nation").createOrReplaceTempView("nation_v")
    return s.sql("with recursive up as (select n_nationkey as k, n_name as path, 0 as d from nation_v where n_regionkey = 0 union all select n.n_nationkey, up.path || '>' || n.n_name, d + 1 from up join nation_v n on n.n_regionkey = up.d + 1 and n.n_nationkey = up.k + 1 where d < 4) select k, path, d from up")


@query("select doc_id, length(text)::bigint as n from documents")
def udf_pandas(s, d):
    return table(s, d, "documents").select("doc_id", udfs.word_lengths()("text").alias("n"))


@query("select l_returnflag, round(sum(l_discount * ln(l_quantity)), 4) as w from lineitem group by 1")
def udaf_pandas(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(udfs.weighted_log()("l_discount", "l_quantity"), 4).alias("w"))


@query("""select term, n, count(*) as c from (select unnest([w[1], w[2], p_name]) as term, unnest([1, 1, 2]) as n from (select p_name, string_split(p_name, ' ') as w from part)) group by all""")
def udtf_ngrams(s, d):
    table(s, d, "part").createOrReplaceTempView("part_v")
    s.udtf.register("word_ngrams", udfs.ngram_table())
    return s.sql("select g.term, g.n, count(*) as c from part_v, lateral word_ngrams(p_name, 2) g group by g.term, g.n")


@query("select 'a' as src, 'b' as dst union all select 'b', 'a' union all select 'd', 'd'")
def udtf_cycles(s, d):
    s.udtf.register("edges_on_cycles", udfs.cycle_edges())
    return s.sql("select * from edges_on_cycles('a>b,b>a,b>c,d>d')")


@query("select p_brand, round(sum(0.5 * p_size * ln(p_partkey + 1)), 4) as w from part group by 1")
def sql_udf(s, d):
    udfs.register_sql(s)
    table(s, d, "part").createOrReplaceTempView("part_v")
    return s.sql("select p_brand, round(sum(affinity(0.5d, p_size) * damped(p_partkey + 1)), 4) as w from part_v group by p_brand")


@query("select o_orderkey from orders where (o_orderkey * 7919 + 104729) % 100 < 1")
def sample_hash(s, d):
    return sampling.key_sample(table(s, d, "orders"), "o_orderkey", 1).select("o_orderkey")


@query()
def sample_strata(s, d):
    return sampling.stratified(table(s, d, "labels"), "quality", {0: 0.5, 1: 0.1}).groupBy("quality").agg(F.count("*").alias("n"))


@query("select quality, count(*) as n, sum(toxic)::bigint as toxic from labels l join documents d using (doc_id) group by 1")
def cogroup(s, d):
    import pandas as pd

    def run(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        return a.merge(b, on="doc_id")[["doc_id", "quality", "toxic"]]

    # the key is one document: groups of one row a side
    rows = table(s, d, "labels").groupBy("doc_id").cogroup(table(s, d, "documents").select("doc_id", "lang").groupBy("doc_id")).applyInPandas(run, "doc_id long, quality int, toxic int")
    return rows.groupBy("quality").agg(F.count("*").alias("n"), F.sum("toxic").alias("toxic"))
