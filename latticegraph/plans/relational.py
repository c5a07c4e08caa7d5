"""The relational operators a user of the graph engine needs around it, each as one query."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from latticegraph.graphs import SQL, graph
from latticegraph.operators import joins as J
from latticegraph.plans.catalog import query
from latticegraph.plans.model import blocks_sql
from latticegraph.session import fresh_path
from latticegraph.tables import load


def _t(spark, d, name, *columns):
    df = load(spark, d, name)
    return df.select(*columns) if columns else df


_JOIN = "select n_name, count(*) as n from customer join nation on c_nationkey = n_nationkey group by 1"


def _joined(spark, d, hint):
    c, n = _t(spark, d, "customer", "c_nationkey"), _t(spark, d, "nation", "n_nationkey", "n_name")
    return c.join(n.hint(hint), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"))


for _name, _hint in (("join_broadcast", "broadcast"), ("join_merge", "merge"), ("join_hash", "shuffle_hash")):
    query(_name, _JOIN)(lambda spark, d, _hint=_hint: _joined(spark, d, _hint))


@query("join_semi", "select count(*) as n from customer where c_custkey in (select o_custkey from orders)")
def join_semi(spark, d):
    return _t(spark, d, "customer", "c_custkey").join(_t(spark, d, "orders", F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_semi").agg(F.count("*").alias("n"))


@query("join_anti", "select p_partkey from part where p_partkey not in (select l_partkey from lineitem)")
def join_anti(spark, d):
    return _t(spark, d, "part", "p_partkey").join(_t(spark, d, "lineitem", F.col("l_partkey").alias("p_partkey")), "p_partkey", "left_anti")


@query("join_full", "select d.doc_id as doc_id, l.quality as quality, l.doc_id is null as unlabelled from documents d full join labels l on d.doc_id = l.doc_id")
def join_full(spark, d):
    a, b = _t(spark, d, "documents", "doc_id"), _t(spark, d, "labels", F.col("doc_id").alias("other"), "quality")
    return a.join(b, a["doc_id"] == b["other"], "full").select("doc_id", "quality", F.col("other").isNull().alias("unlabelled"))


@query("join_range", "select part, count(*) as n from orders join (values (0, 0.0::double, 100000.0::double), (1, 100000.0, 200000.0), (2, 200000.0, 1000000000.0)) r(part, lo, hi) on o_totalprice >= lo and o_totalprice < hi group by 1")
def join_range(spark, d):
    parts = spark.createDataFrame([(0, 0.0, 1e5), (1, 1e5, 2e5), (2, 2e5, 1e9)], "part int, lo double, hi double")
    return J.range_join(_t(spark, d, "orders", "o_totalprice"), "o_totalprice", parts).groupBy("part").agg(F.count("*").alias("n"))


@query("join_asof", "with c as (select * from events where event_type = 'purchase'), v as (select user_id, ts, event_id as seen from events where event_type = 'click') select event_id, (select arg_max(seen, (ts, seen)) from v where v.user_id = c.user_id and v.ts <= c.ts) as seen from c")
def join_asof(spark, d):
    e = _t(spark, d, "events", "event_id", "user_id", "ts", "event_type")
    views = e.where("event_type = 'click'").groupBy("user_id", "ts").agg(F.max("event_id").alias("seen"))
    return J.asof_join(e.where("event_type = 'purchase'"), views, "user_id", "ts", "seen").select("event_id", "seen")


@query("join_interval", "select a.event_id as a_id, b.event_id as b_id from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'purchase' and abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 21600 * 1000000::bigint")
def join_interval(spark, d):
    e = _t(spark, d, "events", "event_id", "user_id", "ts", "event_type")
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    a = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("a_id"), at.alias("at"))
    b = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("b_id"), at.alias("bt"))
    return J.interval_join(a, b, "user_id", F.col("at"), F.col("bt"), 21600 * 1_000_000).select("a_id", "b_id")


@query("join_theta", f"select count(*) as n, sum(weight) as w from ({SQL['g2']})")
def join_theta(spark, d):
    return graph(spark, d, "g2").agg(F.count("*").alias("n"), F.sum("weight").alias("w"))


@query("join_skew_salted", "select l_suppkey as k, count(*) as n from lineitem join supplier on l_suppkey = s_suppkey group by 1")
def join_skew_salted(spark, d):
    a, b = _t(spark, d, "lineitem", F.col("l_suppkey").alias("k"), "l_orderkey"), _t(spark, d, "supplier", F.col("s_suppkey").alias("k"))
    return J.salted_join(a, b, "k", 8).groupBy("k").agg(F.count("*").alias("n"))


@query("agg_partial_final", "select l_returnflag, l_linestatus, sum(l_quantity) as qty, round(avg(l_discount), 6) as disc, min(l_tax) as tax_lo, max(l_tax) as tax_hi, count(*) as n from lineitem group by 1, 2")
def agg_partial_final(spark, d):
    return _t(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.sum("l_quantity").alias("qty"), F.round(F.avg("l_discount"), 6).alias("disc"), F.min("l_tax").alias("tax_lo"), F.max("l_tax").alias("tax_hi"), F.count("*").alias("n"))


@query("agg_distinct", "select l_returnflag, count(distinct l_suppkey) as suppliers, count(distinct l_partkey) as parts from lineitem group by 1")
def agg_distinct(spark, d):
    return _t(spark, d, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_suppkey").alias("suppliers"), F.countDistinct("l_partkey").alias("parts"))


@query("agg_approx_distinct")
def agg_approx_distinct(spark, d):
    return _t(spark, d, "lineitem").agg(F.approx_count_distinct("l_orderkey", 0.02).alias("orders"))


@query("agg_percentile", "select o_orderpriority, round(quantile_cont(o_totalprice, 0.5), 4) as med, quantile_disc(o_totalprice, 0.9) as p90 from orders group by 1")
def agg_percentile(spark, d):
    return _t(spark, d, "orders").groupBy("o_orderpriority").agg(F.round(F.percentile("o_totalprice", 0.5), 4).alias("med"), F.percentile_approx("o_totalprice", 0.9, 1_000_000).alias("p90"))


_SETS = "select c_mktsegment, c_nationkey, count(*) as n, cast(grouping(c_mktsegment, c_nationkey) as integer) as g from customer group by "


@query("agg_grouping_sets", _SETS + "grouping sets ((c_mktsegment, c_nationkey), (c_mktsegment), ())")
def agg_grouping_sets(spark, d):
    c = _t(spark, d, "customer", "c_mktsegment", "c_nationkey")
    return c.groupingSets([[F.col("c_mktsegment"), F.col("c_nationkey")], [F.col("c_mktsegment")], []], "c_mktsegment", "c_nationkey").agg(F.count("*").alias("n"), F.grouping_id().cast("int").alias("g"))


@query("agg_rollup", _SETS + "rollup(c_mktsegment, c_nationkey)")
def agg_rollup(spark, d):
    return _t(spark, d, "customer").rollup("c_mktsegment", "c_nationkey").agg(F.count("*").alias("n"), F.grouping_id().cast("int").alias("g"))


@query("agg_cube", _SETS + "cube(c_mktsegment, c_nationkey)")
def agg_cube(spark, d):
    return _t(spark, d, "customer").cube("c_mktsegment", "c_nationkey").agg(F.count("*").alias("n"), F.grouping_id().cast("int").alias("g"))


@query("agg_pivot", "select user_id, count(*) filter (event_type = 'click') as click, count(*) filter (event_type = 'purchase') as purchase from events where event_type in ('click', 'purchase') group by 1")
def agg_pivot(spark, d):
    e = _t(spark, d, "events", "user_id", "event_type").where("event_type in ('click', 'purchase')")
    return e.groupBy("user_id").pivot("event_type", ["click", "purchase"]).agg(F.count(F.lit(1))).fillna(0)


@query("agg_unpivot", "select doc_id, 'quality' as mark, quality as value from labels union all select doc_id, 'toxic', toxic from labels")
def agg_unpivot(spark, d):
    return _t(spark, d, "labels").unpivot("doc_id", ["quality", "toxic"], "mark", "value")


@query("agg_max_by", "select o_custkey, arg_max(o_orderkey, (o_totalprice, o_orderkey)) as top_order from orders group by 1")
def agg_max_by(spark, d):
    return _t(spark, d, "orders").groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("top_order"))


@query("agg_collect", "select c_nationkey, string_agg(distinct c_mktsegment, ',' order by c_mktsegment) as segments from customer group by 1")
def agg_collect(spark, d):
    return _t(spark, d, "customer").groupBy("c_nationkey").agg(F.array_join(F.array_sort(F.collect_set("c_mktsegment")), ",").alias("segments"))


@query("agg_moments", "select round(stddev_samp(o_totalprice), 4) as sd, round(var_pop(o_totalprice), 2) as vp, round(corr(o_totalprice, o_custkey), 6) as c from orders")
def agg_moments(spark, d):
    return _t(spark, d, "orders").agg(F.round(F.stddev_samp("o_totalprice"), 4).alias("sd"), F.round(F.var_pop("o_totalprice"), 2).alias("vp"), F.round(F.corr("o_totalprice", "o_custkey"), 6).alias("c"))


@query("agg_conditional", "select o_orderstatus, count(*) filter (o_totalprice > 100000) as n_large, sum(case when o_orderpriority = '1-URGENT' then 1 else 0 end)::bigint as n_urgent from orders group by 1")
def agg_conditional(spark, d):
    return _t(spark, d, "orders").groupBy("o_orderstatus").agg(F.count_if(F.col("o_totalprice") > 100000).alias("n_large"), F.sum(F.when(F.col("o_orderpriority") == "1-URGENT", 1).otherwise(0)).alias("n_urgent"))


@query("agg_vector", "select label, round(sum(embedding[1]::double), 5) as s0, round(sum(embedding[2]::double), 5) as s1 from embeddings group by 1")
def agg_vector(spark, d):
    """Element-wise sums of vectors, the first two shown."""
    v = _t(spark, d, "embeddings").select("label", F.posexplode("embedding").alias("k", "x"))
    sums = v.groupBy("label", "k").agg(F.sum(F.col("x").cast("double")).alias("s"))
    return sums.groupBy("label").agg(F.round(F.max(F.when(F.col("k") == 0, F.col("s"))), 5).alias("s0"), F.round(F.max(F.when(F.col("k") == 1, F.col("s"))), 5).alias("s1"))


def _w():
    return Window.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey")


@query("win_rank", "select o_orderkey, cast(row_number() over w as integer) as rn, cast(rank() over w as integer) as rk, cast(dense_rank() over w as integer) as dr, cast(ntile(3) over w as integer) as nt, round(percent_rank() over w, 6) as pr, round(cume_dist() over w, 6) as cd from orders window w as (partition by o_custkey order by o_totalprice, o_orderkey)")
def win_rank(spark, d):
    return _t(spark, d, "orders").select("o_orderkey", F.row_number().over(_w()).alias("rn"), F.rank().over(_w()).alias("rk"), F.dense_rank().over(_w()).alias("dr"), F.ntile(3).over(_w()).alias("nt"), F.round(F.percent_rank().over(_w()), 6).alias("pr"), F.round(F.cume_dist().over(_w()), 6).alias("cd"))


@query("win_lag_lead", "select o_orderkey, lag(o_orderkey) over w as before, lead(o_orderkey, 2) over w as after from orders window w as (partition by o_custkey order by o_totalprice, o_orderkey)")
def win_lag_lead(spark, d):
    return _t(spark, d, "orders").select("o_orderkey", F.lag("o_orderkey").over(_w()).alias("before"), F.lead("o_orderkey", 2).over(_w()).alias("after"))


@query("win_first_last", "select o_orderkey, first_value(o_orderkey) over w as f, last_value(o_orderkey) over w as l, nth_value(o_orderkey, 2) over w as s from orders window w as (partition by o_custkey order by o_totalprice, o_orderkey rows between unbounded preceding and unbounded following)")
def win_first_last(spark, d):
    w = _w().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return _t(spark, d, "orders").select("o_orderkey", F.first("o_orderkey").over(w).alias("f"), F.last("o_orderkey").over(w).alias("l"), F.nth_value("o_orderkey", 2).over(w).alias("s"))


@query("win_rows_frame", "select o_orderkey, round(sum(o_totalprice) over (partition by o_custkey order by o_totalprice, o_orderkey rows between 2 preceding and current row), 3) as s from orders")
def win_rows_frame(spark, d):
    return _t(spark, d, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(_w().rowsBetween(-2, 0)), 3).alias("s"))


@query("win_range_frame", "select o_orderkey, count(*) over (partition by o_custkey order by o_totalprice range between 50000 preceding and current row) as n from orders")
def win_range_frame(spark, d):
    return _t(spark, d, "orders").select("o_orderkey", F.count("*").over(Window.partitionBy("o_custkey").orderBy("o_totalprice").rangeBetween(-50000, 0)).alias("n"))


@query("win_topk", "select o_custkey, o_orderkey, cast(r as integer) as rank from (select *, row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) as r from orders) where r <= 3")
def win_topk(spark, d):
    return J.top_per_group(_t(spark, d, "orders", "o_custkey", "o_orderkey", "o_totalprice"), "o_custkey", [F.desc("o_totalprice"), "o_orderkey"], 3).select("o_custkey", "o_orderkey", "rank")


@query("sort_limit", "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 25")
def sort_limit(spark, d):
    return _t(spark, d, "orders", "o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25)


@query("topk", f"select dst as id, sum(weight) as w from ({SQL['g1']}) group by 1 order by w desc, id limit 10")
def topk(spark, d):
    return graph(spark, d, "g1").groupBy(F.col("dst").alias("id")).agg(F.sum("weight").alias("w")).orderBy(F.desc("w"), "id").limit(10)


def _two(spark, d):
    return _t(spark, d, "orders", F.col("o_custkey").alias("k")), _t(spark, d, "events", F.col("user_id").alias("k"))


_A, _B = "select o_custkey as k from orders", "select user_id as k from events"
for _name, _op in (("union", "unionAll"), ("intersect", "intersect"), ("intersect_all", "intersectAll"), ("except", "subtract"), ("except_all", "exceptAll")):
    _word = {"union": "union all", "intersect": "intersect", "intersect_all": "intersect all", "except": "except", "except_all": "except all"}[_name]

    def _set(spark, d, _op=_op):
        a, b = _two(spark, d)
        return getattr(a, _op)(b).groupBy("k").agg(F.count("*").alias("n"))

    query(f"set_{_name}", f"select k, count(*) as n from ({_A} {_word} {_B}) group by 1")(_set)


@query("set_distinct_union", f"{_A} union {_B}")
def set_distinct_union(spark, d):
    a, b = _two(spark, d)
    return a.unionByName(b).distinct()


@query("fn_string", "select p_partkey, upper(p_type) as up, substr(p_name, 2, 4) as sub, length(p_name) as len, md5(p_name) as h, replace(p_brand, '#', '-') as rep, lpad(cast(p_size as varchar), 4, '0') as pad, cast(levenshtein(p_type, 'STANDARD') as integer) as lev from part")
def fn_string(spark, d):
    return _t(spark, d, "part").select("p_partkey", F.upper("p_type").alias("up"), F.substring("p_name", 2, 4).alias("sub"), F.length("p_name").cast("long").alias("len"), F.md5(F.col("p_name").cast("binary")).alias("h"), F.replace("p_brand", F.lit("#"), F.lit("-")).alias("rep"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("pad"), F.levenshtein("p_type", F.lit("STANDARD")).alias("lev"))


@query("fn_regex", "select page_id, len(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) as n_links, regexp_extract(url, '^(https?)://', 1) as scheme, regexp_matches(url, 'example') as ex from pages")
def fn_regex(spark, d):
    return _t(spark, d, "pages").select("page_id", F.size(F.regexp_extract_all("html", F.lit('href="([^"]+)"'), F.lit(1))).cast("long").alias("n_links"), F.regexp_extract("url", "^(https?)://", 1).alias("scheme"), F.col("url").rlike("example").alias("ex"))


@query("fn_url", "select page_id, regexp_extract(url, '^https?://([^/?#]+)', 1) as host, regexp_extract(url, '^https?://[^/?#]+([^?#]*)', 1) as path from pages")
def fn_url(spark, d):
    return _t(spark, d, "pages").select("page_id", F.try_parse_url("url", F.lit("HOST")).alias("host"), F.try_parse_url("url", F.lit("PATH")).alias("path"))


@query("fn_date", "select o_orderkey, cast(year(o_orderdate) as integer) as y, cast(month(o_orderdate) as integer) as m, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') as mon, cast(date_diff('day', date '1992-01-01', cast(o_orderdate as date)) as integer) as days from orders")
def fn_date(spark, d):
    at = F.col("o_orderdate").cast("date")
    return _t(spark, d, "orders").select("o_orderkey", F.year(at).alias("y"), F.month(at).alias("m"), F.date_format(F.trunc(at, "month"), "yyyy-MM-dd").alias("mon"), F.datediff(at, F.lit("1992-01-01").cast("date")).alias("days"))


@query("fn_math", "select event_id, floor(value)::bigint as fl, round(sqrt(abs(value)), 6) as sq, round(ln(1 + abs(value)), 6) as lg, cast(sign(value) as double) as sg, user_id % 7 as md, greatest(value, 10.0::double) as gr from events")
def fn_math(spark, d):
    v = F.col("value")
    return _t(spark, d, "events").select("event_id", F.floor(v).alias("fl"), F.round(F.sqrt(F.abs(v)), 6).alias("sq"), F.round(F.log1p(F.abs(v)), 6).alias("lg"), F.signum(v).alias("sg"), F.pmod("user_id", F.lit(7)).alias("md"), F.greatest(v, F.lit(10.0)).alias("gr"))


@query("fn_array", "select vec_id, len(embedding) as n, round(list_sum([x * x for x in [y::double for y in embedding]]), 5) as sq, len([x for x in embedding if x > 0]) as pos from embeddings")
def fn_array(spark, d):
    e = F.transform("embedding", lambda x: x.cast("double"))
    return _t(spark, d, "embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.round(F.aggregate(e, F.lit(0.0), lambda a, x: a + x * x), 5).alias("sq"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("pos"))


@query("fn_map", "select user_id, count(*) filter (event_type = 'click') as clicks, count(distinct event_type) as kinds from events group by 1")
def fn_map(spark, d):
    per = _t(spark, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return per.select("user_id", F.coalesce(F.try_element_at("m", F.lit("click")), F.lit(0)).alias("clicks"), F.size(F.map_keys("m")).cast("long").alias("kinds"))


@query("fn_json", "select event_id, cast(json_extract(props, '$.k') as bigint) as k from events")
def fn_json(spark, d):
    return _t(spark, d, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


@query("fn_struct", "select c_custkey, c_name || '/' || c_mktsegment as tag from customer")
def fn_struct(spark, d):
    s = _t(spark, d, "customer").select("c_custkey", F.struct("c_name", "c_mktsegment").alias("s"))
    return s.select("c_custkey", F.concat_ws("/", "s.c_name", "s.c_mktsegment").alias("tag"))


@query("udf_arrow", "select event_id, round(1 / (1 + exp(-greatest(least(value / 100, 30), -30))), 6) as p from events")
def udf_arrow(spark, d):
    from latticegraph.functions.udfs import logistic

    return _t(spark, d, "events").select("event_id", F.round(logistic(F.col("value") / 100), 6).alias("p"))


@query("udaf_pandas", "select o_orderpriority, round(median(o_totalprice), 4) as m from orders group by 1")
def udaf_pandas(spark, d):
    from latticegraph.functions.udfs import median

    return _t(spark, d, "orders").groupBy("o_orderpriority").agg(F.round(median("o_totalprice"), 4).alias("m"))


@query("udtf_slices", "select lo + (hi - lo) * k / 4 as lo, lo + (hi - lo) * (k + 1) / 4 as hi, cast(k as integer) as slice_id from (select min(o_totalprice) as lo, max(o_totalprice) as hi from orders), (select unnest(range(4)) as k)")
def udtf_slices(spark, d):
    """Four equal slices of the range of order totals."""
    from latticegraph.functions.udfs import SlicesOf

    span = load(spark, d, "orders").agg(F.min("o_totalprice").alias("least"), F.max("o_totalprice").alias("most"))
    return span.lateralJoin(SlicesOf(F.lit(4), F.col("least").outer(), F.col("most").outer())).select("lo", "hi", "slice_id")


@query("grouped_map", f"select src, dst, weight from (select src, dst, weight, row_number() over (partition by dst % 5 order by weight desc, src, dst) as r from ({SQL['g8']})) where r <= 4")
def grouped_map(spark, d):
    from latticegraph.functions.udfs import per_block

    rows = graph(spark, d, "g8").withColumn("b", F.pmod("dst", F.lit(5)))
    return per_block(rows, ["b"], 4).select("src", "dst", "weight")


@query("cogroup_delta", f"with a as (select src as id, sum(weight) as x from ({SQL['g8']}) group by 1), b as (select dst as id, sum(weight) as d from ({SQL['g8']}) where src < 5 group by 1) select coalesce(a.id, b.id) as id, coalesce(x, 0) + coalesce(d, 0) as x from a full join b on a.id = b.id")
def cogroup_delta(spark, d):
    from latticegraph.functions.udfs import merge_delta

    e = graph(spark, d, "g8")
    return merge_delta(e.groupBy(F.col("src").alias("id")).agg(F.sum("weight").alias("x")), e.where("src < 5").groupBy(F.col("dst").alias("id")).agg(F.sum("weight").alias("d")))


@query("sql_views", f"select slice_id, count(*) as n_edges from (with e as ({SQL['g8']}), c as (select quantile_disc(weight, [0.5]) as cw from e) select cast(len([b for b in cw if weight > b]) as integer) as slice_id from e, c) group by 1")
def sql_views(spark, d):
    from latticegraph.cube import build_cube
    from latticegraph.functions.udfs import register
    from latticegraph.partition.cuts import partition_graph

    register(spark, partition_graph(build_cube(graph(spark, d, "g8")), 2, 2, 1, keep=False))
    return spark.sql("select slice_id, count(*) as n_edges from edges_in group by slice_id")


@query("sql_reach_g12", f"with e as ({SQL['g12']}), a as (select distinct src as id, 0 as hop from e where src like 's:%'), b as (select dst as id, 1 as hop from a join e on e.src = a.id), c as (select dst as id, 2 as hop from b join e on e.src = b.id) select id, hop, count(*) as n from (select * from a union all select * from b union all select * from c) group by 1, 2")
def sql_reach_g12(spark, d):
    """A recursive query with a depth bound."""
    graph(spark, d, "g12").createOrReplaceTempView("tree_edges")
    return spark.sql(
        "with recursive r(id, hop) as (select distinct src, 0 from tree_edges where src like 's:%' union all select e.dst, r.hop + 1 from r join tree_edges e on e.src = r.id where r.hop < 2) select id, hop, count(*) as n from r group by id, hop"
    )


@query("source_cube", f"with {blocks_sql('g1')} select strip_id, count(*) as n_edges, sum(weight) as weight from k where slice_id = 0 and strip_id = 1 group by 1")
def source_cube(spark, d):
    """The stored cube through its own data source, with pushed filters."""
    from latticegraph.plans.model import blocks
    from latticegraph.sources.blocks import CubeSource
    from latticegraph.storage.layout import write_cube

    spark.dataSource.register(CubeSource)
    path = write_cube(blocks(spark, d, keep=True), fresh_path(spark, "cube"))
    rows = spark.read.format("latticegraph").load(path).where("slice_id = 0 and strip_id = 1")
    return rows.groupBy("strip_id").agg(F.count("*").alias("n_edges"), F.sum("weight").alias("weight"))


def _round_trip(fmt: str):
    @query(f"source_{fmt}", f"select src, dst, weight from ({SQL['g9']})")
    def run(spark, d):
        from latticegraph.sources import edges as E

        path = fresh_path(spark, f"edges-{fmt}")
        rows = graph(spark, d, "g9")
        if fmt == "text":
            rows.select(F.concat_ws("\t", "src", "dst", F.col("weight").cast("string")).alias("value")).write.text(path)
            found = E.edge_text(spark, path)
        elif fmt == "triples":
            rows.select(F.concat(F.lit("<"), "src", F.lit("> <after> <"), "dst", F.lit("> .")).alias("value")).write.text(path)
            found = E.triples(spark, path).drop("weight").join(rows.select("src", "dst", "weight"), ["src", "dst"])
        elif fmt == "adjacency":
            rows.groupBy("src").agg(F.array_join(F.array_sort(F.collect_list("dst")), " ").alias("d")).select(F.concat_ws(": ", "src", "d").alias("value")).write.text(path)
            found = E.adjacency_text(spark, path).drop("weight").join(rows.select("src", "dst", "weight"), ["src", "dst"])
        else:
            E.write(rows, path, fmt)
            found = E.edges(spark, fmt, path)
        return found.select("src", "dst", "weight")


for _f in ("text", "triples", "adjacency", "parquet", "orc", "json", "csv"):
    _round_trip(_f)
