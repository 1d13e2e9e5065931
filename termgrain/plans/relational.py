"""Relational operators around the methods: scans, predicates, joins, aggregates, windows, sets, scalar functions."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..sources.tables import load

QUERIES: dict = {}
ORACLES: dict = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def table_query(name: str, sql: str, *tables: str):
    """Registers f(*tables); the tables are loaded in order."""

    def add(f):
        return query(name, sql)(lambda spark, d: f(*(load(spark, d, t) for t in tables)))

    return add


# scans, projections, predicates
@table_query("q_scan_documents", "select lang, source, count(*) as n, sum(n_chars)::bigint as chars from documents where lang = 'en' group by all", "documents")
def _(d):
    return d.where("lang = 'en'").groupBy("lang", "source").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"))


@table_query("q_partition_pruned", "select lang, count(*) as n, max(n_chars) as longest from documents where lang in ('de', 'fr') and n_chars >= 100 group by lang", "documents")
def _(d):
    return d.where(F.col("lang").isin("de", "fr") & (F.col("n_chars") >= 100)).groupBy("lang").agg(F.count("*").alias("n"), F.max("n_chars").alias("longest"))


@table_query("q_json_props", "select event_type, sum((props->>'k')::bigint)::bigint as k, count(props->>'k') as n from events group by event_type", "events")
def _(e):
    return e.select("event_type", F.from_json("props", "k long")["k"].alias("k")).groupBy("event_type").agg(F.sum("k").alias("k"), F.count("k").alias("n"))


@table_query("q_project", "select l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 5) as net from lineitem", "lineitem")
def _(li):
    return li.select("l_orderkey", "l_linenumber", F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")), 5).alias("net"))


@table_query("q_filter_range", "select count(*) as n, sum(l_quantity) as q from lineitem where l_quantity between 10 and 20 and l_discount < 0.05 and l_returnflag in ('A', 'R')", "lineitem")
def _(li):
    return li.where(F.col("l_quantity").between(10, 20) & (F.col("l_discount") < 0.05) & F.col("l_returnflag").isin("A", "R")).agg(F.count("*").alias("n"), F.sum("l_quantity").alias("q"))


@table_query("q_null_safe", "select count(*) as n, count(quality) as judged, count(*) filter (where quality is not distinct from null) as open, sum(coalesce(quality, -1))::bigint as s, count(nullif(quality, 1)) as not_one from documents left join labels using (doc_id)", "documents", "labels")
def _(d, l):
    j = d.join(l, "doc_id", "left")
    return j.agg(F.count("*").alias("n"), F.count("quality").alias("judged"), F.count_if(F.col("quality").eqNullSafe(F.lit(None))).alias("open"), F.sum(F.coalesce("quality", F.lit(-1))).alias("s"), F.count(F.nullif("quality", F.lit(1))).alias("not_one"))


@table_query("q_regex_filter", "select lang, count(*) as n from documents where regexp_matches(text, '[À-ÿ]{2}') group by lang", "documents")
def _(d):
    return d.where(F.col("text").rlike("[À-ÿ]{2}")).groupBy("lang").agg(F.count("*").alias("n"))


@table_query("q_like", "select p_partkey, p_name from part where p_name like '%ring' or p_name ilike 'RED%' or contains(p_name, 'old') or starts_with(p_name, 'new')", "part")
def _(p):
    n = F.col("p_name")
    return p.where(n.like("%ring") | n.ilike("RED%") | n.contains("old") | n.startswith("new")).select("p_partkey", "p_name")


@table_query("q_case", "select case when o_totalprice > 200000 then 'high' when o_totalprice > 100000 then 'middle' else 'low' end as class, count(*) as n from orders group by 1", "orders")
def _(o):
    return o.groupBy(F.when(F.col("o_totalprice") > 200000, "high").when(F.col("o_totalprice") > 100000, "middle").otherwise("low").alias("class")).agg(F.count("*").alias("n"))


@table_query("q_array_predicates", "select p_partkey, list_contains(w, 'ring') as has, len(list_intersect(w, ['red', 'blue'])) > 0 as meets, len(list_filter(w, lambda x: length(x) > 4)) > 0 as any_long, len(list_filter(w, lambda x: length(x) > 2)) = len(w) as all_three from (select p_partkey, string_split(p_name, ' ') as w from part)", "part")
def _(p):
    w = p.select("p_partkey", F.split("p_name", " ").alias("w"))
    return w.select("p_partkey", F.array_contains("w", "ring").alias("has"), F.arrays_overlap("w", F.array(F.lit("red"), F.lit("blue"))).alias("meets"), F.exists("w", lambda x: F.length(x) > 4).alias("any_long"), F.forall("w", lambda x: F.length(x) > 2).alias("all_three"))


@table_query("q_distinct", "select distinct l_returnflag, l_linestatus from lineitem", "lineitem")
def _(li):
    return li.select("l_returnflag", "l_linestatus").distinct()


_MD5 = "('0x' || substring(md5({0}), 1, 8))::bigint"


def _md5n(c):
    return F.conv(F.substring(F.md5(c.cast("string").cast("binary")), 1, 8), 16, 10).cast("long")


@table_query("q_hash_sample", f"select doc_id, lang from documents where {_MD5.format('doc_id::varchar')} % 10 = 0", "documents")
def _(d):
    return d.where(_md5n(F.col("doc_id")) % 10 == 0).select("doc_id", "lang")


@table_query("q_stratified_sample", f"select doc_id, lang from (select doc_id, lang, row_number() over (partition by lang order by md5(doc_id::varchar), doc_id) as r from documents) where r <= 20", "documents")
def _(d):
    w = Window.partitionBy("lang").orderBy(F.md5(F.col("doc_id").cast("string").cast("binary")), "doc_id")
    return d.select("doc_id", "lang", F.row_number().over(w).alias("r")).where("r <= 20").drop("r")


@table_query("q_subquery_scalar", "select o_orderkey, o_totalprice from orders where o_totalprice > (select avg(o_totalprice) * 1.5 from orders)", "orders")
def _(o):
    mean = o.agg((F.avg("o_totalprice") * 1.5).alias("m"))
    return o.join(F.broadcast(mean), F.col("o_totalprice") > F.col("m")).select("o_orderkey", "o_totalprice")


@table_query("q_subquery_exists", "select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 300000)", "customer", "orders")
def _(c, o):
    return c.join(o.where("o_totalprice > 300000"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey")


# joins
_LO = "select o_orderstatus, count(*) as n, round(sum(l_extendedprice), 2) as price from lineitem join orders on o_orderkey = l_orderkey group by 1"


def _lo(hint):
    def run(li, o):
        o = o.select("o_orderkey", "o_orderstatus")
        return li.join(o.hint(hint), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderstatus").agg(F.count("*").alias("n"), F.round(F.sum("l_extendedprice"), 2).alias("price"))

    return run


table_query("q_join_shuffle_hash", _LO, "lineitem", "orders")(_lo("shuffle_hash"))
table_query("q_join_sort_merge", _LO, "lineitem", "orders")(_lo("merge"))


@table_query("q_join_broadcast", "select r_name, count(*) as nations from nation join region on r_regionkey = n_regionkey group by r_name", "nation", "region")
def _(n, r):
    return n.join(F.broadcast(r), F.col("r_regionkey") == F.col("n_regionkey")).groupBy("r_name").agg(F.count("*").alias("nations"))


@table_query("q_join_left", "select c_custkey, count(o_orderkey) as orders from customer left join orders on o_custkey = c_custkey group by c_custkey", "customer", "orders")
def _(c, o):
    return c.join(o, F.col("o_custkey") == F.col("c_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("orders"))


@table_query("q_join_right", "select c_custkey, count(o_orderkey) as orders from orders right join customer on o_custkey = c_custkey group by c_custkey", "customer", "orders")
def _(c, o):
    return o.join(c, F.col("o_custkey") == F.col("c_custkey"), "right").groupBy("c_custkey").agg(F.count("o_orderkey").alias("orders"))


@table_query("q_join_full", "select count(*) as n, count(d.doc_id) as docs, count(l.doc_id) as labels from documents d full join (select doc_id + 1 as doc_id from labels) l on d.doc_id = l.doc_id", "documents", "labels")
def _(d, l):
    l = l.select((F.col("doc_id") + 1).alias("label_id"))
    return d.select("doc_id").join(l, F.col("doc_id") == F.col("label_id"), "full").agg(F.count("*").alias("n"), F.count("doc_id").alias("docs"), F.count("label_id").alias("labels"))


@table_query("q_join_semi", "select doc_id from documents where doc_id in (select doc_id from labels where toxic = 1)", "documents", "labels")
def _(d, l):
    return d.join(l.where("toxic = 1"), "doc_id", "left_semi").select("doc_id")


@table_query("q_join_anti", "select doc_id from documents where doc_id not in (select doc_id from labels)", "documents", "labels")
def _(d, l):
    return d.join(l, "doc_id", "left_anti").select("doc_id")


@table_query("q_join_cross", "select r_name, p, count(*) as n from region, (values (0.1), (0.5), (0.9)) t(p) group by all", "region")
def _(r):
    grid = r.sparkSession.createDataFrame([("0.1",), ("0.5",), ("0.9",)], "p string").select(F.col("p").cast("decimal(2,1)").alias("p"))
    return r.crossJoin(F.broadcast(grid)).groupBy("r_name", "p").agg(F.count("*").alias("n"))


@table_query("q_join_theta", "select t, count(*) as n from orders join (values (100000), (200000), (300000)) g(t) on o_totalprice >= t group by t", "orders")
def _(o):
    grid = o.sparkSession.createDataFrame([(100000,), (200000,), (300000,)], "t int")
    return o.join(F.broadcast(grid), F.col("o_totalprice") >= F.col("t")).groupBy("t").agg(F.count("*").alias("n"))


@table_query("q_join_range", "select count(*) as n from (select n_chars as lo, n_chars + 50 as hi from documents where lang = 'de') x join (select n_chars as spot from documents where lang = 'fr') y on spot between lo and hi", "documents")
def _(d):
    # the bin trick: an interval of 50 meets at most two bins of 50, a point one
    spans = d.where("lang = 'de'").select(F.col("n_chars").alias("b"), (F.col("n_chars") + 50).alias("e")).withColumn("bin", F.explode(F.expr("sequence(b div 50, e div 50)")))
    points = d.where("lang = 'fr'").select(F.col("n_chars").alias("at"), F.expr("n_chars div 50").alias("bin"))
    return spans.join(points, "bin").where("at between b and e").agg(F.count("*").alias("n"))


@table_query("q_join_asof", "select a.event_id, b.ts as before from (select * from events where event_type = 'purchase') a asof left join (select distinct user_id, ts from events where event_type = 'view') b on a.user_id = b.user_id and a.ts >= b.ts", "events")
def _(e):
    w = Window.partitionBy("user_id").orderBy("ts", "is_purchase").rowsBetween(Window.unboundedPreceding, 0)
    both = e.where("event_type in ('purchase', 'view')").withColumn("is_purchase", F.col("event_type") == "purchase")
    seen = both.withColumn("before", F.last(F.when(~F.col("is_purchase"), F.col("ts")), ignorenulls=True).over(w))
    return seen.where("is_purchase").select("event_id", "before")


@table_query("q_join_interval", "select count(*) as n from events a join events b on a.user_id = b.user_id and b.ts between a.ts and a.ts + interval 1 hour where a.event_type = 'view' and b.event_type = 'purchase'", "events")
def _(e):
    a = e.where("event_type = 'view'").select("user_id", F.col("ts").alias("t0"))
    b = e.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("t1"))
    return a.join(b, "user_id").where("t1 between t0 and t0 + interval 1 hour").agg(F.count("*").alias("n"))


@table_query("q_join_self", "select a.conv_id, a.turn, length(b.text)::bigint as reply from conversations a join conversations b on b.conv_id = a.conv_id and b.turn = a.turn + 1 where a.role = 'user'", "conversations")
def _(c):
    reply = c.select("conv_id", (F.col("turn") - 1).alias("turn"), F.length("text").cast("long").alias("reply"))
    return c.where("role = 'user'").select("conv_id", "turn").join(reply, ["conv_id", "turn"])


@table_query("q_join_star", "select r_name, c_mktsegment, count(*) as n from orders join customer on c_custkey = o_custkey join nation on n_nationkey = c_nationkey join region on r_regionkey = n_regionkey group by all", "orders", "customer", "nation", "region")
def _(o, c, n, r):
    geo = n.join(F.broadcast(r), F.col("r_regionkey") == F.col("n_regionkey"))
    j = o.join(c, F.col("c_custkey") == F.col("o_custkey")).join(F.broadcast(geo), F.col("n_nationkey") == F.col("c_nationkey"))
    return j.groupBy("r_name", "c_mktsegment").agg(F.count("*").alias("n"))


@table_query("q_join_salted", "select s.source, count(*) as n, sum(k)::bigint as k from documents d join (select source, count(*) as k from documents group by source) s on s.source = d.source group by s.source", "documents")
def _(d):
    small = d.groupBy("source").agg(F.count("*").alias("k")).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(7))))
    big = d.select("source", (F.col("doc_id") % 8).cast("int").alias("salt"))
    part = big.join(small, ["source", "salt"]).groupBy("source", "salt").agg(F.count("*").alias("n"), F.sum("k").alias("k"))
    return part.groupBy("source").agg(F.sum("n").alias("n"), F.sum("k").alias("k"))


@table_query("q_join_bloom", "select o_orderpriority, count(*) as n, sum(l_quantity) as q from lineitem join orders on o_orderkey = l_orderkey where o_orderpriority = '1-URGENT' group by 1", "lineitem", "orders")
def _(li, o):
    # one row with the hash slots that the small side fills, 65,536 at most, lets few rows of the large side into the shuffle
    urgent = o.where("o_orderpriority = '1-URGENT'").select("o_orderkey", "o_orderpriority")
    slot = lambda key: F.pmod(F.xxhash64(key), F.lit(1 << 16))
    slots = urgent.select(slot("o_orderkey").alias("slot")).distinct()
    some = li.select("l_orderkey", "l_quantity", slot("l_orderkey").alias("slot")).join(F.broadcast(slots), "slot", "left_semi")
    return some.join(urgent, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("q"))


@table_query("q_join_lateral", "select w, count(*) as n from part, unnest(string_split(p_name, ' ')) as t(w) group by w", "part")
def _(p):
    p.createOrReplaceTempView("part_lateral")
    return p.sparkSession.sql("select w, count(*) as n from part_lateral lateral view explode(split(p_name, ' ')) t as w group by w")


# aggregates
@table_query("q_agg_hash", "select l_returnflag, l_linestatus, count(*) as n, sum(l_quantity) as q, min(l_shipdate) as first, max(l_shipdate) as last from lineitem group by all", "lineitem")
def _(li):
    return li.groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("q"), F.min("l_shipdate").alias("first"), F.max("l_shipdate").alias("last"))


@table_query("q_agg_collect", "select o_custkey, array_to_string(list(distinct o_orderstatus order by o_orderstatus), ',') as statuses from orders group by o_custkey", "orders")
def _(o):
    return o.groupBy("o_custkey").agg(F.array_join(F.sort_array(F.collect_set("o_orderstatus")), ",").alias("statuses"))


@table_query("q_agg_distinct", "select l_returnflag, count(distinct l_partkey) as parts, count(distinct l_suppkey) as suppliers from lineitem group by 1", "lineitem")
def _(li):
    return li.groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"))


@table_query("q_agg_filter", "select lang, count(*) filter (where n_chars > 1000) as long_docs, sum(case when source = 'src0' then 1 else 0 end)::bigint as hot from documents group by lang", "documents")
def _(d):
    return d.groupBy("lang").agg(F.count_if(F.col("n_chars") > 1000).alias("long_docs"), F.sum(F.when(F.col("source") == "src0", 1).otherwise(0)).alias("hot"))


_GS = "select l_returnflag, l_linestatus, count(*) as n from lineitem group by {0}"


@table_query("q_rollup", _GS.format("rollup (l_returnflag, l_linestatus)"), "lineitem")
def _(li):
    return li.rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@table_query("q_cube", _GS.format("cube (l_returnflag, l_linestatus)"), "lineitem")
def _(li):
    return li.cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@table_query("q_grouping_sets", _GS.format("grouping sets ((l_returnflag), (l_linestatus))"), "lineitem")
def _(li):
    return li.groupingSets([[F.col("l_returnflag")], [F.col("l_linestatus")]], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@table_query("q_pivot", "select lang, count(*) filter (where source = 'src0') as src0, count(*) filter (where source = 'src1') as src1 from documents where source in ('src0', 'src1') group by lang", "documents")
def _(d):
    return d.groupBy("lang").pivot("source", ["src0", "src1"]).agg(F.count(F.lit(1))).na.fill(0)


@table_query("q_unpivot", "select doc_id, 'quality' as kind, quality as value from labels union all select doc_id, 'toxic', toxic from labels", "labels")
def _(l):
    return l.unpivot(["doc_id"], ["quality", "toxic"], "kind", "value")


@table_query("q_agg_stats", "select l_returnflag, round(avg(l_quantity), 6) as mean, round(stddev_samp(l_quantity), 6) as sd, round(var_pop(l_quantity), 6) as var, round(corr(l_quantity, l_extendedprice), 6) as corr, round(covar_pop(l_quantity, l_discount), 6) as cov from lineitem group by 1", "lineitem")
def _(li):
    return li.groupBy("l_returnflag").agg(F.round(F.avg("l_quantity"), 6).alias("mean"), F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.var_pop("l_quantity"), 6).alias("var"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("corr"), F.round(F.covar_pop("l_quantity", "l_discount"), 6).alias("cov"))


@table_query("q_percentile", "select lang, quantile_cont(n_chars, 0.9) as p90, median(n_chars) as mid from documents group by lang", "documents")
def _(d):
    return d.groupBy("lang").agg(F.percentile("n_chars", 0.9).alias("p90"), F.median("n_chars").alias("mid"))


@query("q_sketches")
def _sketches(spark, d):
    docs = load(spark, d, "documents")
    return docs.groupBy("lang").agg(F.approx_count_distinct("doc_id").alias("approx"), F.hll_sketch_estimate(F.hll_sketch_agg("doc_id")).alias("hll"), F.percentile_approx("n_chars", F.lit(0.5)).alias("mid"))


@table_query("q_max_by", "select o_custkey, max(o_totalprice) as price, arg_max(o_orderkey, (o_totalprice, o_orderkey)) as best from orders group by 1", "orders")
def _(o):
    return o.groupBy("o_custkey").agg(F.max("o_totalprice").alias("price"), F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("best"))


@table_query("q_agg_bool", "select lang, bool_or(n_chars > 5000) as any_long, bool_and(n_chars > 0) as all_some, bit_xor(doc_id) as x from documents group by lang", "documents")
def _(d):
    return d.groupBy("lang").agg(F.bool_or(F.col("n_chars") > 5000).alias("any_long"), F.bool_and(F.col("n_chars") > 0).alias("all_some"), F.bit_xor("doc_id").alias("x"))


@table_query("q_having", "select o_custkey, count(*) as n from orders group by o_custkey having count(*) >= 12", "orders")
def _(o):
    return o.groupBy("o_custkey").agg(F.count("*").alias("n")).where("n >= 12")


@table_query("q_heavy_hitters", "select l_partkey, count(*) as n from lineitem group by 1 order by n desc, l_partkey limit 10", "lineitem")
def _(li):
    return li.groupBy("l_partkey").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "l_partkey").limit(10)


@table_query("q_string_agg", "select n_regionkey, string_agg(n_name, ', ' order by n_name) as names from nation group by 1", "nation")
def _(n):
    return n.groupBy("n_regionkey").agg(F.array_join(F.sort_array(F.collect_list("n_name")), ", ").alias("names"))


# windows
@table_query("q_win_rank", "select o_orderkey, row_number() over w as rn, rank() over (partition by o_custkey order by o_orderpriority) as rk, dense_rank() over (partition by o_custkey order by o_orderpriority) as dr from orders window w as (partition by o_custkey order by o_totalprice desc, o_orderkey)", "orders")
def _(o):
    w, p = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return o.select("o_orderkey", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(p).cast("long").alias("rk"), F.dense_rank().over(p).cast("long").alias("dr"))


@table_query("q_win_dist", "select c_custkey, round(percent_rank() over w, 6) as pr, round(cume_dist() over w, 6) as cd, ntile(4) over w as nt from customer window w as (partition by c_nationkey order by c_acctbal, c_custkey)", "customer")
def _(c):
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    return c.select("c_custkey", F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"), F.ntile(4).over(w).cast("long").alias("nt"))


@table_query("q_win_lag", "select event_id, lag(event_type) over w as before, lead(event_type) over w as after from events window w as (partition by user_id order by ts, event_id)", "events")
def _(e):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return e.select("event_id", F.lag("event_type").over(w).alias("before"), F.lead("event_type").over(w).alias("after"))


@table_query("q_win_running", "select o_orderkey, round(sum(o_totalprice) over (partition by o_custkey order by o_orderdate, o_orderkey rows unbounded preceding), 2) as so_far from orders", "orders")
def _(o):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return o.select("o_orderkey", F.round(F.sum("o_totalprice").over(w), 2).alias("so_far"))


@table_query("q_win_rows", "select event_id, round(avg(value) over (partition by user_id order by ts, event_id rows between 2 preceding and 2 following), 6) as mean from events", "events")
def _(e):
    return e.select("event_id", F.round(F.avg("value").over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 2)), 6).alias("mean"))


@table_query("q_win_range", "select o_orderkey, count(*) over (partition by o_custkey order by o_shipday range between 30 preceding and current row) as recent from (select *, date_diff('day', date '1970-01-01', o_orderdate::date) as o_shipday from orders)", "orders")
def _(o):
    w = Window.partitionBy("o_custkey").orderBy("day").rangeBetween(-30, 0)
    return o.withColumn("day", F.datediff(F.col("o_orderdate").cast("date"), F.lit("1970-01-01").cast("date"))).select("o_orderkey", F.count("*").over(w).alias("recent"))


@table_query("q_win_values", "select event_id, first_value(event_type) over w as f, last_value(event_type) over w as l, nth_value(event_type, 2) over w as second from events window w as (partition by user_id order by ts, event_id rows between unbounded preceding and unbounded following)", "events")
def _(e):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return e.select("event_id", F.first("event_type").over(w).alias("f"), F.last("event_type").over(w).alias("l"), F.nth_value("event_type", 2).over(w).alias("second"))


@table_query("q_win_session", "select user_id, count(*) as sessions from (select user_id, case when lag(ts) over (partition by user_id order by ts) is null or ts - lag(ts) over (partition by user_id order by ts) > interval 30 minute then 1 else 0 end as new from events) where new = 1 group by user_id", "events")
def _(e):
    w = Window.partitionBy("user_id").orderBy("ts")
    new = F.lag("ts").over(w).isNull() | (F.expr("ts - interval 30 minutes") > F.lag("ts").over(w))
    return e.select("user_id", new.alias("new")).where("new").groupBy("user_id").agg(F.count("*").alias("sessions"))


# sort, limit, sets
@table_query("q_topk", "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 25", "orders")
def _(o):
    return o.orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25).select("o_orderkey", "o_totalprice")


@table_query("q_topk_group", "select source, doc_id, n_chars from (select *, row_number() over (partition by source order by n_chars desc, doc_id) as r from documents) where r <= 3", "documents")
def _(d):
    w = Window.partitionBy("source").orderBy(F.desc("n_chars"), "doc_id")
    return d.select("source", "doc_id", "n_chars", F.row_number().over(w).alias("r")).where("r <= 3").drop("r")


@table_query("q_offset", "select p_partkey from part order by p_retailprice desc, p_partkey limit 20 offset 40", "part")
def _(p):
    return p.orderBy(F.desc("p_retailprice"), "p_partkey").offset(40).limit(20).select("p_partkey")


@table_query("q_array_sort", "select p_partkey, array_to_string(list_sort(string_split(p_name || ' ' || lower(p_brand), ' ')), ' ') as w from part", "part")
def _(p):
    return p.select("p_partkey", F.array_join(F.array_sort(F.split(F.concat_ws(" ", "p_name", F.lower("p_brand")), " ")), " ").alias("w"))


@table_query("q_union", "select n_name as name, n_regionkey from nation union all select r_name, null from region", "nation", "region")
def _(n, r):
    return n.select(F.col("n_name").alias("name"), "n_regionkey").unionByName(r.select(F.col("r_name").alias("name")), allowMissingColumns=True)


@table_query("q_intersect", "select l_partkey as k from lineitem where l_returnflag = 'A' intersect select l_partkey from lineitem where l_returnflag = 'R'", "lineitem")
def _(li):
    side = lambda f: li.where(F.col("l_returnflag") == f).select(F.col("l_partkey").alias("k"))
    return side("A").intersect(side("R"))


@table_query("q_except", "select p_partkey as k from part except select l_partkey from lineitem where l_returnflag = 'A'", "part", "lineitem")
def _(p, li):
    return p.select(F.col("p_partkey").alias("k")).subtract(li.where("l_returnflag = 'A'").select(F.col("l_partkey").alias("k")))


# scalar functions
@table_query("q_str_basic", "select p_partkey, upper(p_name) as u, length(p_name)::bigint as n, substring(p_name, 2, 3) as s, replace(p_name, ' ', '_') as r, reverse(p_name) as v, lpad(p_brand, 12, '*') as l, instr(p_name, ' ')::bigint as i, repeat('x', 3) as x, translate(p_name, 'aeiou', 'áéíóú') as t, concat_ws('-', p_brand, p_type) as c from part", "part")
def _(p):
    return p.select("p_partkey", F.upper("p_name").alias("u"), F.length("p_name").cast("long").alias("n"), F.substring("p_name", 2, 3).alias("s"), F.replace("p_name", F.lit(" "), F.lit("_")).alias("r"), F.reverse("p_name").alias("v"), F.lpad("p_brand", 12, "*").alias("l"), F.instr("p_name", " ").cast("long").alias("i"), F.repeat(F.lit("x"), 3).alias("x"), F.translate("p_name", "aeiou", "áéíóú").alias("t"), F.concat_ws("-", "p_brand", "p_type").alias("c"))


@table_query("q_str_regex", "select doc_id, regexp_extract(text, '([a-z]+)[.]', 1) as w, len(regexp_extract_all(text, '[0-9]+'))::bigint as numbers, length(regexp_replace(text, '[aeiou]', '', 'g'))::bigint as n from documents", "documents")
def _(d):
    return d.select("doc_id", F.regexp_extract("text", "([a-z]+)[.]", 1).alias("w"), F.regexp_count("text", F.lit("[0-9]+")).cast("long").alias("numbers"), F.length(F.regexp_replace("text", "[aeiou]", "")).cast("long").alias("n"))


@table_query("q_levenshtein", "select a.n_name as a, b.n_name as b, levenshtein(a.n_name, b.n_name)::bigint as d from nation a join nation b on a.n_nationkey < b.n_nationkey", "nation")
def _(n):
    a, b = n.select(F.col("n_name").alias("a"), F.col("n_nationkey").alias("x")), n.select(F.col("n_name").alias("b"), F.col("n_nationkey").alias("y"))
    return a.join(F.broadcast(b), F.col("x") < F.col("y")).select("a", "b", F.levenshtein("a", "b").cast("long").alias("d"))


@table_query("q_fold", "select doc_id, translate(lower(text), 'áéíóúñüöäßç', 'aeiounuoasc') = lower(text) as plain from documents", "documents")
def _(d):
    return d.select("doc_id", (F.translate(F.lower("text"), "áéíóúñüöäßç", "aeiounuoasc") == F.lower("text")).alias("plain"))


@table_query("q_hash", "select doc_id, md5(text) as m, sha256(text) as s from documents", "documents")
def _(d):
    return d.select("doc_id", F.md5(F.col("text").cast("binary")).alias("m"), F.sha2(F.col("text").cast("binary"), 256).alias("s"))


@table_query("q_math", "select p_partkey, round(log2(p_retailprice), 6) as l2, round(ln(p_retailprice), 6) as l, round(sqrt(p_retailprice), 6) as q, round(exp(p_size / 50.0), 6) as e, floor(p_retailprice)::bigint as f, ceil(p_retailprice)::bigint as c, p_partkey % 7 as m, greatest(p_size, 25) as g, abs(p_size - 25) as a, power(p_size, 2)::double as p from part", "part")
def _(p):
    r, z = F.col("p_retailprice"), F.col("p_size")
    return p.select("p_partkey", F.round(F.log2(r), 6).alias("l2"), F.round(F.log(r), 6).alias("l"), F.round(F.sqrt(r), 6).alias("q"), F.round(F.exp(z / 50.0), 6).alias("e"), F.floor(r).alias("f"), F.ceil(r).alias("c"), F.pmod("p_partkey", F.lit(7)).alias("m"), F.greatest(z, F.lit(25)).alias("g"), F.abs(z - 25).alias("a"), F.pow(z, F.lit(2)).alias("p"))


@table_query("q_array_basic", "select p_partkey, len(w)::bigint as n, w[1] as first, array_to_string(w[2:3], ' ') as rest, coalesce(list_position(w, 'ring'), 0)::bigint as at, array_to_string(list_sort(list_distinct(list_concat(w, ['ring', 'red']))), ',') as u from (select p_partkey, string_split(p_name, ' ') as w from part)", "part")
def _(p):
    w = p.select("p_partkey", F.split("p_name", " ").alias("w"))
    return w.select("p_partkey", F.size("w").cast("long").alias("n"), F.get("w", F.lit(0)).alias("first"), F.array_join(F.slice("w", 2, 2), " ").alias("rest"), F.array_position("w", "ring").alias("at"), F.array_join(F.array_sort(F.array_union("w", F.array(F.lit("ring"), F.lit("red")))), ",").alias("u"))


@table_query("q_array_hof", "select p_partkey, array_to_string(list_transform(w, lambda x: upper(x)), ' ') as u, array_to_string(list_filter(w, lambda x: length(x) > 3), ' ') as f, list_sum(list_transform(w, lambda x: length(x)))::bigint as s from (select p_partkey, string_split(p_name, ' ') as w from part)", "part")
def _(p):
    w = p.select("p_partkey", F.split("p_name", " ").alias("w"))
    return w.select("p_partkey", F.array_join(F.transform("w", F.upper), " ").alias("u"), F.array_join(F.filter("w", lambda x: F.length(x) > 3), " ").alias("f"), F.aggregate("w", F.lit(0).cast("long"), lambda a, x: a + F.length(x)).alias("s"))


@table_query("q_posexplode", "select p_partkey, i - 1 as pos, w from part, unnest(string_split(p_name, ' ')) with ordinality as t(w, i)", "part")
def _(p):
    return p.select("p_partkey", F.posexplode(F.split("p_name", " ")).alias("pos", "w")).withColumn("pos", F.col("pos").cast("long"))


@table_query("q_map", "select n_name, k, v from nation, (values ('key', 1), ('region', 2)) t(k, x), lateral (select case when x = 1 then n_nationkey else n_regionkey end as v)", "nation")
def _(n):
    return n.select("n_name", F.explode(F.create_map(F.lit("key"), "n_nationkey", F.lit("region"), "n_regionkey")).alias("k", "v"))


@table_query("q_struct", "select n_name, {'k': n_nationkey, 'r': n_regionkey}.r + 1 as r1 from nation", "nation")
def _(n):
    s = n.select("n_name", F.struct(F.col("n_nationkey").alias("k"), F.col("n_regionkey").alias("r")).alias("s")).withColumn("s", F.col("s").withField("r", F.col("s.r") + 1).dropFields("k"))
    return s.select("n_name", F.col("s.r").alias("r1"))


@table_query("q_date_trunc", "select date_trunc('month', o_orderdate)::date as m, count(*) as n from orders group by 1", "orders")
def _(o):
    return o.groupBy(F.date_trunc("month", "o_orderdate").cast("date").alias("m")).agg(F.count("*").alias("n"))


@table_query("q_date_diff", "select l_orderkey, l_linenumber, date_diff('day', o_orderdate::date, l_shipdate::date)::bigint as days, extract(year from l_shipdate)::bigint as y from lineitem join orders on o_orderkey = l_orderkey", "lineitem", "orders")
def _(li, o):
    j = li.join(o.select(F.col("o_orderkey").alias("l_orderkey"), "o_orderdate"), "l_orderkey")
    return j.select("l_orderkey", "l_linenumber", F.datediff(F.col("l_shipdate").cast("date"), F.col("o_orderdate").cast("date")).cast("long").alias("days"), F.year("l_shipdate").cast("long").alias("y"))


@table_query("q_interval", "select o_orderkey, (o_orderdate + interval 3 month)::date as later, (o_orderdate::date + 10)::date as soon from orders", "orders")
def _(o):
    return o.select("o_orderkey", F.add_months(F.col("o_orderdate").cast("date"), 3).alias("later"), F.date_add(F.col("o_orderdate").cast("date"), 10).alias("soon"))


@table_query("q_cosine_topk", "select vec_id, round(list_cosine_similarity(embedding, (select embedding from embeddings where vec_id = (select min(vec_id) from embeddings))), 3) as s from embeddings order by list_cosine_similarity(embedding, (select embedding from embeddings where vec_id = (select min(vec_id) from embeddings))) desc, vec_id limit 10", "embeddings")
def _(e):
    q = e.orderBy("vec_id").limit(1).select(F.col("embedding").alias("q"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y), F.lit(0.0), lambda s, x: s + x)
    s = dot("embedding", "q") / F.sqrt(dot("embedding", "embedding") * dot("q", "q"))
    return e.crossJoin(F.broadcast(q)).select("vec_id", s.alias("x")).orderBy(F.desc("x"), "vec_id").limit(10).select("vec_id", F.round("x", 3).alias("s"))


@table_query("q_cast", "select p_partkey, p_retailprice::decimal(12, 2) as d, p_size::varchar as s, try_cast(p_name as integer) as i from part", "part")
def _(p):
    return p.select("p_partkey", F.col("p_retailprice").cast("decimal(12,2)").alias("d"), F.col("p_size").cast("string").alias("s"), F.col("p_name").try_cast("int").alias("i"))


# batch forms of the streaming windows
@table_query("q_tumbling", "select time_bucket(interval 1 hour, ts) as start, event_type, count(*) as n, round(sum(value), 4) as v from events group by all", "events")
def _(e):
    w = F.window(F.col("ts").cast("timestamp"), "1 hour")
    return e.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("v")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n", "v")


@table_query("q_sliding", "select start, count(*) as n from (select unnest([time_bucket(interval 15 minute, ts) - k * interval 15 minute for k in range(4)]) as start from events) group by start", "events")
def _(e):
    return e.groupBy(F.window(F.col("ts").cast("timestamp"), "1 hour", "15 minutes").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@table_query("q_session", """select user_id, min(ts) as start, count(*) as n from (select *, sum(new) over (partition by user_id order by ts, event_id) as s from (
 select *, case when lag(ts) over w is null or ts - lag(ts) over w >= interval 30 minute then 1 else 0 end as new from events window w as (partition by user_id order by ts, event_id))) group by user_id, s""", "events")
def _(e):
    return e.groupBy("user_id", F.session_window(F.col("ts").cast("timestamp"), "30 minutes").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")
