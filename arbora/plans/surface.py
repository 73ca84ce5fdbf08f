"""Queries over the relational, function, SQL, UDF and streaming operators, each with a DuckDB text where there is one."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import columns as X
from ..functions import udfs
from ..operators import relational as R
from ..operators import sequential as S
from ..sources import similarity as sim
from ..sources.storage import materialise, read_edges, read_table, scratch, write_membership
from ..streaming import events as E
from . import oracles as O
from .workloads import WORKLOADS

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def add(fn):
        QUERIES[fn.__name__] = fn
        if sql:
            ORACLES[fn.__name__] = sql
        return fn

    return add


def cents(c: str):
    return F.round(F.col(c) * 100).cast("long")


@query("select o_orderkey, o_custkey, round(o_totalprice * 100)::bigint as cents from orders where o_totalprice > 1000 and o_orderstatus is not null")
def rel_scan_filter_project(s, d):
    return read_table(s, d, "orders").where("o_totalprice > 1000 and o_orderstatus is not null").select("o_orderkey", "o_custkey", cents("o_totalprice").alias("cents"))


@query("select unnest(range((select min(p_partkey) from part), (select max(p_partkey) from part) + 1)) as item")
def rel_range_items(s, d):
    """All numbers between the ends of the keys of part; an empty table has none."""
    ends = read_table(s, d, "part").agg(F.min("p_partkey").alias("a"), F.max("p_partkey").alias("b")).first()
    return s.range(*((0, 0) if ends["a"] is None else (ends["a"], ends["b"] + 1))).withColumnRenamed("id", "item")


def _formats(fmt):
    def run(s, d):
        path = scratch(s, f"edges-{fmt}")
        WORKLOADS["points"].build(s, d)[1].write.format(fmt).option("header", True).save(path)
        return read_edges(s, path, fmt)

    return run


for _fmt in ("parquet", "csv", "json", "orc"):
    QUERIES[f"rel_read_edges_{_fmt}"] = _formats(_fmt)
    ORACLES[f"rel_read_edges_{_fmt}"] = O.graph(WORKLOADS["points"]) + "select lo, hi, d from e"


@query()
def rel_write_membership(s, d):
    from .catalog import _cluster

    path = scratch(s, "membership")
    write_membership(_cluster(WORKLOADS["vectors"], "components")(s, d), path, "vectors")
    return s.read.parquet(path)


@query("select o_orderkey, count(l_partkey) as n, sum(round(l_extendedprice * 100)::bigint)::bigint as cents from orders left join lineitem on o_orderkey = l_orderkey group by o_orderkey")
def rel_join_left(s, d):
    o, li = read_table(s, d, "orders").select("o_orderkey"), read_table(s, d, "lineitem").withColumnRenamed("l_orderkey", "o_orderkey")
    return R.join_eq(o, li, "o_orderkey", "left", "merge").groupBy("o_orderkey").agg(F.count("l_partkey").alias("n"), F.sum(cents("l_extendedprice")).alias("cents"))


@query("select count(*) as n, count(c_custkey) as c, count(o_orderkey) as o from (select c_custkey, o_orderkey from customer full join orders on c_custkey = o_custkey)")
def rel_join_full(s, d):
    c, o = read_table(s, d, "customer").select("c_custkey"), read_table(s, d, "orders").select("o_orderkey", F.col("o_custkey").alias("c_custkey"))
    o = o.withColumn("k", F.col("c_custkey"))
    return c.join(o, "c_custkey", "full").join(c.withColumn("has", F.lit(1)), "c_custkey", "left").agg(F.count("*").alias("n"), F.count("has").alias("c"), F.count("o_orderkey").alias("o"))


@query("select p_brand, sum(l_quantity::bigint)::bigint as quantity from lineitem join part on l_partkey = p_partkey group by p_brand")
def rel_join_hash(s, d):
    p = read_table(s, d, "part").select(F.col("p_partkey").alias("l_partkey"), "p_brand")
    return R.join_eq(read_table(s, d, "lineitem"), p, "l_partkey", hint="shuffle_hash").groupBy("p_brand").agg(F.sum(F.col("l_quantity").cast("long")).alias("quantity"))


@query("select r_name, n_name, count(*) as customers from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by 1, 2")
def rel_join_broadcast(s, d):
    n = read_table(s, d, "nation").join(F.broadcast(read_table(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).withColumn("c_nationkey", F.col("n_nationkey"))
    return R.join_small(read_table(s, d, "customer"), n, "c_nationkey").groupBy("r_name", "n_name").agg(F.count("*").alias("customers"))


@query("select count(*) as pairs, sum(abs(a.c - b.c))::bigint as apart from (select p_partkey as i, round(p_retailprice * 100)::bigint as c from part where p_size <= 5) a join (select p_partkey as j, round(p_retailprice * 100)::bigint as c from part where p_size > 45) b on abs(a.c - b.c) <= 500")
def rel_join_within(s, d):
    p = read_table(s, d, "part")
    a, b = p.where("p_size <= 5").select(F.col("p_partkey").alias("i"), cents("p_retailprice").alias("c1")), p.where("p_size > 45").select(F.col("p_partkey").alias("j"), cents("p_retailprice").alias("c2"))
    return R.join_within(a, b, "c1", "c2", 500).agg(F.count("*").alias("pairs"), F.sum(F.abs(F.col("c1") - F.col("c2"))).alias("apart"))


@query("with sp as (select user_id, min(event_id) as a, min(event_id) + 500 as b from events where event_type = 'purchase' group by user_id) select e.event_id, e.user_id from events e join sp on e.user_id = sp.user_id and e.event_id between a and b")
def rel_join_interval(s, d):
    e = read_table(s, d, "events")
    sp = e.where("event_type = 'purchase'").groupBy("user_id").agg(F.min("event_id").alias("a"), (F.min("event_id") + 500).alias("b"))
    return R.join_interval(e.select("event_id", "user_id"), sp, "user_id", "event_id", "a", "b").select("event_id", "user_id")


@query("select p.event_id, (select max(c.event_id) from events c where c.user_id = p.user_id and c.event_type <> 'purchase' and c.ts < p.ts) as before from events p where event_type = 'purchase'")
def rel_join_as_of(s, d):
    e = read_table(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp")).withColumn("before", F.col("event_id"))
    return R.join_as_of(e.where("event_type = 'purchase'"), e.where("event_type <> 'purchase'"), "user_id", "ts", "before", "event_id").select("event_id", "before")


@query("select n_name, r_name from nation, region where n_nationkey % 5 = r_regionkey")
def rel_nested_loop(s, d):
    return read_table(s, d, "nation").join(F.broadcast(read_table(s, d, "region")), F.expr("n_nationkey % 5 = r_regionkey")).select("n_name", "r_name")


@query("select c_custkey, true as orders from customer where c_custkey in (select o_custkey from orders) union all select c_custkey, false from customer where c_custkey not in (select o_custkey from orders)")
def rel_semi_anti(s, d):
    c, o = read_table(s, d, "customer").select("c_custkey"), read_table(s, d, "orders").select(F.col("o_custkey").alias("c_custkey"))
    return c.join(o, "c_custkey", "left_semi").withColumn("orders", F.lit(True)).unionByName(c.join(o, "c_custkey", "left_anti").withColumn("orders", F.lit(False)))


@query("select lo, hi from (select distinct a.l_partkey as lo, b.l_partkey as hi from lineitem a join lineitem b on a.l_orderkey = b.l_orderkey and a.l_partkey < b.l_partkey)")
def rel_self_join(s, d):
    return sim.pairs_in_common(read_table(s, d, "lineitem"), "l_orderkey", "l_partkey")


@query("select l_returnflag, l_linestatus, sum(l_quantity::bigint)::bigint as quantity, count(*) as n, min(l_shipdate)::date as first, max(l_partkey) as part, arg_max(l_orderkey, l_orderkey * 10 + l_linenumber) as last_order from lineitem group by 1, 2")
def rel_aggregate(s, d):
    li = read_table(s, d, "lineitem")
    return li.groupBy("l_returnflag", "l_linestatus").agg(F.sum(F.col("l_quantity").cast("long")).alias("quantity"), F.count("*").alias("n"), F.min("l_shipdate").cast("date").alias("first"), F.max("l_partkey").alias("part"), F.max_by("l_orderkey", F.col("l_orderkey") * 10 + F.col("l_linenumber")).alias("last_order"))


@query("select l_suppkey, count(distinct l_partkey) as parts, sum(distinct l_linenumber)::bigint as lines from lineitem group by 1")
def rel_distinct_aggregate(s, d):
    return read_table(s, d, "lineitem").groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("parts"), F.sum_distinct(F.col("l_linenumber").cast("long")).alias("lines"))


@query()
def rel_approximate_distinct(s, d):
    return read_table(s, d, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"))


@query("select o_orderstatus, quantile_cont(round(o_totalprice * 100)::bigint, 0.5) as middle, quantile_cont(round(o_totalprice * 100)::bigint, 0.9) as high from orders group by 1")
def rel_percentile(s, d):
    return read_table(s, d, "orders").withColumn("c", cents("o_totalprice")).groupBy("o_orderstatus").agg(F.median("c").alias("middle"), F.expr("percentile(c, 0.9)").alias("high"))


@query("select lang, source, count(*) as n from documents group by cube (lang, source)")
def rel_cube(s, d):
    return read_table(s, d, "documents").cube("lang", "source").agg(F.count("*").alias("n"))


@query("select r_name, n_name, count(*) as n from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by rollup (r_name, n_name)")
def rel_rollup(s, d):
    t = read_table(s, d, "customer").join(read_table(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(read_table(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return t.rollup("r_name", "n_name").agg(F.count("*").alias("n"))


@query("select o_orderstatus, o_orderpriority, count(*) as n from orders group by grouping sets ((o_orderstatus), (o_orderpriority), ())")
def rel_grouping_sets(s, d):
    read_table(s, d, "orders").createOrReplaceTempView("orders_view")
    return s.sql("select o_orderstatus, o_orderpriority, count(*) as n from orders_view group by grouping sets ((o_orderstatus), (o_orderpriority), ())")


@query("select user_id, count(*) filter (event_type = 'click') as click, count(*) filter (event_type = 'purchase') as purchase, count(*) filter (event_type = 'view') as view from events group by 1")
def rel_pivot(s, d):
    t = read_table(s, d, "events").groupBy("user_id").pivot("event_type", ["click", "purchase", "view"]).agg(F.count(F.lit(1)))
    return t.select("user_id", *[F.coalesce(F.col(c), F.lit(0)).alias(c) for c in ("click", "purchase", "view")])


@query("select p_partkey, 'size' as k, p_size::bigint as v from part union all select p_partkey, 'cents', round(p_retailprice * 100)::bigint from part")
def rel_unpivot(s, d):
    t = read_table(s, d, "part").select("p_partkey", F.col("p_size").cast("long").alias("size"), cents("p_retailprice").alias("cents"))
    return t.unpivot("p_partkey", ["size", "cents"], "k", "v")


@query("select l_orderkey, string_agg(l_partkey::varchar, ',' order by l_partkey) as parts from lineitem group by 1")
def rel_collect(s, d):
    return read_table(s, d, "lineitem").groupBy("l_orderkey").agg(F.concat_ws(",", F.transform(F.sort_array(F.collect_list("l_partkey")), lambda x: x.cast("string"))).alias("parts"))


@query("select l_suppkey, sum(l_quantity::bigint)::bigint as total from lineitem group by 1")
def rel_salted_sum(s, d):
    t = read_table(s, d, "lineitem").select("l_suppkey", F.col("l_quantity").cast("long").alias("q"), "l_orderkey")
    return R.salted_sum(t, "l_suppkey", "q")


@query("select o_orderkey, row_number() over w as rn, rank() over (partition by o_custkey order by o_orderpriority) as rk, dense_rank() over (partition by o_custkey order by o_orderpriority) as dr, ntile(3) over w as nt from orders window w as (partition by o_custkey order by o_orderkey)")
def win_ranking(s, d):
    w, p = Window.partitionBy("o_custkey").orderBy("o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return read_table(s, d, "orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(p).alias("rk"), F.dense_rank().over(p).alias("dr"), F.ntile(3).over(w).alias("nt"))


@query("select o_orderkey, lag(o_orderkey) over w as before, lead(o_orderkey) over w as after, first_value(o_orderkey) over w as first, nth_value(o_orderkey, 2) over (partition by o_custkey order by o_orderkey rows between unbounded preceding and unbounded following) as second from orders window w as (partition by o_custkey order by o_orderkey)")
def win_analytic(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    full = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return read_table(s, d, "orders").select("o_orderkey", F.lag("o_orderkey").over(w).alias("before"), F.lead("o_orderkey").over(w).alias("after"), F.first("o_orderkey").over(w).alias("first"), F.nth_value("o_orderkey", 2).over(full).alias("second"))


@query("select o_orderkey, sum(round(o_totalprice * 100)::bigint) over (partition by o_custkey order by o_orderkey rows between 2 preceding and current row)::bigint as three, sum(round(o_totalprice * 100)::bigint) over (partition by o_custkey order by o_orderkey range between 1000 preceding and current row)::bigint as near from orders")
def win_frames(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    return read_table(s, d, "orders").withColumn("c", cents("o_totalprice")).select("o_orderkey", F.sum("c").over(w.rowsBetween(-2, 0)).alias("three"), F.sum("c").over(w.rangeBetween(-1000, 0)).alias("near"))


@query("select l_suppkey, l_orderkey, l_linenumber from lineitem qualify row_number() over (partition by l_suppkey order by l_extendedprice desc, l_orderkey, l_linenumber) <= 3")
def win_top_k(s, d):
    return R.top_k(read_table(s, d, "lineitem"), "l_suppkey", [F.desc("l_extendedprice"), "l_orderkey", "l_linenumber"], 3).select("l_suppkey", "l_orderkey", "l_linenumber")


@query(O.graph(WORKLOADS["points"]) + "select lo, hi, d from e order by d, lo, hi limit 25")
def rel_lightest(s, d):
    return WORKLOADS["points"].build(s, d)[1].orderBy("d", "lo", "hi").limit(25)


@query("select * from (select lang from documents where doc_id % 2 = 0 intersect all select lang from documents where doc_id % 2 = 1)")
def rel_intersect_all(s, d):
    t = read_table(s, d, "documents")
    return t.where("doc_id % 2 = 0").select("lang").intersectAll(t.where("doc_id % 2 = 1").select("lang"))


@query("select c_custkey as k from customer except select s_suppkey from supplier")
def rel_except(s, d):
    return read_table(s, d, "customer").select(F.col("c_custkey").alias("k")).subtract(read_table(s, d, "supplier").select(F.col("s_suppkey").alias("k")))


@query("(select o_custkey as k from orders except all select c_custkey from customer) union all (select c_custkey from customer except all select o_custkey from orders)")
def rel_symmetric_difference(s, d):
    return R.symmetric_difference(read_table(s, d, "orders").select(F.col("o_custkey").alias("k")), read_table(s, d, "customer").select(F.col("c_custkey").alias("k")))


@query("select p_partkey, lower(p_name) as low, substring(p_type, 1, 4) as head, concat_ws('-', p_brand, p_name) as joined, regexp_extract(p_brand, '([0-9]+)', 1) as digits, replace(p_name, ' ', '_') as under, length(p_name) as len, md5(p_name) as h, levenshtein(p_name, p_type) as e from part")
def fn_strings(s, d):
    return read_table(s, d, "part").select("p_partkey", F.lower("p_name").alias("low"), F.substring("p_type", 1, 4).alias("head"), F.concat_ws("-", "p_brand", "p_name").alias("joined"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("digits"), F.replace("p_name", F.lit(" "), F.lit("_")).alias("under"), F.length("p_name").cast("long").alias("len"), F.md5("p_name").alias("h"), F.levenshtein("p_name", "p_type").cast("long").alias("e"))


@query("select o_orderkey, date_trunc('month', o_orderdate)::date as month, date_diff('day', date '2020-01-01', o_orderdate::date)::int as days, (o_orderdate::date + 30)::date as later, year(o_orderdate)::int as y from orders")
def fn_dates(s, d):
    o = F.col("o_orderdate").cast("date")
    return read_table(s, d, "orders").select("o_orderkey", F.trunc(o, "month").alias("month"), F.datediff(o, F.lit("2020-01-01").cast("date")).alias("days"), F.date_add(o, 30).alias("later"), F.year(o).alias("y"))


@query("select p_partkey, floor(sqrt(p_size))::bigint as root, abs(p_size - 25) as off, p_size % 7 as m, p_size // 7 as q, greatest(p_size, 10) as g, (p_size ** 2)::bigint as sq, ceil(p_size / 3.0)::bigint as c from part")
def fn_math(s, d):
    z = F.col("p_size")
    return read_table(s, d, "part").select("p_partkey", F.floor(F.sqrt(z)).alias("root"), F.abs(z - 25).alias("off"), F.pmod(z, F.lit(7)).alias("m"), F.expr("cast(p_size div 7 as int)").alias("q"), F.greatest(z, F.lit(10)).alias("g"), F.pow(z, F.lit(2)).cast("long").alias("sq"), F.ceil(z / 3.0).alias("c"))


@query("with w as (select doc_id, list_filter(regexp_split_to_array(lower(text), '[^\\p{L}\\p{N}]+'), lambda x: x <> '') as ws from documents) select doc_id, len(ws) as n, len(list_distinct(ws)) as kinds, list_sum(list_transform(ws, lambda x: length(x)))::bigint as letters, len(list_filter(ws, lambda x: length(x) > 5)) as long_words, array_to_string(ws[1:3], ' ') as head from w")
def fn_arrays(s, d):
    t = read_table(s, d, "documents").select("doc_id", X.words(F.col("text")).alias("ws"))
    return t.select("doc_id", F.size("ws").cast("long").alias("n"), F.size(F.array_distinct("ws")).cast("long").alias("kinds"), F.aggregate("ws", F.lit(0).cast("long"), lambda a, x: a + F.length(x)).alias("letters"), F.size(F.filter("ws", lambda x: F.length(x) > 5)).cast("long").alias("long_words"), F.array_join(F.slice("ws", 1, 3), " ").alias("head"))


@query("select event_id, (props::json ->> '$.k')::bigint as k, event_type || '=' || user_id as entry from events")
def fn_json_maps(s, d):
    t = read_table(s, d, "events").select("event_id", F.from_json("props", "k long").alias("p"), F.map_from_entries(F.array(F.struct("event_type", "user_id"))).alias("m"))
    return t.select("event_id", F.col("p.k").alias("k"), F.concat(F.map_keys("m")[0], F.lit("="), F.map_values("m")[0].cast("string")).alias("entry"))


@query("select doc_id, md5(text) as h, 1 + (doc_id * 7919 + 3 * 104729 + doc_id * 3 * 31) % 1000000 as r from documents")
def fn_hashing(s, d):
    return read_table(s, d, "documents").select("doc_id", F.md5("text").alias("h"), X.random_micro(F.col("doc_id"), F.lit(3)).alias("r"))


def _neighbour_docs(s, d):
    t = read_table(s, d, "documents").select(F.col("doc_id").alias("a"), X.word_tokens(F.col("text")).alias("x"))
    return t.join(t.select((F.col("a") + 1).alias("a"), F.col("x").alias("y")), "a")


_NEAR = "with w as (select doc_id as a, list_distinct(list_filter(regexp_split_to_array(lower(text), '[^\\p{L}\\p{N}]+'), lambda x: x <> '')) as x from documents) select p.a, (1000000 * (len(p.x) + len(q.x) - 2 * len(list_intersect(p.x, q.x)))) // (len(p.x) + len(q.x) - len(list_intersect(p.x, q.x))) as d from w p join w q on p.a = q.a + 1"


@query(_NEAR)
def fn_jaccard(s, d):
    return _neighbour_docs(s, d).select("a", X.jaccard(F.col("x"), F.col("y")).alias("d"))


@query(_NEAR)
def udf_jaccard(s, d):
    return _neighbour_docs(s, d).select("a", udfs.jaccard_pandas("x", "y").alias("d"))


@query()
def fn_vector_distances(s, d):
    t = read_table(s, d, "embeddings").select(F.col("vec_id").alias("a"), F.transform("embedding", lambda x: x.cast("double")).alias("x"))
    both = t.join(t.select((F.col("a") + 1).alias("a"), F.col("x").alias("y")), "a")
    return both.select("a", X.euclid(F.col("x"), F.col("y")).alias("euclid"), X.cosine(F.col("x"), F.col("y")).alias("cosine"))


@query("select p_brand, (max(p_size) - min(p_size))::double as spread from part group by 1")
def udaf_spread(s, d):
    return read_table(s, d, "part").groupBy("p_brand").agg(udfs.spread(F.col("p_size").cast("double")).alias("spread"))


@query(O.mutual_rounds(WORKLOADS["points"], "average", ", mem as (select a, b from state where kind = 'm' and step = (select max(step) from state)), sizes as (select b, count(*) - 1 as m from mem group by b) select sum(m)::bigint as merges from sizes"))
def udtf_cluster_table(s, d):
    w = WORKLOADS["points"]
    udfs.register_cluster_table(s, w.delta)
    w.build(s, d)[1].select("lo", "hi", "d", F.lit(0).alias("comp")).createOrReplaceTempView("edges_view")
    return s.sql(f"select count(*) as merges from cluster_table(row => table(edges_view) partition by (comp), theta => {w.theta})")


@query(O.graph(WORKLOADS["points"]) + "select lo as hub, hi as mate from mutual")
def sql_mutual(s, d):
    w = WORKLOADS["points"]
    w.build(s, d)[1].createOrReplaceTempView("edges_view")
    return s.sql(f"""with dirs as (select explode(array(named_struct('v', lo, 'd', d, 'lo', lo, 'hi', hi), named_struct('v', hi, 'd', d, 'lo', lo, 'hi', hi))) as e from edges_view),
      nn as (select e.v as v, min(named_struct('d', e.d, 'lo', e.lo, 'hi', e.hi)) as w from dirs group by e.v)
      select w.lo as hub, w.hi as mate from nn where w.d <= {w.theta} group by w.lo, w.hi having count(*) = 2""")


@query(O.graph(WORKLOADS["documents"]) + "select lo, hi, d from pairs")
def g_jaccard_exact(s, d):
    t = read_table(s, d, "documents").select(F.col("doc_id").cast("long").alias("item"), X.words(F.col("text")).alias("tokens"))
    return sim.jaccard_edges(t, 400_000)


@query()
def g_minhash(s, d):
    t = read_table(s, d, "documents").select(F.col("doc_id").cast("long").alias("item"), X.words(F.col("text")).alias("tokens"))
    return sim.minhash_edges(t, 400_000)


@query("with r as (select min(s_suppkey) as item, substring(md5(s_name), 1, 6) as s from supplier group by 2) select a.item as lo, b.item as hi, 1000000 * levenshtein(a.s, b.s) as d from r a join r b on a.item < b.item and levenshtein(a.s, b.s) <= 1")
def g_edit(s, d):
    t = read_table(s, d, "supplier").groupBy(F.substring(F.md5("s_name"), 1, 6).alias("s")).agg(F.min("s_suppkey").alias("item"))
    return sim.edit_edges(t, 1, 2)


_TOTAL = "sum(floor(value * 100)::bigint)::bigint"


@query(f"select time_bucket(interval '1 day', ts) as start, event_type, count(*) as n, {_TOTAL} as total from events group by 1, 2")
def st_tumbling(s, d):
    return E.windowed_counts(s, d, "1 day")


@query(f"select b.start, event_type, count(*) as n, {_TOTAL} as total from (select *, time_bucket(interval '12 hours', ts) as base from events) e, unnest([e.base, e.base - interval '12 hours']) as b(start) group by 1, 2")
def st_sliding(s, d):
    return E.windowed_counts(s, d, "1 day", "12 hours")


@query("with g as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) < interval '2 hours' then 0 else 1 end as fresh from events), k as (select user_id, ts, sum(fresh) over (partition by user_id order by ts) as n from g) select user_id, min(ts) as start, count(*) as n from k group by user_id, k.n")
def st_session(s, d):
    return E.session_counts(s, d, "2 hours")


@query()
def st_closed_windows(s, d):
    return E.closed_windows(s, d, "1 day", "2 hours")


@query("select distinct event_id from events")
def st_dedup(s, d):
    return E.deduplicated(s, d)


@query("select a.event_id as click, b.event_id as purchase from events a join events b on a.user_id = b.user_id and b.ts >= a.ts and b.ts <= a.ts + interval 60 minutes where a.event_type = 'click' and b.event_type = 'purchase'")
def st_stream_join(s, d):
    return E.click_to_purchase(s, d)


@query(f"select user_id, count(*) as n, {_TOTAL} as total from events group by 1")
def st_profiles(s, d):
    return E.user_profiles(s, d)


@query(O.mutual_rounds(WORKLOADS["points"]))
def st_incremental_clusters(s, d):
    w = WORKLOADS["points"]
    items, edges = w.load(s, d)
    return E.incremental_clusters(materialise(edges, "edges"), materialise(items, "items"), w.theta, w.linkage())
