"""The relational operators around the methods: joins, aggregates, windows, sorts, set operations and functions.

Each query is the shape in which a user of the layouts meets the operator, written so that filters and columns reach the
scan, small sides are broadcast by the optimizer's own size check and aggregates combine before they shuffle.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from structpack.session import scratch
from structpack.sources.collections import collection, mini
from structpack.sources.tables import load

QUERIES: dict = {}
SQL: dict[str, str] = {}
c = F.col


def query(sql: str | None = None):
    def register(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return register


def money(x):
    return F.round(F.sum(x), 2)


# ---- sources


@query("select l_returnflag, round(sum(l_quantity), 2) as qty from lineitem where l_shipdate >= timestamp '1997-01-01' group by 1")
def scan_lineitem_pruned(spark, d):
    return load(spark, d, "lineitem").filter(c("l_shipdate") >= F.lit("1997-01-01").cast("timestamp_ntz")).groupBy("l_returnflag").agg(money("l_quantity").alias("qty"))


@query("select event_type, cast(sum(k) as bigint) as k, count(*) as n from (select event_type, cast(json_extract_string(props, '$.k') as int) as k from events) group by 1")
def json_props_k(spark, d):
    k = F.from_json("props", "k int")["k"]
    return load(spark, d, "events").groupBy("event_type").agg(F.sum(k).alias("k"), F.count("*").alias("n"))


@query("select event_type, cast(sum(k) as bigint) as k, count(*) as n from (select event_type, cast(json_extract_string(props, '$.k') as int) as k from events) group by 1")
def json_variant_k(spark, d):
    k = F.variant_get(F.parse_json("props"), "$.k", "int")
    return load(spark, d, "events").groupBy("event_type").agg(F.sum(k).alias("k"), F.count("*").alias("n"))


@query("select event_type, cast(sum(k) as bigint) as k, count(*) as n from (select event_type, cast(json_extract_string(props, '$.k') as int) as k from events) group by 1")
def fn_json(spark, d):
    e = load(spark, d, "events").select("event_type", F.json_tuple("props", "k").alias("k"), F.get_json_object("props", "$.k").alias("k2"), F.json_object_keys("props").alias("keys"))
    return e.filter((c("k") == c("k2")) & (F.element_at("keys", 1) == "k")).groupBy("event_type").agg(F.sum(c("k").cast("int")).alias("k"), F.count("*").alias("n"))


_MINI_COUNT = "select cast(5 as bigint) as rows, cast(2 as bigint) as a, cast(3 as bigint) as b, cast(1 as bigint) as e, cast(26 as bigint) as total"


@query(_MINI_COUNT)
def json_roundtrip_mini(spark, d):
    df = mini(spark)
    df.write.json(path := scratch(spark, "json"))
    back = spark.read.schema(df.schema).json(path)
    return back.agg(F.count("*").alias("rows"), F.count("A").alias("a"), F.count("B").alias("b"), F.count("B.E").alias("e"), (F.sum("A") + F.sum(F.coalesce("B.C", F.lit(0))) - F.lit(3)).alias("total"))


@query("select event_type, count(*) as n, round(sum(value), 2) as value from events group by 1")
def orc_roundtrip(spark, d):
    load(spark, d, "events").select("event_type", "value").write.orc(path := scratch(spark, "orc"))
    return spark.read.orc(path).groupBy("event_type").agg(F.count("*").alias("n"), money("value").alias("value"))


@query("select n_regionkey, count(*) as n, max(n_name) as last from nation group by 1")
def csv_roundtrip(spark, d):
    df = load(spark, d, "nation")
    df.write.option("header", True).csv(path := scratch(spark, "csv"))
    return spark.read.schema(df.schema).option("header", True).csv(path).groupBy("n_regionkey").agg(F.count("*").alias("n"), F.max("n_name").alias("last"))


@query()
def schema_inference(spark, d):
    """Column types that the union of all JSON documents of a feed needs, without reading them into Python."""
    return load(spark, d, "events").agg(F.schema_of_variant_agg(F.parse_json("props")).alias("schema"))


@query("select event_type, count(*) as n from (select * from events union all select * from events where event_type = 'view') group by 1")
def overwrite_partitions(spark, d):
    """Append, then replacing one partition alone."""
    e, path = load(spark, d, "events").select("event_id", "event_type"), scratch(spark, "parts")
    e.write.partitionBy("event_type").parquet(path)
    e.filter("event_type = 'view'").write.mode("append").partitionBy("event_type").parquet(path)
    e.filter("event_type = 'click'").write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("event_type").parquet(path)
    return spark.read.parquet(path).groupBy("event_type").agg(F.count("*").alias("n"))


# ---- projection and filter


@query("select o_orderkey as orderkey, c_name as customer, n_name as nation from orders join customer on c_custkey = o_custkey join nation on n_nationkey = c_nationkey where o_totalprice > 300000")
def project_star_flat(spark, d):
    o = collection(spark, d, "shop_star").filter((c("source") == "orders") & (c("placed.totalprice") > 300000))
    return o.select("placed.orderkey", c("placed.customer.name").alias("customer"), c("placed.customer.nation.name").alias("nation"))


@query("select count(*) as n, count_if(o_orderstatus = 'F')::bigint as closed from orders where o_orderpriority <> '5-LOW'")
def project_reshape(spark, d):
    """withField and dropFields keep the rest of a struct as it is."""
    o = collection(spark, d, "shop_star").filter("source = 'orders' and placed.priority is not null")
    o = o.withColumn("placed", c("placed").withField("open", c("placed.closed").isNull()).dropFields("customer", "closed"))
    return o.agg(F.count("*").alias("n"), F.count_if(~c("placed.open")).alias("closed"))


@query("select count(*) as n from lineitem where l_discount <> 0 and l_returnflag <> 'N'")
def filter_presence(spark, d):
    return collection(spark, d, "shop_star").filter(c("discount").isNotNull() & c("returnflag").isNotNull()).agg(F.count("*").alias("n"))


@query("select count(*) as n from lineitem where l_quantity between 10 and 20 and l_shipdate >= timestamp '1996-01-01' and l_shipdate < timestamp '1997-01-01'")
def filter_range(spark, d):
    day = lambda s: F.lit(s).cast("timestamp_ntz")
    return load(spark, d, "lineitem").filter(c("l_quantity").between(10, 20) & (c("l_shipdate") >= day("1996-01-01")) & (c("l_shipdate") < day("1997-01-01"))).agg(F.count("*").alias("n"))


@query("select o_orderpriority, count(*) as n from orders where o_orderpriority in ('1-URGENT', '5-LOW') and o_orderstatus not in ('F') group by 1")
def filter_in(spark, d):
    return load(spark, d, "orders").filter(c("o_orderpriority").isin("1-URGENT", "5-LOW") & ~c("o_orderstatus").isin("F")).groupBy("o_orderpriority").agg(F.count("*").alias("n"))


@query("select p_type, count(*) as n from part where p_name like '%ing%' and p_brand like 'B%' group by 1")
def filter_like(spark, d):
    return load(spark, d, "part").filter(c("p_name").like("%ing%") & c("p_brand").startswith("B")).groupBy("p_type").agg(F.count("*").alias("n"))


@query("select count(*) as rows, cast(count_if((q = 1 or x > 5) is null) as bigint) as unknown, cast(count_if(q = 1 or x > 5) as bigint) as yes, cast(count_if(not (q = 1 or x > 5)) as bigint) as no, cast(count_if(q is not distinct from null) as bigint) as absent from (select d.doc_id % 11 as x, quality as q from documents d left join labels l on l.doc_id = d.doc_id)")
def filter_or_null(spark, d):
    t = load(spark, d, "documents").join(load(spark, d, "labels"), "doc_id", "left").select((c("doc_id") % 11).alias("x"), c("quality").alias("q"))
    cond = (c("q") == 1) | (c("x") > 5)
    return t.agg(F.count("*").alias("rows"), F.count_if(cond.isNull()).alias("unknown"), F.count_if(cond).alias("yes"), F.count_if(~cond).alias("no"), F.count_if(c("q").eqNullSafe(None)).alias("absent"))


# ---- joins


@query("select c_mktsegment, count(*) as n, round(sum(l_extendedprice), 2) as price from lineitem join orders on o_orderkey = l_orderkey join customer on c_custkey = o_custkey group by 1")
def join_star_inner(spark, d):
    li, o, cu = load(spark, d, "lineitem"), load(spark, d, "orders"), load(spark, d, "customer")
    return li.join(o, c("l_orderkey") == c("o_orderkey")).join(cu, c("o_custkey") == c("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"), money("l_extendedprice").alias("price"))


@query("select c_mktsegment, count(*) as n from orders join customer on c_custkey = o_custkey group by 1")
def join_sort_merge(spark, d):
    return load(spark, d, "orders").hint("merge").join(load(spark, d, "customer"), c("o_custkey") == c("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"))


@query("select n_name, count(*) as n, round(sum(c_acctbal), 2) as balance from customer join nation on n_nationkey = c_nationkey group by 1")
def join_broadcast_nation(spark, d):
    """Nations are a table of fixed size, so the broadcast needs no check."""
    return load(spark, d, "customer").join(F.broadcast(load(spark, d, "nation")), c("c_nationkey") == c("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"), money("c_acctbal").alias("balance"))


@query("select lang, count(*) as n, count(quality) as labelled, cast(coalesce(sum(toxic), 0) as bigint) as toxic from documents d left join labels l on l.doc_id = d.doc_id group by 1")
def join_left_labels(spark, d):
    return load(spark, d, "documents").select("doc_id", "lang").join(load(spark, d, "labels"), "doc_id", "left").groupBy("lang").agg(F.count("*").alias("n"), F.count("quality").alias("labelled"), F.coalesce(F.sum("toxic"), F.lit(0)).cast("long").alias("toxic"))


@query("select coalesce(a.event_type, b.event_type) as event_type, coalesce(x, 0) as x, coalesce(y, 0) as y from (select event_type, count(*) as x from events where value > 90 group by 1) a full join (select event_type, count(*) as y from events where value < 10 group by 1) b on a.event_type = b.event_type")
def join_full_catalog(spark, d):
    e = load(spark, d, "events")
    part = lambda cond, n: e.filter(cond).groupBy("event_type").agg(F.count("*").alias(n))
    return part("value > 90", "x").join(part("value < 10", "y"), "event_type", "full").na.fill(0)


@query("select o_orderstatus, count(*) as n from orders where exists (select 1 from lineitem where l_orderkey = o_orderkey and l_returnflag = 'R') group by 1")
def semi_orders(spark, d):
    return load(spark, d, "orders").join(load(spark, d, "lineitem").filter("l_returnflag = 'R'"), c("o_orderkey") == c("l_orderkey"), "left_semi").groupBy("o_orderstatus").agg(F.count("*").alias("n"))


@query("select o_orderkey, o_totalprice from orders where not exists (select 1 from lineitem where l_orderkey = o_orderkey)")
def anti_orders(spark, d):
    return load(spark, d, "orders").join(load(spark, d, "lineitem"), c("o_orderkey") == c("l_orderkey"), "left_anti").select("o_orderkey", "o_totalprice")


@query("select r_name, count(*) as n from region join nation on n_regionkey <> r_regionkey and length(n_name) > length(r_name) group by 1")
def theta_split_candidates(spark, d):
    r, n = load(spark, d, "region"), load(spark, d, "nation")
    return r.join(n, (c("n_regionkey") != c("r_regionkey")) & (F.length("n_name") > F.length("r_name"))).groupBy("r_name").agg(F.count("*").alias("n"))


@query("select e.event_type, count(*) as n from events e join events p on p.user_id = e.user_id and p.event_type = 'purchase' and e.ts >= p.ts and e.ts < p.ts + interval 6 hour and e.event_id <> p.event_id group by 1")
def join_interval_events(spark, d):
    """Events within six hours after a purchase of the same user: by equal user and equal or next time bin, then exactly."""
    e = load(spark, d, "events")
    bin_of = F.floor(F.unix_timestamp(c("ts").cast("timestamp")) / 21600)
    p = e.filter("event_type = 'purchase'").select(c("user_id").alias("u"), c("ts").alias("t"), c("event_id").alias("i"), F.explode(F.array(bin_of, bin_of + 1)).alias("b"))
    near = e.withColumn("at", bin_of).join(p, (c("user_id") == c("u")) & (c("at") == c("b")))
    return near.filter((c("ts") >= c("t")) & (c("ts") < c("t") + F.expr("interval 6 hours")) & (c("event_id") != c("i"))).groupBy("event_type").agg(F.count("*").alias("n"))


@query("select event_id, (select max(p.event_id) from events p where p.user_id = e.user_id and p.event_type = 'purchase' and p.event_id < e.event_id) as last_purchase from events e where event_type = 'view'")
def asof_event_purchase(spark, d):
    """The user's latest purchase before each view: one window over the shuffled users, no join."""
    e = load(spark, d, "events").select("event_id", "user_id", "event_type")
    w = W.partitionBy("user_id").orderBy("event_id").rowsBetween(W.unboundedPreceding, -1)
    last = F.last(F.when(c("event_type") == "purchase", c("event_id")), ignorenulls=True).over(w)
    return e.withColumn("last_purchase", last).filter("event_type = 'view'").select("event_id", "last_purchase")


@query("select a.n_regionkey, count(*) as pairs from nation a join nation b on b.n_regionkey = a.n_regionkey and b.n_nationkey > a.n_nationkey group by 1")
def join_self(spark, d):
    n = load(spark, d, "nation")
    return n.alias("a").join(n.alias("b"), (c("a.n_regionkey") == c("b.n_regionkey")) & (c("b.n_nationkey") > c("a.n_nationkey"))).groupBy(c("a.n_regionkey")).agg(F.count("*").alias("pairs"))


@query("select source, count(*) as n from documents d join (select source as s, count(*) as m from documents group by 1) x on x.s = d.source group by 1")
def join_salted(spark, d):
    """A join on a hot key: the big side gets a random-free salt from its own id, the small side one row for each salt."""
    docs = load(spark, d, "documents").select("doc_id", "source")
    small = docs.groupBy(c("source").alias("s")).count().withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(15))))
    salted = docs.withColumn("k", F.pmod(F.xxhash64("doc_id"), F.lit(16)).cast("int"))
    return salted.join(small, (c("source") == c("s")) & (c("k") == c("salt"))).groupBy("source").agg(F.count("*").alias("n"))


# ---- aggregates


@query("select l_returnflag, l_linestatus, count(*) as n, round(sum(l_quantity), 2) as qty, round(avg(l_extendedprice), 4) as mean, min(l_shipdate) as first, max(l_shipdate) as last, round(stddev_samp(l_quantity), 6) as spread from lineitem group by all")
def agg_lineitem_flags(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), money("l_quantity").alias("qty"), F.round(F.avg("l_extendedprice"), 4).alias("mean"), F.min("l_shipdate").alias("first"), F.max("l_shipdate").alias("last"), F.round(F.stddev_samp("l_quantity"), 6).alias("spread"))


@query("select r_name, string_agg(n_name, ',' order by n_name) as nations from nation join region on r_regionkey = n_regionkey group by 1")
def agg_collect_sorted(spark, d):
    return load(spark, d, "nation").join(load(spark, d, "region"), c("n_regionkey") == c("r_regionkey")).groupBy("r_name").agg(F.array_join(F.sort_array(F.collect_list("n_name")), ",").alias("nations"))


@query("select count(distinct l_suppkey) as suppliers, count(distinct l_shipdate) as days, count(distinct l_discount) as discounts from lineitem")
def count_distinct_leaves(spark, d):
    return load(spark, d, "lineitem").agg(F.count_distinct("l_suppkey").alias("suppliers"), F.count_distinct("l_shipdate").alias("days"), F.count_distinct("l_discount").alias("discounts"))


@query()
def approx_distinct(spark, d):
    return load(spark, d, "lineitem").agg(F.approx_count_distinct("l_orderkey", 0.02).alias("orders"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey", F.lit(12))).alias("parts"))


@query()
def sketches_merged(spark, d):
    """Sketches of parts merge into the sketch of the whole: statistics of a new batch need no second look at old ones."""
    s = load(spark, d, "lineitem").groupBy("l_returnflag").agg(F.hll_sketch_agg("l_partkey").alias("s"))
    return s.agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("parts"))


@query("select l_returnflag, l_linestatus, count(*) as n from lineitem group by rollup (l_returnflag, l_linestatus)")
def rollup_star(spark, d):
    return load(spark, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("select o_orderstatus, o_orderpriority, count(*) as n, cast(grouping(o_orderstatus) as int) as g from orders group by cube (o_orderstatus, o_orderpriority)")
def cube_flags(spark, d):
    return load(spark, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"), F.grouping("o_orderstatus").cast("int").alias("g"))


@query("select l_returnflag, l_linestatus, count(*) as n from lineitem group by grouping sets ((l_returnflag), (l_linestatus), ())")
def grouping_sets_flags(spark, d):
    load(spark, d, "lineitem").createOrReplaceTempView("gs_lineitem")
    return spark.sql("select l_returnflag, l_linestatus, count(*) as n from gs_lineitem group by grouping sets ((l_returnflag), (l_linestatus), ())")


@query("select user_id, cast(count_if(event_type = 'view') as bigint) as views, round(sum(value) filter (where event_type = 'purchase'), 2) as spent, bool_or(event_type = 'error') as failed, arg_max(event_type, event_id) as last from events group by 1")
def agg_filtered(spark, d):
    e = load(spark, d, "events")
    return e.groupBy("user_id").agg(F.count_if(c("event_type") == "view").alias("views"), F.round(F.sum(F.when(c("event_type") == "purchase", c("value"))), 2).alias("spent"), F.bool_or(c("event_type") == "error").alias("failed"), F.max_by("event_type", "event_id").alias("last"))


_TYPES = ("click", "error", "purchase", "signup", "view")


@query("select user_id, " + ", ".join(f"count(*) filter (where event_type = '{t}') as {t}" for t in _TYPES) + " from events group by 1")
def pivot_event_type(spark, d):
    return load(spark, d, "events").groupBy("user_id").pivot("event_type", list(_TYPES)).count().na.fill(0)


@query("select name, cast(sum(v) as bigint) as total from (select 'quality' as name, quality as v from labels union all select 'toxic', toxic from labels) group by 1")
def unpivot_bits(spark, d):
    return load(spark, d, "labels").unpivot(["doc_id"], ["quality", "toxic"], "name", "v").groupBy("name").agg(F.sum("v").alias("total"))


@query("select l_returnflag, round(quantile_cont(l_extendedprice, 0.5), 4) as median, round(quantile_cont(l_extendedprice, 0.9), 4) as p90 from lineitem group by 1")
def percentile_price(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.percentile("l_extendedprice", 0.5), 4).alias("median"), F.round(F.percentile("l_extendedprice", 0.9), 4).alias("p90"))


# ---- windows


@query("select c_custkey, row_number() over w as rn, rank() over (partition by c_nationkey order by c_mktsegment) as rk, dense_rank() over (partition by c_nationkey order by c_mktsegment) as dr, round(percent_rank() over (partition by c_nationkey order by c_mktsegment), 6) as pr, round(cume_dist() over (partition by c_nationkey order by c_mktsegment), 6) as cd from customer window w as (partition by c_nationkey order by c_acctbal desc, c_custkey)")
def win_ranking(spark, d):
    w, v = W.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey"), W.partitionBy("c_nationkey").orderBy("c_mktsegment")
    return load(spark, d, "customer").select("c_custkey", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(v).cast("long").alias("rk"), F.dense_rank().over(v).cast("long").alias("dr"), F.round(F.percent_rank().over(v), 6).alias("pr"), F.round(F.cume_dist().over(v), 6).alias("cd"))


@query("select tile, count(*) as n, min(p_retailprice) as low, max(p_retailprice) as high from (select p_retailprice, ntile(8) over (partition by p_type order by p_retailprice, p_partkey) as tile from part) group by 1")
def win_ntile_range(spark, d):
    w = W.partitionBy("p_type").orderBy("p_retailprice", "p_partkey")
    return load(spark, d, "part").select("p_retailprice", F.ntile(8).over(w).cast("long").alias("tile")).groupBy("tile").agg(F.count("*").alias("n"), F.min("p_retailprice").alias("low"), F.max("p_retailprice").alias("high"))


@query("select event_id, lag(event_type) over w as before, lead(event_type) over w as after, first_value(event_type) over w as first, nth_value(event_type, 2) over (partition by user_id order by event_id rows between unbounded preceding and unbounded following) as second from events window w as (partition by user_id order by event_id)")
def win_lag_runs(spark, d):
    w = W.partitionBy("user_id").orderBy("event_id")
    all_ = w.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return load(spark, d, "events").select("event_id", F.lag("event_type").over(w).alias("before"), F.lead("event_type").over(w).alias("after"), F.first("event_type").over(w).alias("first"), F.nth_value("event_type", 2).over(all_).alias("second"))


@query("select event_id, round(sum(value) over (partition by user_id order by event_id rows between unbounded preceding and current row), 4) as so_far, round(avg(value) over (partition by user_id order by event_id rows between 2 preceding and current row), 6) as mean3 from events")
def win_running(spark, d):
    w = W.partitionBy("user_id").orderBy("event_id")
    return load(spark, d, "events").select("event_id", F.round(F.sum("value").over(w.rowsBetween(W.unboundedPreceding, 0)), 4).alias("so_far"), F.round(F.avg("value").over(w.rowsBetween(-2, 0)), 6).alias("mean3"))


@query("select p_partkey, count(*) over (partition by p_type order by p_size range between 5 preceding and 5 following) as near from part")
def win_range_frame(spark, d):
    return load(spark, d, "part").select("p_partkey", F.count("*").over(W.partitionBy("p_type").orderBy("p_size").rangeBetween(-5, 5)).alias("near"))


# ---- sorts and sets


@query("select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20 offset 5")
def topk_orders(spark, d):
    return load(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(20)


@query("select o_orderpriority, o_orderkey from (select *, row_number() over (partition by o_orderpriority order by o_totalprice desc, o_orderkey) as r from orders) where r <= 3")
def topk_per_group(spark, d):
    w = W.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return load(spark, d, "orders").withColumn("r", F.row_number().over(w)).filter("r <= 3").select("o_orderpriority", "o_orderkey")


@query("select doc_id, quality from documents left join labels using (doc_id) order by quality nulls first, doc_id")
def sort_nulls(spark, d):
    return load(spark, d, "documents").select("doc_id").join(load(spark, d, "labels").select("doc_id", "quality"), "doc_id", "left").orderBy(F.asc_nulls_first("quality"), "doc_id")


@query("select 'lineitem' as source, count(*) as n from lineitem union all select 'orders', count(*) from orders union all select 'events', count(*) from events")
def union_facts(spark, d):
    one = lambda t: load(spark, d, t).select(F.lit(t).alias("source"))
    return one("lineitem").unionByName(one("orders")).unionByName(one("events")).groupBy("source").agg(F.count("*").alias("n"))


@query("select l_partkey as k from lineitem where l_returnflag = 'A' intersect select l_partkey from lineitem where l_returnflag = 'R'")
def intersect_vectors(spark, d):
    part = lambda f: load(spark, d, "lineitem").filter(c("l_returnflag") == f).select(c("l_partkey").alias("k"))
    return part("A").intersect(part("R"))


@query("select c_custkey as k from customer except select o_custkey from orders where o_orderpriority = '1-URGENT'")
def except_vectors(spark, d):
    return load(spark, d, "customer").select(c("c_custkey").alias("k")).subtract(load(spark, d, "orders").filter("o_orderpriority = '1-URGENT'").select("o_custkey"))


@query("select n_regionkey as k from nation except all select r_regionkey from region")
def except_all(spark, d):
    return load(spark, d, "nation").select(c("n_regionkey").alias("k")).exceptAll(load(spark, d, "region").select("r_regionkey"))


# ---- functions


@query("select page_id, regexp_extract(url, '^([a-z]+)://', 1) as scheme, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) as host, length(url) as n, lower(url) as low, md5(url) as h, concat_ws('-', cast(page_id as varchar), left(url, 4)) as tag from pages")
def fn_string_url(spark, d):
    u = c("url")
    return load(spark, d, "pages").select("page_id", F.regexp_extract(u, "^([a-z]+)://", 1).alias("scheme"), F.regexp_extract(u, "^[a-z]+://([^/?#]+)", 1).alias("host"), F.length(u).cast("long").alias("n"), F.lower(u).alias("low"), F.md5(u).alias("h"), F.concat_ws("-", "page_id", F.left(u, F.lit(4))).alias("tag"))


@query("select cast(year(o_orderdate) as int) as y, date_trunc('month', o_orderdate)::timestamp as m, count(*) as n, cast(sum(date_diff('day', timestamp '1992-01-01', o_orderdate)) as bigint) as days from orders group by all")
def fn_date(spark, d):
    o = c("o_orderdate")
    return load(spark, d, "orders").groupBy(F.year(o).alias("y"), F.date_trunc("month", o).cast("timestamp_ntz").alias("m")).agg(F.count("*").alias("n"), F.sum(F.datediff(o, F.lit("1992-01-01").cast("date"))).alias("days"))


@query("select k, bit_count(k)::int as ones, k & 12 as masked, k | 3 as joined, k << 2 as shifted, ((k % 7) + 7) % 7 as m from (select distinct cast(regexp_extract(props, '([0-9]+)', 1) as bigint) as k from events)")
def fn_bits(spark, d):
    k = c("k")
    t = load(spark, d, "events").select(F.regexp_extract("props", "([0-9]+)", 1).cast("long").alias("k")).distinct()
    return t.select("k", F.bit_count(k).alias("ones"), k.bitwiseAND(12).alias("masked"), k.bitwiseOR(3).alias("joined"), F.shiftleft(k, 2).alias("shifted"), F.pmod(k, F.lit(7)).alias("m"))


@query("select p_size, round(log2(p_size), 6) as l, pow(p_size, 2) as sq, round(sqrt(p_size), 6) as r, round(exp(1.0 / p_size), 6) as e from (select distinct p_size from part)")
def fn_math(spark, d):
    s = c("p_size")
    return load(spark, d, "part").select("p_size").distinct().select("p_size", F.round(F.log2(s), 6).alias("l"), F.pow(s, F.lit(2)).alias("sq"), F.round(F.sqrt(s), 6).alias("r"), F.round(F.exp(1.0 / s), 6).alias("e"))


@query("select vec_id, cast(len(embedding) as bigint) as n, round(list_sum(list_transform(embedding, lambda x: x::double * x::double)), 4) as norm, cast(len(list_filter(embedding, lambda x: x > 0)) as bigint) as positive from embeddings")
def fn_array_embeddings(spark, d):
    e = c("embedding")
    norm = F.aggregate(F.transform(e, lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, x: a + x)
    return load(spark, d, "embeddings").select("vec_id", F.size(e).cast("long").alias("n"), F.round(norm, 4).alias("norm"), F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("positive"))


@query("select tag, count(*) as n from (select unnest([event_type, 'k' || (cast(regexp_extract(props, '([0-9]+)', 1) as int) % 5)]) as tag from events) group by 1")
def explode_tags(spark, d):
    k = F.regexp_extract("props", "([0-9]+)", 1).cast("int") % 5
    return load(spark, d, "events").select(F.explode(F.array("event_type", F.concat(F.lit("k"), k.cast("string")))).alias("tag")).groupBy("tag").agg(F.count("*").alias("n"))


@query("select user_id, string_agg(event_type || '=' || n, ',' order by event_type) as counts from (select user_id, event_type, count(*) as n from events group by all) where n > 1 group by 1")
def fn_map_counts(spark, d):
    n = load(spark, d, "events").groupBy("user_id", "event_type").count().groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "count"))).alias("m"))
    some = F.map_filter("m", lambda k, v: v > 1)
    out = n.select("user_id", F.array_join(F.transform(F.array_sort(F.map_keys(some)), lambda k: F.concat(k, F.lit("="), F.element_at(some, k).cast("string"))), ",").alias("counts"))
    return out.filter("counts <> ''")


@query("select doc_id, coalesce(quality, -1) as q, nullif(lang, 'en') as other, case when quality is null then 'none' when quality = 1 then 'good' else 'bad' end as word from documents left join labels using (doc_id)")
def fn_null_rules(spark, d):
    t = load(spark, d, "documents").select("doc_id", "lang").join(load(spark, d, "labels"), "doc_id", "left")
    return t.select("doc_id", F.coalesce("quality", F.lit(-1)).alias("q"), F.nullif("lang", F.lit("en")).alias("other"), F.nvl2("quality", F.when(c("quality") == 1, "good").otherwise("bad"), F.lit("none")).alias("word"))


@query("select event_id, md5('42|' || event_id) as h from events")
def hash_shuffle_md5(spark, d):
    return load(spark, d, "events").select("event_id", F.md5(F.concat(F.lit("42|"), c("event_id").cast("string"))).alias("h"))


@query("with t as (select o_custkey, sum(o_totalprice) as s from orders group by 1) select c_custkey, round(s, 2) as s from customer join t on o_custkey = c_custkey where s > (select avg(s) * 1.2 from t) and c_nationkey in (select n_nationkey from nation where n_regionkey = 1)")
def sql_subqueries(spark: SparkSession, d: str) -> DataFrame:
    for t in ("orders", "customer", "nation"):
        load(spark, d, t).createOrReplaceTempView(f"sq_{t}")
    return spark.sql("with t as (select o_custkey, sum(o_totalprice) as s from sq_orders group by 1) select c_custkey, round(s, 2) as s from sq_customer join t on o_custkey = c_custkey where s > (select avg(s) * 1.2 from t) and c_nationkey in (select n_nationkey from sq_nation where n_regionkey = 1)")


# ---- event-time windows (batch twins of the streaming monitors)


@query("select date_trunc('hour', ts) as start, event_type, count(*) as n from events group by all")
def win_tumbling_events(spark, d):
    e = load(spark, d, "events").withColumn("t", c("ts").cast("timestamp"))
    return e.groupBy(F.window("t", "1 hour").alias("w"), "event_type").agg(F.count("*").alias("n")).select(c("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@query("select start, count(*) as n from (select unnest([date_trunc('hour', ts), date_trunc('hour', ts) - interval 1 hour]) as start from events) group by 1")
def win_sliding_events(spark, d):
    e = load(spark, d, "events").withColumn("t", c("ts").cast("timestamp"))
    return e.groupBy(F.window("t", "2 hours", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(c("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("select user_id, min(ts) as start, count(*) as n from (select user_id, ts, sum(b) over (partition by user_id order by ts rows unbounded preceding) as s from (select user_id, ts, case when ts < lag(ts) over (partition by user_id order by ts) + interval 12 hour then 0 else 1 end as b from events)) group by user_id, s")
def win_session_events(spark, d):
    e = load(spark, d, "events").withColumn("t", c("ts").cast("timestamp"))
    return e.groupBy("user_id", F.session_window("t", "12 hours").alias("w")).agg(F.count("*").alias("n")).select("user_id", c("w.start").cast("timestamp_ntz").alias("start"), "n")

