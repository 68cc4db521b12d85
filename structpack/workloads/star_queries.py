"""Ten analytic queries on the nested star collection. The SQL runs the joins on the flat tables instead."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from structpack.sources.collections import collection

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str):
    def register(f):
        QUERIES[f.__name__] = lambda spark, sf_dir: f(lines(collection(spark, sf_dir, "shop_star")))
        SQL[f.__name__] = sql
        return f

    return register


def lines(star: DataFrame) -> DataFrame:
    """Line items with the defaults that the sparse rules hide put back."""
    c = F.col
    return star.filter(c("source") == "lineitem").withColumns(
        {
            "qty": F.coalesce("quantity", "bulk.quantity"),
            "disc": F.coalesce("discount", F.lit(0.0)),
            "vat": F.coalesce("tax", F.lit(0.0)),
            "flag": F.coalesce("returnflag", F.lit("N")),
            "status": F.coalesce("linestatus", F.lit("F")),
            "urgency": F.coalesce("order.priority", F.lit("5-LOW")),
        }
    )


_FLAT = "lineitem l join orders o on o.o_orderkey = l.l_orderkey join customer c on c.c_custkey = o.o_custkey join nation cn on cn.n_nationkey = c.c_nationkey join region cr on cr.r_regionkey = cn.n_regionkey join supplier s on s.s_suppkey = l.l_suppkey join nation sn on sn.n_nationkey = s.s_nationkey join part p on p.p_partkey = l.l_partkey"


def _revenue():
    return F.round(F.sum(F.col("extendedprice") * (1 - F.col("disc"))), 2)


@query("select l_returnflag as flag, l_linestatus as status, round(sum(l_quantity), 2) as qty, round(sum(l_extendedprice), 2) as price, round(sum(l_extendedprice * (1 - l_discount) * (1 + l_tax)), 2) as charge, round(avg(l_discount), 6) as mean_discount, count(*) as n from lineitem where l_shipdate <= timestamp '1998-09-02' group by all")
def star_q1(t):
    charge = F.col("extendedprice") * (1 - F.col("disc")) * (1 + F.col("vat"))
    return t.filter(F.col("shipdate") <= F.lit("1998-09-02").cast("timestamp_ntz")).groupBy("flag", "status").agg(F.round(F.sum("qty"), 2).alias("qty"), F.round(F.sum("extendedprice"), 2).alias("price"), F.round(F.sum(charge), 2).alias("charge"), F.round(F.avg("disc"), 6).alias("mean_discount"), F.count("*").alias("n"))


@query(f"select o_orderkey as orderkey, o_orderdate as orderdate, round(sum(l_extendedprice * (1 - l_discount)), 2) as revenue from {_FLAT} where c_mktsegment = 'BUILDING' and o_orderdate < timestamp '1997-03-15' and l_shipdate > timestamp '1997-03-15' group by all order by revenue desc, orderkey limit 10")
def star_q3(t):
    day = F.lit("1997-03-15").cast("timestamp_ntz")
    hit = t.filter((F.col("order.customer.mktsegment") == "BUILDING") & (F.col("order.orderdate") < day) & (F.col("shipdate") > day))
    return hit.groupBy(F.col("order.orderkey").alias("orderkey"), F.col("order.orderdate").alias("orderdate")).agg(_revenue().alias("revenue")).orderBy(F.desc("revenue"), "orderkey").limit(10)


@query("select o_orderpriority as urgency, count(*) as orders from orders o where exists (select 1 from lineitem l where l.l_orderkey = o.o_orderkey and l.l_shipdate > o.o_orderdate + interval 60 day) group by 1")
def star_q4(t):
    late = t.filter(F.col("shipdate") > F.col("order.orderdate") + F.expr("interval 60 days"))
    return late.select("urgency", "order.orderkey").distinct().groupBy("urgency").agg(F.count("*").alias("orders"))


@query(f"select cn.n_name as nation, round(sum(l_extendedprice * (1 - l_discount)), 2) as revenue from {_FLAT} where cn.n_nationkey = sn.n_nationkey and cr.r_name = 'ASIA' and year(o_orderdate) = 1996 group by 1")
def star_q5(t):
    n = F.col("order.customer.nation")
    hit = t.filter((n["nationkey"] == F.col("supplier.nation.nationkey")) & (n["region"]["name"] == "ASIA") & (F.year("order.orderdate") == 1996))
    return hit.groupBy(n["name"].alias("nation")).agg(_revenue().alias("revenue"))


@query("select round(sum(l_extendedprice * l_discount), 2) as revenue from lineitem where year(l_shipdate) = 1996 and l_discount >= 0.045 and l_discount <= 0.075 and l_quantity < 24")
def star_q6(t):
    """A discount in that band means that the node is there, so only present rows can match."""
    hit = t.filter((F.year("shipdate") == 1996) & F.col("discount").between(0.045, 0.075) & (F.col("quantity") < 24))
    return hit.agg(F.round(F.sum(F.col("extendedprice") * F.col("discount")), 2).alias("revenue"))


@query(f"select sn.n_name as seller, cn.n_name as buyer, cast(year(l_shipdate) as int) as y, round(sum(l_extendedprice * (1 - l_discount)), 2) as revenue from {_FLAT} where (sn.n_nationkey = 3 and cn.n_nationkey = 7) or (sn.n_nationkey = 7 and cn.n_nationkey = 3) group by all")
def star_q7(t):
    a, b = F.col("supplier.nation.nationkey"), F.col("order.customer.nation.nationkey")
    hit = t.filter(((a == 3) & (b == 7)) | ((a == 7) & (b == 3)))
    return hit.groupBy(F.col("supplier.nation.name").alias("seller"), F.col("order.customer.nation.name").alias("buyer"), F.year("shipdate").alias("y")).agg(_revenue().alias("revenue"))


@query(f"select c_custkey as custkey, c_name as name, round(sum(l_extendedprice * (1 - l_discount)), 2) as revenue from {_FLAT} where l_returnflag = 'R' group by all order by revenue desc, custkey limit 20")
def star_q10(t):
    hit = t.filter(F.col("returnflag") == "R")
    return hit.groupBy(F.col("order.customer.custkey").alias("custkey"), F.col("order.customer.name").alias("name")).agg(_revenue().alias("revenue")).orderBy(F.desc("revenue"), "custkey").limit(20)


@query("select l_linestatus as status, count(*) filter (where o_orderpriority in ('1-URGENT', '2-HIGH')) as high, count(*) filter (where o_orderpriority not in ('1-URGENT', '2-HIGH')) as low from lineitem join orders on o_orderkey = l_orderkey group by 1")
def star_q12(t):
    high = F.col("urgency").isin("1-URGENT", "2-HIGH")
    return t.groupBy("status").agg(F.count_if(high).alias("high"), F.count_if(~high).alias("low"))


@query("select round(100 * sum(case when p_type like 'P%' then l_extendedprice * (1 - l_discount) else 0 end) / sum(l_extendedprice * (1 - l_discount)), 6) as share from lineitem join part on p_partkey = l_partkey where l_shipdate >= timestamp '1996-09-01' and l_shipdate < timestamp '1996-10-01'")
def star_q14(t):
    money = F.col("extendedprice") * (1 - F.col("disc"))
    hit = t.filter((F.col("shipdate") >= F.lit("1996-09-01").cast("timestamp_ntz")) & (F.col("shipdate") < F.lit("1996-10-01").cast("timestamp_ntz")))
    return hit.agg(F.round(100 * F.sum(F.when(F.col("part.type").startswith("P"), money).otherwise(0.0)) / F.sum(money), 6).alias("share"))


@query("select l_orderkey as orderkey, round(sum(l_quantity), 2) as qty from lineitem group by 1 having sum(l_quantity) > 240")
def star_q18(t):
    return t.groupBy(F.col("order.orderkey").alias("orderkey")).agg(F.round(F.sum("qty"), 2).alias("qty")).filter("qty > 240")
