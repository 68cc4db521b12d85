"""Nested, sparse collections assembled from the flat tables by declared rules.

A rule set is data: families of documents, each a join over flat tables and a tree of objects and leaves with the
condition under which they exist. The same rules make a DataFrame here and, through structpack.workloads.oracles, plain SQL.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from structpack.sources.tables import TABLES


@dataclass(frozen=True)
class Leaf:
    expr: str
    when: str | None = None
    other: str | None = None  # the expression in plain SQL, where that differs


@dataclass(frozen=True)
class Obj:
    fields: dict
    when: str | None = None


@dataclass(frozen=True)
class Family:
    source: str
    base: str
    key: str
    fields: dict = field(hash=False)


def _customer(p: str, n: str, r: str) -> dict:
    return {
        "custkey": Leaf(f"{p}_custkey"),
        "name": Leaf(f"{p}_name"),
        "mktsegment": Leaf(f"{p}_mktsegment"),
        "credit": Obj({"acctbal": Leaf(f"{p}_acctbal")}, f"{p}_acctbal >= 0"),
        "debt": Obj({"acctbal": Leaf(f"{p}_acctbal")}, f"{p}_acctbal < 0"),
        "trade": Obj({"segment": Leaf(f"{p}_mktsegment")}, f"{p}_mktsegment in ('BUILDING', 'MACHINERY')"),
        "nation": _nation(n, r),
    }


def _nation(n: str, r: str) -> Obj:
    return Obj({"nationkey": Leaf(f"{n}_key"), "name": Leaf(f"{n}_name"), "region": Obj({"regionkey": Leaf(f"{r}_key"), "name": Leaf(f"{r}_name")})})


def _order() -> dict:
    return {
        "orderkey": Leaf("o_orderkey"),
        "totalprice": Leaf("o_totalprice"),
        "orderdate": Leaf("o_orderdate"),
        "priority": Leaf("o_orderpriority", "o_orderpriority <> '5-LOW'"),
        "closed": Obj({"status": Leaf("o_orderstatus")}, "o_orderstatus = 'F'"),
        "status": Leaf("o_orderstatus", "o_orderstatus <> 'F'"),
        "customer": Obj(_customer("c", "cn", "cr")),
    }


_CN = "cn.n_nationkey as cn_key, cn.n_name as cn_name, cr.r_regionkey as cr_key, cr.r_name as cr_name"
_CJ = "join {nation} cn on cn.n_nationkey = c.c_nationkey join {region} cr on cr.r_regionkey = cn.n_regionkey"

SHOP_STAR = (
    Family(
        "lineitem",
        f"select l.*, o.*, c.*, {_CN}, p.*, s.*, sn.n_nationkey as sn_key, sn.n_name as sn_name, sr.r_regionkey as sr_key, sr.r_name as sr_name"
        f" from {{lineitem}} l join {{orders}} o on o.o_orderkey = l.l_orderkey join {{customer}} c on c.c_custkey = o.o_custkey {_CJ}"
        " join {part} p on p.p_partkey = l.l_partkey join {supplier} s on s.s_suppkey = l.l_suppkey join {nation} sn on sn.n_nationkey = s.s_nationkey join {region} sr on sr.r_regionkey = sn.n_regionkey",
        "concat(cast(l_orderkey as string), '-', cast(l_linenumber as string), '-', cast(l_partkey as string), '-', cast(l_suppkey as string))",
        {
            "linenumber": Leaf("l_linenumber"),
            "extendedprice": Leaf("l_extendedprice"),
            "shipdate": Leaf("l_shipdate"),
            "discount": Leaf("l_discount", "l_discount <> 0"),
            "tax": Leaf("l_tax", "l_tax <> 0"),
            "returnflag": Leaf("l_returnflag", "l_returnflag <> 'N'"),
            "linestatus": Leaf("l_linestatus", "l_linestatus = 'O'"),
            "bulk": Obj({"quantity": Leaf("l_quantity")}, "l_quantity >= 25"),
            "quantity": Leaf("l_quantity", "l_quantity < 25"),
            "order": Obj(_order()),
            "part": Obj({"partkey": Leaf("p_partkey"), "name": Leaf("p_name"), "brand": Leaf("p_brand"), "type": Leaf("p_type"), "retailprice": Leaf("p_retailprice"), "size": Leaf("p_size", "p_size >= 10")}),
            "supplier": Obj({"suppkey": Leaf("s_suppkey"), "name": Leaf("s_name"), "acctbal": Leaf("s_acctbal", "s_acctbal >= 0"), "nation": _nation("sn", "sr")}),
        },
    ),
    Family("orders", f"select o.*, c.*, {_CN} from {{orders}} o join {{customer}} c on c.c_custkey = o.o_custkey {_CJ}", "cast(o_orderkey as string)", {"placed": Obj(_order())}),
    Family(
        "events",
        f"select e.*, cast(regexp_extract(props, '([0-9]+)', 1) as int) as k, c.*, {_CN} from {{events}} e join {{customer}} c on c.c_custkey = e.user_id {_CJ}",
        "cast(event_id as string)",
        {"event": Obj({"event_id": Leaf("event_id"), "ts": Leaf("ts"), "event_type": Leaf("event_type"), "value": Leaf("value"), "props": Obj({"k": Leaf("k")}), "customer": Obj(_customer("c", "cn", "cr"))})},
    ),
)

_URL = {
    "scheme": Leaf("regexp_extract(url, '^([a-z]+)://', 1)"),
    "host": Leaf("regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)"),
    "query": Leaf("regexp_extract(url, '[?]([^#]*)', 1)", "url like '%?%'"),
    "fragment": Leaf("regexp_extract(url, '[#](.*)$', 1)", "url like '%#%'"),
}


def _bit(i: int) -> str:
    return f"cast(floor(k / {1 << i}) as int) % 2 = 1"


def _typed() -> dict:
    return {t: Obj({"value": Leaf("value")}, f"event_type = '{t}'") for t in ("click", "error", "purchase", "signup", "view")}


POST_FEED = (
    Family(
        "post",
        "select e.*, t.role as t_role, t.text as t_text, url, d.doc_id, d.lang, d.source as d_source, d.n_chars as d_chars, quality, toxic, c.*, n.n_name, r.r_name from"
        " (select *, cast(regexp_extract(props, '([0-9]+)', 1) as int) as k, event_id % n_pages as at_page, event_id % n_docs as at_doc, event_id % n_conv as at_conv from {events}"
        " cross join (select count(*) as n_pages from {pages}) cross join (select count(*) as n_docs from {documents}) cross join (select max(conv_id) + 1 as n_conv from {conversations})) e"
        " left join {conversations} t on t.conv_id = at_conv and t.turn = 0 left join {pages} p on p.page_id = at_page left join {documents} d on d.doc_id = at_doc left join {labels} l on l.doc_id = d.doc_id"
        " join {customer} c on c.c_custkey = e.user_id join {nation} n on n.n_nationkey = c.c_nationkey join {region} r on r.r_regionkey = n.n_regionkey",
        "cast(event_id as string)",
        {
            "id": Leaf("event_id"),
            "ts": Leaf("ts"),
            "reply": Obj({"role": Leaf("t_role"), "n_chars": Leaf("length(t_text)")}, f"{_bit(0)} and t_role is not null"),
            "link": Obj(_URL, f"{_bit(1)} and url is not null"),
            "doc": Obj({"doc_id": Leaf("doc_id"), "lang": Leaf("lang"), "source": Leaf("d_source"), "n_chars": Leaf("d_chars"), "label": Obj({"quality": Leaf("quality"), "toxic": Leaf("toxic")}, "quality is not null")}, _bit(2)),
            "author": Obj({"custkey": Leaf("c_custkey"), "segment": Leaf("c_mktsegment"), "nation": Obj({"name": Leaf("n_name"), "region": Obj({"name": Leaf("r_name")})})}, _bit(3)),
            "place": Obj({"nation": Leaf("n_name"), "region": Leaf("r_name")}, _bit(4)),
            "measure": Obj({"value": Leaf("value")}, _bit(5)),
            **_typed(),
            "tags": Leaf("array(event_type, concat('k', cast(k as string)))", _bit(6), "[event_type, concat('k', cast(k as string))]"),
        },
    ),
)

API_FEED = (
    Family("documents", "select d.doc_id, d.lang, d.source as d_source, d.n_chars as d_chars, quality, toxic from {documents} d left join {labels} l on l.doc_id = d.doc_id", "cast(doc_id as string)", {"document": Obj({"doc_id": Leaf("doc_id"), "lang": Leaf("lang"), "source": Leaf("d_source"), "n_chars": Leaf("d_chars"), "label": Obj({"quality": Leaf("quality"), "toxic": Leaf("toxic")}, "quality is not null")})}),
    Family("pages", "select page_id, url from {pages}", "cast(page_id as string)", {"page": Obj({"page_id": Leaf("page_id"), **_URL})}),
    Family("conversations", "select conv_id, turn, role, text from {conversations}", "concat(cast(conv_id as string), '-', cast(turn as string))", {"turn": Obj({"conv_id": Leaf("conv_id"), "turn": Leaf("turn"), **{r: Obj({"n_chars": Leaf("length(text)")}, f"role = '{r}'") for r in ("system", "user", "assistant")}})}),
    Family("benchmark", "select item_id, text from {benchmark}", "cast(item_id as string)", {"item": Obj({"item_id": Leaf("item_id"), "n_chars": Leaf("length(text)")})}),
    Family("embeddings", "select vec_id, label, embedding from {embeddings}", "cast(vec_id as string)", {"vector": Obj({"vec_id": Leaf("vec_id"), "label": Leaf("label"), "embedding": Leaf("embedding")})}),
    Family("events", "select * from {events}", "cast(event_id as string)", {"event": Obj({"event_id": Leaf("event_id"), "ts": Leaf("ts"), "user_id": Leaf("user_id"), **_typed()})}),
)

COLLECTIONS = {"shop_star": SHOP_STAR, "post_feed": POST_FEED, "api_feed": API_FEED}
MINI_SCHEMA = "A bigint, B struct<C: bigint, D: bigint, E: struct<F: bigint, G: bigint>>"
MINI_REQUIRED = frozenset({"B.C", "B.D", "B.E.F", "B.E.G"})
MINI_ROWS = ((None, (5, 2, None)), (None, (3, 7, (5, 2))), (6, None), (None, (8, 4, None)), (7, None))


def mini(spark: SparkSession) -> DataFrame:
    """Five literal documents, in order."""
    return spark.createDataFrame(list(MINI_ROWS), MINI_SCHEMA).coalesce(1)


def _expr(x: Leaf | Obj) -> str:
    if isinstance(x, Leaf):
        e = x.expr
    else:
        e = "named_struct(" + ", ".join(f"'{n}', {_expr(y)}" for n, y in x.fields.items()) + ")"
    return f"CASE WHEN {x.when} THEN {e} END" if x.when else e


def family(spark: SparkSession, sf_dir: str, f: Family, tag: bool = True, key: bool = False) -> DataFrame:
    base = spark.sql(f.base.format(**{t: f"parquet.`{sf_dir}/{t}.parquet`" for t in TABLES}))
    cols = [F.lit(f.source).alias("source")] if tag else []
    cols += [F.expr(f.key).alias("_key")] if key else []
    return base.select(*cols, *[F.expr(_expr(x)).alias(n) for n, x in f.fields.items()])


def collection(spark: SparkSession, sf_dir: str, name: str, key: bool = False, only: str | None = None) -> DataFrame:
    """The documents of a collection, in natural order; key=True adds `_key`, unique within a source."""
    if name == "mini":
        return mini(spark)
    parts = [family(spark, sf_dir, f, name != "post_feed", key) for f in COLLECTIONS[name] if only in (None, f.source)]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p, allowMissingColumns=True)
    return out


def mixed_order(df: DataFrame, parts: int = 8) -> DataFrame:
    """A collection (with its key) in the declared random order: by the MD5 of source and key."""
    src = F.col("source") if "source" in df.columns else F.lit("post")
    h = F.md5(F.concat_ws("|", src, F.col("_key")))
    return df.withColumn("_h", h).repartitionByRange(parts, "_h").sortWithinPartitions("_h").drop("_h", "_key")
