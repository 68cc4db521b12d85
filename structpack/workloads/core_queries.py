"""Queries of the methods themselves, each with the SQL that says what must come out."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from structpack.functions import presence, runs
from structpack.nodes import SchemaNodes, dotted, field
from structpack.operators import gather, layout, measure, reader
from structpack.plans import impurity as imp
from structpack.plans import clusters, distributed, ordering, planner, skipping
from structpack.plans.catalog import IndependentCatalog
from structpack.plans.distributed import SparkCatalog
from structpack.plans.tree import Bucket, FanOut, Split, Tree
from structpack.session import scratch
from structpack.sources import sampling
from structpack.sources.collections import MINI_REQUIRED, collection, mini, mixed_order
from structpack.sources.tables import json_lines, load
from structpack.workloads import oracles as O  # noqa: N812

QUERIES: dict = {}
SQL: dict[str, str] = {}
TEN = (0, 0, 0, 0, 2, 0, 0, 0, 2, 2)
PSI, MIN_SHARE = 6, 0.5


def query(sql: str | None = None):
    def register(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return register


def nodes_of(df: DataFrame) -> SchemaNodes:
    return SchemaNodes.from_struct(df.schema)


def mini_nodes(spark) -> SchemaNodes:
    return SchemaNodes.from_struct(mini(spark).schema, MINI_REQUIRED)


# ---- run-length coding

_TEN_SQL = "(select * from (values " + ", ".join(f"({i}, {v})" for i, v in enumerate(TEN)) + ") t(pos, v))"


def _ten(spark) -> DataFrame:
    return spark.createDataFrame(list(enumerate(TEN)), "pos int, v int")


def _runs_sql(order: str, source: str = _TEN_SQL) -> str:
    return f"select run, min(v) as value, count(*) as repeat from (select v, cast(sum(s) over (order by {order} rows unbounded preceding) as bigint) as run from (select *, case when lag(v) over (order by {order}) = v then 0 else 1 end as s from {source})) group by run"


@query(_runs_sql("pos"))
def rle_example(spark, sf_dir):
    return runs.encode(_ten(spark), "v", ["pos"])


@query(_runs_sql("v, pos"))
def rle_sorted_example(spark, sf_dir):
    return runs.encode(_ten(spark), "v", ["v", "pos"])


@query(" union all ".join(f"select '{n}' as sorting, cast(count(*) * 8 as bigint) as run_bytes, cast(sum(repeat) * 4 as bigint) as raw_bytes, sum(repeat) / (count(*) * 2) as ratio from ({_runs_sql(o)})" for n, o in (("given", "pos"), ("sorted", "v, pos"))))
def rle_ratio_example(spark, sf_dir):
    one = lambda n, o: runs.ratio(_ten(spark), "v", o).withColumn("sorting", F.lit(n))
    return one("given", ["pos"]).union(one("sorted", ["v", "pos"]))


@query("select user_id, run, min(event_type) as value, count(*) as repeat from (select user_id, event_type, cast(sum(s) over (partition by user_id order by event_id rows unbounded preceding) as bigint) as run from (select *, case when lag(event_type) over (partition by user_id order by event_id) = event_type then 0 else 1 end as s from events)) group by user_id, run")
def rle_events_type(spark, sf_dir):
    return runs.encode(load(spark, sf_dir, "events"), "event_type", ["event_id"], ["user_id"])


# ---- presence

_MINI_LEVELS = "select cast(a is not null as int) as \"A\", cast(b as int) as \"B_C\", cast(b as int) as \"B_D\", cast(b as int) + cast(e as int) as \"B_E_F\", cast(b as int) + cast(e as int) as \"B_E_G\" from " + O.MINI


@query(_MINI_LEVELS)
def deflevel_mini(spark, sf_dir):
    n = mini_nodes(spark)
    return mini(spark).select(*[presence.definition_level(n, p).alias("_".join(p)) for p in n.leaves])


def _levels(df: DataFrame) -> DataFrame:
    """(path, level, n): grouped by all levels first, so that only distinct combinations are unpivoted."""
    n = nodes_of(df)
    cols = [presence.definition_level(n, p).alias(f"l{k}") for k, p in enumerate(n.leaves)]
    g = df.select(*cols).groupBy(*[f"l{k}" for k in range(len(cols))]).agg(F.count("*").alias("n"))
    pairs = F.array(*[F.struct(F.lit(dotted(p)).alias("path"), F.col(f"l{k}").alias("level")) for k, p in enumerate(n.leaves)])
    return g.select("n", F.explode(pairs).alias("e")).groupBy("e.path", "e.level").agg(F.sum("n").alias("n"))


def _levels_sql(name: str) -> str:
    _, leaves = O._paths(name)
    parts = " union all ".join(f"select '{dotted(p)}' as path, {O.level(name, p)} as level, count(*) as n from d group by 1, 2" for p in leaves)
    return f"with d as materialized ({O.docs(name)}) {parts}"


@query(_levels_sql("shop_star"))
def deflevel_star(spark, sf_dir):
    return _levels(collection(spark, sf_dir, "shop_star"))


@query(_levels_sql("post_feed"))
def deflevel_posts(spark, sf_dir):
    return _levels(collection(spark, sf_dir, "post_feed"))


@query('select coalesce(a, -1) as "A", b as "B", coalesce(c, -1) as "C", coalesce(d, -1) as "D", e as "E", coalesce(f, -1) as "F", coalesce(g, -1) as "G" from ' + O.MINI)
def shred_roundtrip_mini(spark, sf_dir):
    df, n = mini(spark), mini_nodes(spark)
    back = presence.assemble(presence.shred(df, n), df.schema, n)
    return back.select("A", F.col("B").isNotNull().alias("B"), "B.C", "B.D", F.col("B.E").isNotNull().alias("E"), "B.E.F", "B.E.G").na.fill(-1)


_MINI_VECTOR = "concat(case when a is not null then '1' else '0' end, case when b then '1' else '0' end, case when e then '1' else '0' end)"


@query(f"select {_MINI_VECTOR} as vector from {O.MINI}")
def vector_mini(spark, sf_dir):
    return mini(spark).select(presence.vector_text(mini_nodes(spark)))


@query(f"select {_MINI_VECTOR} as vector, count(*) as n from {O.MINI} group by 1")
def catalog_mini(spark, sf_dir):
    return gather.catalog_frame(mini(spark), mini_nodes(spark))


def _catalog(name: str):
    def run(spark, sf_dir):
        df = collection(spark, sf_dir, name)
        return gather.catalog_frame(df, nodes_of(df))

    return run


for _q, _n in (("catalog_star", "shop_star"), ("catalog_posts", "post_feed"), ("catalog_api", "api_feed")):
    QUERIES[_q], SQL[_q] = _catalog(_n), O.catalog(_n)


@query(O.node_counts("shop_star"))
def node_freq_star(spark, sf_dir):
    df = collection(spark, sf_dir, "shop_star")
    return gather.node_frame(df, nodes_of(df))


@query(f"select vector, count(*) as n from (select {O.vector(len(O._paths('post_feed')[0]))} as vector from ({O.docs('post_feed')})) group by vector")
def distinct_vectors(spark, sf_dir):
    """The same groups from vectors kept as text: what packing them into words saves is their width."""
    df = collection(spark, sf_dir, "post_feed")
    return df.select(presence.vector_text(nodes_of(df))).groupBy("vector").agg(F.count("*").alias("n"))


# ---- impurity

_FLAGS = ("l_returnflag", "l_linestatus", "l_discount", "l_tax", "l_quantity")


@query(" union all ".join(f"select '{c}' as name, round(1 - sum((n / t) * (n / t)), 6) as gini from (select count(*) as n, sum(count(*)) over () as t from lineitem group by {c})" for c in _FLAGS))
def gini_column_lineitem(spark, sf_dir):
    """One scan: counts of all columns' values by one grouping of unpivoted pairs."""
    df = load(spark, sf_dir, "lineitem").select(*[F.col(c).cast("string") for c in _FLAGS])
    n = df.unpivot([], list(_FLAGS), "name", "value").groupBy("name", "value").count()
    total = n.groupBy("name").agg(F.sum("count").alias("t"))
    return n.join(total, "name").groupBy("name").agg(F.round(1 - F.sum((F.col("count") / F.col("t")) * (F.col("count") / F.col("t"))), 6).alias("gini"))


@query(" union all ".join(f"select '{dotted(p)}' as path, count(distinct v{i}) as ndv, round(case when count(distinct v{i}) > 0 then (count(distinct v{i}) - 1) / count(distinct v{i}) else 0 end, 6) as gini from ({O.docs('api_feed')})" for i, p in enumerate(O._paths("api_feed")[1])))
def gini_value_columns(spark, sf_dir):
    df = collection(spark, sf_dir, "api_feed")
    cat = gather.build(df, nodes_of(df), ndv="exact")
    return spark.createDataFrame([(dotted(p), v, round(imp.value_gini(v), 6)) for p, v in cat.leaf_ndv.items()], "path string, ndv long, gini double")


def _ginis(spark, cat) -> DataFrame:
    g = imp.level_terms(cat.nodes, cat.node_count[None].astype(float), np.array([float(cat.total)]))[0]
    return spark.createDataFrame([(dotted(p), round(float(x), 6) + 0.0, cat.level_cardinality(p)) for p, x in zip(cat.nodes.leaves, g)], "path string, gini double, levels long")


@query("with l as (select 'A' as path, cast(a is not null as int) as lv from {m} union all select 'B.C', cast(b as int) from {m} union all select 'B.D', cast(b as int) from {m} union all select 'B.E.F', cast(b as int) + cast(e as int) from {m} union all select 'B.E.G', cast(b as int) + cast(e as int) from {m}), c as (select path, lv, count(*) as n from l group by all) select path, round(1 - sum((n / 5) * (n / 5)), 6) as gini, count(*) as levels from c group by path".replace("{m}", O.MINI))
def gini_levels_mini(spark, sf_dir):
    return _ginis(spark, gather.build(mini(spark), mini_nodes(spark)))


@query(O.level_gini("shop_star"))
def gini_levels_star(spark, sf_dir):
    df = collection(spark, sf_dir, "shop_star")
    return _ginis(spark, gather.build(df, nodes_of(df), ndv=None))


@query(f"select cast(levels as bigint) as cardinality, path from ({O.level_gini('shop_star')})")
def cardinality_levels_star(spark, sf_dir):
    df = collection(spark, sf_dir, "shop_star")
    cat = gather.build(df, nodes_of(df), ndv=None)
    return spark.createDataFrame([(dotted(p), cat.level_cardinality(p)) for p in cat.nodes.leaves], "path string, cardinality long")


@query(f"select path, levels as cardinality, row_number() over (order by levels, path) - 1 as place from ({O.level_gini('shop_star')}) where levels > 1")
def sort_order_levels_only(spark, sf_dir):
    df = collection(spark, sf_dir, "shop_star")
    keys = ordering.ORDERS["levels_only"](gather.build(df, nodes_of(df), ndv=None))
    return spark.createDataFrame([(dotted(k.path), k.cardinality, i) for i, k in enumerate(keys)], "path string, cardinality long, place long")


_STAR_LEAVES = O._paths("shop_star")[1]


@query(
    f"with l as ({O.level_gini('shop_star')}), n as materialized (select {', '.join(f'count(distinct v{i}) as n{i}' for i in range(len(_STAR_LEAVES)))} from ({O.docs('shop_star')})), "
    + "k as (select 'level' as kind, path, levels as cardinality from l union all "
    + " union all ".join(f"select 'value', '{dotted(p)}', n{i} from n" for i, p in enumerate(_STAR_LEAVES))
    + ") select kind, path, cast(cardinality as int) as cardinality, cast(row_number() over (order by cardinality, kind, path) - 1 as int) as place from k where cardinality > 1"
)
def sort_order_star(spark, sf_dir):
    """All keys of the full sort, levels and values together, from exact distinct counts."""
    df = collection(spark, sf_dir, "shop_star")
    return ordering.table(spark, ordering.increasing_cardinality(gather.build(df, nodes_of(df), ndv="exact")))


@query(" union all ".join(f"select '{n}' as name, round(sum(gini), 5) as impurity from ({O.level_gini(n)})" for n in ("shop_star", "post_feed", "api_feed")))
def gini_total(spark, sf_dir):
    rows = []
    for name in ("shop_star", "post_feed", "api_feed"):
        df = collection(spark, sf_dir, name)
        cat = gather.build(df, nodes_of(df), ndv=None)
        g = imp.level_terms(cat.nodes, cat.node_count[None].astype(float), np.array([float(cat.total)]))[0]
        rows.append((name, round(float(np.round(g, 6).sum()), 5)))
    return spark.createDataFrame(rows, "name string, impurity double")


@query(f"""with l as (select pos, 'A' as path, cast(a is not null as int) as lv from {O.MINI} union all select pos, 'B.C', cast(b as int) from {O.MINI} union all select pos, 'B.D', cast(b as int) from {O.MINI} union all select pos, 'B.E.F', cast(b as int) + cast(e as int) from {O.MINI} union all select pos, 'B.E.G', cast(b as int) + cast(e as int) from {O.MINI}),
c as (select path, lv, count(*) as n from l group by all), x as (select path, round(5 - sum(n * n) / 5, 6) as expected from c group by path),
r as (select path, sum(given) as run_starts, sum(sorted) as sorted_starts from (select path, case when lag(lv) over (partition by path order by pos) = lv then 0 else 1 end as given, case when lag(lv) over (partition by path order by lv) = lv then 0 else 1 end as sorted from l) group by path)
select x.path, expected, cast(run_starts as bigint) as run_starts, cast(sorted_starts as bigint) as sorted_starts from x join r on r.path = x.path""")
def boundaries_expected_vs_actual(spark, sf_dir):
    n = mini_nodes(spark)
    df = mini(spark).withColumn("pos", F.monotonically_increasing_id()).withColumn("bucket", F.lit(0))
    lv = F.concat(*[presence.definition_level(n, p).cast("string") for p in n.leaves])
    given = measure.run_starts(df, n, ["pos"])
    in_order = measure.run_starts(df.withColumn("lv", lv), n, ["lv", "pos"]).select("path", F.col("run_starts").alias("sorted_starts"))
    want = measure.expected_boundaries(df, n).select("path", F.round("expected", 6).alias("expected"))
    return want.join(given.select("path", "run_starts"), "path").join(in_order, "path")


def _boundaries_sql(name: str) -> str:
    _, leaves = O._paths(name)
    w = "over (partition by source order by md5(concat(source, '|', key)), key)"
    lv = ", ".join(f"{O.level(name, p)} as l{k}" for k, p in enumerate(leaves))
    lag = ", ".join(f"case when lag(l{k}) {w} = l{k} then 0 else 1 end as s{k}" for k in range(len(leaves)))
    one = " union all ".join(f"select source as bucket, '{dotted(p)}' as path, sum(n) as rows, cast(sum(s) as bigint) as run_starts, round(sum(n) - sum(n * n) / sum(n), 4) as expected from (select source, l{k}, count(*) as n, sum(s{k}) as s from r group by all) group by source" for k, p in enumerate(leaves))
    return f"with d as materialized (select source, key, {lv} from ({O.docs(name)})), r as materialized (select *, {lag} from d) select bucket, path, cast(rows as bigint) as rows, run_starts, expected + 0 as expected from ({one})"


@query(_boundaries_sql("shop_star"))
def boundaries_by_bucket_star(spark, sf_dir):
    """Fact families as buckets, in the declared random order: what random order costs, and what impurity predicts."""
    df = collection(spark, sf_dir, "shop_star", key=True)
    n = nodes_of(df.drop("_key"))
    df = df.withColumn("_h", F.md5(F.concat_ws("|", "source", "_key")))
    real = measure.run_starts(df, n, ["_h", "_key"], "source")
    want = measure.expected_boundaries(df, n, "source").select("bucket", "path", (F.round("expected", 4) + 0.0).alias("expected"))
    return real.join(want, ["bucket", "path"])


# ---- splits and trees


@query(f"select b as present, vector, count(*) as n from (select b, {_MINI_VECTOR} as vector from {O.MINI}) group by all")
def split_mini_B(spark, sf_dir):  # noqa: N802
    yes, no = gather.build(mini(spark), mini_nodes(spark)).split("B")
    return yes.to_df(spark).withColumn("present", F.lit(True)).union(no.to_df(spark).withColumn("present", F.lit(False)))


_STAR_NODES = O._paths("shop_star")[0]


@query(f"select p{_STAR_NODES.index(('bulk',))} as present, {O.vector(len(_STAR_NODES))} as vector, count(*) as n from ({O.docs('shop_star')}) group by all")
def split_star_first(spark, sf_dir):
    df = collection(spark, sf_dir, "shop_star")
    yes, no = gather.build(df, nodes_of(df), ndv=None).split("bulk")
    return yes.to_df(spark).withColumn("present", F.lit(True)).union(no.to_df(spark).withColumn("present", F.lit(False)))


@query("select path, cast(p as bigint) as present_rows, cast(a as bigint) as absent_rows, cast(s as double) as score, cast(g as double) as gain, v as valid from (values ('A', 2, 3, 2.666667, 10.933333, true), ('B', 3, 2, 2.666667, 10.933333, true), ('B.E', 1, 4, 10.0, 3.6, false)) t(path, p, a, s, g, v)")
def split_scores_mini(spark, sf_dir):
    return planner.score_table(spark, gather.build(mini(spark), mini_nodes(spark)), 2, 0.5, value_term="none")


@query(O.split_scores("shop_star", 50, 0.5))
def split_scores_star(spark, sf_dir):
    df = collection(spark, sf_dir, "shop_star")
    return planner.score_table(spark, gather.build(df, nodes_of(df), ndv=None), 50, 0.5, value_term="none")


def codes(tree: Tree) -> dict[int, str]:
    """Bucket to its way through the tree: 1 present, 0 absent; the parts of a fan-out share one."""
    out: dict[int, str] = {}

    def walk(x, code: str) -> None:
        if isinstance(x, Bucket):
            out[x.id] = code
        elif isinstance(x, FanOut):
            out.update({c.id: code for c in x.children})
        elif isinstance(x, Split):
            walk(x.present, code + "1")
            walk(x.absent, code + "0")

    walk(tree.root, "")
    return out


@query("select code, cast(r as bigint) as rows from (values ('0', 3), ('1', 2)) t(code, r)")
def tree_buckets_mini(spark, sf_dir):
    tree = planner.induce(gather.build(mini(spark), mini_nodes(spark)), 2, 0.5, value_term="none")
    return _by_code(mini(spark), tree)


def _by_code(df: DataFrame, tree: Tree, how: str = "expr") -> DataFrame:
    """(code, rows) by routing every document."""
    names = codes(tree)
    to = F.element_at(F.array(*[F.lit(names[i]) for i in range(len(names))]), F.col("bucket") + 1)
    col = tree.bucket_column() if how == "expr" else tree.bucket_udf()
    return df.select(col.alias("bucket")).groupBy(to.alias("code")).agg(F.count("*").alias("rows"))


def _tree(spark, sf_dir, name: str, psi: int = PSI, **how) -> tuple[DataFrame, Tree]:
    df = collection(spark, sf_dir, name)
    return df, planner.induce(gather.build(df, nodes_of(df), ndv=None), psi, MIN_SHARE, value_term="none", **how)


def _codes_sql(name: str) -> str:
    return f"with {O.labels(name, PSI, MIN_SHARE)} select code, cast(sum(n) as bigint) as rows from labels group by code"


@query(_codes_sql("shop_star"))
def tree_buckets_star(spark, sf_dir):
    return _by_code(*_tree(spark, sf_dir, "shop_star"))


@query(_codes_sql("post_feed"))
def tree_buckets_posts(spark, sf_dir):
    return _by_code(*_tree(spark, sf_dir, "post_feed"))


@query(_codes_sql("post_feed"))
def route_udf(spark, sf_dir):
    return _by_code(*_tree(spark, sf_dir, "post_feed"), "udf")


@query("select cast(0 as bigint) as mismatches")
def route_udf_equals_expr(spark, sf_dir):
    df, tree = _tree(spark, sf_dir, "post_feed", 40)
    return df.select(F.count_if(tree.bucket_column() != tree.bucket_udf()).alias("mismatches"))


def _route(name: str):
    def run(spark, sf_dir):
        """Where each presence vector goes, by the driver's walk over the catalog."""
        df = collection(spark, sf_dir, name)
        cat = gather.build(df, nodes_of(df), ndv=None)
        tree = planner.induce(cat, PSI, MIN_SHARE, value_term="none")
        names, to = codes(tree), tree.route(cat.bits)
        return spark.createDataFrame([(names[int(b)], v, int(n)) for b, v, n in zip(to, cat.texts(), cat.count)], "bucket string, vector string, n long")

    return run


for _q, _n in (("route_posts", "post_feed"), ("route_star", "shop_star")):
    QUERIES[_q], SQL[_q] = _route(_n), f"with {O.labels(_n, PSI, MIN_SHARE)} select code as bucket, vector, cast(sum(n) as bigint) as n from labels group by all"


@query(_codes_sql("post_feed"))
def tree_buckets_distributed(spark, sf_dir):
    """The tree of a catalog that stays on the executors: co-occurrence and splits as jobs over packed vectors."""
    df = collection(spark, sf_dir, "post_feed")
    n = nodes_of(df)
    gather.presence_counts(df, n).write.parquet(path := scratch(spark, "vectors"))
    return _by_code(df, planner.induce(SparkCatalog(spark.read.parquet(path), n), PSI, MIN_SHARE, value_term="none"))


def _parts_sql(name: str, psi: int) -> str:
    """(code, part, rows): leaves of the tree, those over the limit cut into equal parts."""
    return f"with {O.labels(name, psi, MIN_SHARE, 14)}, s as (select code, cast(sum(n) as bigint) as m from labels group by code), p as (select code, m, case when m * {psi} > t then cast((m * {psi} + t - 1) // t as bigint) else 1 end as parts from s, total), k as (select *, unnest(range(parts)) as part from p) select code, part, cast(((part + 1) * m + parts - 1) // parts - (part * m + parts - 1) // parts as bigint) as rows from k"


def _parts(df: DataFrame, tree: Tree) -> DataFrame:
    names, first = codes(tree), {c.id: x.children[0].id for x, _ in tree.walk() if isinstance(x, FanOut) for c in x.children}
    to = F.element_at(F.array(*[F.lit(names[i]) for i in range(len(names))]), F.col("bucket") + 1)
    base = F.element_at(F.array(*[F.lit(first.get(i, i)) for i in range(len(names))]), F.col("bucket") + 1)
    return tree.assign(df).groupBy("bucket").agg(F.count("*").alias("rows")).select(to.alias("code"), (F.col("bucket") - base).cast("long").alias("part"), "rows")


@query(_parts_sql("api_feed", 40))
def fanout_sizes(spark, sf_dir):
    """Buckets of few structures: most are dealt out, to parts of equal size."""
    return _parts(*_tree(spark, sf_dir, "api_feed", 40))


@query("with s as (select count(*) as m from events) select cast(k as int) as bucket, cast(((k + 1) * m + 9) // 10 - (k * m + 9) // 10 as bigint) as rows from s, range(10) t(k)")
def fanout_equal_rows(spark, sf_dir):
    """A table of nothing but equal rows: no part may hold more than the limit."""
    df = load(spark, sf_dir, "events").select(F.lit(1).alias("a"), F.lit("x").alias("b"))
    tree = planner.induce(gather.build(df, nodes_of(df), ndv=None), 10, mode="rank")
    return tree.assign(df).groupBy("bucket").agg(F.count("*").alias("rows"))


@query(f"select code, count(*) as parts, cast(sum(rows) as bigint) as rows from ({_parts_sql('api_feed', 40)}) group by code")
def fanout_round_robin(spark, sf_dir):
    """Dealt in turn instead; which row goes where is left open."""
    df, tree = _tree(spark, sf_dir, "api_feed", 40, mode="round_robin")
    return _parts(df, tree).groupBy("code").agg(F.count("*").alias("parts"), F.sum("rows").alias("rows"))


@query(_codes_sql("post_feed"))
def tree_roundtrip(spark, sf_dir):
    """Documents routed by a tree that was stored and loaded."""
    df, tree = _tree(spark, sf_dir, "post_feed")
    tree.save(spark, path := scratch(spark, "tree"))
    return _by_code(df, Tree.load(spark, path))


@query(f"with p as ({_parts_sql('shop_star', 10)}), c as (select code, count(*) as parts, sum(rows) as m from p group by code), t as (select sum(m) as t from c) select cast(sum(parts) as bigint) as buckets, round(sum(case when parts > 1 then m else 0 end) / max(t), 6) as share, round(sum(length(code) * m) / max(t), 6) as depth from c, t")
def fanout_share_star(spark, sf_dir):
    """Buckets, rows in fan-outs and split nodes visited by a row."""
    df, tree = _tree(spark, sf_dir, "shop_star", 10)
    cat = gather.build(df, nodes_of(df), ndv=None)
    return spark.createDataFrame([(len(tree.buckets()), round(measure.fanout_share(tree), 6), round(tree.depth(cat.bits, cat.count), 6))], "buckets long, share double, depth double")


def _sweep_sql(name: str, psi: int, share: float) -> str:
    """(psi, min_share, buckets, dealt, boundaries): the greedy tree by SQL, and the level boundaries expected in its leaves."""
    return f"""select * from (with {O.labels(name, psi, share, 14)}, s as (select code, sum(n) as m from labels group by code),
c as (select r.code, c.leaf, c.lv, sum(r.n) as n from labels r join cols c on c.vector = r.vector group by all),
b as (select sum(x) as b from (select c.code, leaf, max(m) - sum(n * n) / max(m) as x from c join s on s.code = c.code group by c.code, leaf)),
k as (select sum(case when m * {psi} > t then (m * {psi} + t - 1) // t else 1 end) as buckets, sum(case when m * {psi} > t then m else 0 end) as dealt from s, total)
select {psi} as psi, cast({share} as double) as min_share, cast(buckets as bigint) as buckets, cast(dealt as bigint) as dealt, round(b, 2) as boundaries from k, b)"""


def _sweep(spark, sf_dir, name: str, settings) -> DataFrame:
    df = collection(spark, sf_dir, name)
    cat = gather.build(df, nodes_of(df), ndv=None)
    return spark.createDataFrame([(p, f, *x[:2], round(x[2], 2)) for p, f in settings for x in [planned(cat, p, f)]], "psi int, min_share double, buckets long, dealt long, boundaries double")


def planned(cat, psi: int, min_share: float, **how) -> tuple[int, int, float]:
    """(buckets, rows in fan-outs, level boundaries expected in all leaves) of a planned tree."""
    tree = planner.induce(cat, psi, min_share, **({"value_term": "none"} | how))
    to = tree.route(cat.bits)
    left = sum(planner.boundaries(cat.part(to == b), value_term="none") for b in np.unique(to))
    return len(tree.buckets()), tree.fanout_rows(), float(left)


_PSIS = ((10, 0.5), (25, 0.5), (50, 0.5))
_SHARES = tuple((10, f / 10) for f in (1, 3, 5, 7, 9))


@query(" union all ".join(_sweep_sql("post_feed", *x) for x in _PSIS))
def psi_sweep_posts(spark, sf_dir):
    """More and smaller buckets: fewer boundaries expected, more rows that no node separates."""
    return _sweep(spark, sf_dir, "post_feed", _PSIS)


@query(" union all ".join(_sweep_sql("shop_star", *x) for x in _PSIS[:1]))
def psi_sweep_star(spark, sf_dir):
    return _sweep(spark, sf_dir, "shop_star", _PSIS[:1])


@query(" union all ".join(_sweep_sql("post_feed", *x) for x in _SHARES))
def min_share_sweep_posts(spark, sf_dir):
    """A lower floor lets more splits pass: more buckets and fewer boundaries."""
    return _sweep(spark, sf_dir, "post_feed", _SHARES)


@query()
def independent_model_buckets(spark, sf_dir):
    """What the assumption of independent nodes costs: buckets that get no row or too many."""
    df = collection(spark, sf_dir, "post_feed")
    cat = gather.build(df, nodes_of(df), ndv=None)
    rows = []
    for psi in (10, 50):
        for name, model in (("vectors", cat), ("independent", IndependentCatalog.of(cat))):
            tree = planner.induce(model, psi, MIN_SHARE, value_term="none")
            deal = np.arange(len(cat.count))
            got = np.bincount(tree.route(cat.bits, deal), cat.count, len(tree.buckets()))
            plain = {b.id for x, _ in tree.walk() if isinstance(x, FanOut) for b in x.children}
            over = [n for b, n in enumerate(got) if b not in plain and n * psi > cat.total]
            rows.append((psi, name, len(got), int((got == 0).sum()), len(over), float(max(over, default=0) * psi / cat.total)))
    return spark.createDataFrame(rows, "psi int, model string, buckets int, empty int, over_limit int, worst double")


@query()
def planner_variants(spark, sf_dir):
    """Level boundaries expected after induction, by impurity, value term, weighting, stop rule and floor."""
    df = collection(spark, sf_dir, "shop_star")
    cat = gather.build(df, nodes_of(df))
    base = {"kind": "gini", "value_term": "present", "weighting": "rows", "stop": "size"}
    variants = [("base", {}), ("entropy", {"kind": "entropy"}), *[(f"value_{v}", {"value_term": v}) for v in ("all", "share", "none")], ("unweighted", {"weighting": "none"}), ("purity", {"stop": "purity", "purity": 1.0}), *[(f"floor_{int(100 * m)}", {"min_share": m}) for m in (0.1, 0.9)]]
    rows = []
    for name, change in variants:
        tree = planner.induce(cat, 50, **{"min_share": MIN_SHARE, **base, **change})
        to = tree.route(cat.bits, np.arange(len(cat.count)))
        left = sum(planner.boundaries(cat.part(to == b), value_term="none") for b in np.unique(to))
        rows.append((name, len(tree.buckets()), float(left)))
    return spark.createDataFrame(rows, "variant string, buckets int, boundaries double")


def _pairs_sql(name: str) -> str:
    nodes = O._paths(name)[0]
    g = f"select {O.vector(len(nodes))} as vec, {', '.join(f'any_value(p{i}) as p{i}' for i in range(len(nodes)))}, count(*) as n from ({O.docs(name)}) group by 1"
    b = " union all ".join(f"select vec, n, '{dotted(p)}' as path from g where p{i}" for i, p in enumerate(nodes))
    return f"with g as materialized ({g}), b as materialized ({b}) select x.path as path, y.path as other, cast(sum(x.n) as bigint) as n from b x join b y on y.vec = x.vec group by all"


def _cooccurrence(name: str):
    def run(spark, sf_dir):
        """Rows that hold both nodes, for all pairs: what scores every candidate at once."""
        df = collection(spark, sf_dir, name)
        cat = gather.build(df, nodes_of(df), ndv=None)
        j = cat.cooccurrence()
        names = [dotted(p) for p in cat.nodes.optional]
        return spark.createDataFrame([(a, b, int(j[x, y])) for x, a in enumerate(names) for y, b in enumerate(names) if j[x, y]], "path string, other string, n long")

    return run


for _q, _n in (("cooccurrence_posts", "post_feed"), ("cooccurrence_star", "shop_star")):
    QUERIES[_q], SQL[_q] = _cooccurrence(_n), _pairs_sql(_n)


@query(_pairs_sql("post_feed"))
def cooccurrence_distributed(spark, sf_dir):
    """The same without the driver."""
    df = collection(spark, sf_dir, "post_feed")
    n = nodes_of(df)
    name = F.array(*[F.lit(dotted(p)) for p in n.optional])
    cells = distributed.cooccurrence(gather.presence_counts(df, n), len(n.optional))
    return cells.select(F.element_at(name, F.col("i") + 1).alias("path"), F.element_at(name, F.col("j") + 1).alias("other"), "n")


# ---- layouts

_CONTENT_SQL = "select source, count(*) as n, count(v{price}) as priced, round(coalesce(sum(v{price}), 0), 2) as price, cast(count_if(p{bulk}) as bigint) as bulky from ({d}) group by source".format(price=O._paths("shop_star")[1].index(("extendedprice",)), bulk=_STAR_NODES.index(("bulk",)), d=O.docs("shop_star"))


def _content(df: DataFrame) -> DataFrame:
    return df.groupBy("source").agg(F.count("*").alias("n"), F.count("extendedprice").alias("priced"), F.round(F.coalesce(F.sum("extendedprice"), F.lit(0.0)), 2).alias("price"), F.count_if(F.col("bulk").isNotNull()).alias("bulky"))


def _ingest(name: str, **config):
    def run(spark, sf_dir):
        path = scratch(spark, name)
        layout.ingest(collection(spark, sf_dir, "shop_star"), path, name, layout.IngestConfig(psi=8, **config))
        return _content(spark.read.parquet(f"{path}/data"))

    return run


for _l in ("tree", "tree_sorted", "even", "even_sorted", "range_sorted"):
    QUERIES[f"ingest_{_l}_star"], SQL[f"ingest_{_l}_star"] = _ingest(_l), _CONTENT_SQL
QUERIES["ingest_tree_slots_star"], SQL["ingest_tree_slots_star"] = _ingest("tree", slots=4), _CONTENT_SQL
QUERIES["ingest_tree_sampled_star"], SQL["ingest_tree_sampled_star"] = _ingest("tree_sorted", sampler=sampling.bernoulli(0.2)), _CONTENT_SQL


@query("select event_type, count(*) as n, round(sum(value), 2) as value from events group by event_type")
def ingest_plain_events(spark, sf_dir):
    path = scratch(spark, "plain")
    layout.ingest(load(spark, sf_dir, "events"), path, "plain")
    return spark.read.parquet(f"{path}/data").groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 2).alias("value"))


@query(f"select source, count(*) as n, cast(count_if(p{O._paths('api_feed')[0].index(('page', 'query'))}) as bigint) as queries from ({O.docs('api_feed')}) group by source")
def ingest_shuffled_api(spark, sf_dir):
    path = scratch(spark, "shuffled")
    mixed_order(collection(spark, sf_dir, "api_feed", key=True)).write.parquet(f"{path}/data")
    return spark.read.parquet(f"{path}/data").groupBy("source").agg(F.count("*").alias("n"), F.count_if(F.col("page.query").isNotNull()).alias("queries"))


def _manifest(name: str):
    def run(spark, sf_dir):
        df, tree = _tree(spark, sf_dir, name)
        m = layout.manifest(df.withColumn("bucket", tree.bucket_column()), tree.nodes)
        names = codes(tree)
        m = m.withColumn("code", F.element_at(F.array(*[F.lit(names[i]) for i in range(len(names))]), F.col("bucket") + 1))
        tops = [p for p in tree.nodes.optional if len(p) == 1]
        return m.groupBy(F.col("code").alias("bucket")).agg(F.sum("rows").alias("rows"), *[F.bool_or(F.array_contains("present_paths", dotted(p))).alias(f"some_{p[0]}") for p in tops])

    return run


for _q, _n in (("manifest_posts", "post_feed"), ("manifest_star", "shop_star")):
    QUERIES[_q] = _manifest(_n)
    SQL[_q] = f"with {O.labels(_n, PSI, MIN_SHARE)} select code as bucket, cast(sum(n) as bigint) as rows, " + ", ".join(f"max(p{i}) as some_{'_'.join(p)}" for i, p in enumerate(O._paths(_n)[0]) if len(p) == 1) + " from labels group by code"


def _inversions(data: DataFrame, keys: list) -> DataFrame:
    """(file, rows, inversions): rows that come before a smaller neighbour in a stored file, by all keys."""
    w = W.partitionBy("file").orderBy("at")
    rows = data.select(F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("at"), F.struct(*keys).alias("k"), *[c for c in data.columns if c == "bucket"])
    rows = rows.withColumn("inverted", F.coalesce(F.lag("k").over(w) > F.col("k"), F.lit(False)))
    return rows.groupBy("file", *[c for c in data.columns if c == "bucket"]).agg(F.count("*").alias("rows"), F.count_if("inverted").alias("inversions"), F.min("k").alias("low"), F.max("k").alias("high"))


def _sorted_layout(spark, sf_dir, name: str, psi: int = PSI):
    """A written layout of the feed, its files' order by all keys, and its report."""
    path = scratch(spark, name)
    r = layout.ingest(collection(spark, sf_dir, "post_feed"), path, name, layout.IngestConfig(psi=psi, value_term="none"))
    keys = [presence.definition_level(r.catalog.nodes, k.path) if k.kind == "level" else field(k.path) for k in ordering.increasing_cardinality(r.catalog)]
    return _inversions(spark.read.parquet(f"{path}/data"), keys), r


@query(f"select code, rows, cast(0 as bigint) as inversions from ({_codes_sql('post_feed')})")
def order_tree_sorted(spark, sf_dir):
    """What tree_sorted wrote: the planner's buckets, each in the order of all level and value keys."""
    files, r = _sorted_layout(spark, sf_dir, "tree_sorted")
    names = codes(r.tree)
    to = F.element_at(F.array(*[F.lit(names[i]) for i in range(len(names))]), F.col("bucket") + 1)
    return files.groupBy(to.alias("code")).agg(F.sum("rows").alias("rows"), F.sum("inversions").alias("inversions"))


@query(f"select cast({PSI} as bigint) as parts, count(*) as rows, cast(0 as bigint) as inversions, true as even from events")
def order_even_sorted(spark, sf_dir):
    """What even_sorted wrote: psi parts of nearly equal size, each in the order of all keys."""
    files, _ = _sorted_layout(spark, sf_dir, "even_sorted")
    return files.agg(F.count("*").alias("parts"), F.sum("rows").alias("rows"), F.sum("inversions").alias("inversions"), (F.max("rows") - F.min("rows") <= 64).alias("even"))


@query("select count(*) as rows, cast(0 as bigint) as inversions, cast(0 as bigint) as overlaps from events")
def order_range_sorted(spark, sf_dir):
    """What range_sorted wrote: one order of all keys through all parts."""
    files, _ = _sorted_layout(spark, sf_dir, "range_sorted")
    after = files.withColumn("overlap", F.coalesce(F.lag("high").over(W.orderBy("low", "high")) > F.col("low"), F.lit(False)))  # a row a file
    return after.agg(F.sum("rows").alias("rows"), F.sum("inversions").alias("inversions"), F.count_if("overlap").alias("overlaps"))


@query(f"select code, 2 * rows as rows from ({_codes_sql('post_feed')})")
def append_exact_read(spark, sf_dir):
    """The feed appended to its own layout, read through the manifest: nothing of either half is skipped."""
    df, tree = _tree(spark, sf_dir, "post_feed")
    path = scratch(spark, "appended")
    layout.write_tree(df, path, tree)
    layout.write_tree(df, path, tree, mode="append")
    got = reader.open(spark, path, exact=True).where(skipping.present("id")).to_df()
    names = codes(tree)
    return got.groupBy(F.element_at(F.array(*[F.lit(names[i]) for i in range(len(names))]), F.col("bucket") + 1).alias("code")).agg(F.count("*").alias("rows"))


@query("select cast(6 as bigint) as parts, count(*) as rows, cast(0 as bigint) as inversions, cast(0 as bigint) as overlaps from events")
def order_ordered(spark, sf_dir):
    """The global sort by the engine's own operator: as many parts as asked for, one order through all."""
    files, _ = _sorted_layout(spark, sf_dir, "ordered")
    after = files.withColumn("overlap", F.coalesce(F.lag("high").over(W.orderBy("low", "high")) > F.col("low"), F.lit(False)))  # a row a file
    return after.agg(F.count("*").alias("parts"), F.sum("rows").alias("rows"), F.sum("inversions").alias("inversions"), F.count_if("overlap").alias("overlaps"))


@query(f"select count(*) as n, " + ", ".join(f"cast(count_if(p{_N.index(tuple(q.split('.')))}) as bigint) as {q.replace('.', '_')}" for _N in [O._paths("post_feed")[0]] for q in ("link", "link.query", "doc.label", "author.nation.region", "tags")) + f" from ({O.docs('post_feed')})")
def ingest_inferred_posts(spark, sf_dir):
    """The feed as JSON lines whose schema nobody gave: inferred, planned, written and read back."""
    path = scratch(spark, "lines")
    collection(spark, sf_dir, "post_feed").write.json(f"{path}/in")
    docs = json_lines(spark, f"{path}/in")
    layout.ingest(docs, f"{path}/out", "tree", layout.IngestConfig(psi=PSI))
    back = spark.read.parquet(f"{path}/out/data")
    return back.agg(F.count("*").alias("n"), *[F.count_if(F.col(q).isNotNull()).alias(q.replace(".", "_")) for q in ("link", "link.query", "doc.label", "author.nation.region", "tags")])


@query()
def cluster_sizes_posts(spark, sf_dir):
    """k-means on presence vectors against the tree: how far the largest bucket exceeds the limit of rows."""
    df = collection(spark, sf_dir, "post_feed")
    n = nodes_of(df)
    counts = gather.presence_counts(df, n).cache()
    sizes = clusters.kmeans(counts, n, PSI).groupBy("bucket").agg(F.sum("n").alias("rows"))
    tree = planner.induce(gather.build(df, n, ndv=None), PSI, MIN_SHARE, value_term="none")
    routed = tree.assign(df).groupBy("bucket").agg(F.count("*").alias("rows"))
    one = lambda name, t: t.agg(F.count("*").alias("buckets"), (F.max("rows") * PSI / F.sum("rows")).alias("largest_over_limit")).select(F.lit(name).alias("way"), "*")
    return one("kmeans", sizes).union(one("tree", routed))


@query(f"select count(*) > 0 as columns, true as within_files from ({O.docs('post_feed')})")
def column_bytes_posts(spark, sf_dir):
    """Compressed bytes by column, from footers; all of them lie within the files."""
    path = _written(spark, sf_dir)
    total = measure.stored_bytes(spark, path)
    return measure.column_bytes(spark, path).agg((F.count("*") > 0).alias("columns"), (F.sum("bytes") < total).alias("within_files"))


@query()
def ingest_report(spark, sf_dir):
    """Bytes, files and step times of every layout of the feed."""
    df = collection(spark, sf_dir, "post_feed")
    rows = []
    for name in ("plain", "even", "even_sorted", "range_sorted", "tree", "tree_sorted"):
        r = layout.ingest(df, scratch(spark, name), name, layout.IngestConfig(psi=8))
        rows.append((name, 8, measure.stored_bytes(spark, r.path), float(r.seconds), float(r.steps.get("gather", 0)), float(r.steps.get("induce", 0)), float(r.steps["execute"])))
    return spark.createDataFrame(rows, "layout string, psi int, bytes long, seconds double, gather double, induce double, execute double")


# ---- skipping and allocation

_POST_NODES, _POST_LEAVES = O._paths("post_feed")


def _pv(path: str) -> str:
    return f"v{_POST_LEAVES.index(tuple(path.split('.')))}"


def _pp(path: str) -> str:
    return f"p{_POST_NODES.index(tuple(path.split('.')))}"


_SKIP_SQL = f"select {_pv('doc.lang')} as lang, count(*) as n from ({O.docs('post_feed')}) where {_pp('link.query')} and ({_pv('doc.lang')} = 'en' or not {_pp('author')}) group by 1"


def _skip_predicate():
    return skipping.present("link.query") & (skipping.cmp("doc.lang", "=", "en") | ~skipping.present("author"))


def _written(spark, sf_dir, psi: int = 16, value_term: str | None = None) -> str:
    path = scratch(spark, "posts")
    layout.ingest(collection(spark, sf_dir, "post_feed"), path, "tree", layout.IngestConfig(psi=psi, value_term=value_term))
    return path


@query(_SKIP_SQL)
def skip_posts_link(spark, sf_dir):
    r = reader.open(spark, _written(spark, sf_dir)).where(_skip_predicate())
    return r.to_df().groupBy(F.col("doc.lang").alias("lang")).agg(F.count("*").alias("n"))


@query(_SKIP_SQL)
def skip_exact_posts(spark, sf_dir):
    r = reader.open(spark, _written(spark, sf_dir), exact=True).where(_skip_predicate())
    return r.to_df().groupBy(F.col("doc.lang").alias("lang")).agg(F.count("*").alias("n"))


_SKIPS = (("link", skipping.present, "some", "link"), ("doc.label", skipping.present, "some", "doc.label"), ("no author", skipping.absent, "none", "author"), ("no place", skipping.absent, "none", "place"))


@query(
    f"with {O.labels('post_feed', PSI, MIN_SHARE)}, b as materialized (select code, sum(n) as rows, {', '.join(f'max(p{i}) as some{i}, min(p{i}) as every{i}' for i in range(len(_POST_NODES)))} from labels group by code) "
    + " union all ".join(f"select '{n}' as predicate, cast(coalesce(sum(rows) filter (where {'some' if how == 'some' else 'not every'}{_POST_NODES.index(tuple(p.split('.')))}), 0) as bigint) as rows, cast(sum(rows) as bigint) as all_rows, true as tree_reads_no_less from b" for n, _, how, p in _SKIPS)
)
def skip_rows_posts(spark, sf_dir):
    """Rows that predicates leave to read by the manifest; the tree alone may leave more."""
    path = _written(spark, sf_dir, PSI, "none")
    by_tree, exact = (reader.open(spark, path, exact=how) for how in (False, True))
    whole = by_tree.rows()
    return spark.createDataFrame([(n, exact.where(f(p)).rows(), whole, by_tree.where(f(p)).rows() >= exact.where(f(p)).rows()) for n, f, _, p in _SKIPS], "predicate string, rows long, all_rows long, tree_reads_no_less boolean")


def _even_bucket(df: DataFrame, psi: int) -> DataFrame:
    """Equal parts in an order that SQL can repeat."""
    return df.withColumn("bucket", F.pmod(F.conv(F.left(F.md5("_key"), F.lit(15)), 16, 10).cast("long"), F.lit(psi)))


def _alloc_sql(name: str, label: str, bucket: str, source: str) -> str:
    nodes, _ = O._paths(name)
    g = ", ".join(f"sum(case when p{i} then n else 0 end) as c{i}" for i in range(len(nodes)))
    rows = " union all ".join(f"select '{label}' as layout, '{dotted(p)}' as path, cast(sum(c{i}) as bigint) as occurrence_rows, cast(sum(case when c{i} > 0 then rows else 0 end) as bigint) as rows_to_read, round(sum(case when c{i} > 0 then rows else 0 end) / sum(rows), 6) as share from a" for i, p in enumerate(nodes))
    return f"select * from (with {source}, a as materialized (select {bucket}, sum(n) as rows, {g} from labelled group by 1) {rows})"


_ALLOC_EVEN = lambda name, psi: _alloc_sql(name, "even", "bucket", f"labelled as (select *, 1 as n, ('0x' || left(md5(key), 15))::bigint % {psi} as bucket from ({O.docs(name)}))")
_ALLOC_TREE = _alloc_sql("post_feed", "tree", "code", O.labels("post_feed", PSI, MIN_SHARE) + ", labelled as (select * from labels)")


@query(_ALLOC_EVEN("shop_star", 200))
def allocation_star_even(spark, sf_dir):
    df = collection(spark, sf_dir, "shop_star", key=True)
    return measure.allocation(_even_bucket(df, 200), nodes_of(df.drop("_key")), "even")


def _tree_codes(df: DataFrame, tree: Tree) -> DataFrame:
    names = codes(tree)
    return df.withColumn("bucket", F.element_at(F.array(*[F.lit(names[i]) for i in range(len(names))]), tree.bucket_column() + 1))


@query(_ALLOC_TREE)
def allocation_posts_tree(spark, sf_dir):
    df, tree = _tree(spark, sf_dir, "post_feed")
    return measure.allocation(_tree_codes(df, tree), tree.nodes, "tree")


@query(f"with a as ({_ALLOC_TREE}), b as ({_ALLOC_EVEN('post_feed', PSI)}) select count(*) as paths, cast(count_if(a.rows_to_read > b.rows_to_read) as bigint) as lost, round(count_if(a.rows_to_read > b.rows_to_read) / count(*), 6) as lost_share, round(max(b.rows_to_read / a.rows_to_read), 6) as best_factor, round(max(a.rows_to_read / b.rows_to_read), 6) as worst_factor, round(avg(b.share - a.share), 6) as mean_saved from a join b on b.path = a.path where a.rows_to_read > 0 and b.rows_to_read > 0")
def allocation_compare(spark, sf_dir):
    df, tree = _tree(spark, sf_dir, "post_feed")
    keyed = collection(spark, sf_dir, "post_feed", key=True)
    return measure.compare_allocation(measure.allocation(_tree_codes(df, tree), tree.nodes, "tree"), measure.allocation(_even_bucket(keyed, PSI), tree.nodes, "even"))


@query(f"with {O.labels('shop_star', PSI, MIN_SHARE)}, s as (select code, sum(n) as n from labels group by code) select count(*) as buckets, cast(max(n) as bigint) as largest, cast(min(n) as bigint) as smallest, round(var_pop(n), 6) as variance from s")
def bucket_sizes_star(spark, sf_dir):
    return measure.bucket_stats(_tree_codes(*_tree(spark, sf_dir, "shop_star")))


def _profile_sql(name: str) -> str:
    nodes, leaves = O._paths(name)
    return f"select count(*) as records, cast({len(leaves)} as bigint) as columns, count(distinct {O.vector(len(nodes))}) as vectors from ({O.docs(name)})"


def _profile(name: str):
    def run(spark, sf_dir):
        df = collection(spark, sf_dir, name)
        return measure.profile(df, nodes_of(df)).drop("json_bytes")

    return run


for _q, _n in (("profile_star", "shop_star"), ("profile_posts", "post_feed"), ("profile_api", "api_feed")):
    QUERIES[_q], SQL[_q] = _profile(_n), _profile_sql(_n)


@query()
def profile_json_bytes(spark, sf_dir):
    rows = None
    for name in ("shop_star", "post_feed", "api_feed"):
        df = collection(spark, sf_dir, name)
        one = measure.profile(df, nodes_of(df)).withColumn("name", F.lit(name))
        rows = one if rows is None else rows.union(one)
    return rows


# ---- samples and estimates

_HEAD = 500


@query(f"select event_type, count(*) as n from events where event_id < {_HEAD} group by event_type")
def catalog_head_events(spark, sf_dir):
    """The head sampler: the first rows of each file, pruned by the scan."""
    return sampling.head_per_file(_HEAD)(load(spark, sf_dir, "events")).groupBy("event_type").agg(F.count("*").alias("n"))


@query()
def catalog_bernoulli(spark, sf_dir):
    df = collection(spark, sf_dir, "post_feed")
    return gather.catalog_frame(sampling.bernoulli(0.2)(df), nodes_of(df))


@query(f"with a as (select event_type, count(*) as x from events group by 1), b as (select event_type, count(*) as y from events where event_id < {_HEAD} group by 1), j as (select a.event_type, x, coalesce(y, 0) as y, sum(x) over () as sx, sum(coalesce(y, 0)) over () as sy from a left join b on b.event_type = a.event_type) select count(*) as vectors, cast(count_if(y = 0) as bigint) as missed_vectors, round(sum(case when y = 0 then x else 0 end) / max(sx), 6) as missed_share, round(sum(abs(x / sx - y / sy)), 6) as l1 from j")
def catalog_diff_sample(spark, sf_dir):
    e = load(spark, sf_dir, "events")
    one = lambda df: df.groupBy(F.col("event_type").alias("vector")).agg(F.count("*").alias("n"))
    return gather.catalog_diff(one(e), one(sampling.head_per_file(_HEAD)(e)))


@query()
def ndv_error(spark, sf_dir):
    df = collection(spark, sf_dir, "post_feed")
    return measure.ndv_error(df, nodes_of(df))


@query()
def value_nodes_posts(spark, sf_dir):
    """Frequent values as pseudo nodes: a tree that also separates event languages and regions."""
    df, n = gather.fold_values(collection(spark, sf_dir, "post_feed"), None, {"doc.lang": ["en", "de"], "place.region": ["ASIA", "EUROPE"]})
    cat = gather.build(df, n, ndv=None)
    return planner.induce(cat, 50, 0.25, value_term="none").table(spark)


# ---- Python extension points


@query(" union all ".join(f"select '{c}' as name, round(1 - sum((n / t) * (n / t)), 6) as gini from (select count(*) as n, sum(count(*)) over () as t from events group by {c})" for c in ("event_type", "user_id")))
def udaf_gini(spark, sf_dir):
    """Impurity as a grouped aggregate in pandas, over counts that the engine has already combined."""

    @F.pandas_udf("double")
    def gini(n: pd.Series) -> float:
        return round(imp.gini(n.to_numpy()), 6)

    e = load(spark, sf_dir, "events")
    return e.select(F.col("event_type"), F.col("user_id").cast("string")).unpivot([], ["event_type", "user_id"], "name", "value").groupBy("name", "value").agg(F.count("*").alias("n")).groupBy("name").agg(gini("n").alias("gini"))


@query("select path, count(*) as n from (" + " union all ".join(f"select '{dotted(p)}' as path from ({O.docs('post_feed')}) where p{i}" for i, p in enumerate(_POST_NODES)) + ") group by path")
def udtf_paths(spark, sf_dir):
    """A row for each optional path of a distinct structure, by a table function over its packed words."""
    df = collection(spark, sf_dir, "post_feed")
    n = nodes_of(df)
    names = [dotted(p) for p in n.optional]

    @F.udtf(returnType="path string, n long")
    class Paths:
        def eval(self, word: int, count: int):
            for i, name in enumerate(names):
                if word >> i & 1:
                    yield name, count

    assert len(names) <= presence.WORD
    spark.udtf.register("paths_of", Paths)
    gather.presence_counts(df, n).createOrReplaceTempView("counted_posts")
    return spark.sql("select p.path, sum(p.n) as n from counted_posts, lateral paths_of(w0, n) p group by p.path")


@query("select user_id, count(*) as runs, cast(sum(n) as bigint) as rows from (select user_id, run, count(*) as n from (select user_id, sum(s) over (partition by user_id order by event_id rows unbounded preceding) as run from (select *, case when lag(event_type) over (partition by user_id order by event_id) = event_type then 0 else 1 end as s from events)) group by all) group by user_id")
def grouped_runs(spark, sf_dir):
    """Run counts of each group by a grouped Arrow function."""

    def count(table):
        import pyarrow as pa

        t = table.sort_by("event_id")
        v = t["event_type"].combine_chunks().dictionary_encode().indices.to_numpy()
        return pa.table({"user_id": t["user_id"][:1], "runs": [int(1 + (np.diff(v) != 0).sum())], "rows": [len(v)]})

    return load(spark, sf_dir, "events").select("user_id", "event_id", "event_type").groupBy("user_id").applyInArrow(count, "user_id long, runs long, rows long")


@query(_codes_sql("post_feed"))
def sql_bucket_of(spark, sf_dir):
    """Routing as a function for SQL users, over packed words."""
    df, tree = _tree(spark, sf_dir, "post_feed")
    s, names = len(tree.nodes.optional), codes(tree)

    @F.pandas_udf("string")
    def bucket_of(w: pd.Series) -> pd.Series:
        return pd.Series([names[int(b)] for b in tree.route(presence.unpack(w.to_numpy()[:, None], s))])

    spark.udf.register("bucket_of", bucket_of)
    df.select(*presence.words(tree.nodes)).createOrReplaceTempView("packed_posts")
    return spark.sql("select bucket_of(w0) as code, count(*) as rows from packed_posts group by bucket_of(w0)")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ingests the star collection with a tree and compares expected and real run boundaries of its buckets."""
    path = scratch(spark, "flagship")
    df = collection(spark, sf_dir, "shop_star")
    report = layout.ingest(df, path, "tree", layout.IngestConfig(psi=10))
    data = spark.read.parquet(f"{path}/data")
    n = report.tree.nodes
    real = measure.run_starts(data, n, ["_pos"]) if "_pos" in data.columns else measure.run_starts(data.withColumn("_pos", F.monotonically_increasing_id()), n, ["_pos"])
    want = measure.expected_boundaries(data, n)
    return real.join(want, ["bucket", "path"]).groupBy("bucket").agg(F.max(real["rows"]).alias("rows"), F.sum("run_starts").alias("run_starts"), F.round(F.sum("expected"), 3).alias("expected"))


QUERIES["flagship"] = flagship
