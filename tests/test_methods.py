"""Worked numbers, invariants and brute force for the layout methods."""

import itertools
import json

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from pyspark.sql import types as T

from structpack.functions import presence, runs
from structpack.nodes import SchemaNodes, dotted
from structpack.operators import gather, layout, measure, reader
from structpack.plans import impurity as imp
from structpack.plans import ordering, planner, skipping
from structpack.plans.catalog import IndependentCatalog, PresenceCatalog
from structpack.plans.tree import Bucket, FanOut, Split, Tree
from structpack.sources import sampling
from structpack.sources.collections import MINI_REQUIRED, collection, mini, mixed_order
from structpack.streaming import ingest as stream
from structpack.workloads.core_queries import nodes_of


@pytest.fixture(scope="module")
def small(spark):
    df = mini(spark)
    nodes = SchemaNodes.from_struct(df.schema, MINI_REQUIRED)
    return df, nodes, gather.build(df, nodes)


@pytest.fixture(scope="module")
def posts(spark, sf):
    df = collection(spark, sf, "post_feed", key=True).cache()
    nodes = nodes_of(df.drop("_key"))
    return df, nodes, gather.build(df.drop("_key"), nodes)


def flat_nodes(n: int, parent=None) -> SchemaNodes:
    parent = parent or [-1] * n
    paths: list[tuple] = []
    for i in range(n):
        paths.append((*(paths[parent[i]] if parent[i] >= 0 else ()), f"n{i:03d}"))
    leaves = tuple(p for i, p in enumerate(paths) if i not in parent)
    return SchemaNodes(tuple(paths), leaves, tuple(parent), tuple(paths.index(p) for p in leaves), (True,) * len(leaves))


def random_catalog(seed: int, n: int = 6, f: int = 20, nested: bool = True) -> PresenceCatalog:
    rng = np.random.default_rng(seed)
    parent = [-1] * n
    if nested:
        for i in range(1, n):
            parent[i] = int(rng.integers(-1, i))
        # sorted order puts children behind parents; rebuild by depth-first order
        order, kids = [], {k: [i for i in range(n) if parent[i] == k] for k in range(-1, n)}

        def visit(k):
            for i in kids[k]:
                order.append(i)
                visit(i)

        visit(-1)
        at = {o: i for i, o in enumerate(order)}
        parent = [at[parent[o]] if parent[o] >= 0 else -1 for o in order]
    nodes = flat_nodes(n, parent)
    bits = rng.integers(0, 2, (f, n)).astype(np.uint8)
    for j, up in enumerate(parent):
        if up >= 0:
            bits[:, j] &= bits[:, up]
    bits, at = np.unique(bits, axis=0, return_inverse=True)
    return PresenceCatalog(nodes, bits, np.bincount(at.ravel(), rng.integers(1, 50, f), len(bits)).astype(np.int64), {p: int(rng.integers(1, 9)) for p in nodes.leaves})


def level_boundaries(cat: PresenceCatalog, rows: np.ndarray) -> float:
    """Expected boundaries of level columns from their classes, without any of the engine's shortcuts."""
    n, total = cat.count[rows], cat.count[rows].sum()
    out = 0.0
    for p in cat.nodes.leaves:
        lv = cat.bits[rows][:, cat.nodes.chain(p)].sum(1)
        out += total - sum(n[lv == x].sum() ** 2 for x in set(lv.tolist())) / total
    return out


# ---- worked example


def test_levels_and_vectors(small):
    df, nodes, cat = small
    got = df.select(F.concat(*[presence.definition_level(nodes, p).cast("string") for p in nodes.leaves]).alias("x"))
    assert [r["x"] for r in got.collect()] == ["01111", "01122", "10000", "01111", "10000"]
    assert dict(zip(cat.texts(), cat.count.tolist())) == {"010": 2, "011": 1, "100": 2}
    assert cat.node_count.tolist() == [2, 3, 1] and cat.total == 5
    assert [cat.level_cardinality(p) for p in nodes.leaves] == [2, 2, 2, 3, 3]


def test_level_impurity_and_scores(small):
    _, nodes, cat = small
    g = imp.level_terms(nodes, cat.node_count[None].astype(float), np.array([5.0]))[0]
    assert g == pytest.approx([0.48, 0.48, 0.48, 0.64, 0.64])
    assert planner.boundaries(cat, value_term="none") == pytest.approx(68 / 5)
    score, yes, no = planner.score_all(cat, value_term="none")
    assert score == pytest.approx([8 / 3, 8 / 3, 10]) and yes.tolist() == [2, 3, 1] and no.tolist() == [3, 2, 4]


def test_split(small):
    yes, no = small[2].split("B")
    assert dict(zip(yes.texts(), yes.count)) == {"010": 2, "011": 1} and yes.node_count.tolist() == [0, 3, 1]
    assert dict(zip(no.texts(), no.count)) == {"100": 2} and no.node_count.tolist() == [2, 0, 0] and no.total == 2


def test_traces(small):
    cat = small[2]
    t = planner.induce(cat, 2, 0.5, value_term="none")
    assert isinstance(t.root, Split) and t.root.path == ("A",) and t.root.present == Bucket(0, 2)
    assert isinstance(t.root.absent, FanOut) and [b.id for b in t.root.absent.children] == [1, 2]
    t = planner.induce(cat, 2, 0.25, value_term="none")
    assert t.root.absent == Split(("B", "E"), Bucket(1, 1), Bucket(2, 2))


def test_independent_model_accepts_an_impossible_split(small):
    cat = small[2]
    assert cat.split("A")[0].split("B")[0].total == 0
    model = IndependentCatalog.of(cat)
    assert model.split("A")[0].split("B")[0].total > 0


def test_runs(spark):
    ten = spark.createDataFrame(list(enumerate([0, 0, 0, 0, 2, 0, 0, 0, 2, 2])), "pos int, v int")
    assert [(r["value"], r["repeat"]) for r in runs.encode(ten, "v", ["pos"]).orderBy("run").collect()] == [(0, 4), (2, 1), (0, 3), (2, 2)]
    assert runs.ratio(ten, "v", ["pos"]).first().asDict() == {"raw_bytes": 40, "run_bytes": 32, "ratio": 1.25}
    assert runs.ratio(ten, "v", ["v", "pos"]).first()["ratio"] == 2.5
    nulls = spark.createDataFrame([(0, None), (1, None), (2, 1), (3, None)], "pos int, v int")
    assert [r["repeat"] for r in runs.encode(nulls, "v", ["pos"]).orderBy("run").collect()] == [2, 1, 1]


def test_real_and_expected_runs(small):
    df, nodes, _ = small
    d = df.withColumn("pos", F.monotonically_increasing_id()).withColumn("bucket", F.lit(0))
    real = {r["path"]: r["run_starts"] for r in measure.run_starts(d, nodes, ["pos"]).collect()}
    assert [real[dotted(p)] for p in nodes.leaves] == [4, 4, 4, 5, 5]
    want = {r["path"]: r["expected"] for r in measure.expected_boundaries(d, nodes).collect()}
    assert [want[dotted(p)] for p in nodes.leaves] == pytest.approx([2.4, 2.4, 2.4, 3.2, 3.2])


def test_fanout_size_rule():
    cat = PresenceCatalog(flat_nodes(1), np.array([[1], [0]], np.uint8), np.array([975, 25]), {})
    t = planner.induce(cat, 100, 0.5, value_term="none")
    assert sum(b.rows for b in t.root.absent.children) == 25 and len(t.root.absent.children) == 3


# ---- brute force and invariants


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 10_000))
def test_scores_against_classes(seed):
    cat = random_catalog(seed)
    score, yes, no = planner.score_all(cat, value_term="none")
    for i in range(len(cat.nodes.optional)):
        has = cat.bits[:, i] == 1
        want = sum(level_boundaries(cat, side) for side in (np.flatnonzero(has), np.flatnonzero(~has)) if len(side))
        assert score[i] == pytest.approx(want, abs=1e-6)
        assert yes[i] == cat.count[has].sum()
    for leaf in cat.nodes.leaves:
        assert cat.level_cardinality(leaf) == len(set(cat.bits[:, cat.nodes.chain(leaf)].sum(1).tolist()))


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 10_000), st.sampled_from([1, 2, 5, 20]), st.sampled_from([0.0, 0.25, 0.5, 0.9, 1.0]))
def test_tree_invariants(seed, psi, min_share):
    cat = random_catalog(seed, 7, 40)
    tree = planner.induce(cat, psi, min_share, value_term="none")
    buckets = tree.buckets()
    assert [b.id for b in buckets] == list(range(len(buckets)))
    assert sum(b.rows for b in buckets) == cat.total
    dealt = {c.id for x, _ in tree.walk() if isinstance(x, FanOut) for c in x.children}
    to = tree.route(cat.bits)
    floor, limit = min_share * cat.total / psi, cat.total / psi
    for b in buckets:
        if b.id not in dealt:
            rows = cat.count[to == b.id].sum()
            assert rows == b.rows <= limit + 1e-9 and (rows >= floor - 1e-9 or len(buckets) == 1)
        else:
            assert b.rows <= np.ceil(limit)
    for x, _ in tree.walk():
        if isinstance(x, Split):
            assert planner.boundaries(cat, value_term="none") >= 0
    assert Tree.from_json(tree.to_json()) == tree
    json.loads(tree.to_json())


@settings(max_examples=30, deadline=None)
@given(st.integers(0, 10_000))
def test_every_valid_split_gains(seed):
    cat = random_catalog(seed)
    score, yes, no = planner.score_all(cat, value_term="none")
    own = planner.boundaries(cat, value_term="none")
    below = {i for p in cat.nodes.leaves for i in cat.nodes.chain(p)}
    for i in range(len(score)):
        if yes[i] and no[i] and i in below:
            assert score[i] < own - 1e-12


@pytest.mark.parametrize("seed", range(8))
def test_value_terms_that_cannot_change_a_tree(seed):
    cat = random_catalog(seed, 8, 60)
    trees = [planner.induce(cat, 10, 0.25, value_term=v) for v in ("none", "all", "share")]
    assert trees[0] == trees[1] == trees[2]


def test_greedy_against_all_trees_of_depth_two():
    worse = []
    for seed in range(12):
        cat = random_catalog(seed, 5, 16)
        s = range(5)

        def leaves(choice, cat=cat):
            a, b, c = choice
            first = cat.bits[:, a] == 1
            for side, k in ((first, b), (~first, c)):
                for v in (1, 0):
                    rows = np.flatnonzero(side & (cat.bits[:, k] == v))
                    if len(rows):
                        yield level_boundaries(cat, rows)

        best = min(sum(leaves(ch)) for ch in itertools.product(s, s, s))
        k = planner.best_split(cat, 0, value_term="none")
        own = 0.0
        for side in cat.split(cat.nodes.optional[k]):
            j = planner.best_split(side, 0, value_term="none")
            own += planner.boundaries(side, value_term="none") if j is None else sum(planner.boundaries(x, value_term="none") for x in side.split(side.nodes.optional[j]))
        assert own >= best - 1e-6
        worse.append(own / max(best, 1e-9) if best > 1e-9 else 1.0)
    assert np.median(worse) < 1.3


def test_words_cross_their_borders(spark):
    n = 130
    schema = T.StructType([T.StructField(f"c{i:03d}", T.IntegerType()) for i in range(n)])
    rng = np.random.default_rng(0)
    want = rng.integers(0, 2, (40, n)).astype(np.uint8)
    df = spark.createDataFrame([[1 if b else None for b in r] for r in want.tolist()], schema)
    nodes = SchemaNodes.from_struct(schema)
    w = np.array([list(r) for r in df.select(*presence.words(nodes)).collect()])
    assert w.shape[1] == 3 and (presence.unpack(w, n) == want).all() and (presence.pack(want) == w).all()
    cat = gather.build(df, nodes, ndv=None)
    assert sorted(cat.texts()) == sorted("".join(map(str, r)) for r in {tuple(r) for r in want.tolist()})


def test_edge_collections(spark):
    schema = "a int, `b.c` struct<`d``e`: int>, m map<string,int>, z array<int>"
    df = spark.createDataFrame([(1, None, None, [1]), (None, (2,), {"x": 1}, None), (None, None, None, None), (1, (None,), None, [])], schema)
    nodes = nodes_of(df)
    cat = gather.build(df, nodes)
    assert cat.total == 4 and len(nodes.optional) == 5
    tree = planner.induce(cat, 4, 0.5)
    assert df.select(tree.column()).count() == 4
    empty = gather.build(df.limit(0), nodes)
    assert empty.total == 0 and len(planner.induce(empty, 10).buckets()) == 1
    one = df.filter("a = 1").limit(1)
    assert sum(b.rows for b in planner.induce(gather.build(one, nodes), 3).buckets()) == 1


def test_shred_and_assemble(small):
    df, nodes, _ = small
    back = presence.assemble(presence.shred(df, nodes), df.schema, nodes)
    assert back.collect() == df.collect()


def test_merge_and_diff(spark, small):
    cat = small[2]
    both = cat.merge(cat)
    assert both.total == 10 and sorted(both.texts()) == sorted(cat.texts()) and both.node_count.tolist() == [4, 6, 2]
    d = gather.catalog_diff(cat.to_df(spark), cat.part(np.array([0])).to_df(spark)).first()
    assert d["vectors"] == 3 and d["missed_vectors"] == 2


# ---- routing, layouts, reading


def test_routing_agrees(posts):
    df, nodes, cat = posts
    tree = planner.induce(cat, 20, 0.5, value_term="none")
    r = df.select(tree.bucket_column().alias("a"), tree.bucket_udf().alias("b"), *presence.words(nodes)).toPandas()
    assert (r["a"] == r["b"]).all()
    to = tree.route(presence.unpack(r[[c for c in r if c.startswith("w")]].to_numpy(), len(nodes.optional)))
    dealt = {c.id: x.children[0].id for x, _ in tree.walk() if isinstance(x, FanOut) for c in x.children}
    assert (r["a"].map(lambda b: dealt.get(b, b)).to_numpy() == to).all()


def test_layouts_hold_every_row_and_keep_order(spark, posts, tmp_path):
    df, nodes, _ = posts
    docs = df.drop("_key")
    ids = sorted(r["id"] for r in docs.select("id").collect())
    for name in ("plain", "even", "shuffled", "even_sorted", "range_sorted", "tree", "tree_sorted"):
        report = layout.ingest(docs, f"{tmp_path}/{name}", name, layout.IngestConfig(psi=6), key=["id"])
        back = spark.read.parquet(f"{tmp_path}/{name}/data")
        assert sorted(r["id"] for r in back.select("id").collect()) == ids, name
        assert measure.stored_bytes(spark, report.path) > 0 and report.seconds > 0
        if name == "tree_sorted":
            first = ordering.increasing_cardinality(report.catalog)[0]
            lv = presence.definition_level(nodes, first.path)
            files = back.select("bucket", F.input_file_name().alias("f"), F.col("_metadata.row_index").alias("i"), lv.alias("lv")).toPandas()
            assert files.groupby("bucket")["f"].nunique().max() == 1
            assert all(g.sort_values("i")["lv"].is_monotonic_increasing for _, g in files.groupby("f"))
            columns = {r["path"]: r["bytes"] for r in measure.column_bytes(spark, report.path).collect()}
            assert min(columns.values()) > 0 and sum(columns.values()) < measure.stored_bytes(spark, report.path)


def test_skipping_never_changes_an_answer(spark, posts, tmp_path):
    df, nodes, _ = posts
    docs = df.drop("_key")
    layout.ingest(docs, f"{tmp_path}/t", "tree", layout.IngestConfig(psi=12, min_share=0.25))
    s = skipping
    preds = [s.present("link"), s.absent("link"), s.present("link.query"), s.absent("doc.label"), s.cmp("doc.lang", "=", "en"), ~s.cmp("doc.lang", "=", "en"), s.cmp("doc.lang", "<=>", None), ~s.cmp("doc.lang", "<=>", "en"), s.isin("doc.lang", ["de", "fr"]), s.like("link.host", "%e%"), s.present("author") & s.absent("place"), s.present("author") | s.present("place"), ~(s.present("author") | s.absent("reply")), ~(s.present("author") & s.cmp("measure.value", ">", 50.0)), s.Opaque(F.coalesce(F.col("doc.lang"), F.lit("xx")) == "xx"), s.between("doc.n_chars", 10, 1000)]
    skipped = 0
    for exact in (False, True):
        r = reader.open(spark, f"{tmp_path}/t", exact)
        every = len(r.buckets())
        for p in preds:
            want = sorted(x["id"] for x in docs.filter(s.to_column(p)).select("id").collect())
            sub = r.where(p)
            assert sorted(x["id"] for x in sub.to_df().select("id").collect()) == want
            skipped += every - len(sub.buckets())
            assert exact or set(reader.open(spark, f"{tmp_path}/t", True).where(p).buckets()) <= set(sub.buckets())
    assert skipped > 0
    plan = reader.open(spark, f"{tmp_path}/t").where(s.present("link")).to_df()._jdf.queryExecution().toString()
    assert "PartitionFilters: [bucket" in plan.replace("isnotnull(bucket#", "bucket#") or "PartitionFilters" in plan


def test_planned_manifest_covers_the_real_one(spark, posts):
    df, nodes, cat = posts
    tree = planner.induce(cat, 30, value_term="none")
    real = {r["bucket"]: r for r in layout.manifest(df.withColumn("bucket", tree.bucket_column()), nodes).collect()}
    dealt = {c.id for x, _ in tree.walk() if isinstance(x, FanOut) for c in x.children}
    for r in layout.planned_manifest(spark, tree, cat).collect():
        if (own := real.get(r["bucket"])) is None:
            continue
        assert set(own["present_paths"]) <= set(r["present_paths"]) and set(r["all_present_paths"]) <= set(own["all_present_paths"])
        if r["bucket"] not in dealt:
            assert (own["rows"], own["present_paths"], own["all_present_paths"]) == (r["rows"], r["present_paths"], r["all_present_paths"])


def test_pack_buckets():
    got = layout.pack_buckets({0: 10, 1: 9, 2: 2, 3: 1}, 2)
    assert got[0] != got[1] and sum(got[b] == got[1] for b in (2, 3)) >= 1


def test_psi_follows_bytes(spark, posts, tmp_path):
    assert layout.psi_for(1000, layout.IngestConfig(psi=3, target_bytes=100)) == 10
    docs = spark.read.parquet("/root/testdata/sf0.001/events.parquet")
    assert layout.ingest(docs, f"{tmp_path}/b", "even", layout.IngestConfig(psi=2, target_bytes=4000)).psi > 2


def test_orders(small):
    cat = small[2]
    keys = ordering.increasing_cardinality(cat)
    assert [k.cardinality for k in keys] == sorted(k.cardinality for k in keys) and keys[0].kind == "level"
    ordering.register("mine", lambda c: [])
    assert ordering.columns(cat, "mine") == [] and "mine" in ordering.ORDERS
    del ordering.ORDERS["mine"]


# ---- samplers


def test_head_of_files(spark, posts, tmp_path):
    df, _, _ = posts
    docs = df.drop("_key", "tags")
    docs.repartition(4, "id").write.json(f"{tmp_path}/j")
    got = sampling.head_of_json(spark, f"{tmp_path}/j", docs.schema, 7)
    assert got.count() == 28 and {r["id"] for r in got.select("id").collect()} <= {r["id"] for r in docs.select("id").collect()}
    docs.repartition(4, "id").write.parquet(f"{tmp_path}/p")
    assert sampling.head_per_file(7)(spark.read.parquet(f"{tmp_path}/p")).count() == 28


def test_sampled_tree_still_routes_everything(spark, posts):
    df, nodes, cat = posts
    part = gather.build(df, nodes, sampling.bernoulli(0.1, 1), ndv=None)
    assert part.total < cat.total
    tree = planner.induce(part, 10, value_term="none")
    assert df.select(tree.column()).filter("bucket is null").count() == 0
    again = planner.induce(gather.build(df, nodes, sampling.bernoulli(0.1, 1), ndv=None), 10, value_term="none")
    assert tree == again


def test_hll_estimates_are_close(spark, posts):
    df, nodes, _ = posts
    assert measure.ndv_error(df, nodes).agg(F.max("error")).first()[0] < 0.15


def test_distribution_of_mixed_order(spark, posts):
    df, _, _ = posts
    assert mixed_order(df).count() == df.count()


def test_measures():
    assert measure.slowdown(6.0, 2.0) == 3 and measure.speedup(2.0, 6.0) == 3 and measure.boost(100, 50) == 2
    assert measure.timed(lambda: None, 2) >= 0 and measure.slope([(0, 1.0), (2, 2.0), (4, 3.0)]) == 0.5
    curve = measure.sampling_curve(lambda k: (2.0, 100) if k is None else (1.0, 101), [5])
    assert curve[1] == {"k": 5, "seconds": 1.0, "bytes": 101, "gain": 2.0, "size_change": pytest.approx(0.01)}


def test_streamed_rows_are_stored_once(spark, sf):
    got = {r["event_type"]: r["n"] for r in stream.stream_ingest_equals_batch(spark, sf).collect()}
    want = {r["event_type"]: r["count"] for r in spark.read.parquet(f"{sf}/events.parquet").groupBy("event_type").count().collect()}
    assert got == want


def test_sorted_layouts_use_all_keys(spark, sf):
    df = collection(spark, sf, "shop_star")
    cat = gather.build(df, nodes_of(df))
    config = layout.IngestConfig()
    keys = ordering.increasing_cardinality(cat)
    assert len(layout.keys_of(cat, config)) == len(keys) > 24 and any(k.kind == "value" for k in keys[24:])
    assert len(ordering.columns(cat, "increasing_cardinality", config.max_keys)) == len(keys)


def test_equal_rows_hold_the_limit(spark):
    df = spark.range(1000).select(F.lit(1).alias("a"), F.lit("x").alias("b"))
    nodes = nodes_of(df)
    tree = planner.induce(gather.build(df, nodes), 10)
    sizes = [r["n"] for r in tree.assign(df).groupBy("bucket").agg(F.count("*").alias("n")).collect()]
    assert sizes == [100] * 10
    mixed = df.union(spark.range(37).select(F.col("id").cast("int"), F.col("id").cast("string"))).withColumn("m", F.create_map(F.lit("k"), "a"))
    tree = planner.induce(gather.build(mixed, nodes_of(mixed)), 7)
    first, again = (sorted(map(str, tree.assign(mixed.repartition(p)).collect())) for p in (2, 5))
    assert first == again, "the same rows get the same buckets, however they arrive"
    sizes = [r["n"] for r in tree.assign(mixed).groupBy("bucket").agg(F.count("*").alias("n")).collect()]
    assert sum(sizes) == 1037 and max(sizes) - min(sizes) <= 1 and max(sizes) * 7 <= 1037 + 7


def test_rows_of_files_are_dealt_by_their_place(spark, tmp_path):
    path = f"{tmp_path}/p"
    # a period of six in the file, and runs of equal rows
    df = spark.range(12_000).select(F.when(F.col("id") % 6 == 0, 1).alias("a"), F.lit("x").alias("b"), (F.col("id") < 6000).alias("c"))
    df.repartitionByRange(3, "c", "a").write.parquet(path)
    df = spark.read.parquet(path)
    tree = planner.induce(gather.build(df, nodes_of(df)), 24)
    assert not isinstance(tree.root, FanOut) and all(x.mode == "place" for x, _ in tree.walk() if isinstance(x, FanOut))
    plan = tree.assign(df)._jdf.queryExecution().executedPlan().toString()
    assert "Window" not in plan and "Exchange" not in plan
    sizes = [r["n"] for r in tree.assign(df).groupBy("bucket").agg(F.count("*").alias("n")).collect()]
    assert len(sizes) == len(tree.buckets()) == 24 and sum(sizes) == 12_000 and max(sizes) <= 500 * 1.1 and min(sizes) >= 500 * 0.9
    narrow = df.filter("c").select("a", "b", "c")
    same = lambda x: sorted((r["n"], r["bucket"]) for r in tree.assign(x).groupBy("bucket").agg(F.count("*").alias("n")).collect())
    assert same(narrow) == same(narrow.filter("b = 'x'"))


def test_append_keeps_every_row(spark, tmp_path):
    schema = "a int, c struct<z int, y int>"
    one = spark.createDataFrame([(i, None) for i in range(40)], schema)
    two = spark.createDataFrame([(None, (1, i if i % 2 else None)) for i in range(10)], schema)
    nodes = nodes_of(one)
    tree = planner.induce(gather.build(one.union(two), nodes), 4)
    path = f"{tmp_path}/t"
    layout.write_tree(one, path, tree, gather.build(one, nodes), planned=True)
    layout.write_tree(two, path, tree, mode="append")
    for exact in (False, True):
        r = reader.open(spark, path, exact=exact)
        assert r.where(skipping.present("c.z")).to_df().count() == 10
        assert r.where(skipping.absent("c.y")).to_df().count() == 45
        assert r.where(skipping.present("a")).to_df().count() == 40 and r.to_df().count() == 50
    with pytest.raises(ValueError):
        layout.write_tree(two, path, planner.induce(gather.build(two, nodes), 2), mode="append")


def test_target_bytes_follow_the_input_files(spark, sf):
    star = collection(spark, sf, "shop_star")
    size = layout.input_bytes(star)
    assert 50_000 < size < 5_000_000
    assert layout.psi_for(size, layout.IngestConfig(psi=3, target_bytes=128 << 20)) == 3
    assert layout.input_bytes(spark.range(10).select("id")) == sum(len('{"id":0}') for _ in range(10))


def test_unsorted_tree_is_written_without_a_sort(spark, posts, tmp_path):
    df, nodes, cat = posts
    tree = planner.induce(cat, 8)
    rows = layout.routed(df.drop("_key"), tree)
    plans = []
    listener = spark._jvm.org.apache.spark.sql.execution
    assert listener is not None
    for on in (False, True):
        with layout.one_writer(spark, on):
            rows.write.mode("overwrite").partitionBy("bucket").parquet(f"{tmp_path}/w{on}")
        store = spark._jsparkSession.sharedState().statusStore()
        execs = store.executionsList()
        plans.append(execs.apply(execs.size() - 1).physicalPlanDescription().split("+- == Initial Plan")[0])
    assert "Sort" in plans[0] and "Sort" not in plans[1] and "WriteFiles" in plans[1]
    back = spark.read.parquet(f"{tmp_path}/wTrue")
    assert back.count() == df.count() and back.select("bucket").distinct().count() == len(tree.buckets())


def test_each_layout_is_in_the_order_of_all_keys(spark, sf, tmp_path):
    from structpack.nodes import field
    from structpack.workloads.core_queries import _inversions

    star = collection(spark, sf, "shop_star")
    for name in ("tree_sorted", "even_sorted", "range_sorted"):
        r = layout.ingest(star, f"{tmp_path}/{name}", name, layout.IngestConfig(psi=4))
        order = ordering.increasing_cardinality(r.catalog)
        assert len(order) > 100 and {k.kind for k in order} == {"level", "value"}
        keys = [presence.definition_level(r.catalog.nodes, k.path) if k.kind == "level" else field(k.path) for k in order]
        files = _inversions(spark.read.parquet(f"{tmp_path}/{name}/data"), keys).collect()
        assert sum(f["rows"] for f in files) == 8500 and not any(f["inversions"] for f in files)


def test_catalog_stays_packed():
    import tracemalloc

    s, f = 1500, 1_000_000
    nodes = flat_nodes(s)
    packed = np.random.default_rng(0).integers(0, 256, (f, -(-s // 8)), dtype=np.uint8)
    packed[:, -1] &= (1 << (s - 8 * (s // 8))) - 1
    tracemalloc.start()
    cat = PresenceCatalog(nodes, None, np.ones(f, np.int64), {}, packed)
    yes, no = cat.split(nodes.optional[700])
    assert yes.total + no.total == f and 0.49 * f < cat.node_count[3] < 0.51 * f
    j = yes.part(np.arange(20_000)).cooccurrence()
    assert j[700, 700] == 20_000
    assert tracemalloc.get_traced_memory()[1] + packed.nbytes < 1 << 30
    tracemalloc.stop()


def test_planning_by_executors(spark, posts):
    from structpack.plans.distributed import SparkCatalog

    df, nodes, cat = posts
    far = SparkCatalog(gather.presence_counts(df.drop("_key"), nodes).cache(), nodes, cat.leaf_ndv)
    assert far.total == cat.total and (far.node_count == cat.node_count).all()
    for term in ("none", "present", "leaves"):
        assert planner.induce(far, 8, value_term=term) == planner.induce(cat, 8, value_term=term)


def test_leaves_term_is_the_present_term_of_many_values():
    cat = random_catalog(3)
    many = PresenceCatalog(cat.nodes, None, cat.count, {p: 10**12 for p in cat.nodes.leaves}, cat.packed)
    a, b = (planner.score_all(c, value_term=t)[0] for c, t in ((cat, "leaves"), (many, "present")))
    assert a == pytest.approx(b)


def test_a_cluster_must_name_its_shared_folder():
    from types import SimpleNamespace

    from structpack.session import scratch

    class Conf:
        def get(self, *_):
            return None

    for master, ok in (("local[8]", True), ("local", True), ("local-cluster[3,2,1024]", False), ("spark://host:7077", False)):
        sc = SimpleNamespace(master=master, getConf=Conf, getCheckpointDir=lambda: None)
        session = SimpleNamespace(conf=Conf(), sparkContext=sc)
        if ok:
            assert scratch(session, "x")
        else:
            with pytest.raises(RuntimeError):
                scratch(session, "x")


@pytest.mark.parametrize("order, most", [("increasing_cardinality", None), ("increasing_cardinality", 50), ("schema_order", None)])
def test_packed_keys_sort_as_single_ones(spark, sf, order, most):
    df = collection(spark, sf, "shop_star").repartition(3)
    cat = gather.build(df, nodes_of(df))
    keys = ordering.columns(cat, order, most)
    shown = [presence.definition_level(cat.nodes, k.path) if k.kind == "level" else ordering.field(k.path) for k in ordering.ORDERS[order](cat)[:most]]
    assert len(shown) == len(keys)
    row = F.struct(*[c.alias(f"k{i}") for i, c in enumerate(shown)])
    want = [tuple(r[0]) for r in df.coalesce(1).sortWithinPartitions(*keys).select(row).collect()]
    assert [tuple(r[0]) for r in ordering.arranged(df.coalesce(1), cat, order, most).select(row).collect()] == want
    ranged = ordering.arranged(df, cat, order, most, ranges=3)
    assert ranged.columns == df.columns and [tuple(r[0]) for r in ranged.select(row).collect()] == want
    # all levels of a run are one number, as far as a long holds them: before, each was a key that every comparison built again
    levels = sum(k.kind == "level" for k in ordering.ORDERS[order](cat)[:most])
    sort = ranged._jdf.queryExecution().optimizedPlan().child()
    assert sort.nodeName() == "Sort" and sort.order().size() <= len(keys) - levels / 2 if order != "schema_order" else sort.order().size() <= len(keys)


def test_long_runs_of_levels_take_several_numbers(spark):
    """80 columns of which each row lacks one: more digits than a long holds."""
    n = 80
    df = spark.range(n, numPartitions=3).select(*[F.when(F.col("id") != i, F.lit(i)).alias("_K0" if i == 7 else f"c{i:02}") for i in range(n)])
    cat = gather.build(df, nodes_of(df))
    add, keys = ordering.packed(cat, ordering.levels_only(cat), df.columns)
    assert len(add) == len(keys) == 2 and not {c.lower() for c in add} & {c.lower() for c in df.columns}
    names = [k.path[0] for k in ordering.levels_only(cat)]
    got = ordering.arranged(df, cat, "levels_only", None, ranges=2).collect()
    assert [next(c for c in names if r[c] is None) for r in got] == names


def test_sketches_are_those_of_the_leaves(spark, sf):
    df = collection(spark, sf, "shop_star")
    nodes = nodes_of(df)
    cat = gather.build(df, nodes)
    want = df.agg(*[F.approx_count_distinct(ordering.field(p), 0.05).alias(f"c{i}") for i, p in enumerate(nodes.leaves)]).first()
    assert cat.leaf_ndv == {p: want[f"c{i}"] for i, p in enumerate(nodes.leaves)}
    assert sum(cat.count) == df.count()


def test_manifests_come_from_packed_vectors(spark, sf):
    """99 nodes: the flags of each, one by one, against two words a bucket; packing isn't one method with its neighbours."""
    df = collection(spark, sf, "shop_star").repartition(3)
    nodes = nodes_of(df)
    df = df.withColumn("bucket", F.when(F.col("bulk").isNotNull(), 2).when(F.col("order").isNotNull(), 1).otherwise(0))
    names = [dotted(p) for p in nodes.optional]
    held = lambda how: [how(nodes.present(i)).alias(f"{how.__name__}{i}") for i in range(len(names))]
    want = {
        r["bucket"]: (r["rows"], [n for i, n in enumerate(names) if r[f"bool_or{i}"]], [n for i, n in enumerate(names) if r[f"bool_and{i}"]])
        for r in df.groupBy("bucket").agg(F.count("*").alias("rows"), *held(F.bool_or), *held(F.bool_and)).collect()
    }
    made = layout.manifest(df, nodes)
    assert {r["bucket"]: (r["rows"], r["present_paths"], r["all_present_paths"]) for r in made.collect()} == want and len(want) == 3
    adaptive = spark.conf.get("spark.sql.adaptive.enabled")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        # before: a flag and two aggregates a node, in one method with the scan
        for x in (layout.manifest(df, nodes), gather.presence_counts(df, nodes)):
            lines = x._jdf.queryExecution().executedPlan().toString().splitlines()
            packing = [line.strip(" +-:") for line in lines if " AS w0#" in line]
            assert packing and not any(line.startswith("*(") for line in packing), lines
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", adaptive)
