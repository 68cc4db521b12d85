"""Writers: the tree layouts and the layouts that they are compared with.

Layouts: tree, tree_sorted (routed by the tree, with a sort inside buckets or without), range_sorted (globally range
partitioned and sorted), ordered (the same by the engine's global sort), even_sorted (equal parts, each sorted), even, plain
(as the rows come) and shuffled.
"""

from __future__ import annotations

import json
import time
from contextlib import contextmanager
from dataclasses import dataclass, field, replace

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from structpack.functions.presence import WORD, words
from structpack.nodes import SchemaNodes, dotted
from structpack.operators import gather
from structpack.plans import ordering, planner
from structpack.plans.catalog import PresenceCatalog
from structpack.plans.tree import FanOut, Tree


MANIFEST = "bucket int, rows long, present_paths array<string>, all_present_paths array<string>"


def literal(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    """A small table made in one task of the engine's own, without a Python worker."""
    names = [x.split()[0] for x in schema.split(", ")]
    text = json.dumps([dict(zip(names, r)) for r in rows])
    return spark.range(1, numPartitions=1).select(F.inline(F.from_json(F.lit(text), f"array<struct<{', '.join(x.replace(' ', ':', 1) for x in schema.split(', '))}>>")))


@dataclass(frozen=True)
class IngestConfig:
    psi: int = 150
    min_share: float = 0.5
    kind: str = "gini"
    value_term: str | None = None  # None: "present" where leaves are sketched for a sort anyway, else "leaves"
    weighting: str = "rows"
    stop: str = "size"
    sampler: object = None
    order: str = "none"
    max_keys: int | None = None
    ndv: str | None = "hll"
    rsd: float = 0.05
    mode: str = "place"
    seed: int = 42
    codec: str = "snappy"
    required: frozenset = frozenset()
    max_vectors: int | None = None
    target_bytes: int | None = None
    slots: int | None = None
    max_records: int = 0


@dataclass
class IngestReport:
    layout: str
    psi: int
    path: str
    steps: dict = field(default_factory=dict)
    tree: Tree | None = None
    catalog: PresenceCatalog | None = None

    @property
    def seconds(self) -> float:
        return sum(self.steps.values())


def input_bytes(df: DataFrame) -> int:
    """Bytes of the files that df is read from; of its rows as JSON where it is read from none."""
    files = df.inputFiles()
    if files:
        return df.sparkSession.read.format("binaryFile").load(files).agg(F.sum("length")).first()[0] or 0
    return df.select(F.octet_length(F.to_json(F.struct("*"))).alias("n")).agg(F.sum("n")).first()[0] or 0


def psi_for(df_bytes: int, config: IngestConfig) -> int:
    """At least psi buckets, and enough of them that files stay near target_bytes."""
    return config.psi if not config.target_bytes else max(config.psi, -(-df_bytes // config.target_bytes))


def pack_buckets(sizes: dict[int, int], slots: int) -> dict[int, int]:
    """Bucket to slot, the largest first, each into the slot with the fewest rows so far."""
    import heapq

    heap = [(0, s) for s in range(slots)]
    out = {}
    for b, n in sorted(sizes.items(), key=lambda x: (-x[1], x[0])):
        rows, s = heapq.heappop(heap)
        out[b] = s
        heapq.heappush(heap, (rows + n, s))
    return out


def _writer(df: DataFrame, config: IngestConfig, mode="overwrite"):
    w = df.write.mode(mode).option("compression", config.codec)
    return w.option("maxRecordsPerFile", config.max_records) if config.max_records else w


def routed(df: DataFrame, tree: Tree, cat: PresenceCatalog | None = None, config: IngestConfig = IngestConfig()) -> DataFrame:
    """df with its bucket column, one Spark partition for each bucket (or slot of buckets), sorted inside if asked."""
    out = tree.assign(df)
    buckets = tree.buckets()
    if config.slots:
        slot = pack_buckets({b.id: b.rows for b in buckets}, config.slots)
        to = F.element_at(F.array(*[F.lit(slot[i]) for i in range(len(buckets))]), F.col("bucket") + 1)
        out = out.repartitionById(config.slots, to)
    else:
        out = out.repartitionById(len(buckets), F.col("bucket"))
    # where a task holds several buckets they lead the sort: else the partitioned writer would sort by them and lose the order
    lead = ("bucket",) if config.slots else ()
    if cat is None:
        return out.sortWithinPartitions(*lead) if lead else out
    return ordering.arranged(out, cat, config.order, config.max_keys, lead=lead)


def manifest(df: DataFrame, nodes: SchemaNodes) -> DataFrame:
    """(bucket, rows, present_paths, all_present_paths) of rows with a bucket column, from their packed vectors."""
    packed = words(nodes)
    n = range(len(packed))
    some, every = [F.bit_or(f"w{k}").alias(f"s{k}") for k in n], [F.bit_and(f"w{k}").alias(f"e{k}") for k in n]
    g = df.select("bucket", *packed).groupBy("bucket").agg(F.count("*").alias("rows"), *some, *every)
    names = F.array(*[F.lit(dotted(p)) for p in nodes.optional]).cast("array<string>")
    word = lambda k, i: F.get(F.array(*[f"{k}{j}" for j in n]), (i / WORD).cast("int"))
    held = lambda k: lambda _, i: F.call_function("shiftright", word(k, i), i % WORD).bitwiseAND(F.lit(1).cast("long")) == 1
    pick = lambda k: F.filter(names, held(k))
    return g.select("bucket", "rows", pick("s").alias("present_paths"), pick("e").alias("all_present_paths"))


def planned_manifest(spark: SparkSession, tree: Tree, cat: PresenceCatalog) -> DataFrame:
    """The manifest by the catalog of the very rows that are written, without reading them again.

    Parts of a fan-out share what any of their rows may hold and what all of them hold: more than each part really has, so
    skipping stays right; their row counts are the planned ones.
    """
    names = [dotted(p) for p in tree.nodes.optional]
    shown = {c.id: x.children[0].id for x, _ in tree.walk() if isinstance(x, FanOut) for c in x.children}
    buckets = tree.buckets()
    some, none = np.zeros((len(buckets), len(names)), bool), np.zeros((len(buckets), len(names)), bool)
    for bits, _ in cat.blocks():
        to = tree.route(bits)
        for b in np.unique(to):
            mine = bits[to == b].astype(bool)
            some[b] |= mine.any(0)
            none[b] |= (~mine).any(0)
    pick = lambda flags: [n for n, x in zip(names, flags) if x]
    rows = [(b.id, b.rows, pick(some[k]), pick(some[k] & ~none[k])) for b in buckets for k in [shown.get(b.id, b.id)]]
    return literal(spark, rows, MANIFEST)


def merged_manifest(parts: DataFrame) -> DataFrame:
    """One row a bucket from a manifest that appends or batches have written in several."""
    g = parts.groupBy("bucket").agg(F.sum("rows").alias("rows"), F.flatten(F.collect_list("present_paths")).alias("some"), F.collect_list("all_present_paths").alias("every"))
    every = F.aggregate(F.slice("every", 2, F.greatest(F.size("every") - 1, F.lit(0))), F.element_at("every", 1), lambda a, x: F.array_intersect(a, x))
    return g.select("bucket", "rows", F.array_sort(F.array_distinct("some")).alias("present_paths"), every.alias("all_present_paths"))


def write_tree(df: DataFrame, path: str, tree: Tree, cat: PresenceCatalog | None = None, config: IngestConfig = IngestConfig(), mode="overwrite", planned: bool = False) -> None:
    """Bucket directories, the tree and the manifest below `path`.

    mode="append" adds rows, and manifest rows of their own, to a layout of the same tree. planned: cat is the catalog of the
    very rows of df, so the manifest need not be counted. The manifest comes before the data where it is appended: at no
    time does it promise less than there is.
    """
    spark = df.sparkSession
    if mode == "append" and Tree.load(spark, f"{path}/tree") != tree:
        raise ValueError("rows can only be appended to a layout of the same tree")
    rows = routed(df, tree, cat, config)
    if mode == "append":
        made = planned_manifest(spark, tree, cat) if planned else manifest(tree.assign(df), tree.nodes)
        made.coalesce(1).write.mode("append").parquet(f"{path}/manifest")
    with one_writer(spark, not config.slots):
        _writer(rows, config, mode).partitionBy("bucket").parquet(f"{path}/data")
    if mode == "append":
        return
    tree.save(spark, f"{path}/tree")
    made = planned_manifest(spark, tree, cat) if planned else manifest(spark.read.parquet(f"{path}/data"), tree.nodes)
    made.coalesce(1).write.mode("overwrite").parquet(f"{path}/manifest")


@contextmanager
def one_writer(spark: SparkSession, on: bool):
    """Lets tasks that hold one bucket each write it as it comes: the partitioned writer would else sort rows by bucket."""
    name = "spark.sql.maxConcurrentOutputFileWriters"
    old = spark.conf.get(name)
    if on:
        spark.conf.set(name, "8")
    try:
        yield
    finally:
        spark.conf.set(name, old)


def order_of(config: IngestConfig) -> str:
    return config.order if config.order != "none" else "increasing_cardinality"


def keys_of(cat: PresenceCatalog, config: IngestConfig):
    return ordering.columns(cat, order_of(config), config.max_keys)


def even(df: DataFrame, psi: int) -> DataFrame:
    return df.repartition(psi)


def even_sorted(df: DataFrame, cat: PresenceCatalog, config: IngestConfig) -> DataFrame:
    return ordering.arranged(df.repartition(config.psi), cat, order_of(config), config.max_keys)


def range_sorted(df: DataFrame, cat: PresenceCatalog, config: IngestConfig) -> DataFrame:
    return ordering.arranged(df, cat, order_of(config), config.max_keys, ranges=config.psi)


def ordered(df: DataFrame, cat: PresenceCatalog, config: IngestConfig) -> DataFrame:
    """The global sort by the engine's own operator; it cuts ranges into as many parts as shuffles have."""
    return df.orderBy(*keys_of(cat, config))


def shuffled(df: DataFrame, key: list[str], seed: int = 42, parts: int | None = None) -> DataFrame:
    """Rows in an order that any engine can repeat: by the MD5 of a key."""
    h = F.md5(F.concat_ws("|", F.lit(str(seed)), *[F.col(k).cast("string") for k in key]))
    return df.withColumn("_h", h).repartitionByRange(parts or 8, "_h").sortWithinPartitions("_h").drop("_h")


def ingest(df: DataFrame, path: str, layout: str, config: IngestConfig = IngestConfig(), key: list[str] | None = None) -> IngestReport:
    """Writes df in a layout and says how long each step took: gather, induce, order, execute."""
    spark: SparkSession = df.sparkSession
    if config.target_bytes:
        config = replace(config, psi=psi_for(input_bytes(df), config))
    report = IngestReport(layout, config.psi, path)
    clock = time.perf_counter

    def timed(step: str, f):
        t = clock()
        out = f()
        report.steps[step] = report.steps.get(step, 0.0) + clock() - t
        return out

    coalesce, shuffles = (spark.conf.get(c) for c in ("spark.sql.adaptive.coalescePartitions.enabled", "spark.sql.shuffle.partitions"))
    if layout == "ordered":
        spark.conf.set("spark.sql.shuffle.partitions", str(config.psi))
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")  # psi parts stay psi parts
    try:
        if layout in ("tree", "tree_sorted"):
            config = replace(config, order="none" if layout == "tree" else config.order if config.order != "none" else "increasing_cardinality")
            nodes = SchemaNodes.from_struct(df.schema, config.required)
            term = config.value_term or ("leaves" if config.order == "none" else "present")
            sketched = config.order != "none" or term in ("present", "share", "all")
            cat = timed("gather", lambda: gather.build(df, nodes, config.sampler, config.ndv if sketched else None, config.rsd, config.max_vectors))
            tree = timed("induce", lambda: planner.induce(cat, config.psi, config.min_share, config.kind, term, config.weighting, config.stop, mode=config.mode, seed=config.seed))
            timed("order", lambda: ordering.columns(cat, config.order, config.max_keys))
            whole = config.sampler is None and config.max_vectors is None
            timed("execute", lambda: write_tree(df, path, tree, cat, config, planned=whole))
            report.tree, report.catalog = tree, cat
        elif layout in ("even_sorted", "range_sorted", "ordered"):
            nodes = SchemaNodes.from_struct(df.schema, config.required)
            cat = timed("gather", lambda: gather.build(df, nodes, config.sampler, config.ndv or "hll", config.rsd, config.max_vectors))
            timed("order", lambda: keys_of(cat, config))
            cut = {"even_sorted": even_sorted, "range_sorted": range_sorted, "ordered": ordered}[layout]
            timed("execute", lambda: _writer(cut(df, cat, config), config).parquet(f"{path}/data"))
            report.catalog = cat
        else:
            rows = {"plain": lambda: df, "even": lambda: even(df, config.psi), "shuffled": lambda: shuffled(df, key or df.columns[:1], config.seed)}[layout]()
            timed("execute", lambda: _writer(rows, config).parquet(f"{path}/data"))
    finally:
        spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", coalesce)
        spark.conf.set("spark.sql.shuffle.partitions", shuffles)
    return report


