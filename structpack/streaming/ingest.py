"""Micro-batch ingest with a frozen tree and exactly-once batches; drift monitors over the stream.

Late rows beyond a watermark leave the monitors, never the stored data.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.query import StreamingQuery
from pyspark.sql.window import Window as W

from structpack.functions.presence import words
from structpack.nodes import SchemaNodes
from structpack.operators import gather, layout, reader
from structpack.plans import planner, skipping
from structpack.plans.tree import Tree
from structpack.session import scratch
from structpack.sources.tables import load

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def register(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return register


def start(stream: DataFrame, path: str, tree: Tree, config: layout.IngestConfig = layout.IngestConfig(), trigger: dict | None = None) -> StreamingQuery:
    """Every micro-batch goes into the tree's buckets below a directory of its own; a batch that is repeated replaces itself.

    Its manifest is written first, so that readers that skip by manifests never miss rows.
    """

    def write(batch: DataFrame, batch_id: int) -> None:
        made = layout.manifest(tree.assign(batch), tree.nodes)
        made.coalesce(1).write.mode("overwrite").parquet(f"{path}/manifest/batch={batch_id}")
        with layout.one_writer(batch.sparkSession, not config.slots):
            layout.routed(batch, tree, None, config).write.mode("overwrite").partitionBy("bucket").parquet(f"{path}/data/batch={batch_id}")

    tree.save(stream.sparkSession, f"{path}/tree")
    return stream.writeStream.foreachBatch(write).option("checkpointLocation", f"{path}/progress").trigger(**(trigger or {"availableNow": True})).start()


def windowed_vectors(stream: DataFrame, nodes: SchemaNodes, time: str, width: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Counts of presence vectors in event-time windows."""
    t = stream.withColumn("_t", F.col(time).cast("timestamp")).withWatermark("_t", late)
    cols = words(nodes)
    return t.select("_t", *cols).groupBy(F.window("_t", width), *[f"w{k}" for k in range(len(cols))]).count()


def running_catalog(stream: DataFrame, nodes: SchemaNodes) -> DataFrame:
    """(w0.., n): the stream's vectors so far. State is a count for each vector, kept and updated by the engine's own store."""
    cols = words(nodes)
    return stream.select(*cols).groupBy(*[f"w{k}" for k in range(len(cols))]).agg(F.count("*").alias("n"))


def drift(now: DataFrame, base: DataFrame, limit: float = 0.2) -> DataFrame:
    """(rows, drift, replan): how far the shares of vectors are from those that a tree was made for, both as (w0.., n)."""
    keys = [c for c in base.columns if c != "n"]
    share = lambda df, name: df.select(*keys, (F.col("n") / F.sum("n").over(W.partitionBy(F.lit(0)))).alias(name), F.col("n").alias(f"{name}_n"))
    both = share(now, "own").join(share(base, "was"), keys, "full_outer").na.fill(0)
    out = both.agg(F.sum("own_n").alias("rows"), F.round(F.sum(F.abs(F.col("own") - F.col("was"))), 6).alias("drift"))
    return out.select("rows", "drift", (F.col("drift") > limit).alias("replan"))


def _events(spark: SparkSession, sf_dir: str) -> tuple[str, DataFrame]:
    """The table of events as a folder of several files, and as a table."""
    e = load(spark, sf_dir, "events")
    e.repartition(4, "user_id").write.parquet(path := scratch(spark, "arriving"))
    return path, e


def _stream(spark: SparkSession, path: str, schema) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 2).parquet(path)


def _typed(df: DataFrame) -> DataFrame:
    """Events as documents with one optional object for each type."""
    kinds = ("click", "error", "purchase", "signup", "view")
    return df.select("event_id", "ts", "user_id", *[F.when(F.col("event_type") == k, F.struct("value")).alias(k) for k in kinds])


@query("select event_type, count(*) as n, round(sum(value), 2) as value from events group by 1")
def stream_ingest_equals_batch(spark, sf_dir):
    """A table streamed into tree buckets, read back."""
    arriving, e = _events(spark, sf_dir)
    docs = _typed(e)
    nodes = SchemaNodes.from_struct(docs.schema)
    tree = planner.induce(gather.build(docs, nodes, ndv=None), 8, value_term="none")
    path = scratch(spark, "streamed")
    start(_typed(_stream(spark, arriving, e.schema)), path, tree).awaitTermination()
    back = spark.read.parquet(f"{path}/data")
    kinds = ("click", "error", "purchase", "signup", "view")
    kind = F.coalesce(*[F.when(F.col(k).isNotNull(), F.lit(k)) for k in kinds])
    value = F.coalesce(*[F.col(f"{k}.value") for k in kinds])
    return back.groupBy(kind.alias("event_type")).agg(F.count("*").alias("n"), F.round(F.sum(value), 2).alias("value"))


def _to_table(df: DataFrame, spark: SparkSession, sf_dir: str, mode: str) -> DataFrame:
    """Runs a streaming query to its end and reads what it wrote."""
    out, name = scratch(spark, "sink"), scratch(spark, "progress")

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={batch_id}")

    df.writeStream.foreachBatch(write).outputMode(mode).option("checkpointLocation", name).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(out)


@query("select start, event_type, max(n) as n from (select date_trunc('hour', ts) as start, event_type, count(*) as n from events group by all) group by all")
def stream_window_counts(spark, sf_dir):
    """Hourly counts of structures, updated with each micro-batch; the last word of each window is its count."""
    arriving, e = _events(spark, sf_dir)
    t = _stream(spark, arriving, e.schema).withColumn("t", F.col("ts").cast("timestamp")).withWatermark("t", "3650 days")
    counts = t.groupBy(F.window("t", "1 hour").alias("w"), "event_type").count()
    got = _to_table(counts, spark, sf_dir, "update")
    return got.groupBy(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type").agg(F.max("count").alias("n"))


@query("select count(*) as n, count(distinct event_id) as ids from events")
def stream_dedup(spark, sf_dir):
    """Events that arrive twice are stored once."""
    arriving, e = _events(spark, sf_dir)
    e.write.mode("append").parquet(arriving)
    t = _stream(spark, arriving, e.schema).withColumn("t", F.col("ts").cast("timestamp")).withWatermark("t", "3650 days").dropDuplicatesWithinWatermark(["event_id"])
    return _to_table(t, spark, sf_dir, "append").agg(F.count("*").alias("n"), F.count_distinct("event_id").alias("ids"))


@query("select c_mktsegment, count(*) as n from events join customer on c_custkey = user_id group by 1")
def stream_static_join(spark, sf_dir):
    arriving, e = _events(spark, sf_dir)
    cust = load(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
    joined = _stream(spark, arriving, e.schema).join(cust, F.col("user_id") == F.col("c_custkey"))
    return _to_table(joined, spark, sf_dir, "append").groupBy("c_mktsegment").agg(F.count("*").alias("n"))


@query("select v.event_type as kind, count(*) as n from events p join events v on v.user_id = p.user_id and p.event_type = 'purchase' and v.event_type <> 'purchase' and v.ts >= p.ts and v.ts < p.ts + interval 6 hour group by 1")
def stream_stream_join(spark, sf_dir):
    """Events within six hours after a purchase of the same user, as an interval join of two streams."""
    arriving, e = _events(spark, sf_dir)

    def side(kind: str, p: str):
        s = _stream(spark, arriving, e.schema).filter(kind)
        return s.select(F.col("user_id").alias(f"{p}_user"), F.col("event_type").alias(f"{p}_type"), F.col("ts").cast("timestamp").alias(f"{p}_t")).withWatermark(f"{p}_t", "3650 days")

    cond = F.expr("v_user = p_user and v_t >= p_t and v_t < p_t + interval 6 hours")
    joined = side("event_type = 'purchase'", "p").join(side("event_type <> 'purchase'", "v"), cond)
    return _to_table(joined, spark, sf_dir, "append").groupBy(F.col("v_type").alias("kind")).agg(F.count("*").alias("n"))


@query("""with k as (select event_type, user_id % 7 > 0 or event_type = 'view' as base from events),
t as (select event_type, count(*) as n, count(*) filter (base) as b from k group by 1), s as (select sum(n) as sn, sum(b) as sb from t)
select cast(sum(n) as bigint) as rows, round(sum(abs(n / sn - b / sb)), 6) as drift, sum(abs(n / sn - b / sb)) > 0.05 as replan from t, s""")
def stream_drift_monitor(spark, sf_dir):
    """A tree made for some of the events, and how far the stream of all is from those after its last batch."""
    arriving, e = _events(spark, sf_dir)
    docs = _typed(e)
    # what tells structures apart here: the kinds of events
    nodes = SchemaNodes.from_struct(docs.drop("event_id", "ts", "user_id").schema)
    base = gather.presence_counts(docs.filter("user_id % 7 > 0 or view is not null"), nodes)
    path, progress = scratch(spark, "counts"), scratch(spark, "progress")

    def keep(batch: DataFrame, batch_id: int) -> None:  # complete mode: each batch brings all vectors
        batch.write.mode("overwrite").parquet(path)

    counts = running_catalog(_typed(_stream(spark, arriving, e.schema)), nodes)
    counts.writeStream.foreachBatch(keep).outputMode("complete").option("checkpointLocation", progress).trigger(availableNow=True).start().awaitTermination()
    return drift(spark.read.parquet(path), base, 0.05)


@query("select event_type, count(*) as n from events where event_type in ('click', 'view') group by 1")
def stream_exact_skipping(spark, sf_dir):
    """A streamed layout read through the manifests that its batches wrote."""
    arriving, e = _events(spark, sf_dir)
    docs = _typed(e)
    nodes = SchemaNodes.from_struct(docs.schema)
    tree = planner.induce(gather.build(docs, nodes, ndv=None), 8, value_term="none")
    path = scratch(spark, "streamed")
    start(_typed(_stream(spark, arriving, e.schema)), path, tree).awaitTermination()
    got = reader.open(spark, path, exact=True).where(skipping.present("click") | skipping.present("view")).to_df()
    return got.groupBy(F.when(F.col("click").isNotNull(), "click").otherwise("view").alias("event_type")).agg(F.count("*").alias("n"))
