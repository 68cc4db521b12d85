"""Cost and accuracy measures of layouts."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from structpack.functions.presence import definition_level
from structpack.nodes import SchemaNodes, dotted, field
from structpack.plans.tree import Tree


def timed(run: Callable[[], object], reps: int = 3, agg: Callable = statistics.median) -> float:
    """Seconds of a run, over some repetitions."""
    out = []
    for _ in range(reps):
        t = time.perf_counter()
        run()
        out.append(time.perf_counter() - t)
    return agg(out)


def slowdown(seconds: float, plain_seconds: float) -> float:
    return seconds / plain_seconds


def speedup(own_seconds: float, other_seconds: float) -> float:
    return other_seconds / own_seconds


def boost(plain_bytes: int, own_bytes: int) -> float:
    return plain_bytes / own_bytes


def stored_bytes(spark: SparkSession, path: str) -> int:
    """Bytes of all data files below a layout."""
    files = spark.read.format("binaryFile").option("recursiveFileLookup", "true").option("pathGlobFilter", "*.parquet").load(f"{path}/data")
    return files.agg(F.sum("length")).first()[0] or 0


def _footers(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(path, bytes) of each column chunk, from the footers of listed files."""
    import pyarrow.parquet as pq
    from pyarrow import fs as pafs

    for b in batches:
        names, sizes = [], []
        for f in b.column(0).to_pylist():
            fs, at = pafs.FileSystem.from_uri(f) if "://" in f or f.startswith("file:") else (pafs.LocalFileSystem(), f)
            meta = pq.read_metadata(at, filesystem=fs)
            for g in range(meta.num_row_groups):
                for c in range(meta.num_columns):
                    x = meta.row_group(g).column(c)
                    names.append(x.path_in_schema)
                    sizes.append(x.total_compressed_size)
        yield pa.RecordBatch.from_arrays([pa.array(names, pa.string()), pa.array(sizes, pa.int64())], names=["path", "bytes"])


def column_bytes(spark: SparkSession, path: str) -> DataFrame:
    """(path, bytes): compressed bytes of each column over all data files, from footers that executors read."""
    files = spark.read.format("binaryFile").option("recursiveFileLookup", "true").option("pathGlobFilter", "*.parquet").load(f"{path}/data").select("path")
    return files.mapInArrow(_footers, "path string, bytes long").groupBy("path").agg(F.sum("bytes").alias("bytes"))


def levels_frame(df: DataFrame, nodes: SchemaNodes, keep: list[str]) -> DataFrame:
    return df.select(*keep, *[definition_level(nodes, p).alias(f"l{k}") for k, p in enumerate(nodes.leaves)])


def run_starts(df: DataFrame, nodes: SchemaNodes, order: list[str], bucket: str = "bucket") -> DataFrame:
    """(bucket, path, rows, run_starts): true runs of every level column inside buckets in a given order."""
    flat = levels_frame(df, nodes, list(dict.fromkeys([bucket, *order])))
    w = W.partitionBy(bucket).orderBy(*order)
    flags = [F.sum(F.when(F.col(f"l{k}") == F.col(f"p{k}"), 0).otherwise(1)).alias(f"r{k}") for k in range(len(nodes.leaves))]
    lagged = flat.select("*", *[F.lag(f"l{k}").over(w).alias(f"p{k}") for k in range(len(nodes.leaves))])
    g = lagged.groupBy(bucket).agg(F.count("*").alias("rows"), *flags)
    pairs = F.array(*[F.struct(F.lit(dotted(p)).alias("path"), F.col(f"r{k}").alias("run_starts")) for k, p in enumerate(nodes.leaves)])
    return g.select(F.col(bucket).alias("bucket"), "rows", F.explode(pairs).alias("e")).select("bucket", "e.path", "rows", "e.run_starts")


def expected_boundaries(df: DataFrame, nodes: SchemaNodes, bucket: str = "bucket") -> DataFrame:
    """(bucket, path, rows, expected): rows x impurity of every level column, from the buckets' presence counts."""
    counts = df.groupBy(bucket).agg(F.count("*").alias("rows"), *[F.count_if(nodes.present(i)).alias(f"c{i}") for i in range(len(nodes.optional))])

    def gini(k: int):
        chain = nodes.chain(nodes.leaves[k])
        p = [F.lit(1.0), *[F.col(f"c{i}") / F.col("rows") for i in chain]]
        parts = [F.pow(a - b, F.lit(2.0)) for a, b in zip(p, p[1:])]
        return F.lit(1.0) - F.pow(p[-1], F.lit(2.0)) - sum(parts, F.lit(0.0)) if chain else F.lit(0.0)

    pairs = F.array(*[F.struct(F.lit(dotted(p)).alias("path"), (F.col("rows") * gini(k)).alias("expected")) for k, p in enumerate(nodes.leaves)])
    return counts.select(F.col(bucket).alias("bucket"), "rows", F.explode(pairs).alias("e")).select("bucket", "e.path", "rows", "e.expected")


def profile(df: DataFrame, nodes: SchemaNodes) -> DataFrame:
    """(records, columns, vectors, json_bytes) of a collection."""
    from structpack.operators.gather import presence_counts

    v = presence_counts(df, nodes).agg(F.count("*").alias("vectors"), F.sum("n").alias("records"))
    size = df.select(F.octet_length(F.to_json(F.struct(*[F.col(f"`{c}`") for c in df.columns]))).alias("b")).agg(F.sum("b").alias("json_bytes"))
    return v.crossJoin(size).select("records", F.lit(len(nodes.leaves)).cast("long").alias("columns"), "vectors", "json_bytes")


def allocation(df: DataFrame, nodes: SchemaNodes, layout: str, bucket: str = "bucket") -> DataFrame:
    """(layout, path, occurrence_rows, rows_to_read, share): rows of all buckets in which a node occurs at all."""
    flags = [F.count_if(nodes.present(i)).alias(f"c{i}") for i in range(len(nodes.optional))]
    g = df.groupBy(bucket).agg(F.count("*").alias("rows"), *flags)
    pairs = F.array(*[F.struct(F.lit(dotted(p)).alias("path"), F.col(f"c{i}").alias("c")) for i, p in enumerate(nodes.optional)])
    long = g.select("rows", F.explode(pairs).alias("e")).select("rows", "e.path", "e.c")
    total = F.sum("rows")
    read = F.sum(F.when(F.col("c") > 0, F.col("rows")).otherwise(0))
    return long.groupBy("path").agg(F.sum("c").alias("occurrence_rows"), read.alias("rows_to_read"), F.round(read / total, 6).alias("share")).select(F.lit(layout).alias("layout"), "*")


def compare_allocation(a: DataFrame, b: DataFrame) -> DataFrame:
    """(paths, lost, lost_share, best_factor, worst_factor, mean_saved): rows to read under layout a against layout b."""
    x = a.select("path", F.col("rows_to_read").alias("ra"), F.col("share").alias("sa")).join(b.select("path", F.col("rows_to_read").alias("rb"), F.col("share").alias("sb")), "path").filter("ra > 0 and rb > 0")
    lost = F.count_if(F.col("ra") > F.col("rb"))
    return x.agg(F.count("*").alias("paths"), lost.alias("lost"), F.round(lost / F.count("*"), 6).alias("lost_share"), F.round(F.max(F.col("rb") / F.col("ra")), 6).alias("best_factor"), F.round(F.max(F.col("ra") / F.col("rb")), 6).alias("worst_factor"), F.round(F.avg(F.col("sb") - F.col("sa")), 6).alias("mean_saved"))


def bucket_stats(df: DataFrame, bucket: str = "bucket") -> DataFrame:
    """(buckets, largest, smallest, variance) of bucket sizes."""
    g = df.groupBy(bucket).count()
    return g.agg(F.count("*").alias("buckets"), F.max("count").alias("largest"), F.min("count").alias("smallest"), F.round(F.var_pop("count"), 6).alias("variance"))


def fanout_share(tree: Tree) -> float:
    total = sum(b.rows for b in tree.buckets())
    return tree.fanout_rows() / total if total else 0.0


def ndv_error(df: DataFrame, nodes: SchemaNodes, rsd: float = 0.05) -> DataFrame:
    """(path, exact, estimate, error) of every orderable leaf."""
    from structpack.operators.gather import exact_ndv

    leaves = [(p, field(p)) for p, o in zip(nodes.leaves, nodes.orderable) if o]
    near = df.agg(*[F.approx_count_distinct(c, rsd).alias(f"a{k}") for k, (_, c) in enumerate(leaves)]).first()
    rows = [(dotted(p), n, int(near[f"a{k}"]), abs(near[f"a{k}"] - n) / n if n else 0.0) for k, (p, n) in enumerate(exact_ndv(df, leaves).items())]
    return df.sparkSession.createDataFrame(rows, "path string, exact long, estimate long, error double")


def sampling_curve(ingest: Callable[[int | None], tuple[float, int]], ks: list[int]) -> list[dict]:
    """For samples of k rows a file and for none: seconds, bytes and the change of both against no sampling.

    ingest(k) writes a layout from a sample of that size (None: from all rows) and gives its seconds and bytes.
    """
    whole, size = ingest(None)
    out = [{"k": None, "seconds": whole, "bytes": size, "gain": 1.0, "size_change": 0.0}]
    for k in ks:
        t, b = ingest(k)
        out.append({"k": k, "seconds": t, "bytes": b, "gain": whole / t, "size_change": b / size - 1})
    return out


def slope(points: list[tuple[float, float]]) -> float:
    """Least-squares slope of (x, y): seconds a sampled row."""
    n = len(points)
    mx, my = sum(x for x, _ in points) / n, sum(y for _, y in points) / n
    var = sum((x - mx) ** 2 for x, _ in points)
    return sum((x - mx) * (y - my) for x, y in points) / var if var else 0.0
