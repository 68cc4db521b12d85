"""One scan of a collection gives its catalog."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F
from pyspark.sql import types as T

from structpack.functions.presence import words
from structpack.nodes import SchemaNodes, dotted, field
from structpack.plans.catalog import PresenceCatalog

EXACT_AT_ONCE = 16


def _statistic(df: DataFrame, nodes: SchemaNodes):
    """(leaf, column) of all leaves that can be counted."""
    return [(p, field(p)) for p, o in zip(nodes.leaves, nodes.orderable) if o]


def presence_counts(df: DataFrame, nodes: SchemaNodes) -> DataFrame:
    """(w0.., n): distinct packed vectors; map tasks send at most one row for each of theirs."""
    return _counted(df.select(*words(nodes)))


def _counted(packed: DataFrame) -> DataFrame:
    return packed.groupBy(*packed.columns).agg(F.count("*").alias("n"))


def build(df: DataFrame, nodes: SchemaNodes, sampler=None, ndv: str | None = "hll", rsd: float = 0.05, max_vectors: int | None = None) -> PresenceCatalog:
    """The catalog of df or of a sample of it.

    ndv="hll" estimates distinct values of each leaf by sketches observed below the grouping, in the same scan: a task
    that runs twice merges into the same sketch, whereas counts always come from the grouping. "exact" counts them by a
    second, expensive query; None leaves them out and so reads only what tells presence. What reaches the driver is a
    row for each distinct vector; max_vectors keeps the most frequent ones where those are too many.
    """
    df = sampler(df) if sampler else df
    seen: dict = {}
    leaves = _statistic(df, nodes)
    if ndv == "hll" and leaves:
        watch = Observation()
        packed = words(nodes)
        # observed expressions are interpreted: generated code takes leaves out of their structs before
        flat = df.select(*packed, *[c.alias(f"v{k}") for k, (_, c) in enumerate(leaves)])
        seen_by = flat.observe(watch, *[F.approx_count_distinct(f"v{k}", rsd).alias(f"c{k}") for k in range(len(leaves))])
        counts = _counted(seen_by.select(*[f"w{k}" for k in range(len(packed))]))
    else:
        counts = presence_counts(df, nodes)
    if max_vectors:
        counts = counts.orderBy(F.desc("n"), *[c for c in counts.columns if c != "n"]).limit(max_vectors)
    got = counts.toArrow()
    if ndv == "hll" and leaves:
        seen = {p: int(watch.get[f"c{k}"] or 0) for k, (p, _) in enumerate(leaves)} if got.num_rows else {p: 0 for p, _ in leaves}
    elif ndv == "exact" and leaves:
        seen = exact_ndv(df, leaves)
    *keys, n = (c.to_numpy() for c in got.columns)
    w = np.stack(keys, 1)
    order = np.lexsort(w.T[::-1]) if len(w) else np.zeros(0, int)
    return PresenceCatalog.of_words(nodes, w[order], n[order], seen)


def exact_ndv(df: DataFrame, leaves: list) -> dict:
    """Exact distinct values of (path, column), some at a time: each column in one aggregate multiplies the rows by one more."""
    out = {}
    for low in range(0, len(leaves), EXACT_AT_ONCE):
        some = leaves[low : low + EXACT_AT_ONCE]
        row = df.agg(*[F.count_distinct(c).alias(f"c{k}") for k, (_, c) in enumerate(some)]).first()
        out |= {p: int(row[f"c{k}"]) for k, (p, _) in enumerate(some)}
    return out


def catalog_frame(df: DataFrame, nodes: SchemaNodes) -> DataFrame:
    """(vector, n) with the vector as text, all on the executors."""
    packed = presence_counts(df, nodes)
    bits = [F.shiftright(F.col(f"w{i // 63}"), i % 63).bitwiseAND(F.lit(1)).cast("string") for i in range(len(nodes.optional))]
    return packed.select(F.concat(F.lit(""), *bits).alias("vector"), "n")


def node_frame(df: DataFrame, nodes: SchemaNodes) -> DataFrame:
    """(path, rows, prob) of every optional node, from the grouped vectors."""
    packed = presence_counts(df, nodes)
    sums = [F.sum(F.when(F.shiftright(F.col(f"w{i // 63}"), i % 63).bitwiseAND(F.lit(1)) == 1, F.col("n")).otherwise(0)).alias(f"s{i}") for i in range(len(nodes.optional))]
    one = packed.agg(F.sum("n").alias("total"), *sums)
    pairs = F.array(*[F.struct(F.lit(dotted(p)).alias("path"), F.col(f"s{i}").alias("rows")) for i, p in enumerate(nodes.optional)])
    return one.select("total", F.explode(pairs).alias("e")).select("e.path", "e.rows", (F.col("e.rows") / F.col("total")).alias("prob"))


def fold_values(df: DataFrame, nodes: SchemaNodes, values: dict[str, list]) -> tuple[DataFrame, SchemaNodes]:
    """Adds a pseudo node for each listed frequent value of a leaf, so that trees can split on it like on presence."""
    extra = {f"_is_{p.replace('.', '_')}_{k}": F.when(field(tuple(p.split("."))) == v, F.lit(True)) for p, vs in values.items() for k, v in enumerate(vs)}
    out = df.withColumns(extra)
    schema = T.StructType([f for f in out.schema.fields])
    return out, SchemaNodes.from_struct(schema)


def catalog_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """(vectors, missed_vectors, missed_share, l1): how catalog b, of a sample, departs from catalog a."""
    x, y = a.select("vector", F.col("n").alias("x")), b.select("vector", F.col("n").alias("y"))
    both = x.join(y, "vector", "full_outer").na.fill(0, ["x", "y"])
    sums = both.agg(F.sum("x").alias("sx"), F.sum("y").alias("sy"))
    return both.crossJoin(sums).agg(
        F.count_if(F.col("x") > 0).alias("vectors"),
        F.count_if((F.col("x") > 0) & (F.col("y") == 0)).alias("missed_vectors"),
        F.round(F.sum(F.when(F.col("y") == 0, F.col("x")).otherwise(0)) / F.max("sx"), 6).alias("missed_share"),
        F.round(F.sum(F.abs(F.col("x") / F.col("sx") - F.col("y") / F.col("sy"))), 6).alias("l1"),
    )

