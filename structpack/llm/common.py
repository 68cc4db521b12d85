"""What the operators of this subpackage share: table loading, lineage cuts and set arithmetic on arrays."""

from __future__ import annotations

import re
import tempfile
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def by_place(docs: DataFrame, **roles: str) -> tuple[DataFrame, Callable[..., DataFrame]]:
    """docs with all columns renamed: one that plays a role by the role, the others c0, c1, ... by place; and what gives them
    their old names back. So no name of docs, in whatever case and however often it occurs, meets a helper column.

    The way back takes named columns to add; a column of docs that has the name of one of them is replaced by it. Of several
    columns of a role's name the first plays the role.
    """
    old = docs.columns
    at = {old.index(name): role for role, name in roles.items()}
    new = [at.get(i, f"c{i}") for i in range(len(old))]

    def back(df: DataFrame, **added) -> DataFrame:
        kept = [(o, n) for o, n in zip(old, new) if o not in added]
        return df.select(*[n for _, n in kept], *added.values()).toDF(*[o for o, _ in kept], *added)

    return docs.toDF(*new), back


def with_lengths(docs: DataFrame, text="text", length="n_chars") -> DataFrame:
    """docs with the lengths of their texts, where docs has a column for them."""
    if length not in docs.columns:
        return docs
    placed, back = by_place(docs, text=text, n=length)
    return back(placed.withColumn("n", F.length("text").cast("long")))


def sql_type(df: DataFrame, column: str) -> str:
    """The type of a column as it is written in schemas: ids keep whatever type they have."""
    return next(f.dataType.simpleString() for f in df.schema if f.name == column)


def shared_dir(spark: SparkSession) -> str:
    """The folder that every executor can reach. Only a session on one machine may name none: it gets a temporary one."""
    sc = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if named:
        return named.rstrip("/")
    if not re.match(r"local(\[[^]]*\])?$", sc.master):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    sc.setCheckpointDir(tempfile.mkdtemp(prefix="structpack_"))
    return sc.getCheckpointDir().rstrip("/")


def cut(df: DataFrame) -> DataFrame:
    """Writes df to the reliable checkpoint folder and returns what reads it back; lost executors lose none of it."""
    folder = shared_dir(df.sparkSession)
    if df.sparkSession.sparkContext.getCheckpointDir() is None:
        df.sparkSession.sparkContext.setCheckpointDir(folder)
    return df.checkpoint(eager=True)


def text_key(text) -> "F.Column":
    """A 64-bit content key; NULL and empty texts get keys of their own."""
    return F.xxhash64(F.coalesce(text, F.lit("")), text.isNull())


def ragged(starts: np.ndarray, stops: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All (row, position) with starts[row] <= position < stops[row], without a Python loop."""
    n = stops - starts
    row = np.repeat(np.arange(len(n)), n)
    first = np.repeat(starts - np.concatenate(([0], np.cumsum(n)[:-1])), n) if len(n) else starts
    return row, np.arange(len(row)) + first


def ragged_chunks(starts: np.ndarray, stops: np.ndarray, most: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """ragged() in pieces of at most `most` pairs; a row longer than that comes in several pieces."""
    done = np.cumsum(stops - starts)
    total = int(done[-1]) if len(done) else 0
    for low in range(0, total, most):
        high = min(low + most, total)
        i, j = int(np.searchsorted(done, low, side="right")), int(np.searchsorted(done, high, side="left")) + 1
        a, b = starts[i:j].copy(), stops[i:j].copy()
        a[0] = b[0] - (done[i] - low)
        b[-1] -= done[j - 1] - high
        row, at = ragged(a, b)
        yield row + i, at


def components(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """Smallest index of each node's connected component, for edges (a, b) over n nodes."""
    label = np.arange(n)
    while True:
        x, y = label[a], label[b]
        low, high = np.minimum(x, y), np.maximum(x, y)
        if (low == high).all():
            return label
        np.minimum.at(label, high, low)
        while (label != (jumped := label[label])).any():
            label = jumped


def batches_table(batches: Iterator[pa.RecordBatch]) -> pa.Table | None:
    got = [b for b in batches if b.num_rows]
    return pa.Table.from_batches(got) if got else None
