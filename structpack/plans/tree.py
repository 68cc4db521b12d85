"""The partitioning tree: routing rule for writers, skip index for readers."""

from __future__ import annotations

import json
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from structpack.functions.presence import unpack, words
from structpack.nodes import Path, SchemaNodes, field


def has_places(df: DataFrame) -> bool:
    """Whether each row knows its own place in a Parquet file: rows of one scan, not of joins or unions."""
    if "_metadata" in df.columns or not hasattr(df, "_jdf") or df._jdf.queryExecution().analyzed().collectLeaves().size() != 1:
        return False
    try:
        return bool(df.select("_metadata.row_index", "_metadata.file_path").schema)
    except AnalysisException:
        return False


@dataclass(frozen=True)
class Bucket:
    id: int
    rows: int = 0


@dataclass(frozen=True)
class Split:
    path: Path
    present: Split | FanOut | Bucket
    absent: Split | FanOut | Bucket


@dataclass(frozen=True)
class FanOut:
    """Rows that no node separates, dealt to several buckets.

    place: in turn, by a row's place in its file, where assign() meets rows of Parquet files; else as rank. The turn starts
    anew by chance every so many rows, so that no period in a file favours a part; a row's part never changes.
    rank: by their rank in an order by content, so parts differ by one row at most, whatever rows repeat; costs one more
    shuffle of these rows (assign() only; a bare column deals by hash). hash: by content; equal rows meet. round_robin: in
    turn, which a repeated task may undo unless its input has a fixed order.
    """

    children: tuple[Bucket, ...]
    mode: str = "place"
    seed: int = 42


@dataclass(frozen=True)
class Tree:
    root: Split | FanOut | Bucket
    nodes: SchemaNodes

    def walk(self) -> Iterator[tuple[Split | FanOut | Bucket, int]]:
        """Every node with its depth, present sides first."""
        stack = [(self.root, 0)]
        while stack:
            x, d = stack.pop()
            yield x, d
            if isinstance(x, Split):
                stack += [(x.absent, d + 1), (x.present, d + 1)]
            elif isinstance(x, FanOut):
                stack += [(c, d + 1) for c in reversed(x.children)]

    def buckets(self) -> list[Bucket]:
        return [x for x, _ in self.walk() if isinstance(x, Bucket)]

    @property
    def used(self) -> list[Path]:
        return sorted({x.path for x, _ in self.walk() if isinstance(x, Split)})

    def fanout_rows(self) -> int:
        return sum(c.rows for x, _ in self.walk() if isinstance(x, FanOut) for c in x.children)

    # ---- routing

    def _deal(self, x: FanOut, keys: list[Column], place: bool = False) -> Column:
        n, base = len(x.children), x.children[0].id
        if place and x.mode == "place":
            row = F.col("_metadata.row_index")
            by = row + F.xxhash64(F.lit(x.seed), F.col("_metadata.file_path"), F.floor(row / n)) % F.lit(1 << 40)
            return (F.lit(base) + F.pmod(by, F.lit(n))).cast("int")
        by = F.monotonically_increasing_id() if x.mode == "round_robin" else F.xxhash64(F.lit(x.seed), F.lit(base), *keys)
        return (F.lit(base) + F.pmod(by, F.lit(n))).cast("int")

    def bucket_column(self, keys: list[Column] | None = None, place: bool = False) -> Column:
        """A row's bucket as nested conditions on the document itself; equal rows get equal buckets on every attempt."""
        keys = keys or [field(p) for p, o in zip(self.nodes.leaves, self.nodes.orderable) if o]

        def build(x) -> Column:
            if isinstance(x, Bucket):
                return F.lit(x.id)
            if isinstance(x, FanOut):
                return self._deal(x, keys, place)
            return F.when(field(x.path).isNotNull(), build(x.present)).otherwise(build(x.absent))

        return build(self.root).cast("int").alias("bucket")

    def assign(self, df: DataFrame, most: int = 256, slices: int = 1024) -> DataFrame:
        """df with its bucket column, fan-outs dealt by place or by rank.

        By rank, rows of a fan-out are cut into slices by a hash of their content. The slices' sizes, a small table, say at which rank
        each begins; ranks inside a slice come from one window. Equal rows may trade ranks without any effect, so a task
        that runs again gives every part the same rows.
        """
        modes = {x.mode for x, _ in self.walk() if isinstance(x, FanOut)}
        place = "place" in modes and has_places(df)
        out = df.withColumn("bucket", self.column(most, place=place))
        fans = {x.children[0].id: len(x.children) for x, _ in self.walk() if isinstance(x, FanOut) and (x.mode == "rank" or x.mode == "place" and not place)}
        if not fans:
            return out
        first = F.element_at(F.create_map(*[F.lit(v) for b, n in fans.items() for k in range(n) for v in (b + k, b)]), F.col("bucket"))
        parts = F.element_at(F.create_map(*[F.lit(v) for kv in fans.items() for v in kv]), F.col("base"))
        keys = [field(p) if o else F.to_json(F.struct(field(p))) for p, o in zip(self.nodes.leaves, self.nodes.orderable)] + words(self.nodes)
        plain = list(out.columns[:-1])
        marked = out.withColumns({"_fan": first, "_h1": F.xxhash64(*keys), "_h2": F.xxhash64(F.lit(1), *keys)})
        rest = marked.filter("_fan is null").select(*[f"`{c}`" for c in plain], "bucket")
        fan = marked.filter("_fan is not null").withColumn("_slice", F.pmod("_h1", F.lit(slices)).cast("int"))
        sizes = fan.groupBy("_fan", "_slice").agg(F.count("*").alias("n"))
        whole = W.partitionBy("base")
        begins = sizes.select(F.col("_fan").alias("base"), F.col("_slice").alias("slice"), "n")
        begins = begins.select("base", "slice", F.sum("n").over(whole).alias("total"), (F.sum("n").over(whole.orderBy("slice")) - F.col("n")).alias("begin"), parts.alias("parts"))
        rank = F.row_number().over(W.partitionBy("_fan", "_slice").orderBy("_h1", "_h2")) - 1
        ranked = fan.withColumn("_rank", rank).join(begins, (F.col("_fan") == F.col("base")) & (F.col("_slice") == F.col("slice")))
        part = F.floor((F.col("begin") + F.col("_rank")) * F.col("parts") / F.col("total"))
        return rest.union(ranked.select(*[f"`{c}`" for c in plain], (F.col("_fan") + part).cast("int").alias("bucket")))

    def _arrays(self) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Flat tree: for each place the node tested (-1: none), the two next places, first bucket and number of buckets."""
        test, nxt, base, n = [], [], [], []

        def put(x) -> int:
            i = len(test)
            test.append(-1)
            nxt.append([i, i])
            base.append(0)
            n.append(1)
            if isinstance(x, Split):
                test[i] = self.nodes.index[x.path]
                nxt[i] = [put(x.absent), put(x.present)]
            elif isinstance(x, FanOut):
                base[i], n[i] = x.children[0].id, len(x.children)
            else:
                base[i] = x.id
            return i

        put(self.root)
        return np.array(test), np.array(nxt), np.array(base), np.array(n)

    def route(self, bits: np.ndarray, deal: np.ndarray | None = None) -> np.ndarray:
        """Bucket of each presence vector; deal: a number a row for fan-outs."""
        test, nxt, base, n = self._arrays()
        at = np.zeros(len(bits), np.int64)
        rows = np.arange(len(bits))
        while len(rows):
            t = test[at[rows]]
            rows, t = rows[t >= 0], t[t >= 0]
            at[rows] = nxt[at[rows], bits[rows, t].astype(int)]
        extra = np.zeros(len(bits), np.int64) if deal is None else np.mod(deal, n[at])
        return base[at] + extra

    def bucket_udf(self, keys: list[Column] | None = None, place: bool = False) -> Column:
        """The same bucket by an Arrow function over packed words: for trees beyond what generated code can hold."""
        keys = keys or [field(p) for p, o in zip(self.nodes.leaves, self.nodes.orderable) if o]
        fans = {x.children[0].id: x for x, _ in self.walk() if isinstance(x, FanOut)}
        s, tree = len(self.nodes.optional), self

        @F.pandas_udf("int")
        def first(*cols: pd.Series) -> pd.Series:
            return pd.Series(tree.route(unpack(np.stack([c.to_numpy() for c in cols], 1), s)), dtype="int32")

        base = first(*words(self.nodes))
        out = base
        for b, x in fans.items():
            out = F.when(base == b, self._deal(x, keys, place)).otherwise(out)
        return out.alias("bucket")

    def column(self, most: int = 256, keys=None, place: bool = False) -> Column:
        return self.bucket_column(keys, place) if len(self.buckets()) <= most else self.bucket_udf(keys, place)

    def depth(self, bits: np.ndarray, count: np.ndarray) -> float:
        """Split nodes visited by a row on average."""
        test, nxt, _, _ = self._arrays()
        at, total = np.zeros(len(bits), np.int64), 0.0
        rows = np.arange(len(bits))
        while len(rows):
            t = test[at[rows]]
            rows, t = rows[t >= 0], t[t >= 0]
            total += float(count[rows].sum())
            at[rows] = nxt[at[rows], bits[rows, t].astype(int)]
        return total / max(1, int(count.sum()))

    # ---- persistence

    def to_json(self) -> str:
        flat: list[dict] = []

        def put(x) -> int:
            i = len(flat)
            flat.append({})
            if isinstance(x, Bucket):
                flat[i] = {"kind": "bucket", "id": x.id, "rows": x.rows}
            elif isinstance(x, FanOut):
                flat[i] = {"kind": "fanout", "children": [put(c) for c in x.children], "mode": x.mode, "seed": x.seed}
            else:
                flat[i] = {"kind": "split", "path": list(x.path)}
                flat[i]["present"], flat[i]["absent"] = put(x.present), put(x.absent)
            return i

        put(self.root)
        n = self.nodes
        return json.dumps({"version": 1, "optional": n.optional, "leaves": n.leaves, "parent": n.parent, "leaf_node": n.leaf_node, "orderable": n.orderable, "nodes": flat})

    @staticmethod
    def from_json(text: str) -> Tree:
        x = json.loads(text)
        flat = x["nodes"]

        def get(i: int):
            e = flat[i]
            if e["kind"] == "bucket":
                return Bucket(e["id"], e["rows"])
            if e["kind"] == "fanout":
                return FanOut(tuple(get(c) for c in e["children"]), e["mode"], e["seed"])
            return Split(tuple(e["path"]), get(e["present"]), get(e["absent"]))

        paths = lambda k: tuple(tuple(p) for p in x[k])
        return Tree(get(0), SchemaNodes(paths("optional"), paths("leaves"), tuple(x["parent"]), tuple(x["leaf_node"]), tuple(x["orderable"])))

    def save(self, spark: SparkSession, path: str) -> None:
        spark.range(1, numPartitions=1).select(F.lit(self.to_json()).alias("value")).write.mode("overwrite").text(path)

    @staticmethod
    def load(spark: SparkSession, path: str) -> Tree:
        return Tree.from_json(spark.read.text(path, wholetext=True).first()[0])

    def table(self, spark: SparkSession) -> DataFrame:
        rows = [(b.id, b.rows) for b in self.buckets()]
        return spark.createDataFrame(rows, "bucket int, rows long")
