"""Reads of a tree layout that touch only the buckets that can matter."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from structpack.operators import layout
from structpack.plans import skipping
from structpack.plans.tree import Tree


@dataclass(frozen=True)
class Reader:
    """A layout as it was when it was opened: tree, manifest, schema and file listing are read once."""

    data: DataFrame
    tree: Tree
    manifest: tuple
    predicate: skipping.Pred | None = None
    exact: bool = False

    def where(self, predicate: skipping.Pred) -> Reader:
        return replace(self, predicate=predicate if self.predicate is None else self.predicate & predicate)

    def buckets(self) -> list[int]:
        """What is left after skipping, by the tree or by the manifest."""
        if self.predicate is None:
            return sorted(b.id for b in self.tree.buckets())
        if self.exact:
            return sorted(skipping.buckets_exact([m[:1] + m[2:] for m in self.manifest], self.predicate))
        return sorted(skipping.buckets_for(self.tree, self.predicate))

    def rows(self) -> int:
        """Rows of the buckets that are left."""
        left = set(self.buckets())
        return sum(m[1] for m in self.manifest if m[0] in left)

    def to_df(self) -> DataFrame:
        """Matching rows; the bucket list becomes a partition filter of the scan."""
        if self.predicate is None:
            return self.data
        left = self.buckets()
        some = self.data if len(left) == len(self.tree.buckets()) else self.data.filter(F.col("bucket").isin(left))
        return some.filter(skipping.to_column(self.predicate))


def open(spark: SparkSession, path: str, exact: bool = False) -> Reader:
    rows = layout.merged_manifest(spark.read.schema(layout.MANIFEST).parquet(f"{path}/manifest")).collect()  # a row a bucket
    manifest = tuple((r["bucket"], r["rows"], frozenset(r["present_paths"]), frozenset(r["all_present_paths"])) for r in rows)
    return Reader(spark.read.parquet(f"{path}/data"), Tree.load(spark, f"{path}/tree"), manifest, exact=exact)
