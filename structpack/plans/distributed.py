"""Planning where the distinct vectors outgrow the driver: matrices and splits by executors."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from structpack.functions.presence import WORD, unpack
from structpack.nodes import SchemaNodes, as_path


def _partial(s: int, step: int = 8192):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """(i, j, n): one task's rows that hold nodes i and j."""
        total = np.zeros((s, s))
        for b in batches:
            for low in range(0, b.num_rows, step):
                part = b.slice(low, step)
                *w, n = (part.column(k).to_numpy() for k in range(part.num_columns))
                x = unpack(np.stack(w, 1), s).astype(float)
                total += x.T @ (x * n[:, None])
        i, j = np.nonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(i.astype(np.int32)), pa.array(j.astype(np.int32)), pa.array(total[i, j].astype(np.int64))], names=["i", "j", "n"])

    return run


def cooccurrence(counts: DataFrame, s: int) -> DataFrame:
    """(i, j, n): rows that hold both nodes, from packed vectors (w0.., n): partial matrices of tasks, summed by cell."""
    return counts.mapInArrow(_partial(s), "i int, j int, n long").groupBy("i", "j").agg(F.sum("n").alias("n"))


class SparkCatalog:
    """What induce() asks of a catalog, over a table of packed vectors (w0.., n). The driver holds a matrix of nodes by nodes."""

    def __init__(self, counts: DataFrame, nodes: SchemaNodes, leaf_ndv: dict | None = None, node_count: np.ndarray | None = None, total: int | None = None):
        self.counts, self.nodes, self.leaf_ndv = counts, nodes, leaf_ndv or {}
        self._matrix: np.ndarray | None = None
        self.total = int(counts.agg(F.sum("n")).first()[0] or 0) if total is None else total
        self.node_count = np.diag(self.cooccurrence()) if node_count is None else node_count

    @property
    def ndv(self) -> np.ndarray:
        return np.array([self.leaf_ndv.get(p) or 0 for p in self.nodes.leaves], float)

    def cooccurrence(self) -> np.ndarray:
        if self._matrix is None:
            s = len(self.nodes.optional)
            self._matrix = np.zeros((s, s))
            t = cooccurrence(self.counts, s).toArrow()  # at most nodes x nodes cells
            self._matrix[t["i"].to_numpy(), t["j"].to_numpy()] = t["n"].to_numpy()
        return self._matrix

    def split(self, path) -> tuple[SparkCatalog, SparkCatalog]:
        i = self.nodes.index[as_path(path)]
        has = F.shiftright(F.col(f"w{i // WORD}"), i % WORD).bitwiseAND(F.lit(1)) == 1
        yes = self.cooccurrence()[i]
        return (SparkCatalog(self.counts.filter(has), self.nodes, self.leaf_ndv, yes, int(yes[i])), SparkCatalog(self.counts.filter(~has), self.nodes, self.leaf_ndv, self.node_count - yes, self.total - int(yes[i])))
