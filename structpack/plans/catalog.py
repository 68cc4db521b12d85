"""The planner's only model of a collection: distinct presence vectors with counts, node totals and leaf statistics."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import cached_property

import numpy as np

from structpack.functions.presence import unpack
from structpack.nodes import Path, SchemaNodes, as_path, dotted

STEP = 1 << 13


class PresenceCatalog:
    """Vectors stay packed, eight nodes a byte; they are unpacked a block at a time where arithmetic needs them."""

    def __init__(self, nodes: SchemaNodes, bits: np.ndarray | None, count: np.ndarray, leaf_ndv: dict | None = None, packed: np.ndarray | None = None):
        self.nodes, self.count, self.leaf_ndv = nodes, count, leaf_ndv or {}
        self.packed = np.packbits(bits, axis=1, bitorder="little") if packed is None else packed

    @staticmethod
    def of_words(nodes: SchemaNodes, words: np.ndarray, count: np.ndarray, leaf_ndv: dict | None = None) -> PresenceCatalog:
        s = len(nodes.optional)
        parts = [np.packbits(unpack(words[low : low + STEP], s), axis=1, bitorder="little") for low in range(0, max(1, len(words)), STEP)]
        return PresenceCatalog(nodes, None, count, leaf_ndv, np.concatenate(parts))

    @property
    def bits(self) -> np.ndarray:
        """All vectors unpacked, uint8 (vectors, nodes)."""
        return np.unpackbits(self.packed, axis=1, count=len(self.nodes.optional), bitorder="little")

    def blocks(self, step: int = STEP) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(bits, count) of a part of the vectors at a time."""
        for low in range(0, len(self.count), step):
            yield np.unpackbits(self.packed[low : low + step], axis=1, count=len(self.nodes.optional), bitorder="little"), self.count[low : low + step]

    def has(self, i: int) -> np.ndarray:
        """Which vectors hold node i."""
        return (self.packed[:, i // 8] >> (i % 8) & 1).astype(bool)

    @cached_property
    def total(self) -> int:
        return int(self.count.sum())

    @cached_property
    def node_count(self) -> np.ndarray:
        out = np.zeros(len(self.nodes.optional), np.int64)
        for bits, n in self.blocks():
            out += n @ bits.astype(np.int64)
        return out

    @cached_property
    def ndv(self) -> np.ndarray:
        return np.array([self.leaf_ndv.get(p) or 0 for p in self.nodes.leaves], float)

    def prob(self, path) -> float:
        return float(self.node_count[self.nodes.index[as_path(path)]] / self.total) if self.total else 0.0

    def part(self, rows: np.ndarray) -> PresenceCatalog:
        return PresenceCatalog(self.nodes, None, self.count[rows], self.leaf_ndv, self.packed[rows])

    def split(self, path) -> tuple[PresenceCatalog, PresenceCatalog]:
        """Vectors with and without a node. Only one side's totals are summed, the other's follow by subtraction."""
        has = self.has(self.nodes.index[as_path(path)])
        yes, no = self.part(has), self.part(~has)
        no.__dict__["node_count"] = self.node_count - yes.node_count
        no.__dict__["total"] = self.total - yes.total
        return yes, no

    def cooccurrence(self, step: int = STEP) -> np.ndarray:
        """Row i: the node totals of the rows that hold node i. One matrix product for all candidates."""
        s = len(self.nodes.optional)
        out = np.zeros((s, s))
        for bits, n in self.blocks(step):  # the float copy of the bits stays small
            x = bits.astype(np.float64)
            out += x.T @ (x * n[:, None])
        return out

    def level_cardinality(self, leaf: Path) -> int:
        """How many definition levels of a leaf occur."""
        p = [self.total, *(int(self.node_count[i]) for i in self.nodes.chain(leaf)), 0]
        return sum(a > b for a, b in zip(p, p[1:]))

    def merge(self, other: PresenceCatalog) -> PresenceCatalog:
        uniq, at = np.unique(np.concatenate((self.packed, other.packed)), axis=0, return_inverse=True)
        n = np.bincount(at.ravel(), np.concatenate((self.count, other.count)), len(uniq)).astype(np.int64)
        ndv = {p: max(self.leaf_ndv.get(p) or 0, other.leaf_ndv.get(p) or 0) for p in self.nodes.leaves}
        return PresenceCatalog(self.nodes, None, n, ndv, uniq)

    def heaviest(self, most: int) -> PresenceCatalog:
        """The most frequent vectors only; what is missing blurs sizes but never makes a split impossible."""
        return self if len(self.count) <= most else self.part(np.sort(np.argsort(-self.count, kind="stable")[:most]))

    def collapsed(self) -> list[int]:
        """Candidate nodes without those that are present exactly when their parent is."""
        up = np.array(self.nodes.parent)
        return [i for i in range(len(up)) if up[i] < 0 or self.node_count[i] != self.node_count[up[i]]]

    def texts(self) -> list[str]:
        return ["".join(map(str, r)) for r in self.bits.tolist()]

    def to_df(self, spark):
        return spark.createDataFrame([(t, int(n)) for t, n in zip(self.texts(), self.count)], "vector string, n long")

    def node_table(self, spark):
        rows = [(dotted(p), int(n), float(n / self.total) if self.total else 0.0) for p, n in zip(self.nodes.optional, self.node_count)]
        return spark.createDataFrame(rows, "path string, rows long, prob double")


@dataclass(frozen=True)
class IndependentCatalog:
    """What the vectors improve on: marginal counts only, each split scaling all other nodes alike."""

    nodes: SchemaNodes
    node_count: np.ndarray
    total: float
    leaf_ndv: dict = field(default_factory=dict)

    @staticmethod
    def of(cat: PresenceCatalog) -> IndependentCatalog:
        return IndependentCatalog(cat.nodes, cat.node_count.astype(float), float(cat.total), cat.leaf_ndv)

    @property
    def ndv(self) -> np.ndarray:
        return np.array([self.leaf_ndv.get(p) or 0 for p in self.nodes.leaves], float)

    def cooccurrence(self) -> np.ndarray:
        p = self.node_count / self.total if self.total else self.node_count
        out = np.outer(self.node_count, p)
        for i in range(len(p)):  # a node's ancestors are there with it, and its own descendants keep their counts
            out[i, i] = self.node_count[i]
            k = self.nodes.parent[i]
            while k >= 0:
                out[i, k] = self.node_count[i]
                out[k, i] = self.node_count[i]
                k = self.nodes.parent[k]
        return out

    def split(self, path):
        i = self.nodes.index[as_path(path)]
        yes = self.cooccurrence()[i]
        return (IndependentCatalog(self.nodes, yes, float(self.node_count[i]), self.leaf_ndv), IndependentCatalog(self.nodes, self.node_count - yes, self.total - float(self.node_count[i]), self.leaf_ndv))
