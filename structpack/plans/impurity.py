"""Impurity of buckets: the chance that two neighbouring rows differ in a column, summed over columns.

Level columns come from presence counts alone: along the chain of optional nodes to a leaf the level is k exactly when
node k exists and node k+1 doesn't, so its class shares are differences of neighbouring node shares. All functions take
node counts for many buckets at once, (buckets, nodes), and do the chain sums by one pass over the nodes from the top.
"""

from __future__ import annotations

import numpy as np

from structpack.nodes import SchemaNodes


def gini(counts) -> float:
    c = np.asarray(counts, float)
    return float(1 - ((c / c.sum()) ** 2).sum()) if c.sum() else 0.0


def entropy(counts) -> float:
    c = np.asarray(counts, float)
    p = c[c > 0] / c.sum() if c.sum() else np.zeros(0)
    return float(-(p * np.log2(p)).sum())


def value_gini(ndv) -> float:
    """Gini impurity of a column of so many equally likely values."""
    return (ndv - 1) / ndv if ndv else 0.0


def level_terms(nodes: SchemaNodes, counts: np.ndarray, totals: np.ndarray, kind: str = "gini") -> np.ndarray:
    """(buckets, leaves) impurity of each leaf's definition level."""
    def part(x: np.ndarray) -> np.ndarray:
        if kind == "gini":
            return x * x
        with np.errstate(divide="ignore", invalid="ignore"):
            return np.where(x > 0, x * np.log2(np.maximum(x, 1e-300)), 0.0)

    with np.errstate(divide="ignore", invalid="ignore"):
        p = np.where(totals[:, None] > 0, counts / totals[:, None], 0.0)
    s = np.zeros_like(p)
    for j, up in enumerate(nodes.parent):
        s[:, j] = (s[:, up] if up >= 0 else 0.0) + part((p[:, up] if up >= 0 else 1.0) - p[:, j])
    whole = 1.0 if kind == "gini" else 0.0
    out = np.zeros((len(p), len(nodes.leaves)))
    for k, n in enumerate(nodes.leaf_node):
        if n >= 0:
            out[:, k] = whole - part(p[:, n]) - s[:, n]
    return out


def value_terms(nodes: SchemaNodes, counts: np.ndarray, totals: np.ndarray, ndv: np.ndarray, mode: str) -> np.ndarray:
    """(buckets,) share of value columns: all leaves, those present in the bucket, weighted by presence, or none.

    "leaves" counts those present as if each had many values (an impurity of one), so it needs no distinct counts.
    """
    g = np.where(ndv > 0, (ndv - 1) / np.maximum(ndv, 1), 0.0)
    if mode == "none":
        return np.zeros(len(counts))
    if mode == "all":
        return np.full(len(counts), g.sum())
    with np.errstate(divide="ignore", invalid="ignore"):
        share = np.stack([np.where(totals > 0, (counts[:, n] if n >= 0 else totals) / totals, 0.0) for n in nodes.leaf_node], 1)
    if mode == "leaves":
        return (share > 0).sum(1).astype(float)
    if mode == "present":
        return (share > 0) @ g
    if mode == "share":
        return share @ g
    raise ValueError(f"unknown value term {mode!r}")


def bucket(nodes: SchemaNodes, counts: np.ndarray, totals: np.ndarray, ndv: np.ndarray, kind="gini", value_term="present") -> np.ndarray:
    """(buckets,) impurity of a row, summed over level and value columns."""
    return level_terms(nodes, counts, totals, kind).sum(1) + value_terms(nodes, counts, totals, ndv, value_term)
