"""Greedy induction of the partitioning tree from a catalog, on the driver."""

from __future__ import annotations

import numpy as np

from structpack.nodes import dotted
from structpack.plans import impurity as imp
from structpack.plans.catalog import IndependentCatalog, PresenceCatalog
from structpack.plans.distributed import SparkCatalog
from structpack.plans.tree import Bucket, FanOut, Split, Tree

TIE = 1e-9


def score_all(cat, kind="gini", value_term="present", weighting="rows") -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For every optional node: the score of splitting on it, and the rows of the present and absent side.

    The score is the number of run boundaries expected in both sides (rows x impurity); weighting="none" adds impurities
    without rows.
    """
    j = cat.cooccurrence()
    yes_n = np.diag(j).copy()
    no_n = cat.total - yes_n
    no = cat.node_count - j
    b_yes = imp.bucket(cat.nodes, j, yes_n, cat.ndv, kind, value_term)
    b_no = imp.bucket(cat.nodes, no, no_n, cat.ndv, kind, value_term)
    score = yes_n * b_yes + no_n * b_no if weighting == "rows" else b_yes + b_no
    return score, yes_n, no_n


def boundaries(cat, kind="gini", value_term="present") -> float:
    """Expected run boundaries of a bucket: rows x impurity."""
    return float(cat.total * imp.bucket(cat.nodes, np.asarray(cat.node_count, float)[None], np.array([float(cat.total)]), cat.ndv, kind, value_term)[0])


def best_split(cat, floor: float, kind="gini", value_term="present", weighting="rows") -> int | None:
    """The valid candidate of the lowest score; ties go to the first path."""
    score, yes, no = score_all(cat, kind, value_term, weighting)
    ok = (yes >= max(floor, 1e-9)) & (no >= max(floor, 1e-9))
    if not ok.any():
        return None
    low = score[ok].min()
    return int(np.flatnonzero(ok & (score <= low + TIE * max(1.0, abs(low))))[0])


def induce(cat: PresenceCatalog | IndependentCatalog | SparkCatalog, psi: int = 150, min_share: float = 0.5, kind="gini", value_term="present", weighting="rows", stop="size", purity: float = 0.0, mode="place", seed: int = 42) -> Tree:
    """Splits until buckets hold at most total / psi rows; neither side of a split falls under min_share of that.

    A bucket that is too large and has no valid split is dealt out to ceil(rows x psi / total) equal parts. cat may also be
    a SparkCatalog, which leaves matrices and splits to executors.
    stop="purity" ends where the impurity of a row is at most `purity` instead, whatever the size.
    """
    total = cat.total
    floor = min_share * total / psi if stop == "size" else 0.0

    def done(c) -> bool:
        if c.total <= 0:
            return True
        if stop == "purity":
            return boundaries(c, kind, "none") <= purity * c.total
        return c.total * psi <= total * (1 + 1e-12)

    # an explicit stack: schemas can make deep trees
    plan: dict[int, tuple] = {}
    stack, n = [(0, cat)], 1
    while stack:
        i, c = stack.pop()
        if done(c):
            plan[i] = ("bucket", c.total)
            continue
        k = best_split(c, floor, kind, value_term, weighting)
        if k is not None:
            yes, no = c.split(c.nodes.optional[k])
            plan[i] = ("split", c.nodes.optional[k], n, n + 1)
            stack += [(n + 1, no), (n, yes)]
            n += 2
        else:
            parts = int(-(-c.total * psi // total)) if stop == "size" else 1
            plan[i] = ("fanout", c.total, parts) if parts > 1 else ("bucket", c.total)
    ids = iter(range(1 << 31))
    built: dict[int, object] = {}
    todo = [(0, False)]
    while todo:
        i, ready = todo.pop()
        p = plan[i]
        if p[0] == "bucket":
            built[i] = Bucket(next(ids), round(p[1]))
        elif p[0] == "fanout":
            rows, parts = round(p[1]), p[2]
            built[i] = FanOut(tuple(Bucket(next(ids), rows // parts + (k < rows % parts)) for k in range(parts)), mode, seed)
        elif ready:
            built[i] = Split(p[1], built[p[2]], built[p[3]])
        else:
            todo += [(i, True), (p[3], False), (p[2], False)]
    return Tree(built[0], cat.nodes)


def score_table(spark, cat: PresenceCatalog, psi: int, min_share: float, **how):
    """(path, present_rows, absent_rows, score, gain, valid) of every candidate at the root."""
    score, yes, no = score_all(cat, **how)
    own = boundaries(cat, how.get("kind", "gini"), how.get("value_term", "present"))
    floor = min_share * cat.total / psi
    rows = [(dotted(p), int(yes[i]), int(no[i]), round(float(score[i]), 6) + 0.0, round(own - float(score[i]), 6) + 0.0, bool(yes[i] >= floor and no[i] >= floor and yes[i] and no[i])) for i, p in enumerate(cat.nodes.optional)]
    return spark.createDataFrame(rows, "path string, present_rows long, absent_rows long, score double, gain double, valid boolean")
