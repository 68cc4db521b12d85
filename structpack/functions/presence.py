"""Definition levels and presence vectors of nested rows as column expressions."""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from structpack.nodes import Path, SchemaNodes, dotted, field

WORD = 63


def definition_level(nodes: SchemaNodes, leaf: Path) -> Column:
    """How many optional nodes on the way to a leaf exist."""
    bits = [nodes.present(i).cast("int") for i in nodes.chain(leaf)]
    return reduce(lambda a, b: a + b, bits, F.lit(0)) if bits else F.lit(0)


def definition_levels(nodes: SchemaNodes) -> list[Column]:
    return [definition_level(nodes, p).alias(dotted(p)) for p in nodes.leaves]


def words(nodes: SchemaNodes) -> list[Column]:
    """The presence vector packed into bigint columns w0, w1, ..., 63 nodes each: fixed-width keys for grouping.

    The first node is looked at by a function that the engine doesn't generate code for, so that the projection is not made
    one method with the scan or join below and the grouping above: at a hundred nodes such a method is longer than the
    JVM compiles and stays interpreted, several times slower than a projection of its own, which is cut into short methods.
    """
    out = []
    for k, low in enumerate(range(0, max(1, len(nodes.optional)), WORD)):
        bits = [F.shiftleft((nodes.present(i) if i else F.exists(F.array(nodes.present(i)), lambda x: x)).cast("long"), i - low) for i in range(low, min(low + WORD, len(nodes.optional)))]
        out.append((reduce(lambda a, b: a.bitwiseOR(b), bits) if bits else F.lit(0).cast("long")).alias(f"w{k}"))
    return out


def vector(nodes: SchemaNodes) -> Column:
    return F.array(*[nodes.present(i) for i in range(len(nodes.optional))]).alias("vector")


def vector_text(nodes: SchemaNodes) -> Column:
    """The presence vector as a string of 0 and 1 in node order."""
    return F.concat(F.lit(""), *[F.when(nodes.present(i), "1").otherwise("0") for i in range(len(nodes.optional))]).alias("vector")


def unpack(words_: np.ndarray, s: int) -> np.ndarray:
    """(f, s) bits of (f, w) packed words."""
    out = np.zeros((len(words_), s), np.uint8)
    for i in range(s):
        out[:, i] = (words_[:, i // WORD] >> np.int64(i % WORD)) & 1
    return out


def pack(bits: np.ndarray) -> np.ndarray:
    f, s = bits.shape
    out = np.zeros((f, max(1, -(-s // WORD))), np.int64)
    for i in range(s):
        out[:, i // WORD] |= bits[:, i].astype(np.int64) << np.int64(i % WORD)
    return out


def shred(df: DataFrame, nodes: SchemaNodes) -> DataFrame:
    """One flat row a document: a value column `v:path` and a level column `d:path` for each leaf."""
    return df.select(*[field(p).alias(f"v:{dotted(p)}") for p in nodes.leaves], *[definition_level(nodes, p).alias(f"d:{dotted(p)}") for p in nodes.leaves])


def assemble(flat: DataFrame, schema: T.StructType, nodes: SchemaNodes) -> DataFrame:
    """The inverse of shred(): structs come back where a level says that they exist."""
    depth = {p: k for k, p in enumerate(nodes.leaves)}

    def rank(p: Path) -> int:
        i, n = nodes.index[p], 0
        while i >= 0:
            i, n = nodes.parent[i], n + 1
        return n

    def build(f: T.StructField, at: Path) -> Column:
        p = (*at, f.name)
        if p in depth:
            return F.col(f"`v:{dotted(p)}`")
        inner = F.struct(*[build(g, p).alias(g.name) for g in f.dataType.fields])
        if p not in nodes.index:
            return inner
        leaf = next(x for x in nodes.leaves if x[: len(p)] == p)
        return F.when(F.col(f"`d:{dotted(leaf)}`") >= rank(p), inner)

    return flat.select(*[build(f, ()).alias(f.name) for f in schema.fields])
