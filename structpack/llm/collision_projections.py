"""Embedding near-duplicates by counting collisions of one-dimensional projections.

Vectors are brought to length 1 and projected on M random directions. Two vectors at distance s differ in a projection by a
normal variable of deviation s, so a window of half-width Z x s around a query's projection holds a neighbour with
probability 2 Phi(Z) - 1, whatever the dimension. Each vector is a query: for every pair the projections are counted in
which it lies in the other's window, and pairs with at least L collisions are candidates, verified by their exact cosine. L
is the largest count that a pair at the threshold still reaches with the wished recall; closer pairs reach it more surely.

Where pairs meet. One-dimensional windows keep a fixed share of all pairs, so counting all of them would be quadratic. Further
projections, cut at random offsets into steps of STEP x s, are taken together as a cell; a pair at the threshold shares a
cell with a known probability, and so many tables of cells are made that it shares one at least with the wished recall.
The projections in a cell follow the number of vectors so that a vector meets some PAIRS unrelated ones in a table; the
recall is the same at every size. In a cell vectors are sorted by one projection; a pair must lie inside its window of
half-width Z_SORT x s, and only such pairs are counted. All three losses are part of the recall, 0.96 in all.

Scale. Tables carry ids and projections in one byte each, never vectors. What comes out of a cell are its connected groups of
candidates, a row a member; only these members fetch their vectors, once for each group, to be verified. A cell's rows are
held against each other in blocks, and links leave as a spanning forest. Exact copies are collapsed before.

Groups are connected components of cosine >= MIN_COSINE. Defined results: NULL, empty, zero or non-finite vectors are in
no group; vectors of different lengths are never compared; rows that share an id link under it; a NULL id represents a
group only if it has no other; ids may have any type with an order; other columns are ignored; an empty table gives no
groups.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from structpack.llm.common import batches_table, by_place, components, cut, load, sql_type
from structpack.llm.simhash_grid import link

MIN_COSINE, M, RECALL_CELL, RECALL_COUNT, Z, Z_SORT, STEP, PAIRS, SEED = 0.95, 24, 0.995, 0.98, 1.7, 2.6, 6.0, 4096, 20_201
BLOCK, GRAIN = 1024, 16  # GRAIN: steps of a stored projection in a unit
PART_ROWS = 2_000_000


def least_count(m: int, recall: float, z: float) -> int:
    """The largest L with P(Binomial(m, 2 Phi(z) - 1) >= L) >= recall."""
    p, tail = math.erf(z / math.sqrt(2)), 0.0
    for k in range(m, -1, -1):
        tail += math.comb(m, k) * p**k * (1 - p) ** (m - k)
        if tail >= recall:
            return k
    return 0


def same_step(step: float, s: float) -> float:
    """The chance that two numbers whose difference has the deviation s lie in one step of a randomly placed grid."""
    x = step / s
    return math.erf(x / math.sqrt(2)) - math.sqrt(2 / math.pi) / x * (1 - math.exp(-x * x / 2))


def cells_for(n: int, min_cosine: float = MIN_COSINE, recall: float = RECALL_CELL, step: float = STEP, pairs: int = PAIRS) -> tuple[int, int]:
    """(projections in a cell, tables) for n vectors."""
    s = math.sqrt(2 - 2 * min_cosine)
    far, near = same_step(step * s, math.sqrt(2)), same_step(step * s, s)
    lead = max(1, math.ceil(math.log(max(1, n / pairs)) / -math.log(far)))
    return lead, math.ceil(math.log(1 - recall) / math.log(1 - near**lead))


def directions(dim: int, m: int, seed: int = SEED) -> np.ndarray:
    return np.random.default_rng([seed, dim]).standard_normal((dim, m)).astype(np.float32)


def _unit(x: np.ndarray) -> np.ndarray:
    x = x.astype(np.float64)
    return (x / np.abs(x).max(1, keepdims=True)) / np.linalg.norm(x / np.abs(x).max(1, keepdims=True), axis=1, keepdims=True)


def _by_length(lists) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(rows, matrix) for each length of a column of lists."""
    sizes = np.diff(lists.offsets.to_numpy())
    for dim in np.unique(sizes):
        who = np.flatnonzero(sizes == dim)
        yield who, lists.take(pa.array(who)).flatten().to_numpy(zero_copy_only=False).reshape(len(who), dim)


def _cell_batches(step: float, lead: int, tables: int, m: int):
    """(cell, node, q): a row for each table; q holds the counted projections, a byte each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for low in range(0, b.num_rows, 5000):
                part = b.slice(low, 5000)
                for who, x in _by_length(part.column(1)):
                    dim = x.shape[1]
                    p = _unit(x).astype(np.float32) @ directions(dim, m + lead * tables)
                    q = np.clip(np.rint(p[:, :m] * GRAIN), -127, 127).astype(np.int8)
                    shift = np.random.default_rng([SEED, dim, 1]).random(lead * tables)
                    at = np.floor(p[:, m:] / step + shift).astype(np.int64).view(np.uint64)
                    node = part.column(0).take(pa.array(who))
                    raw = pa.Array.from_buffers(pa.binary(), len(q), [None, pa.py_buffer(np.arange(0, q.size + 1, m, dtype=np.int32)), pa.py_buffer(q.tobytes())])
                    for t in range(tables):
                        cell = np.full(len(q), t * 1_000_003 + dim, np.uint64)
                        for k in range(t * lead, (t + 1) * lead):
                            cell = (cell ^ at[:, k]) * np.uint64(0x9E3779B97F4A7C15)
                            cell ^= cell >> np.uint64(29)
                        yield pa.RecordBatch.from_arrays([pa.array(cell.view(np.int64)), node, raw], names=["cell", "node", "q"])

    return run


def collisions(q: np.ndarray, window: int, least: int, sort_window: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs (i, j) of rows of q: inside the sorting window by column 0, and within the window of each other by at least so
    many of the others."""
    order = np.argsort(q[:, 0], kind="stable")
    first = q[order, 0].astype(np.int16)
    columns = np.ascontiguousarray(q[order, 1:].T)
    m, spare = len(columns), len(columns) - least
    wide, off = np.uint8(2 * window), np.int8(window)
    for i in range(0, len(q), BLOCK):
        end = min(i + BLOCK, len(q))
        high = int(np.searchsorted(first, first[end - 1] + sort_window, side="right"))
        for j in range(i, high, BLOCK):
            stop = min(j + BLOCK, high)
            missed = np.zeros((end - i, stop - j), np.uint8)
            some = None
            for k in range(m):
                if some is None:
                    d = (columns[k, i:end, None] - columns[k, None, j:stop] + off).view(np.uint8)
                    missed += d > wide
                    if k >= spare:
                        live = np.count_nonzero(missed <= spare)
                        if live == 0:
                            break
                        if live < missed.size // 16:
                            a, b = np.nonzero(missed <= spare)
                            some = (a, b, missed[a, b])
                else:
                    a, b, n = some
                    n = n + ((columns[k, i + a] - columns[k, j + b] + off).view(np.uint8) > wide)
                    keep = n <= spare
                    some = (a[keep], b[keep], n[keep])
            else:
                a, b = some[:2] if some is not None else np.nonzero(missed <= spare)
                inside = first[j + b] - first[i + a] <= sort_window
                if i == j:
                    inside &= a < b
                a, b = a[inside], b[inside]
                if len(a):
                    yield order[i + a], order[j + b]


def _groups_of(t: pa.Table, *keys: str) -> Iterator[tuple[int, int]]:
    """Row ranges of equal keys in a sorted table."""
    if not len(t):
        return
    change = np.zeros(len(t) - 1, bool)
    for k in keys:
        change |= np.diff(t[k].to_numpy()) != 0
    cuts = np.concatenate(([0], np.flatnonzero(change) + 1, [len(t)]))
    yield from ((int(a), int(b)) for a, b in zip(cuts[:-1], cuts[1:]) if b - a > 1)


def _candidate_batches(min_cosine: float, m: int, recall: float, z: float):
    s = math.sqrt(2 - 2 * min_cosine)
    # rounding moves a difference by one grain at most
    window, least, sort_window = math.ceil(z * s * GRAIN) + 1, least_count(m - 1, recall, z), math.ceil(Z_SORT * s * GRAIN) + 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """(cell, lot, node): the members of each connected group of candidates in a cell."""
        t = batches_table(batches)
        if t is None:
            return
        t = t.sort_by("cell").combine_chunks()
        node, cell = t["node"].to_numpy(), t["cell"].to_numpy()
        q = np.frombuffer(b"".join(t["q"].to_pylist()), np.int8).reshape(len(t), m)
        for low, high in _groups_of(t, "cell"):
            us, vs, held = [], [], 0
            for u, v in collisions(q[low:high], window, least, sort_window):
                us.append(u)
                vs.append(v)
                held += len(u)
                if held > 1 << 20:
                    u, v = _shrink(np.concatenate(us), np.concatenate(vs), high - low)
                    us, vs, held = [u], [v], 0
            if us:
                label = components(np.concatenate(us), np.concatenate(vs), high - low)
                who = np.flatnonzero(np.bincount(label, minlength=high - low)[label] > 1)
                yield pa.RecordBatch.from_arrays([pa.array(cell[low + who]), pa.array(node[low + label[who]]), pa.array(node[low + who])], names=["cell", "lot", "node"])

    return run


def _verified_batches(min_cosine: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """A spanning forest of the pairs of a group that reach the cosine."""
        t = batches_table(batches)
        if t is None:
            return
        t = t.sort_by([("cell", "ascending"), ("lot", "ascending")]).combine_chunks()
        node = t["node"].to_numpy()
        lists = t["x"].chunk(0) if isinstance(t["x"], pa.ChunkedArray) else t["x"]
        for low, high in _groups_of(t, "cell", "lot"):
            for who, x in _by_length(lists.slice(low, high - low)):
                x, name = _unit(x), node[low + who]
                us, vs = np.zeros(0, np.int64), np.zeros(0, np.int64)
                for i in range(0, len(x), BLOCK):
                    for j in range(i, len(x), BLOCK):
                        u, v = np.nonzero(x[i : i + BLOCK] @ x[j : j + BLOCK].T >= min_cosine)
                        us, vs = _shrink(np.concatenate((us, u + i)), np.concatenate((vs, v + j)), len(x))
                if len(us):
                    yield pa.RecordBatch.from_arrays([pa.array(name[us]), pa.array(name[vs])], names=["u", "v"])

    return run


def _shrink(u: np.ndarray, v: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    label = components(u, v, n)
    member = np.flatnonzero(label != np.arange(n))
    return member, label[member]


def groups(vectors: DataFrame, embedding="embedding", vec_id="vec_id", min_cosine=MIN_COSINE, m=M, recall=(RECALL_CELL, RECALL_COUNT), z=Z, step=STEP, pairs=PAIRS) -> DataFrame:
    """(vec_id, group_id): the vectors that have a near copy, with the smallest id of their group."""
    base, _ = by_place(vectors, id=vec_id, x=embedding)
    kept = isinstance(base.schema["x"].dataType, T.ArrayType) and base.schema["x"].dataType.elementType.simpleString() in ("float", "double")
    base = base.select("id", "x" if kept else F.col("x").cast("array<double>"))
    large = F.aggregate("x", F.lit(0.0), lambda a, v: F.greatest(a, F.abs(v).cast("double")))
    base = base.filter((F.size("x") > 0) & ~F.exists("x", lambda v: v.isNull() | F.isnan(v)) & (large > 0) & (large < float("inf")))
    base = base.select("id", "x", F.xxhash64("x").alias("h1"), F.xxhash64(F.lit(1), "x").alias("h2"))
    # once written, the numbers of points stay as they are
    points = cut(base.groupBy("h1", "h2").agg(F.count("*").alias("n"), F.first("x").alias("x")).withColumn("node", F.monotonically_increasing_id()))
    n = points.count()
    lead, tables = cells_for(n, min_cosine, recall[0], step, pairs)
    width = step * math.sqrt(2 - 2 * min_cosine)
    least = points.sparkSession.sparkContext.defaultParallelism
    cells = points.select("node", "x").mapInArrow(_cell_batches(width, lead, tables, m), "cell long, node long, q binary")
    near = cells.repartition(max(least, n * tables // PART_ROWS), "cell").mapInArrow(_candidate_batches(min_cosine, m, recall[1], z), "cell long, lot long, node long")
    lots = near.join(points.select("node", "x"), "node").repartition("cell", "lot")
    edges = lots.mapInArrow(_verified_batches(min_cosine), "u long, v long")
    named = points.select("node", "h1", "h2", "n").join(link(edges), "node", "left").select("h1", "h2", "n", F.coalesce("root", "node").alias("root"))
    whole = named.groupBy("root").agg(F.sum("n").alias("size")).filter("size > 1").select("root")
    rows = cut(base.select("id", "h1", "h2").join(named.join(whole, "root").select("h1", "h2", "root"), ["h1", "h2"]).select("root", "id").distinct())
    return rows.join(rows.groupBy("root").agg(F.min("id").alias("group_id")), "root").select(F.col("id").alias("vec_id"), "group_id").distinct()


def query(spark, sf_dir: str) -> DataFrame:
    return groups(load(spark, sf_dir, "embeddings")).withColumn("kept", F.coalesce(F.col("vec_id") == F.col("group_id"), F.lit(False)))


#: Brute force: all pairs by their exact cosine, then the smallest id that each vector reaches.
_BRUTE = """
with recursive u as materialized (select vec_id, list_transform(embedding, lambda x: x::double / sqrt(list_sum(list_transform(embedding, lambda y: y::double * y::double)))) as x from {table}),
p as materialized (select a.vec_id as a, b.vec_id as b from u a join u b on a.vec_id <> b.vec_id and list_dot_product(a.x, b.x) >= {least}),
r as (select a, b from p union select r.a, p.b from r join p on p.a = r.b),
g as (select a as vec_id, least(a, min(b)) as group_id from r group by a)
select vec_id, group_id, vec_id = group_id as kept from g
"""
SQL = _BRUTE.format(table="embeddings", least=MIN_COSINE)


def copies(spark, sf_dir: str) -> DataFrame:
    """The table with a perturbed copy of every third vector: what the search must then find."""
    e = load(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("embedding"))
    turned = F.transform("embedding", lambda x, i: F.when(i == F.col("vec_id") % 7, x + F.lit(0.125) * F.when(x < 0, -1).otherwise(1)).otherwise(x))
    return e.union(e.filter("vec_id % 3 = 0").select(F.col("vec_id") + 1_000_000_000, turned))


def perturbed_query(spark, sf_dir: str) -> DataFrame:
    return groups(copies(spark, sf_dir)).withColumn("kept", F.coalesce(F.col("vec_id") == F.col("group_id"), F.lit(False)))


PERTURBED_SQL = _BRUTE.format(
    table="(select vec_id, embedding::double[] as embedding from embeddings union all select vec_id + 1000000000, list_transform(embedding, lambda x, i: case when i - 1 = vec_id % 7 then x::double + 0.125 * (case when x < 0 then -1 else 1 end) else x::double end) from embeddings where vec_id % 3 = 0)",
    least=MIN_COSINE,
)
