"""SimHash near-duplicates through a popcount embedding and a grid range join.

A document's fingerprint has 128 bits: for each bit, the majority over the document's distinct words (lower case,
without punctuation at their ends) of that bit of the word's hash. Two documents are near copies when their fingerprints
differ in at most K bits; groups are the connected components of that relation.

Search. The first 120 bits are 60 segments of 2 bits. A segment is mapped to its count of ones. Three ways of dealing the
segments to six groups of ten (neighbours; every sixth; every seventh) make eighteen points of {0,1,2}^10. One flipped bit
moves one count by one: the Manhattan distance of two points never exceeds the Hamming distance of the bits. The grid
join finds, group by group, all pairs of points at a Manhattan distance of at most 1; pairs at a Hamming distance of up to
6 x 2 - 1 = 11 must be among them (else each of the first six groups would add 2 or more), a pair at K is found with a
probability of 0.91 by measurement, nearer ones more surely. Each candidate is then held against the whole 128 bits. A cell
of the grid is a point of a group; a fingerprint goes to its own cell and, as a visitor, to the next one in each direction
that has one, so equal and adjacent points meet exactly once.

Scale. Equal fingerprints are one point, so exact copies cost one row each, once. What is shuffled is some 150 rows of 30
bytes a distinct fingerprint, in a million cells. Cells that hold more than BLOCK rows are counted first and cut into
blocks; each pair of blocks is a task's work of its own, so no task holds a hot cell. Near pairs leave a task as a spanning
forest.

Defined results: NULL or blank texts, and texts without a word character, have no fingerprint and are in no group. Rows
that share an id are one document if their texts are equal; if not, each text links under that id. A row that is repeated
exactly is a copy like any other. NULL ids take part and lose to any other id as representative. The stage keeps of each
group the one row with the smallest id (of those with one id: by a hash of their texts) and drops no other text of the same
id. Ids may have any type with an order; other columns pass through, whatever their names. An empty table gives no groups.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from structpack.llm.common import batches_table, by_place, components, cut, load, ragged_chunks, sql_type, text_key

K, GROUPS, SEGMENTS = 22, 18, 10
#: Rows of a cell that one task compares; rows of a partition; pairs verified at once.
BLOCK, PART_ROWS, CHUNK = 50_000, 1_000_000, 500_000
#: The segments of each group: neighbours first, then every sixth, then every seventh.
_OF_GROUP = np.concatenate((np.arange(60).reshape(6, 10), np.arange(60).reshape(10, 6).T, (np.arange(60) * 7 % 60).reshape(6, 10)))


def _word_bits(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """For words: whether each has a word character; its 128 hash bits as 32 words of four 16-bit lanes."""
    bare = [w if w.isalnum() else w.strip("!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~|…«»¿¡“”‘’–—") for w in words]
    raw = np.frombuffer(b"".join(map(xxhash.xxh128_digest, bare)), np.uint8).reshape(-1, 16)
    lanes = np.unpackbits(raw, axis=1).astype("<u2").view("<u8") if len(raw) else np.zeros((0, 32), "<u8")
    ids = raw[:, :8].copy().view("<u8").ravel() if len(raw) else np.zeros(0, "<u8")
    ids = np.where(np.fromiter(map(bool, bare), bool, len(bare)), ids, np.uint64(0))
    return ids, lanes


def fingerprints(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """128-bit fingerprints as an (n, 2) array of uint64, and which texts have one."""
    n = len(texts)
    lists = pc.utf8_split_whitespace(pc.utf8_lower(pc.fill_null(texts.cast(pa.large_string()), "")))
    flat = lists.flatten().dictionary_encode()
    out, has = np.zeros((n, 2), "<u8"), np.zeros(n, bool)
    ids, lanes = _word_bits(flat.dictionary.to_pylist())
    if not len(ids):
        return out, has
    # words that differ in punctuation only are one feature
    uniq, canon = np.unique(ids, return_index=True)
    to = canon[np.searchsorted(uniq, ids)]
    code = to[flat.indices.to_numpy()]
    off = lists.offsets.to_numpy()
    off = off - off[0]
    doc = np.repeat(np.arange(n), np.diff(off))
    keep = ids[code] != 0
    both = np.unique(doc[keep].astype(np.int64) * len(ids) + code[keep])
    doc, code = both // len(ids), both % len(ids)
    count = np.bincount(doc, minlength=n)
    has = count > 0
    stop = np.cumsum(count)
    start = stop - count
    ones = np.zeros((n, 128), np.int64)
    at = 0
    # pieces of at most 60,000 features a document keep the 16-bit lanes from overflowing; pieces are packed into bounded steps
    cuts_doc, cuts_at = [], []
    for i in np.flatnonzero(count > 60_000):
        for s in range(start[i] + 60_000, stop[i], 60_000):
            cuts_doc.append(i)
            cuts_at.append(s)
    live = np.flatnonzero(has)
    p_doc = np.concatenate((live, np.array(cuts_doc, np.int64)))
    p_at = np.concatenate((start[live], np.array(cuts_at, np.int64)))
    order = np.argsort(p_at, kind="stable")
    p_doc, p_at = p_doc[order], p_at[order]
    while at < len(p_at):
        end = max(at + 1, int(np.searchsorted(p_at, p_at[at] + 200_000, side="left")))
        last = p_at[end] if end < len(p_at) else len(code)
        sums = np.add.reduceat(lanes[code[p_at[at] : last]], p_at[at:end] - p_at[at], axis=0)
        np.add.at(ones, p_doc[at:end], np.ascontiguousarray(sums).view("<u2").astype(np.int64))
        at = end
    bits = np.packbits(ones * 2 > count[:, None], axis=1)
    out = np.ascontiguousarray(bits).view("<u8").reshape(n, 2)
    return out, has


def _fingerprint_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for low in range(0, b.num_rows, 2000):
            part = b.slice(low, 2000)
            fp, has = fingerprints(part.column(2))
            if has.any():
                ids, keys = (part.column(i).filter(pa.array(has)) for i in (0, 1))
                yield pa.RecordBatch.from_arrays([ids, keys, pa.array(fp[has, 0].view(np.int64)), pa.array(fp[has, 1].view(np.int64))], names=["id", "key", "a", "b"])


def _counts(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """(n, 60) popcounts of the segments of each fingerprint."""
    bits = np.unpackbits(np.stack((a, b), 1).view(np.uint8).reshape(len(a), 16), axis=1)[:, :120]
    return bits[:, ::2] + bits[:, 1::2]


_POW3 = 3 ** np.arange(SEGMENTS)


def _points_of(part: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    a, b = (part.column(i).to_numpy(zero_copy_only=False).view(np.uint64) for i in (0, 1))
    return a, b, _counts(a, b)


def _home_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(cell, n): how many points of a task have their own place in each cell."""
    seen = np.zeros(GROUPS * 3**SEGMENTS, np.int64)
    for batch in batches:
        for low in range(0, batch.num_rows, 20_000):
            counts = _points_of(batch.slice(low, 20_000))[2]
            for g in range(GROUPS):
                seen += np.bincount(counts[:, _OF_GROUP[g]].astype(np.int64) @ _POW3 + g * 3**SEGMENTS, minlength=len(seen))
    some = np.flatnonzero(seen)
    yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array(seen[some])], names=["cell", "n"])


def _grid_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Each point's rows: (cell, home, a, b, node), at home and as a visitor."""
    for batch in batches:
        for low in range(0, batch.num_rows, 10_000):
            part = batch.slice(low, 10_000)
            a, b, counts = _points_of(part)
            cells, homes, rows = [], [], []
            for g in range(GROUPS):
                own = counts[:, _OF_GROUP[g]]
                home = own.astype(np.int64) @ _POW3 + g * 3**SEGMENTS
                who, j = np.nonzero(own < 2)
                cells += [home, home[who] + _POW3[j]]
                homes += [np.ones(len(a), bool), np.zeros(len(who), bool)]
                rows += [np.arange(len(a)), who]
            row = np.concatenate(rows)
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(cells).astype(np.int32)), pa.array(np.concatenate(homes)), pa.array(a[row].view(np.int64)), pa.array(b[row].view(np.int64)), part.column(2).take(pa.array(row))], names=["cell", "home", "a", "b", "node"])


def crowded(homes: DataFrame, block: int) -> DataFrame:
    """(cell, blocks): cells with more than `block` rows, visitors included, from the counts (cell, n) of points at home."""
    own = homes.groupBy("cell").agg(F.sum("n").alias("n"))
    point = F.pmod(F.col("cell"), F.lit(3**SEGMENTS))
    step = lambda p: F.when(F.floor(point / F.lit(int(p))) % 3 < 2, F.struct((F.col("cell") + int(p)).cast("int").alias("cell"), F.col("n")))
    rows = own.select(F.explode(F.array_compact(F.array(F.struct("cell", "n"), *[step(p) for p in _POW3]))).alias("r")).select("r.*")
    return rows.groupBy("cell").agg(F.sum("n").alias("n")).filter(F.col("n") > block).select("cell", F.ceil(F.col("n") / block).cast("int").alias("blocks"))


def in_blocks(cells: DataFrame, hot: DataFrame) -> DataFrame:
    """cells' rows for all tasks that need them, with `sub`, the pair of blocks, and `side`: 0 or 1 for the first or second of
    two blocks, 2 where a block meets itself."""
    block = F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int")
    other = F.explode(F.sequence(F.lit(0), F.coalesce("blocks", F.lit(1)) - 1)).alias("other")
    rows = cells.join(F.broadcast(hot), "cell", "left").select("*", F.coalesce(block, F.lit(0)).alias("block"), other)  # a row a cell at most: the grid has a million, whatever the data
    sub = F.least("block", "other") * F.coalesce("blocks", F.lit(1)) + F.greatest("block", "other")
    side = F.when(F.col("block") == F.col("other"), 2).when(F.col("block") < F.col("other"), 0).otherwise(1)
    return rows.select("cell", sub.alias("sub"), side.cast("byte").alias("side"), "home", "a", "b", "node")


def _block_edges(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """A spanning forest of the near pairs of a task's cells and pairs of blocks."""
        t = batches_table(batches)
        if t is None:
            return
        home, side = t["home"].to_numpy(), t["side"].to_numpy()
        a, b = (t[c].to_numpy().view(np.uint64) for c in ("a", "b"))
        ids, index = np.unique(t["node"].to_numpy(), return_inverse=True)
        place = (t["cell"].to_numpy().astype(np.int64) << 32) | t["sub"].to_numpy()
        del t
        _, place = np.unique(place, return_inverse=True)
        key = place * 2 + (side == 1)
        # what is held against others: the points at home, by place and side
        held = np.flatnonzero(home)
        held = held[np.argsort(key[held], kind="stable")]
        own = key[held]
        alone = side[held] == 2
        ask = [(held[alone], np.flatnonzero(alone) + 1, np.searchsorted(own, own[alone], side="right"))]
        for who, to in ((~home & (side == 2), 0), (side == 1, -1), (~home & (side == 0), 1)):
            who = np.flatnonzero(who)
            goal = key[who] + to
            ask.append((who, np.searchsorted(own, goal), np.searchsorted(own, goal, side="right")))
        x, y = np.zeros(0, np.int64), np.zeros(0, np.int64)
        for who, start, stop in ask:
            some = stop > start
            who, start, stop = who[some], start[some], stop[some]
            for row, at in ragged_chunks(start, stop, CHUNK):
                p, q = who[row], held[at]
                near = np.bitwise_count(a[p] ^ a[q]) + np.bitwise_count(b[p] ^ b[q]) <= k
                if near.any():
                    x, y = np.concatenate((x, index[p[near]])), np.concatenate((y, index[q[near]]))
                if len(x) > CHUNK:
                    x, y = _forest(x, y, len(ids))
        x, y = _forest(x, y, len(ids))
        yield pa.RecordBatch.from_arrays([pa.array(ids[x]), pa.array(ids[y])], names=["u", "v"])

    return run


def _forest(x: np.ndarray, y: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    label = components(x, y, n)
    member = np.flatnonzero(label != np.arange(n))
    return member, label[member]


def link(edges: DataFrame) -> DataFrame:
    """(node, root): the smallest node of each component of the edges (u, v), by alternating large and small stars."""
    pairs = cut(edges.filter("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    before = None
    while True:
        both = pairs.union(pairs.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.filter("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.u", "e.v")
        pairs = cut(small.filter("u <> v").distinct())
        now = pairs.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("s")).first()
        if now == before:
            return pairs.select(F.col("u").alias("node"), F.col("v").alias("root"))
        before = now


def clusters(docs: DataFrame, text="text", doc_id="doc_id", k=K, block=BLOCK) -> DataFrame:
    """(id, key, root): a row for each row of docs that has a near copy; key tells texts apart, root groups."""
    three, _ = by_place(docs, id=doc_id, text=text)
    three = three.select("id", text_key(F.col("text")).alias("key"), F.col("text").cast("string").alias("text"))
    prints = cut(three.mapInArrow(_fingerprint_batches, f"id {sql_type(three, 'id')}, key long, a long, b long"))
    # once written, the numbers of points stay as they are
    points = cut(prints.groupBy("a", "b").agg(F.count("*").alias("n")).select("a", "b", F.monotonically_increasing_id().alias("node"), "n"))
    three = points.select("a", "b", "node")
    hot = crowded(three.mapInArrow(_home_batches, "cell int, n long"), block)
    cells = in_blocks(three.mapInArrow(_grid_batches, "cell int, home boolean, a long, b long, node long"), hot)
    parts = max(cells.sparkSession.sparkContext.defaultParallelism, points.count() * GROUPS * (1 + 3 * SEGMENTS // 4) // PART_ROWS)
    edges = cells.repartition(parts, "cell", "sub").mapInArrow(_block_edges(k), "u long, v long")
    named = points.join(link(edges), "node", "left").select("a", "b", "n", F.coalesce("root", "node").alias("root"))
    whole = named.groupBy("root").agg(F.sum("n").alias("size")).filter("size > 1").select("root")
    return prints.join(named.join(whole, "root").select("a", "b", "root"), ["a", "b"]).select("id", "key", "root")


def groups(docs: DataFrame, text="text", doc_id="doc_id", k=K) -> DataFrame:
    """(doc_id, group_id): the documents that have a near copy, with the smallest id of their group."""
    rows = cut(clusters(docs, text, doc_id, k).groupBy("root", "id").agg(F.lit(True).alias("there")))
    return rows.join(rows.groupBy("root").agg(F.min("id").alias("group_id")), "root").select(F.col("id").alias("doc_id"), "group_id").distinct()


def dedup(docs: DataFrame, text="text", doc_id="doc_id", k=K) -> DataFrame:
    """docs with one row of each group."""
    texts = clusters(docs, text, doc_id, k).groupBy("root", "id", "key").agg(F.count("*").alias("n"))
    best = texts.groupBy("root").agg(F.min(F.struct(F.col("id").isNull().alias("none"), "id", "key")).alias("best"))
    won = F.col("id").eqNullSafe(F.col("best.id")) & (F.col("key") == F.col("best.key"))
    texts = cut(texts.join(best, "root").select(F.col("id").alias("own_id"), F.col("key").alias("own_key"), "n", won.alias("won")))
    placed, back = by_place(docs, id=doc_id, text=text)
    placed = placed.withColumn("key", text_key(F.col("text")))
    same = F.col("id").eqNullSafe(F.col("own_id")) & (F.col("key") == F.col("own_key"))
    rest = placed.join(texts.filter("not won or n > 1"), same, "left_anti")
    twice = texts.filter("won and n > 1")
    if not twice.isEmpty():  # of a row that is repeated one goes on
        rest = rest.union(placed.join(twice, same, "left_semi").dropDuplicates(["id", "key"]))
    return back(rest)


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: one document of each group stays; ungrouped ones all stay."""
    return dedup(docs)


def query(spark, sf_dir: str) -> DataFrame:
    return groups(load(spark, sf_dir, "documents")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("group_id"), F.lit(False)))
