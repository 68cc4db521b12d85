"""Best-fit packing of documents into training sequences, improved by swaps.

Documents are cut into pieces of at most `capacity` tokens (whole texts: every token is in exactly one piece) and put,
longest first, each into the bin with the least room that still takes it. A local search then works on the bins with
room left: from the emptiest one it moves a piece to another bin, exchanges a piece for a smaller one there, or two pieces
for one smaller than both, whenever that raises the sum of squared fills, until the bin is empty or no step helps. It
stops for good when the number of bins is what the tokens need at least.

Pieces are packed by shards of about `shard_pieces`, in parallel. The pieces of all bins with room left are then packed
again, by shards that now hold the leftovers of many, and so on until one shard holds them all: a shard's last bins are no
loss. Only ids and lengths are shuffled, and after the first round only those of leftovers.

Tokens are words between white space. Defined results: documents without a word take no room and appear in no bin; rows
repeated exactly are packed as often as they occur; equal lengths go by id, then piece; NULL ids are packed like others;
ids may have any type with an order; other columns are ignored; an empty table gives no bins.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from structpack.llm.common import batches_table, by_place, cut, load, sql_type
from structpack.llm.source_mix import words

CAPACITY, SHARD_PIECES = 4096, 50_000


def best_fit(sizes: list[int], capacity: int) -> list[list[int]]:
    """Indices of sizes by bin; sizes come in the order of packing, each at most capacity."""
    rooms: dict[int, list[int]] = {}
    open_rooms = 0  # bit r: some bin has room r
    bins: list[list[int]] = []
    for i, size in enumerate(sizes):
        fit = open_rooms >> size
        if fit:
            room = (fit & -fit).bit_length() - 1 + size
            b = rooms[room].pop()
            if not rooms[room]:
                open_rooms &= ~(1 << room)
        else:
            b, room = len(bins), capacity
            bins.append([])
        bins[b].append(i)
        if left := room - size:
            if not open_rooms >> left & 1:
                rooms[left] = []
            rooms[left].append(b)
            open_rooms |= 1 << left
    return bins


def swap_search(bins: list[list[int]], sizes: list[int], capacity: int) -> list[list[int]]:
    """bins after the local search; the emptied ones are gone."""
    bins = [list(b) for b in bins]
    need = -(-sum(sizes) // capacity) if sizes else 0
    live = len(bins)
    fill = np.array([sum(sizes[i] for i in b) for b in bins], np.int64)
    loose = [b for b in range(len(bins)) if fill[b] < capacity]
    # the pieces in bins with room: what the search may touch
    item = np.array([i for b in loose for i in bins[b]], np.int64)
    size = np.array([sizes[i] for i in item], np.int64)
    home = np.array([b for b in loose for _ in bins[b]], np.int64)
    stuck: set[int] = set()
    while live > need:
        sources = [b for b in loose if b not in stuck and 0 < fill[b] < capacity]
        if not sources:
            break
        a = min(sources, key=lambda b: (fill[b], b))
        others = np.array([b for b in loose if b != a and fill[b] >= max(fill[a], 1) and fill[b] < capacity], np.int64)
        if not len(others) or int((capacity - fill[others]).sum()) < fill[a]:
            break  # not even perfect filling would empty the emptiest bin
        if _step(a, others, fill, size, home, capacity):
            if fill[a] == 0:
                live -= 1
                stuck.clear()
        else:
            stuck.add(a)
    for b in loose:
        bins[b] = []
    for i, b in zip(item.tolist(), home.tolist()):
        bins[b].append(i)
    return [b for b in bins if b]


def _step(a: int, others: np.ndarray, fill: np.ndarray, size: np.ndarray, home: np.ndarray, capacity: int) -> bool:
    """The best move or exchange that shifts tokens from bin a into one of the others, if there is one."""
    mine = np.flatnonzero(home == a)
    room = capacity - fill[others]
    best, do = 0, None
    for x in mine:  # a whole piece moves: into the least room that takes it
        ok = np.flatnonzero(room >= size[x])
        if len(ok) and size[x] > best:
            best, do = int(size[x]), ([x], [], int(others[ok[np.argmin(room[ok])]]))
    if do is None:
        theirs = np.flatnonzero(np.isin(home, others))
        limit = (capacity - fill)[home[theirs]]
        ones = [([x], int(size[x])) for x in mine]
        twos = [([x, y], int(size[x] + size[y])) for k, x in enumerate(mine) for y in mine[k + 1 :]]
        for group in (ones, twos):  # one for one, then two for one
            for give, total in group:
                shift = total - size[theirs]
                ok = (shift > best) & (shift <= limit)
                if ok.any():
                    k = int(np.argmax(np.where(ok, shift, 0)))
                    best, do = int(shift[k]), (give, [theirs[k]], int(home[theirs[k]]))
            if do:
                break
    if do is None:
        return False
    give, take, to = do
    home[give], home[take] = to, a
    fill[to] += best
    fill[a] -= best
    return True


def pack(sizes: np.ndarray, capacity: int) -> np.ndarray:
    """The bin number of each piece."""
    order = np.argsort(-sizes, kind="stable")
    ordered = sizes[order].tolist()
    out = np.zeros(len(sizes), np.int64)
    for b, members in enumerate(swap_search(best_fit(ordered, capacity), ordered, capacity)):
        out[order[members]] = b
    return out


def _pack_shards(capacity: int, turn: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = batches_table(batches)
        if t is None:
            return
        t = t.sort_by([(c, "ascending") for c in ("shard", "doc_id", "key", "piece")]).combine_chunks()
        shard, size = t["shard"].to_numpy().astype(np.int64), t["length"].to_numpy()
        cuts = np.concatenate(([0], np.flatnonzero(np.diff(shard)) + 1, [len(shard)]))
        number, offset, room = (np.zeros(len(shard), np.int64) for _ in range(3))
        for low, high in zip(cuts[:-1], cuts[1:]):
            if high == low:
                continue
            local = pack(size[low:high], capacity)
            order = np.argsort(local, kind="stable")
            run_ = np.cumsum(size[low:high][order]) - size[low:high][order]
            first = np.concatenate(([True], np.diff(local[order]) > 0))
            base = np.repeat(run_[first], np.diff(np.concatenate((np.flatnonzero(first), [high - low]))))
            offset[low:high][order] = run_ - base
            number[low:high] = (turn << 56) + (shard[low:high] << 32) + local
            room[low:high] = capacity - np.bincount(local, size[low:high]).astype(np.int64)[local]
        yield from pa.table({"bin_id": number, "doc_id": t["doc_id"], "key": t["key"], "piece": t["piece"], "start": t["start"], "length": t["length"], "offset": offset, "room": room}).to_batches(100_000)

    return run


def packed(docs: DataFrame, text="text", doc_id="doc_id", capacity=CAPACITY, shard_pieces=SHARD_PIECES) -> DataFrame:
    """(bin_id, doc_id, piece, start, length, offset): where tokens start..start+length of a document lie."""
    base = by_place(docs, doc_id=doc_id, text=text)[0]
    base = base.select("doc_id", F.xxhash64("text").alias("key"), words(F.col("text")).alias("n")).filter("n > 0")
    base = cut(base)  # texts are read once; what is left of a document is 24 bytes
    starts = F.explode(F.sequence(F.lit(0).cast("long"), F.col("n") - 1, F.lit(capacity).cast("long"))).alias("start")
    pieces = base.select("doc_id", "key", "n", starts)
    pieces = pieces.select("doc_id", "key", "start", F.floor(F.col("start") / capacity).cast("int").alias("piece"), F.least(F.col("n") - F.col("start"), F.lit(capacity).cast("long")).alias("length"))
    count = base.agg(F.sum(F.ceil(F.col("n") / capacity))).first()[0] or 0
    schema = f"bin_id long, doc_id {sql_type(base, 'doc_id')}, key long, piece int, start long, length long, offset long, room long"
    done, turn = [], 0
    while True:
        shards = max(1, math.ceil(count / shard_pieces))
        pieces = pieces.withColumn("shard", F.pmod(F.xxhash64("doc_id", "key", "piece", F.lit(turn)), F.lit(shards)).cast("int"))
        out = pieces.repartition("shard").mapInArrow(_pack_shards(capacity, turn), schema)
        if shards == 1:
            break
        out = cut(out)
        loose = out.filter("room > 0")
        left = loose.count()
        if math.ceil(left / shard_pieces) >= shards:  # too little was filled for leftovers of more shards to meet
            break
        done.append(out.filter("room = 0"))
        pieces, count, turn = loose.select("doc_id", "key", "start", "piece", "length"), left, turn + 1
    for d in done:
        out = out.union(d)
    return out.select("bin_id", "doc_id", "piece", "start", "length", "offset")


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Last pipeline stage: the bins."""
    return packed(docs)


def query(spark, sf_dir: str) -> DataFrame:
    return packed(load(spark, sf_dir, "documents"))


def cover(spark, sf_dir: str) -> DataFrame:
    """What the packing of the whole table must hold: all tokens of each document in pieces of at most the capacity, bins
    without gaps or overlaps, and few enough of them."""
    p = cut(packed(load(spark, sf_dir, "documents")))
    bins = p.groupBy("bin_id").agg(F.sum("length").alias("fill"), F.max(F.col("offset") + F.col("length")).alias("stop"), F.count_distinct("offset").alias("places"), F.count("*").alias("pieces"))
    bad = F.count_if((F.col("fill") > CAPACITY) | (F.col("fill") != F.col("stop")) | (F.col("places") != F.col("pieces")))
    ok = bins.agg((bad == 0).alias("sound"), (F.count("*") <= F.ceil(F.sum("fill") / CAPACITY) + 3).alias("tight"))
    return p.groupBy("doc_id").agg(F.sum("length").alias("tokens"), F.count("*").alias("pieces"), F.max(F.col("start") + F.col("length")).alias("stop")).join(ok)


COVER_SQL = f"""
with d as (select doc_id, cast(len(regexp_extract_all(text, '[^ \\t\\r\\n]+')) as bigint) as tokens from documents)
select doc_id, tokens, cast((tokens + {CAPACITY - 1}) // {CAPACITY} as bigint) as pieces, tokens as stop, true as sound, true as tight from d where tokens > 0
"""
