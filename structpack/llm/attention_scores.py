"""Language-model scores from a small causal self-attention model, trained here.

Texts are cut at spaces, and each piece (with the space before it) is encoded by a public byte-level BPE vocabulary; a
batch's distinct pieces are encoded once. One pass over the whole corpus counts all subword ids. Ids are ranked by
count: the most frequent ones are classes of their own, the others form shared classes. Every id that occurs has an input row of its own. The model predicts the class from the context and, by a second softmax over the class's ids,
the id inside its class from the same state; that one starts at the shares of the counts. Ids that don't occur in the
corpus share an input row and keep the probability of their counts.

The model is one block of masked attention and a two-layer perceptron. Every token of every document is predicted once in
training: texts are cut into windows of CONTEXT tokens one behind the other, documents are dealt to rounds by hash, and
inside a round to tasks of so many windows, which take local Adam steps on their windows in random order; parameters are
averaged between rounds. A share below one draws windows by hash instead. The numbers of single and of shared classes are
those at which a token of this corpus costs the fewest outputs.

Texts are encoded once; counts, training and scoring read the ids from the written table.

Scoring covers whole texts with windows of CONTEXT tokens that overlap by CONTEXT - STRIDE; a token is scored in
the one window in which it is among the last STRIDE (or in the first window of its text), with at least CONTEXT - STRIDE
tokens before it where the text has them. Windows of many documents go through the model in one batch.

Training steps and scores are written twice: here in numpy, and in attention_kernel.rs, which runs where attention_native.py can
compile and load it. Both give the same up to rounding.

Defined results: NULL and empty texts have 0 tokens and a NULL score; rows repeated exactly score alike up to rounding; an
empty corpus gives an untrained, uniform model; ids may have any type; other columns are ignored, whatever their names.
"""

from __future__ import annotations

import base64
import math
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from structpack.llm.attention_native import SIZES, Native, build
from structpack.llm.common import batches_table, by_place, cut, load, ragged, sql_type

VOCABULARY = "/opt/tokenizers/byte_bpe_multi_50k.tiktoken"
PATTERN = r"'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
CONTEXT, STRIDE, WIDTH, HIDDEN = 32, 16, 16, 32
#: Of a model that is made for no particular corpus: its ids and classes.
INPUTS, CLASSES = 50_304, 248
TRAIN_SHARE, TASK_WINDOWS, ROUNDS, BATCH, RATE, SEED = 1.0, 131_072, 2, 256, 1.5e-2, 7
#: Windows that go through the model at once, and cells of a softmax inside classes: so many stay in a core's cache.
PART, CELLS = 128, 1 << 18
#: Parts of a scored batch whose ids are told apart inside their classes together.
SCORED = 16


# ---- subwords


class Subwords:
    """Ids of texts; made from the lines of a rank file."""

    def __init__(self, lines: bytes):
        self.lines, self.enc = lines, None

    def __getstate__(self):
        return {"lines": self.lines, "enc": None}

    def _load(self):
        if self.enc is None:
            import tiktoken

            ranks = {base64.b64decode(a): int(b) for a, b in (x.split() for x in self.lines.splitlines() if x)}
            self.enc = tiktoken.Encoding("subwords", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})
            self.opens = np.zeros(max(ranks.values()) + 1, bool)
            self.opens[[i for b, i in ranks.items() if b[:1] == b" "]] = True
        return self.enc

    def _pieces(self, pieces: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all pieces in a row, and where each piece begins."""
        enc = self._load()
        text = pc.binary_join(pa.ListArray.from_arrays([0, len(pieces)], pieces), pa.scalar(" ", pieces.type))[0].as_py()
        ids = enc.encode_to_numpy(" " + text, disallowed_special=()).astype(np.int32)
        starts = np.flatnonzero(self.opens[ids])
        if len(starts) != len(pieces):  # white space that a token spans in an unusual way
            each = enc.encode_ordinary_batch([" " + p for p in pieces.to_pylist()], num_threads=1)
            starts = np.cumsum([0, *map(len, each)])[:-1]
            ids = np.fromiter((i for e in each for i in e), np.int32)
        return ids, np.append(starts, len(ids))

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids, offsets) of a batch of texts."""
        lists = pc.split_pattern(pc.fill_null(texts.cast(pa.large_string()), ""), " ")
        off = lists.offsets.to_numpy()
        coded = lists.flatten().dictionary_encode()
        pieces = coded.dictionary
        full = np.diff(np.frombuffer(pieces.buffers()[1], np.int64, len(pieces) + 1, 8 * pieces.offset)) > 0 if len(pieces) else np.zeros(0, bool)
        ids, starts = self._pieces(pieces.filter(pa.array(full))) if full.any() else (np.zeros(0, np.int32), np.zeros(1, np.int64))
        begin, size = np.zeros((2, len(pieces)), np.int64)
        begin[full], size[full] = starts[:-1], np.diff(starts)
        code = coded.indices.to_numpy()
        each = size.take(code)
        total = np.concatenate(([0], np.cumsum(each)))
        at = np.repeat(begin.take(code) - total[:-1], each)
        at += np.arange(len(at))
        return ids.take(at), total[off - off[0]]


def window_starts(n: np.ndarray, stride: int = STRIDE) -> tuple[np.ndarray, np.ndarray]:
    """(text, start) of the windows that cover texts of n tokens."""
    count = np.where(n > 0, 1 + np.maximum(0, -(-(n - CONTEXT) // stride)), 0)
    text, k = ragged(np.zeros(len(n), np.int64), count)
    return text, k * stride


# ---- what is gathered from the corpus


def drawn(keys: np.ndarray, off: np.ndarray, share: float) -> tuple[np.ndarray, np.ndarray]:
    """(text, start) of the windows that train: all, or a share of them by hash."""
    text, start = window_starts(np.diff(off), CONTEXT)
    if share >= 1:
        return text, start
    key = keys[text].view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + start.astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)
    key ^= key >> np.uint64(29)
    key *= np.uint64(0xBF58476D1CE4E5B9)
    key ^= key >> np.uint64(32)
    some = key < np.uint64(share * (2**64 - 2048))
    return text[some], start[some]


class Windows(NamedTuple):
    """Windows of one row of ids: flat[first] is the id before a window's first (-1 at a text's start), size its tokens."""

    flat: np.ndarray
    first: np.ndarray
    size: np.ndarray

    def ids(self, some: np.ndarray) -> np.ndarray:
        """(windows, 1 + CONTEXT) ids, -1 behind a window's end."""
        out = self.flat.take(self.first[some, None] + np.arange(CONTEXT + 1), mode="clip")
        short = np.flatnonzero(self.size[some] < CONTEXT)
        out[short] = np.where(np.arange(CONTEXT + 1) > self.size[some[short], None], -1, out[short])
        return out


def training_windows(ids: np.ndarray, off: np.ndarray, keys: np.ndarray, share: float) -> Windows:
    text, start = drawn(keys, off, share)
    flat = np.insert(ids.astype(np.int32), off[:-1], -1)
    return Windows(flat, off[text] + text + start, np.minimum(CONTEXT, off[text + 1] - off[text] - start))


def _encode_batches(subwords: Subwords):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """(doc_id, key, ids): two bytes an id."""
        for b in batches:
            for low in range(0, b.num_rows, 5000):
                part = b.slice(low, 5000)
                ids, off = subwords.encode(part.column(2))
                raw = pa.Array.from_buffers(pa.large_binary(), part.num_rows, [None, pa.py_buffer((off * 2).astype(np.int64)), pa.py_buffer(ids.astype("<u2").tobytes())])
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), raw.cast(pa.binary())], names=["doc_id", "key", "ids"])

    return run


def _ids_of(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(ids, offsets) of a column of encoded texts."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    start = np.frombuffer(column.buffers()[1], np.int32, len(column) + 1, 4 * column.offset).astype(np.int64)
    data = column.buffers()[2]
    ids = np.frombuffer(data, "<u2", (start[-1] - start[0]) // 2, int(start[0])) if data is not None and start[-1] > start[0] else np.zeros(0, "<u2")
    return ids.astype(np.int32), (start - start[0]) // 2


def _gather_batches(share: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """(id, count) for a task's whole text, and (-1, windows that train)."""
        counts, windows = np.zeros(0, np.int64), 0
        for b in batches:
            ids, off = _ids_of(b.column(1))
            seen = np.bincount(ids, minlength=len(counts)).astype(np.int64)
            seen[: len(counts)] += counts
            counts = seen
            windows += len(drawn(b.column(0).to_numpy(), off, share)[0])
        some = np.flatnonzero(counts)
        yield pa.RecordBatch.from_arrays([pa.array(np.append(some, -1)), pa.array(np.append(counts[some], windows))], names=["key", "n"])

    return run


class Classes:
    """Ranks, classes and in-class log probabilities of ids, from their counts. A class's ids are neighbours by rank."""

    def __init__(self, counts: np.ndarray):
        n = len(counts)
        order = np.argsort(-counts, kind="stable")
        self.rank = np.empty(n, np.int32)
        self.rank[order] = np.arange(n)
        self.seen = int(np.count_nonzero(counts))
        self.row = np.concatenate(([0], np.minimum(self.rank, self.seen) + 1)).astype(np.int32)
        by_rank, self.size = cheapest_classes(counts[order] + 1.0)
        self.cls = np.empty(n, np.int32)
        self.cls[order] = by_rank
        total = np.bincount(self.cls, counts + 1.0, minlength=self.size)
        self.logq = np.log((counts + 1.0) / total[self.cls]).astype(np.float32)
        self.unigram = np.log((counts + 1.0) / (counts + 1.0).sum()).astype(np.float32)
        # by class: the ranks of its ids that occur, and the share of those that don't
        self.ranked = self.logq[order]
        last = np.searchsorted(by_rank, np.arange(self.size), side="right")
        self.first = np.minimum(np.searchsorted(by_rank, np.arange(self.size)), self.seen)
        self.last = np.minimum(last, self.seen)
        unseen = np.bincount(by_rank[self.seen :], minlength=self.size)
        with np.errstate(divide="ignore", invalid="ignore"):
            self.unseen = np.where(total > 0, unseen / np.maximum(total, 1e-300), 0.0).astype(np.float32)
        self.shared = (self.last > self.first) & (self.last - self.first + unseen > 1)

    def inputs(self, ids: np.ndarray) -> np.ndarray:
        """Rows of the input table: 0 for -1, the start of a text, then ids by rank, then the row of ids that don't occur."""
        return self.row.take(ids + 1)

    def inside(self, W: np.ndarray, states: np.ndarray, ids: np.ndarray, w=None, gs=None, gW=None) -> np.ndarray:
        """Log probabilities of ids inside their classes; with weights w, the gradients of their negative sum are added to
        those of the states and of W. Shares of the counts multiply exponentials instead of being added to exponents."""
        lp = self.logq.take(ids).astype(np.float64)
        cls = self.cls.take(ids)
        at = np.flatnonzero(self.shared.take(cls) if w is None else self.shared.take(cls) & (w > 0))
        at = at[np.argsort(cls.take(at).astype(np.uint16), kind="stable")]
        cls, ids = cls.take(at), ids.take(at)
        share = np.exp(self.ranked[: len(W)]).astype(W.dtype)
        shared_W = share[:, None] * W if w is not None else None
        safe, grown = _bounded(W), np.zeros_like(W) if w is not None else None
        g_all = np.zeros((len(at) + 1, W.shape[1]), W.dtype) if w is not None else None  # the last for states that have none
        wide = (self.last - self.first)[cls]
        cells = np.concatenate(([0], np.cumsum(wide)))
        low = 0
        while low < len(at):  # as many rows as fill the cells
            high = max(low + 1, int(np.searchsorted(cells, cells[low] + CELLS, side="right")) - 1)
            x, own_cls, place = states.take(at[low:high], axis=0), cls[low:high], self.rank.take(ids[low:high])
            known = place < self.last.take(own_cls)
            mine = cells[low:high] - cells[low] + np.where(known, place - self.first.take(own_cls), 0)
            z = np.empty(cells[high] - cells[low], x.dtype)
            total, top = np.empty(high - low, x.dtype), np.zeros(high - low, x.dtype)
            ends = [*(np.flatnonzero(np.diff(own_cls)) + 1), high - low]
            blocks, begin, cell = [], 0, 0
            for end in ends:
                c = own_cls[begin]
                first, last = self.first[c], self.last[c]
                block = z[cell : (cell := cell + (end - begin) * (last - first))].reshape(end - begin, last - first)
                np.matmul(x[begin:end], W[first:last].T, out=block)
                blocks.append((slice(begin, end), slice(first, last), block, self.unseen[c]))
                begin = end
            own = z.take(mine)
            if not safe:
                for rows, _, block, unseen in blocks:
                    block.max(1, out=top[rows])
                    if unseen:
                        np.maximum(top[rows], 0, out=top[rows])
                    block -= top[rows, None]
            np.exp(z, out=z)
            for rows, members, block, unseen in blocks:
                np.matmul(block, share[members], out=total[rows])
                if unseen:
                    total[rows] += unseen * np.exp(-top[rows])
            lp[at[low:high]] += np.where(known, own, 0) - top - np.log(total)
            if w is not None:
                if known.all():
                    z[mine] -= total / share.take(place)
                else:
                    z[mine[known]] -= total[known] / share.take(place[known])
                scale = (w.take(at[low:high]) / total)[:, None]
                x *= scale
                g = g_all[low:high]
                for rows, members, block, _ in blocks:
                    np.matmul(block, shared_W[members], out=g[rows])
                    grown[members] += block.T @ x[rows]
                g *= scale
            low = high
        if w is not None:
            back = np.full(len(states), len(at))
            back[at] = np.arange(len(at))
            gs += g_all.take(back, axis=0)
            grown *= share[:, None]
            gW += grown
        return lp


def cheapest_classes(mass: np.ndarray) -> tuple[np.ndarray, int]:
    """(class of each rank, number of classes): single ids first, then shared classes. A token costs an output for each class
    and, if its class is shared, one for each id of that. Shared classes are cheapest when their ends are evenly spaced in the
    sum of the roots of the masses; how many of either kind there are is tried out."""
    n, roots = len(mass), np.cumsum(np.sqrt(mass))
    best = None
    for single in (8, 16, 24, 32, 48, 64, 96, 128, 192, 256, 384):
        for shared in (8, 16, 24, 32, 48, 64, 96, 128, 192, 256):
            if single + shared > n:
                continue
            left = roots[-1] - roots[single - 1]
            at = np.minimum((roots[single:] - np.sqrt(mass[single:]) - roots[single - 1]) / left * shared, shared - 1).astype(int)
            cost = single + shared + float((np.bincount(at, mass[single:], shared) * np.bincount(at, minlength=shared)).sum() / mass.sum())
            if best is None or cost < best[0]:
                best = cost, np.concatenate((np.arange(single), single + at)), single + shared
    return best[1:] if best else (np.arange(n), n)


# ---- the model


def fresh(seed: int = SEED, seen: int = INPUTS, classes: int = CLASSES) -> dict[str, np.ndarray]:
    """Parameters for a corpus in which `seen` ids occur, in so many classes."""
    r = np.random.default_rng(seed)
    shapes = {"E": (seen + 2, WIDTH), "P": (CONTEXT, WIDTH), "Q": (WIDTH, 3 * WIDTH), "O": (WIDTH, WIDTH), "A": (WIDTH, HIDDEN), "B": (HIDDEN, WIDTH), "U": (WIDTH, classes)}
    p = {k: (r.standard_normal(s) * (0.3 if k == "E" else 0.05 if k == "P" else s[0] ** -0.5)).astype(np.float32) for k, s in shapes.items()}
    p["E"][-1] = 0  # ids that don't occur: never trained
    return p | {"U": p["U"] * 0.1, "b": np.zeros(classes, np.float32), "W": np.zeros((seen, WIDTH), np.float32)}


def _norm(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Rows of x at the length sqrt(WIDTH), and their factors."""
    r = np.einsum("ij,ij->i", x, x)
    r *= r.dtype.type(1 / x.shape[1])
    r += r.dtype.type(1e-5)
    np.sqrt(r, out=r)
    np.reciprocal(r, out=r)
    return x * r[:, None], r


def _norm_back(g: np.ndarray, y: np.ndarray, r: np.ndarray) -> np.ndarray:
    """The gradient before _norm(), in the place of g."""
    along = np.einsum("ij,ij->i", g, y)
    along *= along.dtype.type(1 / y.shape[1])
    g -= y * along[:, None]
    g *= r[:, None]
    return g


_SEEN = np.tri(CONTEXT, dtype=np.float32)
#: Sums of exponentials need no shift by their maximum while exponents stay below this.
SAFE = 60.0


def _bounded(columns: np.ndarray, bias: float = 0.0) -> bool:
    """Whether products of states, which have the length sqrt(WIDTH), with rows of a table stay in the safe range."""
    return WIDTH**0.5 * math.sqrt(float(np.einsum("ij,ij->i", columns, columns).max(initial=0))) + bias < SAFE


def _scaled(Q: np.ndarray) -> np.ndarray:
    """Q with the factor of the attention scores in the columns of the queries."""
    return np.concatenate((Q[:, :WIDTH] * Q.dtype.type(WIDTH**-0.5), Q[:, WIDTH:]), 1)


def forward(p: dict, x: np.ndarray) -> tuple[np.ndarray, dict]:
    """Normalised states (windows, CONTEXT, WIDTH) after masked attention over input rows x, and what backward() needs."""
    n, size = x.shape
    Q, seen = _scaled(p["Q"]), _SEEN[:size, :size]
    h = p["E"].take(x.ravel(), axis=0)
    placed = h.reshape(n, size * WIDTH)
    placed += p["P"][:size].ravel()
    n1, r1 = _norm(h)
    q, k = ((n1 @ Q[:, i * WIDTH : (i + 1) * WIDTH]).reshape(n, size, WIDTH) for i in range(2))
    v = np.ones((n, size, WIDTH + 1), h.dtype)  # the last column sums the weights
    np.matmul(n1, Q[:, 2 * WIDTH :], out=v.reshape(-1, WIDTH + 1)[:, :WIDTH])
    s = np.matmul(q, k.transpose(0, 2, 1))
    both = Q[:, :WIDTH].astype(float) @ Q[:, WIDTH : 2 * WIDTH].T
    if WIDTH * math.sqrt(np.vdot(both, both)) > SAFE and WIDTH * np.linalg.norm(both, 2) > SAFE:
        s -= np.where(seen > 0, s, -np.inf).max(2, keepdims=True)
        np.minimum(s, SAFE, out=s)
    np.exp(s, out=s)
    s *= seen
    c = np.matmul(s, v).reshape(-1, WIDTH + 1)
    d = np.reciprocal(c[:, WIDTH])
    c = c[:, :WIDTH] * d[:, None]
    h2 = c @ p["O"]
    h2 += h
    n2, r2 = _norm(h2)
    m = n2 @ p["A"]
    np.maximum(m, 0, out=m)
    h3 = m @ p["B"]
    h3 += h2
    n3, r3 = _norm(h3)
    return n3.reshape(n, size, WIDTH), {"Q": Q, "n1": n1, "r1": r1, "q": q, "k": k, "v": v, "s": s, "d": d, "c": c, "n2": n2, "r2": r2, "m": m, "n3": n3, "r3": r3}


def backward(p: dict, f: dict, gz: np.ndarray, d: dict) -> np.ndarray:
    """From the gradient of the states, whose place it takes, the one of the input rows; adds those of the block to d."""
    shape = f["q"].shape
    g3 = _norm_back(gz, f["n3"], f["r3"])
    gm = g3 @ p["B"].T
    gm *= f["m"] > 0
    d["B"] += f["m"].T @ g3
    d["A"] += f["n2"].T @ gm
    g2 = _norm_back(gm @ p["A"].T, f["n2"], f["r2"])
    g2 += g3
    d["O"] += f["c"].T @ g2
    # of the weighted sums before their division: with the column of ones, one product gives what each weight adds
    gc = np.empty((len(g2), WIDTH + 1), g2.dtype)
    np.matmul(g2, p["O"].T, out=gc[:, :WIDTH])
    gc[:, :WIDTH] *= f["d"][:, None]
    np.einsum("ij,ij->i", gc[:, :WIDTH], f["c"], out=gc[:, WIDTH])
    np.negative(gc[:, WIDTH], out=gc[:, WIDTH])
    gc = gc.reshape(*shape[:2], WIDTH + 1)
    gs = np.matmul(gc, f["v"].transpose(0, 2, 1))
    gs *= f["s"]
    gq = np.empty((*shape[:2], 3 * WIDTH), g2.dtype)
    np.matmul(gs, f["k"], out=gq[:, :, :WIDTH])
    np.matmul(gs.transpose(0, 2, 1), f["q"], out=gq[:, :, WIDTH : 2 * WIDTH])
    np.matmul(f["s"].transpose(0, 2, 1), gc[:, :, :WIDTH], out=gq[:, :, 2 * WIDTH :])
    gq = gq.reshape(-1, 3 * WIDTH)
    gQ = f["n1"].T @ gq
    gQ[:, :WIDTH] *= gQ.dtype.type(WIDTH**-0.5)
    d["Q"] += gQ
    g1 = _norm_back(gq @ f["Q"].T, f["n1"], f["r1"])
    g1 += g2
    d["P"][: shape[1]] += g1.reshape(shape[0], -1).sum(0).reshape(shape[1], WIDTH)
    return g1


def log_classes(p: dict, states: np.ndarray) -> np.ndarray:
    z = states @ p["U"]
    z += p["b"]
    z -= z.max(1, keepdims=True)
    z -= np.log(np.exp(z).sum(1, keepdims=True))
    return z


def loss_and_gradient(p: dict, x: np.ndarray, target: np.ndarray, mask: np.ndarray, classes: Classes | None = None, ids: np.ndarray | None = None) -> tuple[float, dict]:
    """Mean negative log probability of the target classes where mask holds, and its gradient; with classes, of the ids."""
    size = x.shape[1]
    goal = target.ravel()
    gz = np.empty((x.size, WIDTH), p["E"].dtype)
    w = mask.ravel().astype(gz.dtype) / gz.dtype.type(max(1, mask.sum()))
    # exponentials of biases multiply those of products
    safe = _bounded(p["U"].T) and float(np.abs(p["b"]).max()) < 20
    weight = np.exp(p["b"]) if safe else np.ones_like(p["b"])
    weighted = np.ascontiguousarray((p["U"] * weight).T)
    loss, d = 0.0, {k: np.zeros_like(v) for k, v in p.items()}
    for low in range(0, len(x), PART):  # a part that stays in cache goes all the way
        rows = slice(low * size, (low + PART) * size)
        f = forward(p, x[low : low + PART])[1]
        part, v = f["n3"], w[rows]
        g = part @ p["U"]
        if not safe:
            g += p["b"]
            g -= g.max(1, keepdims=True)
        cells, to = g.ravel(), goal[rows]
        at = np.arange(len(part)) * g.shape[1] + to
        own = cells.take(at)
        if safe:
            own += p["b"].take(to)
        np.exp(g, out=g)
        total = g @ weight
        loss -= float(((own - np.log(total)) * v).sum())
        # p(class) - target, weighted: the scale goes to the narrow side of each product
        cells[at] -= total / weight.take(to)
        scale = v / total
        d["U"] += (part * scale[:, None]).T @ g
        d["b"] += scale @ g
        np.matmul(g, weighted, out=gz[rows])
        gz[rows] *= scale[:, None]
        if classes is not None:
            loss -= float((classes.inside(p["W"], part, ids.ravel()[rows], v, gz[rows], d["W"]) * v).sum())
        gz[rows] = backward(p, f, gz[rows], d)
    d["U"] *= weight
    d["b"] *= weight
    order = np.argsort(x.ravel().astype(np.uint16 if len(p["E"]) < 1 << 16 else np.int64), kind="stable")
    row = x.ravel()[order]
    first = np.flatnonzero(np.diff(row, prepend=-1))
    d["E"][row[first]] = np.add.reduceat(gz.take(order, axis=0), first, axis=0)
    return loss, d


def keep_memory() -> None:
    """glibc gives large arrays back to the system when they are freed, until one of nearly 32 MB was: then it keeps them."""
    np.empty(31 << 20, np.uint8)


def train(p: dict, classes: Classes, windows: Windows, seed: int, native: Native | None = None) -> tuple[dict, float]:
    """One pass of Adam over the windows; parameters and the mean loss seen."""
    if native and native.lib:
        return native.train(p, classes, windows, np.random.default_rng(seed).permutation(len(windows.first)), BATCH, RATE)
    keep_memory()
    p = {k: v.copy() for k, v in p.items()}
    m, s = ({k: np.zeros_like(v) for k, v in p.items()} for _ in range(2))
    order = np.random.default_rng(seed).permutation(len(windows.first))
    losses = []
    for t, low in enumerate(range(0, len(order), BATCH), 1):
        some = order[low : low + BATCH]
        ids = windows.ids(some)
        mask = np.arange(CONTEXT) < windows.size[some, None]
        goal = np.where(mask, ids[:, 1:], 0)
        x = classes.inputs(ids[:, :-1])
        met = np.zeros(len(p["E"]), bool)
        met[x] = True
        rows, x = np.flatnonzero(met), (np.cumsum(met) - 1).take(x)
        loss, g = loss_and_gradient(p | {"E": p["E"].take(rows, axis=0)}, x, classes.cls.take(goal), mask, classes, goal)
        losses.append(loss)
        for k in p:
            at = rows if k == "E" else slice(None)  # input rows move when they are met
            mk, sk = m[k][at], s[k][at]
            mk += np.float32(0.1) * (g[k] - mk)
            sk += np.float32(0.01) * (g[k] ** 2 - sk)
            if k == "E":
                m[k][at], s[k][at] = mk, sk
            p[k][at] -= np.float32(RATE / (1 - 0.9**t)) * mk / (np.sqrt(sk * np.float32(1 / (1 - 0.99**t))) + np.float32(1e-8))
    return p, float(np.mean(losses)) if losses else 0.0


def flatten(p: dict) -> np.ndarray:
    return np.concatenate([p[k].ravel() for k in sorted(p)])


def unflatten(x: np.ndarray, like: dict) -> dict:
    out, at = {}, 0
    for k, v in sorted(like.items()):
        out[k] = x[at : at + v.size].reshape(v.shape).astype(np.float32)
        at += v.size
    return out


def _train_batches(p: dict, classes: Classes, seed: int, share: float, native: Native | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = batches_table(batches)
        if t is None:
            return
        t = t.sort_by("key")
        ids, off = _ids_of(t["ids"])
        windows = training_windows(ids, off, t["key"].to_numpy(), share)
        if not len(windows.first):
            return
        new, loss = train(p, classes, windows, seed, native)
        yield pa.RecordBatch.from_arrays([pa.array([float(len(windows.first))]), pa.array([loss]), pa.array([flatten(new)], pa.list_(pa.float32()))], names=["weight", "loss", "p"])

    return run


def _mean_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    weight, loss, total = 0.0, 0.0, None
    for b in batches:
        for w, x, p in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2)):
            part = w * p.values.to_numpy().astype(np.float64)
            weight, loss, total = weight + w, loss + w * x, part if total is None else total + part
    if total is not None:
        yield pa.RecordBatch.from_arrays([pa.array([weight]), pa.array([loss / weight]), pa.array([(total / weight).astype(np.float32)], pa.list_(pa.float32()))], names=["weight", "loss", "p"])


class Model:
    """Scoring with trained parameters. A window is taken apart into what it scores (its last STRIDE positions, or the first
    ones of a text) and what these see: states are computed for the former only, keys and values for both."""

    def __init__(self, params: dict, classes: Classes, losses: list[float], trained: int = 0, native: Native | None = None):
        self.params, self.classes, self.losses, self.trained, self.native = params, classes, losses, trained, native
        p = params
        self.q = p["Q"][:, :WIDTH] * np.float32(WIDTH**-0.5)
        self.k, self.v = (np.ascontiguousarray(p["Q"][:, i * WIDTH : (i + 1) * WIDTH]) for i in (1, 2))
        self.weight = np.exp(p["b"])
        # inputs of both products have the length sqrt(WIDTH): these bounds hold for any text
        self.most_s = WIDTH * np.linalg.norm(self.q.astype(float) @ p["Q"][:, WIDTH : 2 * WIDTH].T, 2)
        self.most_z = WIDTH**0.5 * np.linalg.norm(p["U"].astype(float), axis=0).max()

    def states(self, x: np.ndarray, first: int) -> np.ndarray:
        """forward()'s states at positions from `first` on."""
        p, (n, size) = self.params, x.shape
        own = size - first
        h = p["E"].take(x.ravel(), axis=0)
        placed = h.reshape(n, size * WIDTH)
        placed += p["P"][:size].ravel()
        n1, _ = _norm(h)
        k = (n1 @ self.k).reshape(n, size, WIDTH)
        v = np.ones((n, size, WIDTH + 1), np.float32)  # the last column sums the weights
        np.matmul(n1, self.v, out=v.reshape(-1, WIDTH + 1)[:, :WIDTH])
        h, n1 = (y.reshape(n, size, WIDTH)[:, first:].reshape(-1, WIDTH) for y in (h, n1))
        q = (n1 @ self.q).reshape(n, own, WIDTH)
        s = np.matmul(q, k.transpose(0, 2, 1))
        seen = _SEEN[first:size, :size]
        if self.most_s > 80:
            s += np.where(seen > 0, np.float32(0), np.float32(-1e9))
            s -= s.max(2, keepdims=True)
        np.exp(s, out=s)
        s *= seen
        c = np.matmul(s, v).reshape(-1, WIDTH + 1)
        c = c[:, :WIDTH] * np.reciprocal(c[:, WIDTH])[:, None]
        h2 = c @ p["O"]
        h2 += h
        n2, _ = _norm(h2)
        m = n2 @ p["A"]
        np.maximum(m, 0, out=m)
        h2 += m @ p["B"]
        return _norm(h2)[0].reshape(n, own, WIDTH)

    def log_class(self, states: np.ndarray, goal: np.ndarray) -> np.ndarray:
        """Log probabilities of the given class of each state."""
        if self.most_z > 60 or np.abs(self.params["b"]).max() > 20:
            return log_classes(self.params, states)[np.arange(len(goal)), goal]
        z = states @ self.params["U"]
        own = z.ravel().take(np.arange(len(goal)) * z.shape[1] + goal) + self.params["b"].take(goal)
        np.exp(z, out=z)
        return own - np.log(z @ self.weight)

    def score(self, ids: np.ndarray, off: np.ndarray, step: int = PART) -> np.ndarray:
        """Sums of the negative log probabilities of each text's tokens."""
        if self.native and self.native.lib:
            return self.native.score(self.params, self.classes, ids, off)
        n = np.diff(off)
        out = np.zeros(len(n))
        if not len(ids):
            return out
        rows = np.zeros(len(ids) + CONTEXT, np.int32)
        rows[1 : len(ids) + 1] = self.classes.inputs(ids)
        rows[off[:-1][n > 0]] = 0
        lp = np.empty(len(ids))
        text, k = ragged(np.zeros(len(n), np.int64), -(-n // STRIDE))
        begin = off[:-1][text] + k * STRIDE
        left = np.minimum(off[1:][text] - begin, STRIDE)
        for later in (False, True):
            # positions before the scored ones are the window's head; what lies behind a text's end is seen by nothing scored
            head = CONTEXT - STRIDE if later else 0
            some = np.flatnonzero((k > 0) == later)
            for low in range(0, len(some), SCORED * step):
                group = some[low : low + SCORED * step]
                there = np.arange(STRIDE) < left[group, None]
                at = (begin[group, None] + np.arange(STRIDE))[there]
                goal = ids.take(at)
                cls, states, log = self.classes.cls.take(goal), np.empty((len(at), WIDTH), np.float32), np.empty(len(at))
                done = np.concatenate(([0], np.cumsum(left[group])))
                for i in range(0, len(group), step):
                    mine = group[i : i + step]
                    own = slice(done[i], done[min(i + step, len(group))])
                    got = self.states(rows.take(begin[mine, None] + np.arange(-head, STRIDE)), head)
                    part = there[i : i + step]
                    states[own] = got.reshape(-1, WIDTH) if part.all() else got[part]
                    log[own] = self.log_class(states[own], cls[own])
                log += self.classes.inside(self.params["W"], states, goal)
                lp[at] = log
        np.subtract.at(out, np.flatnonzero(n > 0), np.add.reduceat(lp, off[:-1][n > 0]))
        return out


def encoded(docs: DataFrame, text="text", doc_id="doc_id", vocabulary=VOCABULARY) -> tuple[DataFrame, int]:
    """(doc_id, key, ids) of every row of docs, written once, and the size of the vocabulary."""
    with open(vocabulary, "rb") as f:
        subwords = Subwords(f.read())
    size = max(int(x.split()[1]) for x in subwords.lines.splitlines() if x) + 1
    if size > 1 << 16:
        raise ValueError("ids are stored in two bytes")
    three = by_place(docs, doc_id=doc_id, text=text)[0].select("doc_id", F.xxhash64("text").alias("key"), F.col("text").cast("string"))
    return cut(three.mapInArrow(_encode_batches(subwords), f"doc_id {sql_type(three, 'doc_id')}, key long, ids binary")), size


def fit(ids: DataFrame, size: int, share=TRAIN_SHARE, rounds=ROUNDS, task_windows=TASK_WINDOWS) -> Model:
    """The model of an encoded corpus."""
    two = ids.select("key", "ids").filter(F.octet_length("ids") > 0)
    seen = two.mapInArrow(_gather_batches(share), "key long, n long").groupBy("key").agg(F.sum("n").alias("n")).toPandas()  # at most a row for each id of the vocabulary
    counts = np.zeros(size, np.int64)
    known = seen[seen["key"] >= 0]
    counts[known["key"]] = known["n"]
    classes = Classes(counts)
    tasks = max(1, math.ceil(seen["n"][seen["key"] < 0].sum() / rounds / task_windows))
    params, losses, trained, native = fresh(seen=classes.seen, classes=classes.size), [], 0, build() if (CONTEXT, STRIDE, WIDTH, HIDDEN) == SIZES else None
    for r in range(rounds):
        mine = two.filter(F.pmod(F.xxhash64(F.lit("round"), "key"), F.lit(rounds)) == r)
        parts = mine.repartition(tasks, F.xxhash64(F.lit(r), "key")).mapInArrow(_train_batches(params, classes, SEED + r, share, native), "weight double, loss double, p array<float>")
        if tasks > 8:
            parts = parts.repartition(math.isqrt(tasks)).mapInArrow(_mean_batches, parts.schema)
        got = parts.toArrow()
        if got.num_rows:
            mean = next(_mean_batches(iter(got.to_batches())))
            if got.num_rows > 1:
                mean = next(_mean_batches(iter(got.combine_chunks().to_batches())))
            params = unflatten(mean.column(2)[0].values.to_numpy(), params)
            losses.append(mean.column(1)[0].as_py())
            trained += int(mean.column(0)[0].as_py())
    return Model(params, classes, losses, trained, native)


def _score_batches(model: Model):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for low in range(0, b.num_rows, 1000):
                part = b.slice(low, 1000)
                ids, off = _ids_of(part.column(1))
                keep_memory()
                n, total = np.diff(off), model.score(ids, off)
                mean = pa.array(total / np.maximum(n, 1), mask=n == 0)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(n), mean], names=["doc_id", "tokens", "nll"])

    return run


def scores(ids: DataFrame, model: Model) -> DataFrame:
    """(doc_id, tokens, nll, perplexity) of each row of an encoded corpus."""
    two = ids.select("doc_id", "ids")
    return two.mapInArrow(_score_batches(model), f"doc_id {sql_type(two, 'doc_id')}, tokens long, nll double").withColumn("perplexity", F.exp("nll"))


def score(docs: DataFrame, text="text", doc_id="doc_id", vocabulary=VOCABULARY, **how) -> DataFrame:
    """Each document's scores by the model of all of them."""
    ids, size = encoded(docs, text, doc_id, vocabulary)
    return scores(ids, fit(ids, size, **how))


def query(spark, sf_dir: str) -> DataFrame:
    return score(load(spark, sf_dir, "documents"))
