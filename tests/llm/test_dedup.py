import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import types as T

from structpack.llm import collision_projections as cp
from structpack.llm import line_windows as lw
from structpack.llm import quality_lines as ql
from structpack.llm import simhash_grid as sg
from structpack.llm import source_mix as sm
from structpack.llm.common import components, load, ragged, ragged_chunks

DOC = "doc_id long, text string, lang string, source string, n_chars long, h string, pos int, node string, key string"


def docs(spark, rows):
    full = [(i, t, "en", s, len(t) if t is not None else None, "h", 1, "n", "k") for i, t, s in rows]
    return spark.createDataFrame(full, DOC)


def words(rng, n):
    return [f"{''.join(rng.choice(list('abcdefghijklmnop'), 6))}" for _ in range(n)]


def test_ragged():
    a, b = np.array([3, 10, 10]), np.array([5, 10, 17])
    row, at = ragged(a, b)
    assert list(zip(row, at)) == [(0, 3), (0, 4)] + [(2, i) for i in range(10, 17)]
    for most in (1, 2, 3, 100):
        pieces = list(ragged_chunks(a, b, most))
        assert np.concatenate([p[0] for p in pieces]).tolist() == row.tolist()
        assert np.concatenate([p[1] for p in pieces]).tolist() == at.tolist()
    assert components(np.array([5, 2, 1]), np.array([2, 1, 4]), 6).tolist() == [0, 1, 1, 3, 1, 1]


# ---- SimHash


def brute_groups(ids, near):
    """{id: smallest id of its component} for ids that have a partner."""
    index = {x: k for k, x in enumerate(ids)}
    pairs = [(index[a], index[b]) for a, b in near]
    label = components(np.array([p[0] for p in pairs], int), np.array([p[1] for p in pairs], int), len(ids))
    size = np.bincount(label, minlength=len(ids))
    low = {}
    for k, x in enumerate(ids):
        low[label[k]] = min(low.get(label[k], x), x)
    return {x: low[label[k]] for k, x in enumerate(ids) if size[label[k]] > 1}


def test_simhash_fingerprint_is_the_majority_of_word_bits():
    import xxhash

    text = "Alpha, beta gamma! alpha (delta)"
    bits = [np.unpackbits(np.frombuffer(xxhash.xxh128_digest(w), np.uint8)) for w in ("alpha", "beta", "gamma", "delta")]
    want = np.packbits(np.sum(bits, 0) * 2 > 4).view("<u8")
    got, has = sg.fingerprints(pa.array([text, None, "", " -- !", "x"]))
    assert got[0].tolist() == want.tolist() and has.tolist() == [True, False, False, False, True]


def test_simhash_long_text_is_counted_whole():
    many = [f"w{i}" for i in range(130_000)]
    whole, _ = sg.fingerprints(pa.array([" ".join(many), "x", " ".join(reversed(many))]))
    assert (whole[0] == whole[2]).all()
    import xxhash

    bits = sum(np.unpackbits(np.frombuffer(xxhash.xxh128_digest(w), np.uint8)).astype(np.int64) for w in many)
    assert whole[0].tolist() == np.packbits(bits * 2 > len(many)).view("<u8").tolist()


def test_simhash_groups_against_brute_force(spark, sf):
    d = load(spark, sf.replace("sf0.001", "sf0.01"), "documents")
    table = d.select("doc_id", "text").toPandas()
    fp, has = sg.fingerprints(pa.array(table["text"]))
    x = np.bitwise_count(fp[:, None] ^ fp[None]).sum(2)
    a, b = np.nonzero((x <= sg.K) & has & has[:, None])
    near = [(table["doc_id"][i], table["doc_id"][j]) for i, j in zip(a, b) if i < j]
    want = brute_groups(table["doc_id"].tolist(), near)
    got = {r["doc_id"]: r["group_id"] for r in sg.groups(d).collect()}
    assert len(want) > 100 and sum(got.get(k) == v for k, v in want.items()) >= 0.97 * len(want)
    assert set(got) <= set(want)


def test_simhash_recall_of_pairs_by_distance():
    rng = np.random.default_rng(1)
    for flips, least in ((6, 1.0), (11, 1.0), (14, 0.99), (16, 0.98), (20, 0.93), (22, 0.9)):
        base = rng.integers(0, 2**63, (400, 2), dtype=np.uint64)
        other = base.copy()
        for i in range(400):
            for bit in rng.choice(128, flips, replace=False):
                other[i, bit // 64] ^= np.uint64(1) << np.uint64(bit % 64)
        fp = np.concatenate((base, other))
        batch = pa.RecordBatch.from_arrays([pa.array(fp[:, 0].view(np.int64)), pa.array(fp[:, 1].view(np.int64)), pa.array(np.arange(800))], names=["a", "b", "node"])
        cells = pa.Table.from_batches(list(sg._grid_batches([batch])))
        cells = cells.append_column("sub", pa.array(np.zeros(len(cells), np.int32))).append_column("side", pa.array(np.full(len(cells), 2, np.int8)))
        edges = next(sg._block_edges(sg.K)(iter(cells.to_batches())))
        found = {tuple(sorted(p)) for p in zip(edges.column(0).to_pylist(), edges.column(1).to_pylist())}
        assert all(b - a == 400 for a, b in found)
        assert len(found) >= least * 400, flips


def test_simhash_edge_cases(spark):
    rng = np.random.default_rng(3)
    base = words(rng, 300)
    near = base[:150] + ["changed"] + base[151:]
    rows = [(5, " ".join(base), "s"), (3, " ".join(near), "s"), (9, " ".join(base), "t"), (9, " ".join(base), "t"), (7, None, "s"), (8, "", "s"), (None, " ".join(base), None), (1, " ".join(words(rng, 300)), "s")]
    d = docs(spark, rows)
    got = {(r["doc_id"], r["group_id"]) for r in sg.groups(d).collect()}
    assert got == {(5, 3), (3, 3), (9, 3), (None, 3)}
    kept = sg.stage(spark, d, "")
    assert kept.columns == d.columns
    assert sorted((r["doc_id"] is None, r["doc_id"]) for r in kept.collect() if r["doc_id"] is not None) == [(False, x) for x in (1, 3, 7, 8)]
    assert sg.groups(docs(spark, [])).count() == 0


def test_simhash_stage_keeps_one_row_of_each_group(spark):
    rng = np.random.default_rng(8)
    a, z, n, m = (" ".join(words(rng, 200)) for _ in range(4))
    rows = [(1, a, "s"), (5, a, "s"), (5, z, "s"), (None, n, "s"), (None, n, "t"), (6, m, "s"), (6, m, "s"), (None, None, "s"), (None, None, "s"), (8, " ", "s")]
    got = sorted((str(r["doc_id"]), r["text"] or "") for r in sg.stage(spark, docs(spark, rows), "").collect())
    assert got == sorted([("1", a), ("5", z), ("None", n), ("6", m), ("None", ""), ("None", ""), ("8", " ")])


def test_simhash_ids_of_any_type_and_clashing_names(spark):
    rng = np.random.default_rng(9)
    a, b = (" ".join(words(rng, 100)) for _ in range(2))
    names = "id string, text string, key int, a int, b int, node int, own_id int, root int, TEXT int, c0 int, __sg_id int, n int"
    d = spark.createDataFrame([(i, t, *[7] * 10) for i, t in (("x", a), ("w", a), ("v", b), (None, a))], names)
    assert {tuple(r) for r in sg.groups(d, doc_id="id").collect()} == {("x", "w"), ("w", "w"), (None, "w")}
    kept = sg.dedup(d, doc_id="id")
    assert kept.columns == d.columns and sorted(tuple(r) for r in kept.collect()) == sorted((i, t, *[7] * 10) for i, t in (("w", a), ("v", b)))


@pytest.mark.parametrize("block", [40, 333])
def test_simhash_blocks_find_the_same(spark, block):
    rng = np.random.default_rng(10)
    base = [words(rng, 60) for _ in range(30)]
    rows = []
    for i in range(600):
        w = list(base[i % 30])
        w[int(rng.integers(60))] = f"x{i}"
        rows.append((i, " ".join(w), "s"))
    d = docs(spark, rows)
    label = lambda df: {frozenset(g) for g in _by_root(df)}
    assert label(sg.clusters(d, block=block)) == label(sg.clusters(d)) and len(label(sg.clusters(d))) >= 30


def _by_root(df):
    out = {}
    for r in df.collect():
        out.setdefault(r["root"], []).append(r["id"])
    return out.values()


def test_simhash_hot_group(spark):
    rng = np.random.default_rng(4)
    base = words(rng, 200)
    rows = [(0, " ".join(base), "s")]
    for i in range(1, 1200):
        w = list(base)
        for k in rng.choice(200, 3, replace=False):
            w[k] = f"x{i}y{k}"
        rows.append((i, " ".join(w), "s"))
    got = sg.groups(docs(spark, rows)).collect()
    assert len(got) >= 1195 and {r["group_id"] for r in got} == {0}


# ---- embeddings


def test_recall_is_calibrated():
    rng = np.random.default_rng(0)
    s = np.sqrt(2 - 2 * cp.MIN_COSINE)
    x = np.abs(rng.standard_normal((200_000, cp.M - 1)) * s)
    count = ((x <= cp.Z * s).sum(1) >= cp.least_count(cp.M - 1, cp.RECALL_COUNT, cp.Z)).mean()
    assert 0.98 <= count < 0.995
    assert cp.RECALL_CELL * cp.RECALL_COUNT * (np.abs(rng.standard_normal(400_000)) <= cp.Z_SORT).mean() >= 0.95
    for step in (0.5, 1.9, 4.0):
        a = rng.random(400_000) * step
        assert (np.floor(a / step) == np.floor((a + s * rng.standard_normal(400_000)) / step)).mean() == pytest.approx(cp.same_step(step, s), abs=0.005)
    for n in (1, 500, 50_000, 10**9):
        lead, tables = cp.cells_for(n)
        assert 1 - (1 - cp.same_step(cp.STEP * s, s) ** lead) ** tables >= cp.RECALL_CELL


def test_collisions_against_all_pairs(monkeypatch):
    monkeypatch.setattr(cp, "BLOCK", 32)
    rng = np.random.default_rng(1)
    q = np.clip(np.rint(rng.standard_normal((300, 9)) * 16), -127, 127).astype(np.int8)
    q[200:] = q[:100]
    d = np.abs(q[:, None].astype(int) - q[None])
    want = {(i, j) for i, j in zip(*np.nonzero((d[:, :, 0] <= 20) & ((d[:, :, 1:] <= 9).sum(2) >= 5))) if i < j}
    got = [tuple(sorted(p)) for u, v in cp.collisions(q, 9, 5, 20) for p in zip(u.tolist(), v.tolist())]
    assert len(got) == len(set(got)) and set(got) == want and len(want) > 100


def test_embedding_groups_against_brute_force(spark):
    rng = np.random.default_rng(5)
    base = rng.standard_normal((1500, 64))
    base /= np.linalg.norm(base, axis=1, keepdims=True)
    noise = rng.standard_normal((1200, 64))
    noise /= np.linalg.norm(noise, axis=1, keepdims=True)
    cos = rng.uniform(0.93, 0.999, 1200)[:, None]
    src = base[:1200]
    perp = noise - (noise * src).sum(1, keepdims=True) * src
    perp /= np.linalg.norm(perp, axis=1, keepdims=True)
    x = np.concatenate((base, cos * src + np.sqrt(1 - cos**2) * perp)).astype(np.float32)
    d = spark.createDataFrame([(i, v.tolist(), 0) for i, v in enumerate(x)], "vec_id long, embedding array<float>, label int")
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    a, b = np.nonzero(np.triu(u.astype(np.float64) @ u.T >= cp.MIN_COSINE, 1))
    want = brute_groups(range(len(x)), list(zip(a, b)))
    got = {r["vec_id"]: r["group_id"] for r in cp.groups(d).collect()}
    assert len(want) > 1000 and set(got) <= set(want)
    assert sum(got.get(k) == v for k, v in want.items()) >= 0.95 * len(want)


def test_embedding_edge_cases(spark):
    rows = [(1, [1.0, 0.0], "x"), (2, [2.0, 0.0], "y"), (2, [2.0, 0.0], "y"), (3, None, "z"), (4, [], "z"), (5, [0.0, 0.0], "z"), (6, [1.0, None], "z"), (7, [1.0, 0.0, 0.0], "z"), (8, [float("nan"), 1.0], "z"), (9, [0.0, 1.0], "z"), (None, [1.0, 0.001], "z")]
    d = spark.createDataFrame(rows, "vec_id long, embedding array<float>, node string")
    assert {(r["vec_id"], r["group_id"]) for r in cp.groups(d).collect()} == {(1, 1), (2, 1), (None, 1)}
    assert cp.groups(d.limit(0)).count() == 0


@pytest.mark.parametrize("pairs", [4096, 8])
def test_embedding_recall_of_pairs_at_the_threshold(spark, pairs):
    rng = np.random.default_rng(7)
    x = rng.standard_normal((1000, 48))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    y = rng.standard_normal((1000, 48))
    y -= (y * x).sum(1, keepdims=True) * x
    y = 0.9501 * x + np.sqrt(1 - 0.9501**2) * y / np.linalg.norm(y, axis=1, keepdims=True)
    d = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(np.concatenate((x, y)))], "vec_id long, embedding array<double>")
    got = {(r["vec_id"], r["group_id"]) for r in cp.groups(d, pairs=pairs).collect()}
    assert sum((i + 1000, i) in got for i in range(1000)) >= 930 and len(got) % 2 == 0


def test_perturbed_embeddings_against_sql(spark, duck, sf):
    got = sorted(tuple(r) for r in cp.perturbed_query(spark, sf).select("vec_id", "group_id", "kept").collect())
    want = sorted(duck.execute(cp.PERTURBED_SQL).fetchall())
    assert got == want and len(got) > 300
    assert cp.query(spark, sf).count() == len(duck.execute(cp.SQL).fetchall())


def test_embedding_ids_of_any_type_and_clashing_names(spark):
    rows = [("b", [1.0, 0.0], *[1] * 7), ("a", [1.0, 0.01], *[1] * 7), ("c", [0.0, 1.0], *[1] * 7), (None, [1.0, 0.0], *[1] * 7)]
    d = spark.createDataFrame(rows, "id string, x array<float>, node int, h1 int, n int, X int, cell int, root int, group_id int")
    assert {tuple(r) for r in cp.groups(d, "x", "id").collect()} == {("a", "a"), ("b", "a"), (None, "a")}


def test_embedding_hot_group(spark):
    rng = np.random.default_rng(6)
    x = rng.standard_normal(32)
    d = spark.createDataFrame([(i, (x + 0.05 * rng.standard_normal(32)).tolist()) for i in range(3000)], "vec_id long, embedding array<double>")
    got = cp.groups(d).collect()
    assert len(got) == 3000 and {r["group_id"] for r in got} == {0}


# ---- lines


def brute_windows(rows, width=3):
    """Texts after removal, for rows (id, text) in order of id."""
    seen, out = {}, []
    for i, t in rows:
        if t is None:
            out.append((i, None))
            continue
        lines = t.split("\n")
        gone = set()
        for k in range(len(lines) - width + 1):
            w = tuple(x.strip(" \t\r") for x in lines[k : k + width])
            first = seen.setdefault(w, (i, k))
            if first != (i, k):  # the lines of the first occurrence stay
                gone |= {p for p in range(k, k + width) if first[0] != i or p >= first[1] + width}
        out.append((i, "\n".join(x for k, x in enumerate(lines) if k not in gone)))
    return out


def test_line_windows(spark):
    rows = [(1, "a\nb\nc\nd"), (2, "x\nb\nc\nd\ny"), (3, "q\nq\nq\nq\nq"), (4, None), (5, ""), (6, "a\nb"), (7, " a \nb\t\nc\r\nz"), (8, "a\nb\nc\nd"), (9, "\n\n\n\n")]
    d = docs(spark, [(i, t, "s") for i, t in rows])
    out = lw.dedup(d)
    assert out.columns == [*d.columns, "__lw_removed"]
    got = sorted((r["doc_id"], r["text"]) for r in out.collect())
    assert got == brute_windows(rows)
    assert dict(got)[8] == "" and dict(got)[2] == "x\ny" and dict(got)[3] == "q\nq\nq" and dict(got)[9] == "\n\n"
    kept = {r["doc_id"] for r in lw.stage(spark, d, "").collect()}
    assert 8 not in kept and {4, 5, 6} <= kept


def test_line_windows_repeated_rows_and_ids(spark):
    d = docs(spark, [(1, "a\nb\nc", "s"), (1, "a\nb\nc", "s"), (None, "k\nl\nm", "s"), (1, "z\na\nb\nc", "t"), (2, "k\nl\nm\nn", "s")])
    got = sorted((str(r["doc_id"]), r["text"]) for r in lw.dedup(d).collect())
    both = [t for i, t in got if i == "1"]
    assert both in (["", "", "z\na\nb\nc"], ["a\nb\nc", "a\nb\nc", "z"])
    assert ("None", "k\nl\nm") in got and ("2", "n") in got
    assert lw.dedup(docs(spark, [])).count() == 0


def test_names_that_clash_pass_through(spark):
    names = "doc_id long, text string, source string, __lw_at int, __ql_bad int, __sm_n int, at int, bad int, n int, key int, TEXT int, c0 int, removed int, stay int, rest int, h int, host int, own_id int, n_chars long"
    d = spark.createDataFrame([(i, t, "s", *[7] * 15, 0) for i, t in ((1, "a\nb\nc"), (2, "x\na\nb\nc"), (3, None))], names)
    for f, want in ((lw.stage, {(1, 5), (2, 1), (3, None)}), (ql.stage, {(1, 5), (2, 7)}), (sg.stage, {(1, 5), (2, 7), (3, None)}), (sm.stage, {(1, 5), (2, 7)})):
        out = f(spark, d, "")
        assert out.columns == d.columns
        got = out.collect()
        assert {(r[0], None if r[1] is None else len(r[1])) for r in got} == want
        assert all(r[3:18] == (7,) * 15 for r in got)
        if f in (lw.stage, ql.stage):
            assert all(r["n_chars"] == (None if r[1] is None else len(r[1])) for r in got)


def test_line_operators_run_twice(spark):
    d = docs(spark, [(1, "a\na\na\na", "s"), (2, "b\nc\nd", "s"), (3, "b\nc\nd\ne", "s")])
    for f, name in ((lw.dedup, "__lw_removed"), (ql.clean, "__ql_removed")):
        twice = f(f(d))
        assert twice.columns == [*d.columns, name]
        got = {r["doc_id"]: (r["text"], r[name]) for r in twice.collect()}
        assert got == ({1: ("a\na\na", 0), 2: ("b\nc\nd", 0), 3: ("e", 0)} if f is lw.dedup else {1: ("a\na\na\na", 0), 2: ("b\nc\nd", 0), 3: ("b\nc\nd\ne", 0)})


def test_very_long_texts_and_odd_ids_of_line_operators(spark):
    long = "\n".join(f"l{i}" for i in range(200_000))
    d = spark.createDataFrame([("a", long, "s"), ("b", "z\n" + long, "s"), (None, None, None)], "doc_id string, text string, source string")
    got = {r["doc_id"]: (len(r["text"] or ""), r["__lw_removed"]) for r in lw.dedup(d).collect()}
    assert got == {"a": (len(long), 0), "b": (1, 200_000), None: (0, 0)}
    assert {r["doc_id"] for r in ql.clean(d).collect()} == {"a", "b"}


def test_line_windows_random(spark):
    rng = np.random.default_rng(2)
    rows = [(i, "\n".join(rng.choice(list("abcd"), rng.integers(0, 12)))) for i in range(120)] + [(500, "\n".join(f"line {i % 700}" for i in range(20_000)))]
    got = sorted((r["doc_id"], r["text"]) for r in lw.dedup(docs(spark, [(i, t, "s") for i, t in rows])).collect())
    assert got == brute_windows(rows)


@pytest.mark.parametrize("broadcast_lines", [ql.BROADCAST_LINES, -1])
def test_quality_lines(spark, broadcast_lines):
    rows = [(i, f"Boiler PLATE\nown line {i}\nand {i} more", "hot") for i in range(40)]
    rows += [(100, "boiler plate ", "hot"), (101, "boiler plate\nx", "hot"), (102, "boiler plate\nkept here", "cold"), (103, None, "hot"), (104, "", "hot"), (105, "one\n\n two", None)]
    rows += [(200 + i, "a copied text\nof two lines", "hot") for i in range(60)] + [(0, rows[0][1], "hot")]
    d = docs(spark, rows)
    out = ql.clean(d, max_share=0.3, min_docs=5, broadcast_lines=broadcast_lines)
    assert out.columns == [*d.columns, "__ql_removed"]
    got = {r["doc_id"]: (r["text"], r["__ql_removed"]) for r in out.collect()}
    assert all(got[i] == (f"own line {i}\nand {i} more", 1) for i in range(40))
    assert not {100, 101, 103, 104} & set(got)
    assert got[102] == ("boiler plate\nkept here", 0) and got[105] == ("one\n\n two", 0)
    assert all(200 + i in got for i in range(60)), "copies of one text count once"
    assert out.filter("doc_id = 0").count() == 2
    assert {103, 104} <= {r["doc_id"] for r in ql.clean(d, keep_blank=True, broadcast_lines=broadcast_lines).collect()}
    assert ql.clean(docs(spark, []), broadcast_lines=broadcast_lines).count() == 0


def test_types_of_stages(spark):
    d = docs(spark, [(1, "a\nb\nc", "s")])
    for s in (ql.stage, lw.stage, sg.stage):
        assert [f.dataType for f in s(spark, d, "").schema] == [f.dataType for f in d.schema]
    assert isinstance(d.schema["doc_id"].dataType, T.LongType)
