"""The pipeline against plain Python, stage by stage, on the smallest table; and the guard around the subpackage."""

import shutil
import subprocess
import sys
from collections import Counter, defaultdict
from pathlib import Path

import numpy as np
import pyarrow as pa
import pytest
from test_dedup import brute_groups, brute_windows

import corpus_pipeline
from structpack.llm import quality_lines as ql
from structpack.llm import simhash_grid as sg
from structpack.llm import source_mix as sm
from structpack.llm import swap_packing as sp
from structpack.llm.common import load

REPO = Path(__file__).resolve().parents[2]


def brute_quality(rows):
    """Rows (id, text, source) after the quality rules."""
    hosts, held = defaultdict(set), defaultdict(set)
    for _, t, s in rows:
        hosts[s].add(t)
        for x in t.split("\n"):
            if x.strip(" "):
                held[s, x.strip(" ").lower()].add(t)
    bad = {k for k, v in held.items() if len(v) > ql.MIN_DOCS and len(v) > ql.MAX_SHARE * len(hosts[k[0]])}
    out = []
    for i, t, s in rows:
        left = "\n".join(x for x in t.split("\n") if (s, x.strip(" ").lower()) not in bad)
        if t.strip(" ") and left.strip(" ") and len(left) >= ql.MIN_KEPT * len(t):
            out.append((i, left, s))
    return out


def brute_simhash(rows):
    fp, has = sg.fingerprints(pa.array([t for _, t, _ in rows]))
    d = np.bitwise_count(fp[:, None] ^ fp[None]).sum(2)
    a, b = np.nonzero((d <= sg.K) & has & has[:, None])
    group = brute_groups([i for i, _, _ in rows], [(rows[x][0], rows[y][0]) for x, y in zip(a, b) if x < y])
    return [r for r in rows if group.get(r[0], r[0]) == r[0]]


@pytest.fixture(scope="module")
def stages(spark, sf):
    """What each stage gives for what the one before it kept."""
    docs, out = load(spark, sf.replace("sf0.001", "sf0.01"), "documents"), []
    for name, f in corpus_pipeline.STAGES:
        docs = f(spark, docs, sf).cache()
        out.append((name, docs))
    return out


def rows_of(df):
    return sorted((r["doc_id"], r["text"], r["source"]) for r in df.collect())


def test_stages_against_plain_python(spark, sf, stages):
    start = load(spark, sf.replace("sf0.001", "sf0.01"), "documents")
    before = rows_of(start)
    for (name, df), brute in zip(stages[:3], (brute_quality, lambda rows: [(i, t, s) for (i, t), (_, u, s) in zip(brute_windows([r[:2] for r in rows]), rows) if t == u or t.strip(" ")], brute_simhash)):
        got, want = rows_of(df), sorted(brute(before))
        assert df.columns == start.columns and all(r["n_chars"] == len(r["text"]) for r in df.collect())
        if name == "simhash_near_dedup":  # the search may miss far pairs
            assert len(set(got) ^ set(want)) <= 0.01 * len(want) and {r[0] for r in want} <= {r[0] for r in got}
        else:
            assert got == want, name
        before = got
    mixed = rows_of(stages[3][1])
    times, tokens = Counter(r[0] for r in mixed), Counter()
    for _, t, s in before:
        tokens[s] += len(t.split())
    quota, drawn = sm.quotas(dict(tokens)), Counter()
    for _, t, s in mixed:
        drawn[s] += len(t.split())
    longest = max(len(r[1].split()) for r in before)
    assert set(times) == {r[0] for r in before if r[1].split()} and set(mixed) <= set(before)
    assert all(0 <= drawn[s] - quota[s] <= longest for s in quota)
    covered, bins = Counter(), defaultdict(list)
    for r in stages[4][1].collect():
        covered[r["doc_id"]] += r["length"]
        bins[r["bin_id"]].append((r["offset"], r["length"]))
    assert covered == Counter({i: n * len(t.split()) for (i, t, _), n in ((r, times[r[0]]) for r in before) if t.split()})
    for b in bins.values():
        b.sort()
        assert all(x + n == y for (x, n), (y, _) in zip(b, b[1:])) and sum(b[-1]) <= sp.CAPACITY
    assert len(bins) <= -(-sum(covered.values()) // sp.CAPACITY) + 1


def test_run_gives_the_last_stage(spark, sf):
    got = corpus_pipeline.run(spark, sf)
    assert got.columns == ["bin_id", "doc_id", "piece", "start", "length", "offset"] and got.count() > 100


@pytest.mark.parametrize("rows", [True, False])
def test_run_on_odd_tables(spark, tmp_path, rows):
    """NULLs in any column, empty and very long texts, repeated rows, ids that share texts, names that clash; no rows at all."""
    rng = np.random.default_rng(0)
    say = lambda n: " ".join("".join(rng.choice(list("abcdefghij"), 7)) for _ in range(n))
    a, b, c, long = say(90), say(90), say(90), say(9000)
    table = [(1, a, "s"), (5, a, "s"), (5, b, "s"), (None, c, None), (None, c, None), (6, long, "t"), (7, None, "s"), (8, "", None), (9, " \n ", "s"), (10, long, "t"), (11, say(40), None)]
    names = "doc_id long, text string, lang string, source string, n_chars long, bin_id int, key int, TEXT int, at int, n int, own_id int, __lw_at int, __ql_bad int, __sg_id int, c0 int"
    d = spark.createDataFrame([(i, t, None, s, None, *[7] * 10) for i, t, s in table] if rows else [], names)
    with_case = spark.conf.get("spark.sql.caseSensitive")
    spark.conf.set("spark.sql.caseSensitive", "true")  # only to write a file with both names
    try:
        d.write.parquet(f"{tmp_path}/documents.parquet")
        got = corpus_pipeline.run(spark, str(tmp_path)).collect()
    finally:
        spark.conf.set("spark.sql.caseSensitive", with_case)
    covered = Counter()
    for r in got:
        covered[r["doc_id"]] += r["length"]
    assert set(covered) == ({1, 5, 6, 11, None} if rows else set())
    assert not rows or covered[6] % 9000 == 0 and all(covered[i] % 90 == 0 for i in (1, 5, None)) and covered[11] % 40 == 0


def test_the_rest_works_without_this_subpackage(tmp_path):
    copy = tmp_path / "repo"
    shutil.copytree(REPO, copy, ignore=shutil.ignore_patterns(".git", "llm", "corpus_pipeline.py", "__pycache__"))
    code = "import __spark_entry__ as e; q = e.queries(); assert q and 'pipeline' not in q and not any(n.startswith('op1') for n in q); print(len(q))"
    ran = subprocess.run([sys.executable, "-c", code], cwd=copy, capture_output=True, text=True, timeout=120)
    assert ran.returncode == 0 and int(ran.stdout) > 150, ran.stderr
