"""Secret scan by sliding-window entropy.

Candidate strings are runs of at least 16 characters of A-Z a-z 0-9 + / _ - = that hold a digit. Inside a candidate the
maximal runs of each character class are taken, a window slides over each run, and its Shannon entropy is kept up to date
from the two counts that change with a step. A run is a finding when its best window reaches the class's threshold and
the run has the kinds of characters that the class asks for. A run between a class's least length and its window is one
window, and its threshold falls with the logarithm of its length. Of classes that match overlapping places the first in
CLASSES wins. Allow-listed strings (UUIDs, alphabets, placeholders, listed digests) are suppressed, and a finding reports a
mask and a digest, never the secret.

Defined results: NULL and empty texts have no findings; each of several equal rows has its own; positions count code
points and cover whole texts of any length; ids may have any type and NULL ids stay NULL; other columns are ignored; an
empty table has no findings.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Iterator
from typing import NamedTuple

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from structpack.llm.common import by_place, load, sql_type


class CharClass(NamedTuple):
    name: str
    runs: str
    window: int
    bits: float
    needs: tuple[str, ...]
    least: int | None = None  # the window if None

    def window_of(self, size: int) -> tuple[int, float]:
        """Width and threshold of the window for a run of that size; (0, 0) if it is too short."""
        if size < (self.least or self.window):
            return 0, 0.0
        width = min(size, self.window)
        return width, self.bits * math.log2(width) / math.log2(self.window)


CLASSES = (
    CharClass("hex", "[0-9a-f]+", 16, 2.75, ("[0-9]", "[a-f]")),
    CharClass("hex", "[0-9A-F]+", 16, 2.75, ("[0-9]", "[A-F]")),
    CharClass("upper", "[A-Z0-9]+", 16, 3.1, ("[0-9]", "[A-Z]")),
    CharClass("mixed", "[A-Za-z0-9+/_-]+", 20, 3.75, ("[0-9]", "[A-Z]", "[a-z]"), 16),
    CharClass("lower", "[a-z0-9]+", 16, 3.3, ("[0-9]", "[a-z]")),  # last: part of a mixed key is not a key
)
CANDIDATE = r"(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_=-]{16,}"
ALLOWED = (
    r"[0-9a-fA-F]{8}(-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}",
    r".*(EXAMPLE|example|placeholder|PLACEHOLDER|xxxxxx|XXXXXX).*",
    r"(0123456789)+([aA][bB][cC][dD][eE][fF])?.*",
    r".*(abcdefghijklmnop|ABCDEFGHIJKLMNOP).*",
)


def best_window(s: str, width: int) -> tuple[float, int]:
    """The highest entropy of a window of s in bits, and where it starts; (0, -1) if s is shorter."""
    if len(s) < width:
        return 0.0, -1
    xlogx = [0.0] + [n * math.log2(n) for n in range(1, width + 2)]
    count: dict[str, int] = {}
    total = 0.0
    best, where = -1.0, -1
    for i, c in enumerate(s):
        n = count.get(c, 0)
        total += xlogx[n + 1] - xlogx[n]
        count[c] = n + 1
        if i >= width:
            old = s[i - width]
            n = count[old]
            total += xlogx[n - 1] - xlogx[n]
            count[old] = n - 1
        if i >= width - 1 and (h := math.log2(width) - total / width) > best + 1e-12:
            best, where = h, i - width + 1
    return best, where


class Scanner:
    def __init__(self, classes=CLASSES, allowed=ALLOWED, allowed_digests=frozenset()):
        self.classes = [(c, re.compile(c.runs), [re.compile(n) for n in c.needs]) for c in classes]
        self.candidate = re.compile(CANDIDATE)
        self.digit = re.compile("[0-9]")
        self.allowed = re.compile("|".join(f"(?:{p})" for p in allowed)) if allowed else None
        self.digests = allowed_digests

    def scan(self, text: str | None) -> list[tuple]:
        """(start, stop, kind, entropy, mask, digest) for each finding."""
        out = []
        for m in self.candidate.finditer(text or ""):
            s = m.group()
            if not self.digit.search(s):
                continue
            taken: list[tuple[int, int]] = []
            if self.allowed and self.allowed.fullmatch(s.strip("=")):
                continue
            for c, runs, needs in self.classes:
                for r in runs.finditer(s):
                    low, high = r.span()
                    width, least_bits = c.window_of(high - low)
                    if not width or any(low < b and a < high for a, b in taken):
                        continue
                    run = r.group()
                    bits, _ = best_window(run, width)
                    if bits < least_bits or not all(n.search(run) for n in needs) or self.allowed and self.allowed.fullmatch(run):
                        continue
                    digest = hashlib.sha256(run.encode()).hexdigest()
                    taken.append((low, high))
                    if digest not in self.digests:
                        out.append((m.start() + low, m.start() + high, c.name, round(bits, 6), f"{run[:4]}…({len(run)})", digest))
        return sorted(out)


def _scan_batches(scanner: Scanner):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [(i, *f) for i, t in enumerate(b.column(1)) for f in scanner.scan(t.as_py())]
            cols = list(zip(*found)) if found else [()] * 7
            cols[0] = b.column(0).take(pa.array(cols[0], pa.int64()))
            types = [b.column(0).type, pa.int64(), pa.int64(), pa.string(), pa.float64(), pa.string(), pa.string()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types)], names=["doc_id", "start", "stop", "kind", "entropy", "mask", "digest"])

    return run


def scan(docs: DataFrame, text="text", doc_id="doc_id", classes=CLASSES, allowed=ALLOWED, allowed_digests=frozenset()) -> DataFrame:
    """A row for each finding; the scan needs no shuffle."""
    two = by_place(docs, doc_id=doc_id, text=text)[0].select("doc_id", F.col("text").cast("string")).filter("text is not null")
    schema = f"doc_id {sql_type(two, 'doc_id')}, start long, stop long, kind string, entropy double, mask string, digest string"
    return two.mapInArrow(_scan_batches(Scanner(classes, allowed, allowed_digests)), schema)


def query(spark, sf_dir: str) -> DataFrame:
    return scan(load(spark, sf_dir, "documents"))
