"""Which buckets can hold rows that satisfy a predicate: by the tree's splits, or by what buckets are known to hold."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

from structpack.nodes import Path, as_path, field
from structpack.plans.tree import Bucket, FanOut, Split, Tree


class Pred:
    def __and__(self, other):
        return All((self, other))

    def __or__(self, other):
        return Any_((self, other))

    def __invert__(self):
        return Not(self)


@dataclass(frozen=True)
class Test(Pred):
    """A condition on one path. needs: True if only rows with the path satisfy it, False if only rows without, None: either."""

    path: Path
    column: Column
    negated: Column
    needs: bool | None
    negated_needs: bool | None


@dataclass(frozen=True)
class All(Pred):
    parts: tuple


@dataclass(frozen=True)
class Any_(Pred):
    parts: tuple


@dataclass(frozen=True)
class Not(Pred):
    part: Pred


@dataclass(frozen=True)
class Opaque(Pred):
    """Anything else: evaluated as it is, never used to skip."""

    column: Column


def present(p) -> Test:
    c = field(as_path(p))
    return Test(as_path(p), c.isNotNull(), c.isNull(), True, False)


def absent(p) -> Test:
    c = field(as_path(p))
    return Test(as_path(p), c.isNull(), c.isNotNull(), False, True)


def _strict(p, c: Column) -> Test:
    """A condition that is NULL where its path is: neither it nor its negation holds there."""
    return Test(as_path(p), c, ~c, True, True)


_OPS = {"=": "__eq__", "<": "__lt__", "<=": "__le__", ">": "__gt__", ">=": "__ge__", "<>": "__ne__"}


def cmp(p, op: str, value) -> Pred:
    c = field(as_path(p))
    if op == "<=>":
        if value is None:
            return absent(p)
        return Test(as_path(p), c.eqNullSafe(value), ~c.eqNullSafe(value), True, None)
    return _strict(p, getattr(c, _OPS[op])(F.lit(value)))


def isin(p, values) -> Test:
    return _strict(p, field(as_path(p)).isin(list(values)))


def like(p, pattern: str) -> Test:
    return _strict(p, field(as_path(p)).like(pattern))


def between(p, low, high) -> Test:
    return _strict(p, field(as_path(p)).between(low, high))


def all_(*parts: Pred) -> All:
    return All(parts)


def any_(*parts: Pred) -> Any_:
    return Any_(parts)


def not_(part: Pred) -> Not:
    return Not(part)


def push_not(x: Pred, negate: bool = False) -> Pred:
    """x without Not: negations move to the tests."""
    if isinstance(x, Not):
        return push_not(x.part, not negate)
    if isinstance(x, (All, Any_)):
        parts = tuple(push_not(p, negate) for p in x.parts)
        return All(parts) if isinstance(x, All) != negate else Any_(parts)
    if not negate:
        return x
    return Test(x.path, x.negated, x.column, x.negated_needs, x.needs) if isinstance(x, Test) else Opaque(~x.column)


def to_column(x: Pred) -> Column:
    x = push_not(x)
    if isinstance(x, (All, Any_)):
        cols = [to_column(p) for p in x.parts]
        return reduce(lambda a, b: a & b if isinstance(x, All) else a | b, cols) if cols else F.lit(isinstance(x, All))
    return x.column


def _prefix(a: Path, b: Path) -> bool:
    return b[: len(a)] == a


def buckets_for(tree: Tree, x: Pred) -> set[int]:
    """Buckets that may hold matching rows, by the splits above them."""
    x = push_not(x)
    every = {b.id for b in tree.buckets()}
    if isinstance(x, All):
        return reduce(set.intersection, (buckets_for(tree, p) for p in x.parts), every)
    if isinstance(x, Any_):
        return reduce(set.union, (buckets_for(tree, p) for p in x.parts), set())
    if not isinstance(x, Test) or x.needs is None:
        return every
    out: set[int] = set()
    stack = [tree.root]
    while stack:
        n = stack.pop()
        if isinstance(n, Bucket):
            out.add(n.id)
        elif isinstance(n, FanOut):
            out |= {c.id for c in n.children}
        elif isinstance(n, Split):
            # a row with the path has all nodes above it; a row without it has none below it
            if x.needs and _prefix(n.path, x.path):
                stack.append(n.present)
            elif not x.needs and _prefix(x.path, n.path):
                stack.append(n.absent)
            else:
                stack += [n.present, n.absent]
    return out


def buckets_exact(manifest: list[tuple[int, frozenset[str], frozenset[str]]], x: Pred, name=lambda p: ".".join(p)) -> set[int]:
    """The same from the manifest: (bucket, paths some row has, paths every row has)."""
    x = push_not(x)
    if isinstance(x, All):
        return reduce(set.intersection, (buckets_exact(manifest, p, name) for p in x.parts), {b for b, _, _ in manifest})
    if isinstance(x, Any_):
        return reduce(set.union, (buckets_exact(manifest, p, name) for p in x.parts), set())
    if not isinstance(x, Test) or x.needs is None:
        return {b for b, _, _ in manifest}
    return {b for b, some, every in manifest if (name(x.path) in some if x.needs else name(x.path) not in every)}
