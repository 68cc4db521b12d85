"""Sort orders for the rows of a bucket."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from structpack.functions.presence import definition_level
from structpack.nodes import Path, dotted, field
from structpack.plans.catalog import PresenceCatalog


#: Distinct values up to which a sort key is lifted out of its struct.
LIFTED = 64


@dataclass(frozen=True)
class Key:
    kind: str  # level or value
    path: Path
    cardinality: int

    def column(self, cat: PresenceCatalog) -> Column:
        c = definition_level(cat.nodes, self.path) if self.kind == "level" else field(self.path)
        return c.asc_nulls_first()


def cardinalities(cat: PresenceCatalog) -> list[Key]:
    """Level and value keys of all leaves; columns of a single value are no use to a sort and are left out."""
    levels = [Key("level", p, cat.level_cardinality(p)) for p in cat.nodes.leaves]
    values = [Key("value", p, int(cat.leaf_ndv.get(p) or 0)) for p, o in zip(cat.nodes.leaves, cat.nodes.orderable) if o]
    return [k for k in levels + values if k.cardinality > 1]


def increasing_cardinality(cat: PresenceCatalog) -> list[Key]:
    return sorted(cardinalities(cat), key=lambda k: (k.cardinality, k.kind != "level", k.path))


def decreasing_cardinality(cat: PresenceCatalog) -> list[Key]:
    return sorted(cardinalities(cat), key=lambda k: (-k.cardinality, k.kind != "level", k.path))


def levels_only(cat: PresenceCatalog) -> list[Key]:
    return [k for k in increasing_cardinality(cat) if k.kind == "level"]


def schema_order(cat: PresenceCatalog) -> list[Key]:
    return sorted(cardinalities(cat), key=lambda k: (k.path, k.kind))


ORDERS: dict[str, Callable[[PresenceCatalog], list[Key]]] = {
    "increasing_cardinality": increasing_cardinality,
    "decreasing_cardinality": decreasing_cardinality,
    "levels_only": levels_only,
    "schema_order": schema_order,
    "none": lambda cat: [],
}


def register(name: str, order: Callable[[PresenceCatalog], list[Key]]) -> None:
    ORDERS[name] = order


def columns(cat: PresenceCatalog, name: str, max_keys: int | None = None) -> list[Column]:
    """Sort expressions of an order. Wide rows sort in less memory by their first max_keys keys only."""
    return [k.column(cat) for k in ORDERS[name](cat)[:max_keys]]


def packed(cat: PresenceCatalog, keys: list[Key], taken: list[str] = (), inline: bool = False) -> tuple[dict[str, Column], list[Column]]:
    """(columns to add, sort expressions) of the order by all these keys; inline, the expressions need no columns.

    Neighbouring level keys are digits of one number, as many as a long holds, each with the digits that its path allows:
    numbers then compare as the keys do one by one. A node adds its place in all levels that count it, so each is looked at
    once a number. A comparison reads a few longs instead of walking down all paths again, and rows of different
    levels mostly differ in the first. Values of few distinct ones, which many comparisons reach, are lifted out of their structs.
    """
    add: dict[str, Column] = {}
    out: list[Column] = []
    run: list[Key] = []

    def put(c: Column) -> None:
        name = f"_k{len(add)}"
        while name in {t.lower() for t in taken}:
            name = f"_{name}"
        add[name] = c
        out.append((c if inline else F.col(f"`{name}`")).asc_nulls_first())

    def close() -> None:
        place, at = {}, 1
        for k in reversed(run):
            chain = cat.nodes.chain(k.path)
            for i in chain:
                place[i] = place.get(i, 0) + at
            at *= len(chain) + 1
        if place:
            put(reduce(lambda a, b: a + b, [F.when(cat.nodes.present(i), F.lit(n).cast("long")).otherwise(F.lit(0).cast("long")) for i, n in sorted(place.items())]))
        run.clear()

    room = 1
    for k in keys:
        digits = len(cat.nodes.chain(k.path)) + 1 if k.kind == "level" else 0
        if run and (not digits or room * digits >= 1 << 63):
            close()
        if digits:
            room = room * digits if run else digits
            run.append(k)
        elif len(k.path) > 1 and k.cardinality <= LIFTED:
            put(field(k.path))
        else:
            out.append(k.column(cat))
    close()
    return add, out


def arranged(df: DataFrame, cat: PresenceCatalog, name: str, max_keys: int | None, ranges: int = 0, lead: tuple = ()) -> DataFrame:
    """df sorted inside its partitions by an order, behind the columns `lead`; first cut into so many ranges of that order.
    The columns that hold keys are made behind the shuffle, which so carries none, and dropped."""
    add, keys = packed(cat, ORDERS[name](cat)[:max_keys], df.columns)
    if ranges and keys:
        made = packed(cat, ORDERS[name](cat)[:max_keys], df.columns, inline=True)[1]
        df = df.repartitionByRange(ranges, *made)
    elif ranges:
        df = df.repartition(ranges)
    return df.withColumns(add).sortWithinPartitions(*lead, *keys).drop(*add) if keys or lead else df


def table(spark, keys: list[Key]):
    rows = [(i, k.kind, dotted(k.path), k.cardinality) for i, k in enumerate(keys)]
    return spark.createDataFrame(rows, "place int, kind string, path string, cardinality int")
