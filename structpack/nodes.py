"""The schema of a nested collection as a list of optional nodes and leaves."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

Path = tuple[str, ...]


def as_path(p: str | Path) -> Path:
    return tuple(p.split(".")) if isinstance(p, str) else tuple(p)


def dotted(p: Path) -> str:
    return ".".join(x if x.replace("_", "a").isalnum() else "`" + x.replace("`", "``") + "`" for x in p)


def field(p: Path) -> Column:
    return F.col(".".join("`" + x.replace("`", "``") + "`" for x in p))


@dataclass(frozen=True)
class SchemaNodes:
    """Sorted optional nodes and leaves. parent: each node's nearest optional ancestor; leaf_node: each leaf's nearest
    optional node, itself included; both are -1 where there is none. Arrays, maps and variants are leaves."""

    optional: tuple[Path, ...]
    leaves: tuple[Path, ...]
    parent: tuple[int, ...]
    leaf_node: tuple[int, ...]
    orderable: tuple[bool, ...] = ()

    @staticmethod
    def from_struct(schema: T.StructType, required: Iterable = (), stop_at: tuple = (T.ArrayType, T.MapType, T.VariantType)) -> SchemaNodes:
        """Readers mark every field as nullable, so all nodes count as optional except those named in `required`."""
        fixed = {as_path(p) for p in required}
        optional: list[Path] = []
        leaves: list[tuple[Path, bool]] = []

        def walk(fields, at: Path) -> None:
            for f in fields:
                p = (*at, f.name)
                if p not in fixed:
                    optional.append(p)
                if isinstance(f.dataType, T.StructType) and f.dataType.fields and not isinstance(f.dataType, stop_at):
                    walk(f.dataType.fields, p)
                else:
                    leaves.append((p, not isinstance(f.dataType, (T.MapType, T.VariantType))))

        walk(schema.fields, ())
        optional.sort()
        leaves.sort()
        index = {p: i for i, p in enumerate(optional)}

        def above(p: Path) -> int:
            return next((index[p[:k]] for k in range(len(p), 0, -1) if p[:k] in index), -1)

        return SchemaNodes(tuple(optional), tuple(p for p, _ in leaves), tuple(above(p[:-1]) for p in optional), tuple(above(p) for p, _ in leaves), tuple(o for _, o in leaves))

    @cached_property
    def index(self) -> dict[Path, int]:
        return {p: i for i, p in enumerate(self.optional)}

    def chain(self, leaf: Path) -> list[int]:
        """Optional nodes on the way to a leaf, from the top."""
        i, out = self.leaf_node[self.leaves.index(leaf)], []
        while i >= 0:
            out.append(i)
            i = self.parent[i]
        return out[::-1]

    def present(self, i: int) -> Column:
        return field(self.optional[i]).isNotNull()
