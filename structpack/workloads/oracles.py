"""Plain SQL over the flat tables that says what the engine must find; nothing here uses the engine."""

from __future__ import annotations

from structpack.sources.collections import COLLECTIONS, Leaf, Obj
from structpack.sources.tables import TABLES


def _paths(name: str) -> tuple[list[tuple], list[tuple]]:
    """Sorted node paths and sorted leaf paths of a collection."""
    nodes, leaves = set(), set()

    def walk(fields: dict, at: tuple):
        for n, x in fields.items():
            nodes.add((*at, n))
            if isinstance(x, Obj):
                walk(x.fields, (*at, n))
            else:
                leaves.add((*at, n))

    if name != "post_feed":
        nodes.add(("source",))
        leaves.add(("source",))
    for f in COLLECTIONS[name]:
        walk(f.fields, ())
    return sorted(nodes), sorted(leaves)


def docs(name: str, only: str | None = None) -> str:
    """SQL of (source, key, p0.., v0..): presence of each node and value of each leaf of every document."""
    nodes, leaves = _paths(name)
    parts = []
    for f in COLLECTIONS[name]:
        if only not in (None, f.source):
            continue
        have: dict[tuple, str] = {("source",): "true"}
        value: dict[tuple, str] = {("source",): f"'{f.source}'"}

        def walk(fields: dict, at: tuple, cond: list[str], have=have, value=value):
            for n, x in fields.items():
                c = cond + ([f"({x.when})"] if x.when else [])
                if isinstance(x, Leaf):
                    e = x.other or x.expr
                    have[(*at, n)] = " and ".join([*c, f"({e}) is not null"])
                    value[(*at, n)] = f"case when {' and '.join(c) or 'true'} then {e} end"
                else:
                    have[(*at, n)] = " and ".join(c) or "true"
                    walk(x.fields, (*at, n), c)

        walk(f.fields, (), [])
        base = f.base.format(**{t: t for t in TABLES})
        cols = [f"coalesce({have.get(p, 'false')}, false) as p{i}" for i, p in enumerate(nodes)]
        cols += [f"{value.get(p, 'null')} as v{i}" for i, p in enumerate(leaves)]
        parts.append(f"select '{f.source}' as source, {f.key} as key, {', '.join(cols)} from ({base}) q")
    return " union all ".join(parts)


def dotted(p: tuple) -> str:
    return ".".join(p)


def vector(n: int) -> str:
    return "concat(" + ", ".join(f"case when p{i} then '1' else '0' end" for i in range(n)) + ")"


MINI = "(select pos, cast(a as bigint) as a, b, cast(c as bigint) as c, cast(d as bigint) as d, e, cast(f as bigint) as f, cast(g as bigint) as g from (values (1, null, true, 5, 2, false, null, null), (2, null, true, 3, 7, true, 5, 2), (3, 6, false, null, null, false, null, null), (4, null, true, 8, 4, false, null, null), (5, 7, false, null, null, false, null, null)) t(pos, a, b, c, d, e, f, g))"


def catalog(name: str, only: str | None = None) -> str:
    nodes, _ = _paths(name)
    return f"select {vector(len(nodes))} as vector, count(*) as n from ({docs(name, only)}) group by 1"


def node_counts(name: str) -> str:
    nodes, _ = _paths(name)
    one = ", ".join(f"count_if(p{i}) as c{i}" for i in range(len(nodes)))
    rows = " union all ".join(f"select '{dotted(p)}' as path, cast(c{i} as bigint) as rows, c{i} / total as prob from t" for i, p in enumerate(nodes))
    return f"with t as (select cast(count(*) as double) as total, {one} from ({docs(name)})) {rows}"


def chain(name: str, leaf: tuple) -> list[int]:
    nodes, _ = _paths(name)
    return [nodes.index(leaf[:k]) for k in range(1, len(leaf) + 1)]


def level(name: str, leaf: tuple) -> str:
    return " + ".join(f"cast(p{i} as int)" for i in chain(name, leaf))


def level_gini(name: str) -> str:
    """Impurity of each leaf's level from its observed classes."""
    _, leaves = _paths(name)
    parts = [f"select '{dotted(p)}' as path, {level(name, p)} as lv from d" for p in leaves]
    return f"with d as materialized ({docs(name)}), l as ({' union all '.join(parts)}), c as (select path, lv, count(*) as n from l group by all), t as (select path, sum(n) as total from c group by path) select c.path, round(1 - sum((n / total) * (n / total)), 6) + 0 as gini, cast(count(*) as bigint) as levels from c join t on t.path = c.path group by c.path"


def split_scores(name: str, psi: int, min_share: float) -> str:
    """Score of every candidate at the root: expected boundaries of level columns in both sides, from observed classes."""
    nodes, leaves = _paths(name)
    lv = ", ".join(f"{level(name, p)} as l{k}" for k, p in enumerate(leaves))
    flags = ", ".join(f"p{i}" for i in range(len(nodes)))
    bits = " union all ".join(f"select vec, '{dotted(p)}' as path, p{i} as side from g" for i, p in enumerate(nodes))
    cols = " union all ".join(f"select vec, n, {k} as leaf, l{k} as lv from g" for k in range(len(leaves)))
    return f"""
with d as (select {vector(len(nodes))} as vec, {flags}, {lv} from ({docs(name)})),
g as materialized (select vec, {', '.join(f'any_value(p{i}) as p{i}' for i in range(len(nodes)))}, {', '.join(f'any_value(l{k}) as l{k}' for k in range(len(leaves)))}, count(*) as n from d group by vec),
bits as ({bits}),
cols as ({cols}),
cls as (select path, side, leaf, lv, sum(n) as n from bits join cols on cols.vec = bits.vec group by all),
sides as (select path, side, sum(n) as n from cls where leaf = 0 group by all),
imp as (select c.path, c.side, c.leaf, s.n - sum(c.n * c.n) / s.n as b from cls c join sides s on s.path = c.path and s.side = c.side group by c.path, c.side, c.leaf, s.n),
score as (select path, sum(b) as score from imp group by path),
own as (select sum(x) as b from (select leaf, t.n - sum(m * m) / t.n as x from (select leaf, lv, sum(n) as m from cols group by all), (select sum(n) as n from g) t group by leaf, t.n)),
shape as (select path, sum(case when side then n else 0 end) as yes, sum(case when side then 0 else n end) as no from sides group by path)
select s.path, cast(yes as bigint) as present_rows, cast(no as bigint) as absent_rows, round(score, 6) + 0 as score, round(own.b - score, 6) + 0 as gain,
  yes > 0 and no > 0 and yes >= {min_share} * (yes + no) / {psi} and no >= {min_share} * (yes + no) / {psi} as valid
from score s join shape on shape.path = s.path, own
"""


def labels(name: str, psi: int, min_share: float, levels: int = 9) -> str:
    """CTEs ending in labels(vector, n, p0.., code): the greedy tree, one round of splits for each level, on the whole table.

    A bucket over the size limit splits on the valid candidate whose two sides have the fewest expected level boundaries
    (the first path among equals), if there is one.
    """
    nodes, leaves = _paths(name)
    flags = ", ".join(f"p{i}" for i in range(len(nodes)))
    lv = ", ".join(f"{level(name, p)} as l{k}" for k, p in enumerate(leaves))
    out = [
        f"d as (select {vector(len(nodes))} as vector, {flags}, {lv} from ({docs(name)}))",
        f"g as materialized (select vector, {', '.join(f'any_value(p{i}) as p{i}' for i in range(len(nodes)))}, {', '.join(f'any_value(l{k}) as l{k}' for k in range(len(leaves)))}, count(*) as n from d group by vector)",
        f"bits as materialized ({' union all '.join(f'select vector, {i} as node, p{i} as side from g' for i in range(len(nodes)))})",
        f"cols as materialized ({' union all '.join(f'select vector, {k} as leaf, l{k} as lv from g' for k in range(len(leaves)))})",
        "total as (select sum(n) as t from g)",
        "r0 as materialized (select vector, n, '' as code from g)",
    ]
    for i in range(levels):
        out += [
            f"o{i} as (select code, sum(n) as m from r{i}, total group by code, t having sum(n) * {psi} > t)",
            f"w{i} as materialized (select r.vector, r.n, r.code from r{i} r join o{i} o on o.code = r.code)",
            f"s{i} as materialized (select code, node, side, sum(n) as n from w{i} w join bits b on b.vector = w.vector group by all)",
            f"k{i} as (select code, node from s{i}, total where n >= {min_share} * t / {psi} group by code, node having count(*) = 2)",
            f"c{i} as (select w.code, b.node, b.side, c.leaf, c.lv, sum(w.n) as n from w{i} w join bits b on b.vector = w.vector join k{i} k on k.code = w.code and k.node = b.node join cols c on c.vector = w.vector group by all)",
            f"i{i} as (select c.code, c.node, s.n - sum(c.n * c.n) / s.n as b from c{i} c join s{i} s on s.code = c.code and s.node = c.node and s.side = c.side group by c.code, c.node, c.side, c.leaf, s.n)",
            f"x{i} as (select code, node, round(sum(b), 6) as score from i{i} group by code, node)",
            f"b{i} as materialized (select code, node from (select *, row_number() over (partition by code order by score, node) as place from x{i}) where place = 1)",
            f"r{i + 1} as materialized (select r.vector, r.n, r.code || case when b.node is null then '' when s.side then '1' else '0' end as code from r{i} r left join b{i} b on b.code = r.code left join bits s on s.vector = r.vector and s.node = b.node)",
        ]
    out.append(f"labels as materialized (select g.*, r.code from g join r{levels} r on r.vector = g.vector)")
    return ", ".join(out)
