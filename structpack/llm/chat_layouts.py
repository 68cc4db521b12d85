"""Chat formatting by schema fingerprints.

A record is a JSON object in one of many layouts. Its nested field paths (`messages[].role`) are taken from the variant
schema, those that no mapping knows are left out, and the hash of the rest is the record's fingerprint. Each declarative
mapping lists its required and optional paths; the fingerprints of all their combinations select it, and it is compiled to
column expressions that give canonical turns (role, content). Python sees only distinct schema strings of a batch; texts stay
in the JVM.

Defined results: a record that is NULL, no JSON, or of an unknown layout gives one row without layout, turn, role and
content, and says why in `problem`; so does a known one without any turn. Fields whose value is null count as absent.
Unknown further fields are ignored. Turns of empty content are left out, roles get canonical names (unknown ones in lower
case), repeated records come out repeatedly.
"""

from __future__ import annotations

import re
from functools import lru_cache
from itertools import combinations
from typing import NamedTuple

import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from structpack.llm.common import load


class One(NamedTuple):
    """A turn of fixed role whose content joins the strings at these paths."""

    role: str
    paths: tuple[str, ...]


class Many(NamedTuple):
    """A turn for each element of an array of objects; content may be an array of parts with a text each."""

    path: str
    role: str
    content: str
    parts: str | None = None


class Pairs(NamedTuple):
    """User and assistant turns from an array of pairs."""

    path: str


class Mapping(NamedTuple):
    name: str
    required: frozenset[str]
    optional: frozenset[str]
    turns: tuple


def _m(name: str, required: str, optional: str, *turns) -> Mapping:
    return Mapping(name, frozenset(required.split()), frozenset(optional.split()), turns)


MAPPINGS = (
    _m("messages", "messages[].role messages[].content", "system", One("system", ("system",)), Many("messages", "role", "content")),
    _m("message_parts", "messages[].role messages[].content[].text messages[].content[].type", "system", One("system", ("system",)), Many("messages", "role", "content", "text")),
    _m("from_value", "conversations[].from conversations[].value", "system", One("system", ("system",)), Many("conversations", "from", "value")),
    _m("prompt_completion", "prompt completion", "system", One("system", ("system",)), One("user", ("prompt",)), One("assistant", ("completion",))),
    _m("prompt_response", "prompt response", "system", One("system", ("system",)), One("user", ("prompt",)), One("assistant", ("response",))),
    _m("instruction", "instruction output", "input system", One("system", ("system",)), One("user", ("instruction", "input")), One("assistant", ("output",))),
    _m("history", "instruction output history[][]", "input system", One("system", ("system",)), Pairs("history"), One("user", ("instruction", "input")), One("assistant", ("output",))),
    _m("question_answer", "question answer", "context system", One("system", ("system",)), One("user", ("context", "question")), One("assistant", ("answer",))),
    _m("turn", "role text", "", Many("", "role", "text")),
    _m("plain", "text", "", One("assistant", ("text",))),
)
ROLES = {"human": "user", "prompter": "user", "customer": "user", "gpt": "assistant", "bot": "assistant", "model": "assistant", "chatbot": "assistant", "ai": "assistant", "developer": "system", "function": "tool"}


def paths_of(schema: str) -> frozenset[str]:
    """Leaf paths of a variant schema string such as OBJECT<a: ARRAY<OBJECT<b: STRING>>>; VOID leaves are absent."""
    out: set[str] = set()

    def kind(i: int, path: str) -> int:
        if schema.startswith("OBJECT<", i):
            i += 7
            while schema[i] != ">":
                if schema[i] == "`":
                    j = i + 1
                    while schema[j] != "`" or schema[j : j + 2] == "``":
                        j += 2 if schema[j : j + 2] == "``" else 1
                    name, i = schema[i + 1 : j].replace("``", "`"), j + 1
                else:
                    j = schema.index(":", i)
                    name, i = schema[i:j], j
                i = kind(i + 2, f"{path}.{name}" if path else name)
                if schema[i] == ",":
                    i += 2
            return i + 1
        if schema.startswith("ARRAY<", i):
            return kind(i + 6, f"{path}[]") + 1
        m = re.compile(r"[A-Z_]+(\(\d+,\s*\d+\))?").match(schema, i)
        if m is None:
            raise ValueError(schema)
        if m.group() != "VOID" and path:
            out.add(path)
        return m.end()

    kind(0, "")
    return frozenset(out)


def fingerprint(paths) -> int:
    """64-bit hash of a set of paths."""
    return xxhash.xxh64_intdigest("\n".join(sorted(paths)))


def table_of(mappings=MAPPINGS) -> dict[int, int]:
    """Fingerprint to number of mapping; a fingerprint that two mappings share is an error."""
    table: dict[int, int] = {}
    for k, m in enumerate(mappings):
        for n in range(len(m.optional) + 1):
            for extra in combinations(sorted(m.optional), n):
                if table.setdefault(fingerprint(m.required | set(extra)), k) != k:
                    raise ValueError(f"mapping {m.name} has a layout that {mappings[table[fingerprint(m.required | set(extra))]].name} has too")
    return table


def _chooser(mappings):
    table, known = table_of(mappings), frozenset().union(*(m.required | m.optional for m in mappings))
    names = frozenset(m.name for m in mappings)

    @F.pandas_udf("int")
    def choose(schemas: pd.Series) -> pd.Series:
        @lru_cache(maxsize=None)
        def one(schema):
            if schema is None:
                return None
            try:
                return table.get(fingerprint(paths_of(schema) & known))
            except (ValueError, IndexError):
                return None

        return schemas.map(one).astype("Int32")

    assert len(names) == len(mappings)
    return choose


def _at(v: Column, path: str, kind: str) -> Column:
    return F.try_variant_get(v, f"$.{path}" if path else "$", kind)


def _turns(v: Column, m: Mapping) -> Column:
    """array<struct<role, content>> by mapping m."""
    shape = "array<struct<role:string,content:string>>"
    parts = []
    for t in m.turns:
        if isinstance(t, One):
            content = F.array_join(F.filter(F.array(*[_at(v, p, "string") for p in t.paths]), lambda x: x.isNotNull() & (x != "")), "\n")
            parts.append(F.array(F.struct(F.lit(t.role).alias("role"), content.alias("content"))))
        elif isinstance(t, Pairs):
            two = F.coalesce(_at(v, t.path, "array<array<string>>"), F.array().cast("array<array<string>>"))
            parts.append(F.flatten(F.transform(two, lambda p: F.array(F.struct(F.lit("user").alias("role"), F.get(p, F.lit(0)).alias("content")), F.struct(F.lit("assistant").alias("role"), F.get(p, F.lit(1)).alias("content"))))))
        elif not t.path:
            parts.append(F.array(F.struct(_at(v, t.role, "string").alias("role"), _at(v, t.content, "string").alias("content"))))
        else:
            inner = f"array<struct<`{t.parts}`:string>>" if t.parts else "string"
            rows = F.coalesce(_at(v, t.path, f"array<struct<`{t.role}`:string,`{t.content}`:{inner}>>"), F.array().cast(f"array<struct<`{t.role}`:string,`{t.content}`:{inner}>>"))
            text = (lambda x: F.array_join(F.transform(x[t.content], lambda p: p[t.parts]), "\n")) if t.parts else (lambda x: x[t.content])
            parts.append(F.transform(rows, lambda x: F.struct(x[t.role].alias("role"), text(x).alias("content"))))
    return F.filter(F.concat(*[p.cast(shape) for p in parts]), lambda x: F.coalesce(x["content"], F.lit("")) != "")


def canonical(records: DataFrame, json="json", keys=("conv_id",), mappings=MAPPINGS) -> DataFrame:
    """(keys, layout, turn, role, content, problem): the turns of each record."""
    v = F.try_parse_json(F.col(f"`{json}`"))
    base = records.select(*[F.col(f"`{k}`").alias(f"k{i}") for i, k in enumerate(keys)], F.col(f"`{json}`").isNull().alias("none"), v.alias("v"))
    base = base.withColumn("m", _chooser(mappings)(F.schema_of_variant("v")))
    turns = layout = F.lit(None)
    for k, m in enumerate(mappings):
        turns = F.when(F.col("m") == k, _turns(F.col("v"), m)).otherwise(turns)
        layout = F.when(F.col("m") == k, F.lit(m.name)).otherwise(layout)
    base = base.select(*[f"k{i}" for i in range(len(keys))], "none", F.col("v").isNull().alias("bad"), layout.cast("string").alias("layout"), turns.alias("turns"))
    out = base.select("*", F.posexplode_outer("turns").alias("turn", "x"))
    role = F.lower(F.trim("x.role"))
    names = F.create_map(*[F.lit(x) for pair in ROLES.items() for x in pair])
    problem = F.when(F.col("none"), "no record").when(F.col("bad"), "not JSON").when(F.col("layout").isNull(), "unknown layout").when(F.col("x").isNull(), "no turns")
    return out.select(*[F.col(f"k{i}").alias(k) for i, k in enumerate(keys)], F.when(problem.isNull(), F.col("layout")).alias("layout"), F.col("turn").cast("long").alias("turn"), F.coalesce(F.try_element_at(names, role), role).alias("role"), F.col("x.content").alias("content"), problem.alias("problem"))


def mixed_records(conversations: DataFrame) -> DataFrame:
    """(conv_id, json): each conversation as one record, in a layout that depends on its shape and id."""
    t = conversations.groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "role", "text"))).alias("t"))
    role, text, n = (lambda i: F.col("t")[i]["role"]), (lambda i: F.col("t")[i]["text"]), F.size("t")
    two = (n == 2) & (role(0) == "user") & (role(1) == "assistant")
    three = (n == 3) & (role(0) == "system") & (role(1) == "user") & (role(2) == "assistant")
    third = F.pmod("conv_id", F.lit(3))
    obj = lambda **c: F.to_json(F.struct(*[x.alias(k) for k, x in c.items()]))
    many = lambda name, r, c, f=lambda x: x["text"]: F.to_json(F.struct(F.transform("t", lambda x: F.struct(x["role"].alias(r), f(x).alias(c))).alias(name)))
    part = lambda x: F.array(F.struct(F.lit("text").alias("type"), x["text"].alias("text")))
    shaped = (
        F.when(two & (third == 0), obj(prompt=text(0), completion=text(1)))
        .when(two & (third == 1), obj(instruction=text(0), output=text(1), id=F.col("conv_id")))
        .when(two, obj(question=text(0), answer=text(1)))
        .when(three, obj(system=text(0), prompt=text(1), response=text(2)))
        .when(third == 0, many("messages", "role", "content"))
        .when(third == 1, many("conversations", "from", "value"))
        .otherwise(many("messages", "role", "content", part))
    )
    return t.select("conv_id", shaped.alias("json"))


def query(spark, sf_dir: str) -> DataFrame:
    return canonical(mixed_records(load(spark, sf_dir, "conversations"))).drop("problem")


SQL = """
with n as (
  select conv_id, count(*) as n, string_agg(role, ',' order by turn, role, text) as roles from conversations group by conv_id),
f as (
  select conv_id, case
    when roles = 'user,assistant' then ['prompt_completion', 'instruction', 'question_answer'][conv_id % 3 + 1]
    when roles = 'system,user,assistant' then 'prompt_response'
    else ['messages', 'from_value', 'message_parts'][conv_id % 3 + 1] end as layout from n)
select c.conv_id, layout, row_number() over (partition by c.conv_id order by turn, role, text) - 1 as turn, role, text as content
from conversations c join f on f.conv_id = c.conv_id where text <> ''
"""
