"""Exploration sessions: twice ten queries on each feed, of predicates on presence and value, and of groupings.

Constants were drawn once from a small sample and are fixed here. Every query runs on the plain collection and, in the
benchmark, on layouts through the skipping reader; the SQL works on flat joins.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from structpack.nodes import as_path, field
from structpack.plans import skipping as S  # noqa: N812
from structpack.sources.collections import collection
from structpack.workloads import oracles as O  # noqa: N812


@dataclass(frozen=True)
class Explore:
    pred: tuple
    group: str | None = None
    measure: str | None = None
    top: int | None = None


def predicate(p: tuple) -> S.Pred:
    kind, *rest = p
    if kind == "has":
        return S.present(rest[0])
    if kind == "no":
        return S.absent(rest[0])
    if kind in ("=", "<", "<=", ">", ">=", "<>"):
        return S.cmp(rest[0], kind, rest[1])
    if kind == "in":
        return S.isin(rest[0], rest[1])
    if kind == "like":
        return S.like(rest[0], rest[1])
    if kind == "between":
        return S.between(rest[0], rest[1], rest[2])
    if kind == "not":
        return S.not_(predicate(rest[0]))
    parts = [predicate(x) for x in rest]
    return S.all_(*parts) if kind == "and" else S.any_(*parts)


def _sql(name: str, p: tuple) -> str:
    nodes, leaves = O._paths(name)
    kind, *rest = p
    val = lambda path: f"v{leaves.index(as_path(path))}"
    lit = lambda x: f"'{x}'" if isinstance(x, str) else str(x)
    if kind in ("has", "no"):
        return f"{'not ' if kind == 'no' else ''}p{nodes.index(as_path(rest[0]))}"
    if kind == "in":
        return f"{val(rest[0])} in ({', '.join(map(lit, rest[1]))})"
    if kind == "like":
        return f"{val(rest[0])} like '{rest[1]}'"
    if kind == "between":
        return f"{val(rest[0])} between {lit(rest[1])} and {lit(rest[2])}"
    if kind == "not":
        return f"not ({_sql(name, rest[0])})"
    if kind in ("and", "or"):
        return "(" + f" {kind} ".join(_sql(name, x) for x in rest) + ")"
    return f"{val(rest[0])} {kind} {lit(rest[1])}"


def result(df: DataFrame, q: Explore) -> DataFrame:
    aggs = [F.count("*").alias("n")]
    if q.measure:
        aggs += [F.round(F.sum(field(as_path(q.measure)).cast("double")), 3).alias("total"), F.round(F.avg(field(as_path(q.measure)).cast("double")), 5).alias("mean")]
    if not q.group:
        return df.agg(*aggs)
    out = df.groupBy(field(as_path(q.group)).cast("string").alias("grp")).agg(*aggs)
    return out.orderBy(F.desc("n"), F.asc_nulls_first("grp")).limit(q.top) if q.top else out


def sql(name: str, q: Explore) -> str:
    _, leaves = O._paths(name)
    val = lambda path: f"v{leaves.index(as_path(path))}"
    m = f", round(sum(cast({val(q.measure)} as double)), 3) as total, round(avg(cast({val(q.measure)} as double)), 5) as mean" if q.measure else ""
    body = f"from ({O.docs(name)}) where {_sql(name, q.pred)}"
    if not q.group:
        return f"select count(*) as n{m} {body}"
    top = f" order by n desc, grp nulls first limit {q.top}" if q.top else ""
    return f"select cast({val(q.group)} as varchar) as grp, count(*) as n{m} {body} group by 1{top}"


POSTS = (
    Explore(("has", "link.query")),
    Explore(("and", ("has", "reply"), ("=", "reply.role", "user"))),
    Explore(("between", "doc.n_chars", 500, 3000), measure="doc.n_chars"),
    Explore(("like", "link.host", "th%")),
    Explore(("and", ("has", "author.nation"), ("=", "doc.lang", "en")), group="author.nation.region.name"),
    Explore(("or", ("=", "doc.lang", "de"), ("has", "measure"))),
    Explore(("no", "author"), group="doc.lang"),
    Explore(("has", "doc.label"), group="doc.label.toxic", measure="doc.n_chars"),
    Explore(("has", "purchase"), group="author.segment", measure="purchase.value"),
    Explore(("has", "place"), group="place.nation", top=5),
    Explore(("has", "tags")),
    Explore(("and", ("has", "error"), (">", "error.value", 50.0)), measure="error.value"),
    Explore(("in", "author.segment", ("BUILDING", "MACHINERY")), group="author.segment"),
    Explore(("not", ("=", "doc.lang", "fr")), group="doc.lang"),
    Explore(("and", ("has", "link"), ("no", "link.fragment"), ("has", "reply"))),
    Explore(("not", ("or", ("has", "author"), ("has", "place"))), measure="measure.value"),
    Explore(("and", ("<", "doc.n_chars", 1000), (">=", "doc.label.quality", 1)), group="doc.source", top=3),
    Explore(("and", ("has", "view"), ("has", "doc")), group="doc.source", measure="view.value"),
    Explore(("or", ("and", ("has", "link.query"), ("has", "author")), ("and", ("has", "link.fragment"), ("no", "author"))), group="author.segment"),
    Explore(("<>", "place.region", "ASIA"), group="place.region", measure="measure.value"),
)
API = (
    Explore(("has", "document.label")),
    Explore(("=", "document.lang", "en"), group="document.source"),
    Explore(("between", "document.n_chars", 100, 1000), measure="document.n_chars"),
    Explore(("like", "page.host", "%example.com")),
    Explore(("and", ("has", "page.query"), ("=", "page.scheme", "http"))),
    Explore(("or", ("has", "turn.system"), ("has", "item"))),
    Explore(("no", "event"), group="source"),
    Explore(("has", "turn.assistant"), measure="turn.assistant.n_chars"),
    Explore(("has", "vector"), group="vector.label"),
    Explore(("has", "event.purchase"), group="event.user_id", measure="event.purchase.value", top=5),
    Explore(("has", "page.fragment"), group="page.host", top=4),
    Explore(("and", ("has", "turn"), ("no", "turn.user")), group="turn.turn"),
    Explore(("=", "document.label.toxic", 1), group="document.lang", measure="document.n_chars"),
    Explore(("not", ("has", "document")), group="source"),
    Explore(("in", "document.source", ("src1", "src2", "src3")), group="document.source", measure="document.n_chars"),
    Explore((">", "event.click.value", 90.0), measure="event.click.value"),
    Explore(("or", ("=", "document.label.quality", 0), (">", "turn.user.n_chars", 500)), group="source"),
    Explore(("not", ("and", ("has", "event"), ("no", "event.error"))), group="source"),
    Explore(("and", ("has", "event.view"), ("<", "event.view.value", 10.0)), group="event.user_id", top=3),
    Explore(("<=", "item.n_chars", 200), measure="item.n_chars"),
)
SESSIONS = {"post_feed": POSTS, "api_feed": API}
QUERIES: dict = {}
SQL: dict[str, str] = {}


def _run(name: str, q: Explore):
    return lambda spark, sf_dir: result(collection(spark, sf_dir, name).filter(S.to_column(predicate(q.pred))), q)


for _name, _qs in SESSIONS.items():
    for _i, _q in enumerate(_qs, 1):
        _key = f"explore_{'posts' if _name == 'post_feed' else 'api'}_{_i:02d}"
        QUERIES[_key], SQL[_key] = _run(_name, _q), sql(_name, _q)
