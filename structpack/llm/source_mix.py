"""Mixing sources to target weights by temperature.

A source's share p of all tokens is raised to an exponent and normalised, w = p^a / sum(p^a). The exponent is bisected:
either to the smallest at which no source is repeated more than `repeat_limit` times, or to the one at which the weights
have `target_entropy` (in nats, between that of the shares and the logarithm of the number of sources). A token budget is
dealt out by those weights; by default it is the least at which every document is used at least once.

A source's quota is then drawn by block permutations. Its documents fall into blocks of about `block_tokens` by hash;
each pass over the source (an epoch) has its own order of blocks and of documents in a block, and the last pass stops
with the document that reaches the quota. Running token sums are taken over blocks first and inside a block second, so no
task ever sorts a whole source. `slot`, the part of the quota drawn before a document, orders the whole mix: every
stretch of it holds the sources by their weights.

Tokens are words between white space. Defined results: documents without a word need no budget and are left out; NULL
sources form one source; rows repeated exactly are one document (all of its rows come out as often as it is drawn); equal
hashes are ordered by id and content; ids may have any type with an order; other columns pass through the mix, whatever
their names; an empty table gives an empty mix. The driver holds one row a source; whether those are broadcast is left to
the optimizer's size check.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from structpack.llm.common import by_place, cut, load, text_key

REPEAT_LIMIT, BLOCK_TOKENS = 2.0, 1 << 20
STEPS = 60


def words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(r"[^ \t\r\n]+")), F.lit(0)).cast("long")


def exponent(tokens: list[int], repeat_limit=None, target_entropy=None, budget=None) -> float:
    """The bisected exponent for sources of so many tokens; 1.0 leaves shares as they are, 0.0 makes them equal."""
    total = sum(tokens)
    shares = [t / total for t in tokens]

    def fits(a: float) -> bool:
        x = [p**a for p in shares]
        w = [v / sum(x) for v in x]
        if target_entropy is not None:
            return -sum(v * math.log(v) for v in w) <= target_entropy
        b = budget or max(t / v for t, v in zip(tokens, w))
        return max(b * v / t for t, v in zip(tokens, w)) <= repeat_limit

    if fits(0.0):
        return 0.0
    low, high = 0.0, 1.0
    for _ in range(STEPS):
        mid = (low + high) / 2
        low, high = (low, mid) if fits(mid) else (mid, high)
    return high


def quotas(tokens: dict, repeat_limit=REPEAT_LIMIT, target_entropy=None, budget=None) -> dict:
    """Tokens to draw from each source."""
    tokens = {s: t for s, t in sorted(tokens.items(), key=lambda x: (x[0] is not None, x[0])) if t > 0}
    if not tokens:
        return {}
    a = exponent([*tokens.values()], repeat_limit, target_entropy, budget)
    total = sum(tokens.values())
    x = {s: (t / total) ** a for s, t in tokens.items()}
    w = {s: v / sum(x.values()) for s, v in x.items()}
    b = budget or max(tokens[s] / w[s] for s in w)
    return {s: math.floor(b * w[s] + 0.5) for s in w}


def _number(text: Column) -> Column:
    """A 60-bit number that any engine can make: the first 15 digits of the MD5."""
    return F.conv(F.left(F.md5(text), F.lit(15)), 16, 10).cast("long")


def plan(docs: DataFrame, text="text", doc_id="doc_id", source="source", repeat_limit=REPEAT_LIMIT, target_entropy=None, budget=None, block_tokens=BLOCK_TOKENS) -> DataFrame:
    """(doc_id, key, source, tokens, epoch, slot): a row for each time a document is drawn."""
    spark = docs.sparkSession
    base = by_place(docs, doc_id=doc_id, text=text, source=source)[0]
    base = base.select("doc_id", text_key(F.col("text")).alias("key"), F.col("source").cast("string").alias("source"), words(F.col("text")).alias("tokens")).filter("tokens > 0")
    base = cut(base.groupBy("doc_id", "key", "source").agg(F.sum("tokens").alias("tokens")))
    totals = {r["source"]: r["n"] for r in base.groupBy("source").agg(F.sum("tokens").alias("n")).collect()}  # one row a source
    want = quotas(totals, repeat_limit, target_entropy, budget)
    rows = [(s, q, totals[s], -(-q // totals[s]), max(1, -(-totals[s] // block_tokens))) for s, q in want.items()]
    sources = spark.createDataFrame(rows, "s string, quota long, total long, epochs long, blocks long")
    name = F.coalesce(F.col("doc_id").cast("string"), F.lit(""))
    docs = base.join(sources, F.col("source").eqNullSafe(F.col("s"))).drop("s").withColumn("block", F.pmod(_number(F.concat(F.lit("b"), name)), F.col("blocks")))
    epochs = F.explode(F.sequence(F.lit(0), F.col("epochs").cast("int") - 1)).alias("epoch")
    size = docs.groupBy("source", "block", "epochs").agg(F.sum("tokens").alias("n")).select("source", "block", "n", epochs)
    order = W.partitionBy("source", "epoch").orderBy(_number(F.concat_ws("|", F.coalesce("source", F.lit("")), "epoch", "block")), "block").rowsBetween(W.unboundedPreceding, -1)
    size = size.withColumn("ahead", F.coalesce(F.sum("n").over(order), F.lit(0))).select(F.col("source").alias("s"), F.col("block").alias("b"), F.col("epoch").alias("e"), "ahead")
    drawn = docs.select("doc_id", "key", "source", "tokens", "quota", "total", "block", epochs)
    drawn = drawn.join(size, F.col("source").eqNullSafe(F.col("s")) & (F.col("block") == F.col("b")) & (F.col("epoch") == F.col("e")))
    inner = W.partitionBy("source", "epoch", "block").orderBy(_number(F.concat_ws("|", "epoch", name)), "doc_id", "key").rowsBetween(W.unboundedPreceding, -1)
    at = F.col("epoch") * F.col("total") + F.col("ahead") + F.coalesce(F.sum("tokens").over(inner), F.lit(0))
    drawn = drawn.withColumn("at", at).filter("at < quota")
    return drawn.select("doc_id", "key", "source", "tokens", F.col("epoch").cast("long").alias("epoch"), (F.col("at") / F.col("quota")).alias("slot"))


def mix(docs: DataFrame, text="text", doc_id="doc_id", **how) -> DataFrame:
    """docs' rows as often as they are drawn."""
    times = plan(docs, text, doc_id, **how).groupBy(F.col("doc_id").alias("own_id"), F.col("key").alias("own_key")).agg(F.count("*").cast("int").alias("n"))
    placed, back = by_place(docs, id=doc_id, text=text)
    joined = placed.join(times, F.col("id").eqNullSafe(F.col("own_id")) & (text_key(F.col("text")) == F.col("own_key")))
    return back(joined.select("*", F.explode(F.sequence(F.lit(1), "n")).alias("i")))


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: the mix, with the columns of documents."""
    return mix(docs)


def query(spark, sf_dir: str) -> DataFrame:
    return plan(load(spark, sf_dir, "documents")).drop("key")


SQL = f"""
with recursive d as (
  select doc_id, source, cast(len(regexp_extract_all(text, '[^ \\t\\r\\n]+')) as bigint) as tokens from documents),
s as (select source, cast(sum(tokens) as bigint) as total from d where tokens > 0 group by source),
p as (select source, total, total::double / sum(total) over () as p from s),
bis as (
  select 0 as i, 0.0::double as low, 1.0::double as high
  union all
  select i + 1, case when ok then low else (low + high) / 2 end, case when ok then (low + high) / 2 else high end
  from (select i, low, high, (select max(rep) <= {REPEAT_LIMIT} from (
      select (max(total / w) over ()) * w / total as rep from (
        select total, pow(p, (low + high) / 2) / sum(pow(p, (low + high) / 2)) over () as w from p))) as ok from bis where i < {STEPS})),
zero as (select max(rep) <= {REPEAT_LIMIT} as ok from (select max(total) over () * 1.0 / total as rep from s)),
a as (select case when (select ok from zero) then 0.0 else (select high from bis where i = {STEPS}) end as a),
w as (select source, total, pow(p, a) / sum(pow(p, a)) over () as w from p, a),
q as (select source, total, cast(floor((max(total / w) over ()) * w + 0.5) as bigint) as quota from w),
s2 as (select source, total, quota, (quota + total - 1) // total as epochs, greatest(1, (total + {BLOCK_TOKENS - 1}) // {BLOCK_TOKENS}) as blocks from q),
docs as (select doc_id, d.source, tokens, quota, total, epochs, ('0x' || left(md5('b' || doc_id), 15))::bigint % blocks as block from d join s2 on s2.source = d.source where tokens > 0),
b as (select source, block, epoch, n from (select source, block, epochs, cast(sum(tokens) as bigint) as n from docs group by all), unnest(range(epochs)) as u(epoch)),
b2 as (select source, block, epoch, coalesce(sum(n) over (partition by source, epoch order by ('0x' || left(md5(source || '|' || epoch || '|' || block), 15))::bigint, block rows between unbounded preceding and 1 preceding), 0) as ahead from b),
r as (
  select doc_id, x.source, tokens, quota, x.epoch, x.epoch * total + ahead + coalesce(sum(tokens) over (partition by x.source, x.epoch, x.block order by ('0x' || left(md5(x.epoch || '|' || doc_id), 15))::bigint, doc_id rows between unbounded preceding and 1 preceding), 0) as gone
  from (select docs.*, epoch from docs, unnest(range(epochs)) as u(epoch)) x join b2 on b2.source = x.source and b2.block = x.block and b2.epoch = x.epoch)
select doc_id, source, tokens, epoch, gone::double / quota::double as slot from r where gone < quota
"""
