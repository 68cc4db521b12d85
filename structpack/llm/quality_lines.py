"""Quality rules by how many documents of a host share a line.

Lines are compared after trimming and lower-casing, as 64-bit hashes. For every host (the `source` of a document) the
distinct documents that hold a line are counted; documents of equal text count once, so a copied document doesn't turn
its own lines into boilerplate. A line in more than max(min_docs, max_share x documents of the host) documents is
removed there, and a document that keeps less than min_kept of its characters is rejected.

Defined results: NULL or blank text has no lines and is rejected as depleted (keep_blank=True keeps it); NULL hosts form
one host; rows repeated exactly are one document and share its fate; blank lines count neither way and stay where they
are; other columns pass through untouched, whatever their names; only one named __ql_removed, as of an earlier run, is
replaced by clean(); an empty table gives an empty table.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from structpack.llm.common import by_place, cut, load, text_key, with_lengths

MAX_SHARE, MIN_DOCS, MIN_KEPT = 0.005, 20, 0.2
#: Frequent lines are sent to all executors up to so many; beyond it a join by document replaces that.
BROADCAST_LINES = 500_000


def _line_hashes(text: Column) -> Column:
    """One hash a line, NULL for blank lines."""
    return F.transform(F.split(text, "\n", -1), lambda x: F.when(F.trim(x) != "", F.xxhash64(F.lower(F.trim(x)))))


def frequent_lines(docs: DataFrame, text="text", host="source", max_share=MAX_SHARE, min_docs=MIN_DOCS) -> DataFrame:
    """(host, h, docs): lines above the limit of their host."""
    base = by_place(docs, text=text, host=host)[0].select("host", text_key(F.col("text")).alias("doc"), F.array_distinct(F.array_compact(_line_hashes(F.col("text")))).alias("hs"))
    size = base.select("host", "doc").distinct().groupBy("host").agg(F.count("*").alias("host_docs"))
    held = base.select("host", "doc", F.explode("hs").alias("h")).distinct().groupBy("host", "h").agg(F.count("*").alias("docs")).filter(F.col("docs") > min_docs)
    on = held["host"].eqNullSafe(size["host"])
    return held.join(size, on).filter(F.col("docs") > F.col("host_docs") * max_share).select(held["host"], "h", "docs")


def _clean(docs: DataFrame, text: str, host: str, max_share: float, min_docs: int, min_kept: float, keep_blank: bool, broadcast_lines: int):
    """docs by place without depleted documents, with the text that is left and `removed`; and the way back to docs' names."""
    often = cut(frequent_lines(docs, text, host, max_share, min_docs))
    placed, back = by_place(docs, text=text, host=host)
    t, lines = F.col("text"), F.split("text", "\n", -1)
    if often.count() <= broadcast_lines:
        by_host = often.groupBy(F.col("host").alias("bad_host")).agg(F.collect_set("h").alias("bad"))
        marked = placed.join(F.broadcast(by_host), F.col("host").eqNullSafe(F.col("bad_host")), "left")
        pairs = F.arrays_zip(lines.alias("l"), _line_hashes(t).alias("h"))
        # a blank line's hash is NULL, and so is array_contains for it
        stay = F.when(F.col("bad").isNull(), lines).otherwise(F.transform(F.filter(pairs, lambda x: ~F.coalesce(F.array_contains(F.col("bad"), x["h"]), F.lit(False))), lambda x: x["l"]))
    else:
        own = placed.select("host", text_key(t).alias("doc"), F.posexplode(_line_hashes(t)).alias("pos", "h")).filter("h is not null")
        hit = own.join(often, own["host"].eqNullSafe(often["host"]) & (own["h"] == often["h"]), "left_semi")
        gone = hit.groupBy(F.col("host").alias("bad_host"), F.col("doc").alias("bad_doc")).agg(F.collect_set("pos").alias("bad"))
        marked = placed.join(gone, F.col("host").eqNullSafe(F.col("bad_host")) & (text_key(t) == F.col("bad_doc")), "left")
        at = F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), F.coalesce(F.col("bad"), F.array().cast("array<int>")))
        stay = F.transform(at, lambda i: F.element_at(lines, i + 1))
    marked = marked.withColumn("stay", stay)
    removed = F.coalesce(F.size(lines) - F.size("stay"), F.lit(0)).cast("long")
    out = marked.withColumns({"rest": F.array_join("stay", "\n"), "removed": removed})
    blank = F.trim(F.coalesce(t, F.lit(""))) == ""
    good = F.when(blank, F.lit(keep_blank)).otherwise((F.trim("rest") != "") & (F.length("rest") >= min_kept * F.length(t)))
    return out.filter(good).withColumn("text", F.when(blank, t).otherwise(F.col("rest"))), back


def clean(docs: DataFrame, text="text", host="source", max_share=MAX_SHARE, min_docs=MIN_DOCS, min_kept=MIN_KEPT, keep_blank=False, broadcast_lines=BROADCAST_LINES) -> DataFrame:
    """docs without frequent lines and without depleted documents, plus __ql_removed, the lines taken out."""
    out, back = _clean(docs, text, host, max_share, min_docs, min_kept, keep_blank, broadcast_lines)
    return back(out, __ql_removed=F.col("removed"))


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: documents that stay, with their columns and the lengths of what is left of them."""
    out, back = _clean(docs, "text", "source", MAX_SHARE, MIN_DOCS, MIN_KEPT, False, BROADCAST_LINES)
    return with_lengths(back(out))


def query(spark, sf_dir: str) -> DataFrame:
    return clean(load(spark, sf_dir, "documents")).select("doc_id", "source", "text", F.col("__ql_removed").alias("lines_removed"))


SQL = f"""
with d as (select doc_id, source, text, md5(text) as t, string_split(text, chr(10)) as ls from documents),
l as (select doc_id, source, t, unnest(ls) as line, generate_subscripts(ls, 1) as pos from d),
hosts as (select source, count(distinct t) as n from d group by source),
often as (
  select l.source, lower(trim(line)) as k from l join hosts h on h.source = l.source
  where trim(line) <> '' group by l.source, lower(trim(line)), h.n
  having count(distinct t) > {MIN_DOCS} and count(distinct t) > h.n * {MAX_SHARE}),
kept as (
  select l.doc_id, string_agg(line, chr(10) order by pos) as text, count(*) as n
  from l left join often o on o.source = l.source and o.k = lower(trim(l.line))
  where o.k is null group by l.doc_id)
select d.doc_id, d.source, kept.text, cast(len(d.ls) - kept.n as bigint) as lines_removed
from d join kept on kept.doc_id = d.doc_id
where trim(d.text) <> '' and trim(kept.text) <> '' and length(kept.text) >= {MIN_KEPT} * length(d.text)
"""
