"""Line deduplication by overlapping windows of three lines.

Every run of three consecutive lines of a document is hashed, windows that occur more than once anywhere are found by
one aggregation, and all occurrences but the first (in order of document id, content and position) are removed: the
positions that they cover are merged, and the lines there go. A removed line always has an equal line at an earlier
place that stays, so no line vanishes from the corpus.

The lines of a window's first occurrence stay even where later ones overlap it: of four equal lines three are left.

Defined results: documents under three lines have no window and stay as they are; so do NULL and empty texts. Lines are
compared without white space at their ends. Rows repeated exactly are one document and come out alike; rows that share an
id but not a text are different documents. NULL ids sort first. A document that loses every line has the empty text.
Other columns pass through, whatever their names; only one named __lw_removed, as of an earlier run, is replaced by dedup().
Ids may have any type with an order; an empty table gives an empty table.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from structpack.llm.common import by_place, load, text_key, with_lengths

WIDTH = 3


def windows(docs: DataFrame, text="text", doc_id="doc_id", width=WIDTH) -> DataFrame:
    """(doc, key, pos, h): a row for each window."""
    lines = F.transform(F.split("text", "\n", -1), lambda x: F.xxhash64(F.btrim(x, F.lit(" \t\r"))))
    base = by_place(docs, doc=doc_id, text=text)[0].select("doc", text_key(F.col("text")).alias("key"), lines.alias("ls")).filter(F.size("ls") >= width)
    hashes = F.transform(F.sequence(F.lit(1), F.size("ls") - (width - 1)), lambda i: F.xxhash64(*[F.element_at(F.col("ls"), i + k) for k in range(width)]))
    return base.select("doc", "key", F.posexplode(hashes).alias("pos", "h"))


def later_windows(docs: DataFrame, text="text", doc_id="doc_id", width=WIDTH) -> DataFrame:
    """(doc, key, at): what windows that occurred before cover in each document, as pairs of a first and a last position.

    Where a window overlaps its own first occurrence, only what lies behind that is covered.
    """
    w = windows(docs, text, doc_id, width).withColumn("place", F.struct("doc", "key", "pos"))
    first = w.groupBy("h").agg(F.min("place").alias("first"), F.max("place").alias("last")).filter("first < last").select("h", "first")
    later = w.join(first, "h").filter(F.col("place") > F.col("first"))
    own = F.col("doc").eqNullSafe(F.col("first.doc")) & (F.col("key") == F.col("first.key"))
    begin = F.when(own, F.greatest("pos", F.col("first.pos") + width)).otherwise(F.col("pos"))
    return later.groupBy("doc", "key").agg(F.collect_set(F.struct(begin.alias("a"), (F.col("pos") + (width - 1)).alias("b"))).alias("at"))


def _dedup(docs: DataFrame, text: str, doc_id: str, width: int):
    """docs by place with `left`, the text that is left, and `removed`; and the way back to docs' names."""
    gone = later_windows(docs, text, doc_id, width).withColumnRenamed("key", "doc_key")
    placed, back = by_place(docs, id=doc_id, text=text)
    joined = placed.withColumn("key", text_key(F.col("text"))).join(gone, F.col("id").eqNullSafe(F.col("doc")) & (F.col("key") == F.col("doc_key")), "left")
    split = F.split("text", "\n", -1)
    covered = F.flatten(F.transform("at", lambda x: F.sequence(x["a"], x["b"])))
    joined = joined.withColumn("stay", F.when(F.col("at").isNotNull(), F.array_except(F.sequence(F.lit(0), F.size(split) - 1), covered)))
    rest = F.when(F.col("stay").isNull(), F.col("text")).otherwise(F.array_join(F.transform("stay", lambda i: F.element_at(split, i + 1)), "\n"))
    removed = F.when(F.col("stay").isNull(), 0).otherwise(F.size(split) - F.size("stay")).cast("long")
    return joined.withColumns({"text": rest, "removed": removed}), back


def dedup(docs: DataFrame, text="text", doc_id="doc_id", width=WIDTH) -> DataFrame:
    """docs with the text that is left, plus __lw_removed, the lines taken out."""
    out, back = _dedup(docs, text, doc_id, width)
    return back(out, __lw_removed=F.col("removed"))


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: documents of which something is left."""
    out, back = _dedup(docs, "text", "doc_id", WIDTH)
    return with_lengths(back(out.filter((F.col("removed") == 0) | (F.trim("text") != ""))))


def query(spark, sf_dir: str) -> DataFrame:
    return dedup(load(spark, sf_dir, "documents")).select("doc_id", "text", F.col("__lw_removed").alias("lines_removed"))


SQL = f"""
with d as (select doc_id, text, string_split(text, chr(10)) as ls from documents),
l as (select doc_id, unnest(ls) as line, generate_subscripts(ls, 1) as pos from d),
c as (select doc_id, pos, line, trim(line, ' ' || chr(9) || chr(13)) as k from l),
w as (select doc_id, pos, k || chr(10) || lead(k, 1) over (partition by doc_id order by pos) || chr(10) || lead(k, 2) over (partition by doc_id order by pos) as w from c),
o as (select doc_id, pos, row_number() over o as n, first_value(doc_id) over o as first_doc, first_value(pos) over o as first_pos from w where w is not null window o as (partition by w order by doc_id, pos)),
cov as (select distinct doc_id, pos + i as pos from o, (select unnest(range({WIDTH})) as i) where n > 1 and not (doc_id = first_doc and pos + i < first_pos + {WIDTH})),
k as (select c.doc_id, string_agg(c.line, chr(10) order by c.pos) as text, count(*) as n from c left join cov on cov.doc_id = c.doc_id and cov.pos = c.pos where cov.pos is null group by c.doc_id)
select d.doc_id, coalesce(k.text, '') as text, cast(len(d.ls) - coalesce(k.n, 0) as bigint) as lines_removed
from d left join k on k.doc_id = d.doc_id
"""
