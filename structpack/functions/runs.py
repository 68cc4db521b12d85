"""Run-length coding of ordered sequences with window functions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W


def starts(value: Column, order: list[Column], part: list[Column] | None = None) -> Column:
    """1 where a row begins a run, else 0; NULLs are equal to each other."""
    w = W.partitionBy(*(part or [])).orderBy(*order)
    return F.when((F.row_number().over(w) > 1) & F.lag(value).over(w).eqNullSafe(value), 0).otherwise(1)


def encode(df: DataFrame, value: str, order: list[str], part: list[str] | None = None) -> DataFrame:
    """(part..., run, value, repeat): maximal blocks of equal neighbours, numbered from 1."""
    keys, by = [F.col(p) for p in part or []], [F.col(o) for o in order]
    w = W.partitionBy(*keys).orderBy(*by)
    flagged = df.withColumn("start", starts(F.col(value), by, keys))
    numbered = flagged.withColumn("run", F.sum("start").over(w.rowsBetween(W.unboundedPreceding, 0)))
    return numbered.groupBy(*keys, "run").agg(F.first(value).alias("value"), F.count("*").alias("repeat"))


def ratio(df: DataFrame, value: str, order: list[str], width: int = 4) -> DataFrame:
    """Bytes of the plain sequence over bytes of its runs, a value and a counter of `width` bytes each."""
    return encode(df, value, order).agg((F.sum("repeat") * width).alias("raw_bytes"), (F.count("*") * 2 * width).alias("run_bytes"), (F.sum("repeat") / (F.count("*") * 2)).alias("ratio"))
