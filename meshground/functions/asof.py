"""As-of joins: for each left row the latest right row of its key at or before its time."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def as_of(left: DataFrame, right: DataFrame, key: str, at: str, tie: str, take: list[str], seconds: int = 86_400) -> DataFrame:
    """``left`` with the columns ``take`` of the latest ``right`` row, null where there is none.

    Of right rows of one time the one with the greatest ``tie`` counts.  Rows are worked off by key and
    span of ``seconds``, so that a hot key is many groups; the last row of each span is then handed on to later
    spans by a window over spans, not over rows.  Null keys and times match nothing.
    """
    span = F.floor(F.unix_seconds(F.col(at).cast("timestamp")) / seconds)
    names = left.columns
    taken = F.struct(*[F.col(c) for c in take])
    r = right.where(F.col(key).isNotNull() & F.col(at).isNotNull()).select(F.col(key).alias("_k"), F.col(at).alias("_t"), span.alias("_s"), F.lit(0).alias("_o"), F.col(tie).alias("_tie"), taken.alias("_v"), F.lit(None).alias("_row"))
    row = F.struct(*[F.col(f"`{c}`") for c in names])
    l = left.select(F.col(key).alias("_k"), F.col(at).alias("_t"), span.alias("_s"), F.lit(1).alias("_o"), F.lit(None).cast(right.schema[tie].dataType).alias("_tie"), F.lit(None).cast(r.schema["_v"].dataType).alias("_v"), row.alias("_row"))
    both = r.withColumn("_row", F.lit(None).cast(l.schema["_row"].dataType)).unionByName(l)
    before = Window.partitionBy("_k", "_s").orderBy("_t", "_o", "_tie").rowsBetween(Window.unboundedPreceding, 0)
    near = both.withColumn("_near", F.last("_v", ignorenulls=True).over(before)).where("_o = 1")
    spans = both.groupBy("_k", "_s").agg(F.max(F.when(F.col("_o") == 0, F.struct("_t", "_tie", "_v"))).alias("_last"))
    earlier = Window.partitionBy("_k").orderBy("_s").rowsBetween(Window.unboundedPreceding, -1)
    handed = spans.select(F.col("_k").alias("_k2"), F.col("_s").alias("_s2"), F.last("_last", ignorenulls=True).over(earlier)["_v"].alias("_far"))
    out = near.join(handed, (F.col("_k") == F.col("_k2")) & (F.col("_s") == F.col("_s2")), "left")
    best = F.when(F.col("_t").isNotNull() & F.col("_k").isNotNull(), F.coalesce("_near", "_far"))
    return out.select("_row.*", *[best[c].alias(f"{c}_as_of") for c in take])
