"""Two-probe bitmaps of fixed size: a scan's way to pass over rows that no later join can need."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meshground.llm import bytewords as bw
from meshground.plans.shipping import ship

U = np.uint64
BITS = 26
#: So many ids of 8 bytes at most are sent to all executors instead.
FEW_IDS = 2_000_000


def bitmap(keys: DataFrame, bits: int) -> np.ndarray:
    """A two-probe bitmap of column ``k`` (hashes): 2**bits bits, whatever the number of keys."""
    low = F.lit((1 << bits) - 1)
    probe = F.explode(F.array(F.col("k").bitwiseAND(low), F.shiftrightunsigned("k", 64 - bits))).alias("p")
    words = keys.select(probe).groupBy(F.shiftright("p", 6).alias("w")).agg(F.bit_or(F.expr("shiftleft(1L, cast(p & 63 as int))")).alias("x")).toArrow()
    out = np.zeros(1 << (bits - 6), U)
    out[words["w"].to_numpy()] = words["x"].to_numpy().view(U)
    return out


def may_hold(table: np.ndarray, k: np.ndarray, bits: int) -> np.ndarray:
    k = k.view(U)
    hit = np.ones(len(k), bool)
    for p in (k & U((1 << bits) - 1), k >> U(64 - bits)):
        hit &= (table[p >> U(6)] >> (p & U(63))) & U(1) == 1
    return hit


def id_keys(ids: np.ndarray) -> np.ndarray:
    """The bitmap's key of an integer id."""
    return bw.mix(bw.mix(ids.astype(np.int64).view(U))).view(np.int64)


def rows_of(df: DataFrame, ids: DataFrame, bits: int = BITS) -> DataFrame:
    """Rows of ``df`` whose doc_id is in ``ids`` (one column), exactly; most others never reach the join."""
    spark = df.sparkSession
    ship(spark)
    name = ids.columns[0]
    keyed = ids.where(f"`{name}` is not null").select(F.col(name).cast("long").alias("k"))

    def keys(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array(id_keys(b.column("k").to_numpy()))], ["k"])

    table = spark.sparkContext.broadcast(bitmap(keyed.mapInArrow(keys, "k long"), bits))

    def sift(batches):
        for b in batches:
            col = b.column("doc_id").cast(pa.int64())
            hit = may_hold(table.value, id_keys(pc.fill_null(col, 0).to_numpy(zero_copy_only=False)), bits)
            yield b.filter(pc.and_(pa.array(hit), pc.is_valid(col)))

    some = df.mapInArrow(sift, df.schema)
    return some.join(ids.select(F.col(name).alias("_i")), F.col("doc_id") == F.col("_i"), "left_semi")


def rows_of_few(df: DataFrame, ids: DataFrame, few: int = FEW_IDS) -> DataFrame:
    """As ``rows_of``; at most ``few`` ids are counted first and then broadcast, so that no text is shuffled."""
    name = ids.columns[0]
    own = ids.where(f"`{name}` is not null").select(F.col(name).alias("_i"))
    if own.limit(few + 1).count() > few:
        return rows_of(df, ids)
    return df.join(F.broadcast(own), F.col("doc_id") == F.col("_i"), "left_semi")
