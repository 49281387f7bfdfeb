"""Who owns which vertex: runs of ids, a space-filling curve, recursive inertial bisection, hashes."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from meshground.plans.staging import staged


def _ranked(df: DataFrame, key: str, parts: int) -> DataFrame:
    """Exact equal runs by a key: range partitions, their sizes, then places within each."""
    t = staged(df.repartitionByRange(max(2, parts), key, "vid").withColumn("_r", F.spark_partition_id()), "ranged")
    sizes = t.groupBy("_r").agg(F.count(F.lit(1)).alias("n"))
    before = sizes.alias("a").join(sizes.alias("b"), F.col("b._r") < F.col("a._r"), "left").groupBy(F.col("a._r").alias("_r")).agg(F.coalesce(F.sum("b.n"), F.lit(0)).alias("before"))
    total = sizes.agg(F.sum("n")).first()[0] or 1
    place = F.row_number().over(Window.partitionBy("_r").orderBy(key, "vid")) - 1 + F.col("before")
    return t.join(F.broadcast(before), "_r").select("vid", F.floor(place * parts / total).cast("int").alias("part"))


def linear_parts(vertices: DataFrame, parts: int) -> DataFrame:
    """Equal runs of consecutive vertex ids."""
    return _ranked(vertices.select("vid").withColumn("_k", F.col("vid")), "_k", parts)


def curve_key(x, y, bits: int = 20):
    """Bits of two coordinates interleaved."""
    key = F.lit(0).cast("long")
    for b in range(bits):
        key = key.bitwiseOR(F.shiftleft(F.shiftright(x, b).bitwiseAND(F.lit(1)), 2 * b)).bitwiseOR(F.shiftleft(F.shiftright(y, b).bitwiseAND(F.lit(1)), 2 * b + 1))
    return key


def curve_parts(vertices: DataFrame, parts: int) -> DataFrame:
    """Equal runs along a bit-interleaved curve over the vertices' coordinates x and y (whole numbers below 2**31).

    The places of a step of an evolving mesh follow those of the steps before it.
    """
    x, y = F.col("x").cast("long"), F.col("y").cast("long")
    return _ranked(vertices.select("vid", curve_key(x, y, 31).alias("_k")), "_k", parts)


def inertial_parts(vertices: DataFrame, parts: int) -> DataFrame:
    """Recursive bisection across the principal axis of each part, at the median of x and y; parts is a power of two."""
    if parts < 1 or parts & (parts - 1):
        raise ValueError("inertial parts come in powers of two")
    cur = vertices.select("vid", F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y"), F.lit(0).alias("part"))
    done = 1
    while done < parts:
        m = cur.groupBy("part").agg(F.avg("x").alias("mx"), F.avg("y").alias("my"), F.var_pop("x").alias("vx"), F.var_pop("y").alias("vy"), F.covar_pop("x", "y").alias("cxy"))
        turn = 0.5 * F.atan2(2 * F.col("cxy"), F.col("vx") - F.col("vy"))
        p = cur.join(F.broadcast(m.select("part", "mx", "my", turn.alias("t"))), "part")
        p = staged(p.select("vid", "x", "y", "part", ((F.col("x") - F.col("mx")) * F.cos("t") + (F.col("y") - F.col("my")) * F.sin("t")).alias("w")), "axis")
        half = p.groupBy("part").agg(F.percentile_approx("w", 0.5, 10_000).alias("mid"))
        cur = staged(p.join(F.broadcast(half), "part").select("vid", "x", "y", (F.col("part") * 2 + (F.col("w") > F.col("mid")).cast("int")).alias("part")), "axis")
        done *= 2
    return cur.select("vid", "part")


def hash_parts(vertices: DataFrame, parts: int) -> DataFrame:
    return vertices.select("vid", F.pmod(F.col("vid"), F.lit(parts)).cast("int").alias("part"))


def app_parts(vertices: DataFrame, column: str) -> DataFrame:
    """The caller's own owners, as they are."""
    return vertices.select("vid", F.col(column).cast("int").alias("part"))
