"""Measures of time and work: strong and weak scaling, speed-up, share of a solver step, sends per edge."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meshground.operators.detect import RunStats, detect
from meshground.operators.mesh import both_ways
from meshground.sources.tables import Mesh


@contextmanager
def shuffle_parts(spark: SparkSession, parts: int) -> Iterator[None]:
    """Runs with ``parts`` shuffle partitions and puts the session's own number back."""
    key = "spark.sql.shuffle.partitions"
    held = spark.conf.get(key)
    spark.conf.set(key, str(parts))
    try:
        yield
    finally:
        spark.conf.set(key, held)


def seconds(make: Callable[[], DataFrame]) -> float:
    """Wall clock of building a frame and of writing it nowhere."""
    start = time.perf_counter()
    make().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - start


def strong_scaling(spark: SparkSession, mesh: Mesh, parts: list[int], **how) -> DataFrame:
    """(parts, vertices, seconds, speedup) of detection on one mesh; speed-up is over the first entry."""
    n, rows = mesh.vertices.count(), []
    for p in parts:
        with shuffle_parts(spark, p):
            rows.append((p, n, seconds(lambda: detect(mesh, **how))))
    return spark.createDataFrame([(*r, rows[0][2] / r[2]) for r in rows], "parts int, vertices long, seconds double, speedup double")


def weak_scaling(spark: SparkSession, meshes: dict[int, Mesh], **how) -> DataFrame:
    """(parts, vertices, per_part, seconds, efficiency) of meshes that grow with the parts."""
    rows = []
    for p, mesh in meshes.items():
        n = mesh.vertices.count()
        with shuffle_parts(spark, p):
            rows.append((p, n, n / p, seconds(lambda m=mesh: detect(m, **how))))
    return spark.createDataFrame([(*r, rows[0][3] / r[3]) for r in rows], "parts int, vertices long, per_part double, seconds double, efficiency double")


def speedup(spark: SparkSession, meshes: dict[int, Mesh]) -> DataFrame:
    """(mesh, serial_s, distributed_s, speedup): the one-machine baseline against contraction."""
    rows = [(k, seconds(lambda m=m: detect(m, method="serial")), seconds(lambda m=m: detect(m))) for k, m in meshes.items()]
    return spark.createDataFrame([(*r, r[1] / r[2]) for r in rows], "mesh int, serial_s double, distributed_s double, speedup double")


def solver_step(mesh: Mesh, values: DataFrame | None = None) -> DataFrame:
    """(vid, x) after one relaxation of the mesh Laplacian with grounded vertices held at 1."""
    g = mesh.ground.select("vid", F.lit(1.0).alias("_g")).distinct()
    x = values if values is not None else mesh.vertices.select("vid", F.lit(0.0).alias("x"))
    x = x.join(g, "vid", "left").select("vid", F.coalesce("_g", "x").alias("x"), F.col("_g").isNotNull().alias("held"))
    near = both_ways(mesh.edges).join(x.select(F.col("vid").alias("nbr"), F.col("x").alias("_x")), "nbr").groupBy("vid").agg(F.avg("_x").alias("mean"))
    return x.join(near, "vid").select("vid", F.when(F.col("held"), F.lit(1.0)).otherwise(F.col("mean")).alias("x"))


def step_share(spark: SparkSession, mesh: Mesh, relaxations: int = 10) -> DataFrame:
    """(detect_s, step_s, share): detection beside a solver step of so many relaxations."""
    d, one = seconds(lambda: detect(mesh)), seconds(lambda: solver_step(mesh))
    step = one * relaxations
    return spark.createDataFrame([(d, step, d / (d + step))], "detect_s double, step_s double, share double")


def send_counts(mesh: Mesh, **how) -> DataFrame:
    """(phase, sends, busiest, directed_edges, work_ratio): ids sent by each phase; different ids along one edge at most.

    A vertex that gets its second id says both, so ``sends`` counts an id again when it is repeated.
    """
    stats = RunStats(trace=True)
    detect(mesh, method="bsp", stats=stats, **how)
    edges = both_ways(mesh.edges).agg(F.count(F.lit(1)).alias("directed_edges"))
    if not stats.sent:
        return edges.select(F.lit(0).alias("phase"), F.lit(0).cast("long").alias("sends"), F.lit(0).cast("long").alias("busiest"), "directed_edges", F.lit(0.0).alias("work_ratio"))
    per = reduce(DataFrame.unionByName, stats.sent).groupBy("phase", "src", "dst", "gid").agg(F.count(F.lit(1)).alias("n"))
    per = per.groupBy("phase", "src", "dst").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("ids"))
    by = per.groupBy("phase").agg(F.sum("n").alias("sends"), F.max("ids").alias("busiest"))
    return by.join(F.broadcast(edges)).withColumn("work_ratio", F.col("sends") / F.col("directed_edges"))
