"""Detection at every step of an evolving mesh: all steps in one run, or window by window of a stream."""

from __future__ import annotations

import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meshground.operators.detect import detect
from meshground.plans.staging import shared_dir, staged
from meshground.sources.tables import STEP, mesh_of

DAYS = 7


def detect_steps(cells: DataFrame, **how) -> DataFrame:
    """(step, vid, status, keep, gateway) of cells (step, x, y, g), step counted from 0.

    Steps are components of one graph; the vertex ids of the result are those within a step.
    """
    v = detect(mesh_of(cells), **how)
    base = lambda c: F.col(c) % F.lit(STEP)
    return v.select(F.floor(F.col("vid") / STEP).cast("int").alias("step"), base("vid").alias("vid"), "status", "keep", base("gateway").alias("gateway"))


def step_changes(verdicts: DataFrame) -> DataFrame:
    """(step, came, went, turned): vertices new at a step, gone since the one before, and of another verdict."""
    now = verdicts.select("step", "vid", "keep")
    then = now.select((F.col("step") + 1).alias("step"), "vid", F.col("keep").alias("was"))
    last = verdicts.agg(F.max("step").alias("last"))
    both = now.join(then, ["step", "vid"], "full").join(F.broadcast(last)).where("step <= last")
    return both.groupBy("step").agg(F.count_if(F.col("was").isNull()).alias("came"), F.count_if(F.col("keep").isNull()).alias("went"), F.count_if(F.col("keep") != F.col("was")).alias("turned"))


def stream_cells(spark: SparkSession, path: str, modulus: int = 50, late: str = "7 days"):
    """A stream of (start, x, y, g) over 7-day windows that begin on Mondays; rows later than ``late`` are dropped."""
    schema = spark.read.parquet(path + "*").schema
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path + "*")
    k = F.get_json_object("props", "$.k").cast("long")
    at = F.window("ts", f"{DAYS} days", startTime="4 days")
    return (
        rows.withColumn("ts", F.col("ts").cast("timestamp"))
        .withWatermark("ts", late)
        .groupBy(at.alias("w"), (F.col("user_id") % modulus).cast("long").alias("x"), (k % modulus).alias("y"))
        .agg(F.max(((F.col("event_type") == "signup") & (F.col("value") > 100)).cast("int")).alias("g"))
        .select(F.col("w.start").alias("start"), "x", "y", (F.col("g") == 1).alias("g"))
    )


@dataclass
class StreamRun:
    """What a run of the stream left: batches that closed windows, and rows that came too late."""

    batches: int = 0
    late_rows: int = 0


def detect_stream(spark: SparkSession, path: str, each=None, late: str = "7 days", run: StreamRun | None = None) -> DataFrame:
    """Runs the stream over what is there; ``each(verdicts, batch id)`` sees the verdicts of each batch's windows.

    A window is worked off once, when the watermark closes it, and its state then goes.  Returns
    (start, cells, removed) of the closed windows; those still open have no verdict.  A batch that is
    tried again writes its own folder again.
    """
    out, run = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}", run if run is not None else StreamRun()
    result = "start timestamp, cells long, removed long"
    spark.createDataFrame([], result).write.parquet(f"{out}/result/batch=-1")

    def batch(df: DataFrame, n: int) -> None:
        closed = staged(df.select("start", F.floor(F.unix_timestamp("start") / (DAYS * 86_400)).alias("k"), "x", "y", "g"), "closed")
        first = closed.agg(F.min("k")).first()[0]
        if first is None:
            return
        steps = closed.withColumn("step", (F.col("k") - first).cast("int"))
        v = staged(detect_steps(steps.select("step", "x", "y", "g")), "verdicts")
        if each is not None:
            each(v, n)
        size = steps.groupBy("start", "step").agg(F.count(F.lit(1)).alias("cells"))
        gone = v.groupBy("step").agg(F.count_if(~F.col("keep")).alias("removed"))
        size.join(gone, "step").select("start", "cells", "removed").write.mode("overwrite").parquet(f"{out}/result/batch={n}")
        run.batches += 1

    q = stream_cells(spark, path, late=late).writeStream.outputMode("append").option("checkpointLocation", f"{out}/checkpoint").trigger(availableNow=True).foreachBatch(batch).start()
    q.awaitTermination()
    run.late_rows = sum(int(s["numRowsDroppedByWatermark"]) for p in q.recentProgress for s in p["stateOperators"])
    return spark.read.schema(result).parquet(f"{out}/result").select("start", "cells", "removed")
