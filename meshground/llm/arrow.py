"""Running one function over the texts of a frame, a few megabytes at a time."""

from __future__ import annotations

import contextlib
import ctypes
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from meshground.plans.shipping import ship

CHUNK_BYTES = 2 << 20
BATCH_ROWS = 1000


def free_name(df: DataFrame, base: str) -> str:
    """A column name that ``df`` does not have, whatever the case."""
    taken = {c.lower() for c in df.columns}
    while base in taken:
        base += "_"
    return base


def texts_of(docs: DataFrame, text: str = "text", extra: dict[str, Column] | None = None) -> DataFrame:
    """``doc_id``, ``text`` (null as empty) and named extras only, so the scan reads no more."""
    cols = [F.col(f"`{c}`").alias(c) if isinstance(c, str) else c for c in ("doc_id",)]
    return docs.select(
        *cols,
        F.coalesce(F.col(f"`{text}`").cast("string"), F.lit("")).alias("text"),
        *[c.alias(k) for k, c in (extra or {}).items()],
    )


def slices(batch: pa.RecordBatch, limit: int = CHUNK_BYTES) -> Iterator[pa.RecordBatch]:
    """Row slices of about ``limit`` text bytes; a longer text comes alone."""
    sizes = pc.binary_length(batch.column("text")).to_pylist()
    a, held = 0, 0
    for i, n in enumerate(sizes):
        if i > a and held + n > limit:
            yield batch.slice(a, i - a)
            a, held = i, 0
        held += n
    if a < len(sizes):
        yield batch.slice(a)


def small_batches(spark: SparkSession) -> None:
    """Texts are long, so batches to and from Python hold fewer rows than by default (a runtime setting)."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if int(spark.conf.get(name)) > BATCH_ROWS:
        spark.conf.set(name, str(BATCH_ROWS))


def release() -> None:
    """What a task's arrays held goes back to the system; workers live on between tasks."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def over_texts(docs: DataFrame, make: Callable[[], Callable], schema: str | StructType, limit: int = CHUNK_BYTES) -> DataFrame:
    """``make()`` once a task gives a function from a record batch to a dict of columns or None."""
    ship(docs.sparkSession)
    small_batches(docs.sparkSession)
    probe = docs.sparkSession.createDataFrame([], schema).schema if isinstance(schema, str) else schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark.sql.pandas.types import to_arrow_schema

        shape, work = to_arrow_schema(probe), make()
        for batch in batches:
            for part in slices(batch, limit):
                made = work(part)
                if made is None:
                    continue
                yield pa.RecordBatch.from_arrays(
                    [made[f.name].cast(f.type) if isinstance(made[f.name], pa.Array) else pa.array(made[f.name], f.type) for f in shape], schema=shape
                )
        release()

    return docs.mapInArrow(run, probe)
