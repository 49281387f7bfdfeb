"""Tables in files of several formats, always read with a declared schema, and verdict sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

FORMATS = ("parquet", "orc", "json", "csv")
EDGES = "u long, v long"
VERDICT = "vid long, status string, keep boolean, gateway long"


def read_table(spark: SparkSession, path: str, schema: str | StructType, fmt: str = "parquet") -> DataFrame:
    """A table of one of ``FORMATS``; CSV has a header line, times in ISO form, and fails on broken lines."""
    if fmt not in FORMATS:
        raise ValueError(f"unknown format {fmt}")
    reader = spark.read.schema(schema).format(fmt)
    if fmt == "csv":
        reader = reader.options(header=True, mode="FAILFAST", escape='"', multiLine=True)
    return reader.load(path)


def read_edge_list(spark: SparkSession, path: str, comment: str = "#") -> DataFrame:
    """(u, v) of a text file with two integers a line, parted by blanks or commas; lines of a comment are skipped."""
    parts = F.split(F.trim("value"), r"[\s,]+")
    rows = spark.read.text(path).where(~F.ltrim("value").startswith(comment) & (F.trim("value") != ""))
    return rows.select(F.try_element_at(parts, F.lit(1)).try_cast("long").alias("u"), F.try_element_at(parts, F.lit(2)).try_cast("long").alias("v")).where("u is not null and v is not null")


def write_table(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "errorifexists", partition_by: tuple[str, ...] = ()) -> None:
    """A table of one of ``FORMATS``, a folder for each value of ``partition_by``."""
    if fmt not in FORMATS:
        raise ValueError(f"unknown format {fmt}")
    writer = df.write.format(fmt).mode(mode)
    if fmt == "csv":
        writer = writer.options(header=True, escape='"')
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def write_bucketed(df: DataFrame, table: str, buckets: int, by: str, mode: str = "errorifexists") -> None:
    """A managed table in buckets of a key, so that joins of two such tables need no exchange."""
    df.write.mode(mode).bucketBy(buckets, by).sortBy(by).saveAsTable(table)


def write_nowhere(df: DataFrame) -> None:
    """Runs a frame for its time alone."""
    df.write.format("noop").mode("overwrite").save()
