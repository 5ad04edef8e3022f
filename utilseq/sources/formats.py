"""Interchange: explicit-schema round trips, the public sequence-utility text format, partitioned and bucketed sinks."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from utilseq.session import scratch_path


def round_trip(df: DataFrame, fmt: str) -> DataFrame:
    """Write ``df`` in ``fmt`` (csv, json, orc, parquet) to the shared folder and read it back under its own schema."""
    path = scratch_path(df.sparkSession, f"trip-{fmt}")
    options = {"csv": {"header": "true"}}.get(fmt, {})
    df.write.format(fmt).options(**options).save(path)
    return df.sparkSession.read.format(fmt).schema(df.schema).options(**options).load(path)


def to_sequence_text(cells: DataFrame) -> DataFrame:
    """One line per sequence: ``item[u]`` tokens, -1 after each element, -2 and the total at the end."""
    elem = cells.groupBy("seq", "e").agg(F.array_sort(F.collect_list(F.struct("item", "u"))).alias("items"), F.sum("u").alias("eu"))
    text = F.array_join(F.transform("items", lambda x: F.concat(x["item"], F.lit("["), x["u"].cast("string"), F.lit("]"))), " ")
    lines = elem.groupBy("seq").agg(F.array_sort(F.collect_list(F.struct("e", text.alias("t")))).alias("parts"), F.sum("eu").alias("su"))
    body = F.array_join(F.transform("parts", lambda x: F.concat(x["t"], F.lit(" -1"))), " ")
    return lines.select("seq", F.concat(body, F.lit(" -2 SUtility:"), F.col("su").cast("string")).alias("value"))


def from_sequence_text(lines: DataFrame) -> DataFrame:
    """(seq, e, item, u) from lines of that format; ``lines`` has columns seq and value."""
    elements = F.split(F.regexp_replace("value", r"\s*-1\s*-2.*$", ""), r"\s*-1\s*")
    rows = lines.select("seq", F.posexplode(elements).alias("k", "body")).select("seq", (F.col("k") + 1).alias("e"), F.explode(F.split("body", " ")).alias("t"))
    return rows.select("seq", "e", F.regexp_extract("t", r"^(.*)\[", 1).alias("item"), F.regexp_extract("t", r"\[(\d+)\]$", 1).cast("bigint").alias("u"))


def text_round_trip(cells: DataFrame) -> DataFrame:
    """Cells through a text file: the sequence id travels as the line's first field."""
    spark: SparkSession = cells.sparkSession
    path = scratch_path(spark, "trip-text")
    to_sequence_text(cells).select(F.concat(F.col("seq").cast("string"), F.lit("\t"), "value").alias("value")).write.text(path)
    raw = spark.read.text(path)
    lines = raw.select(F.split("value", "\t")[0].cast("bigint").alias("seq"), F.split("value", "\t")[1].alias("value"))
    return from_sequence_text(lines)


def partitioned_by_pid(df: DataFrame) -> DataFrame:
    """Cells as a table partitioned by pid, read back with its partition column."""
    path = scratch_path(df.sparkSession, "by-pid")
    df.write.partitionBy("pid").parquet(path)
    return df.sparkSession.read.parquet(path).select(df.columns)


def bucketed(df: DataFrame, name: str, column: str = "seq", buckets: int = 16) -> DataFrame:
    """A bucketed table in the warehouse, so later joins and aggregates on ``column`` need no shuffle.

    The table gets a fresh name below ``name``: a folder left by an earlier application is never in the way.
    """
    name = f"{name}_{uuid.uuid4().hex}"
    df.write.mode("overwrite").format("parquet").bucketBy(buckets, column).sortBy(column).saveAsTable(name)
    return df.sparkSession.table(name)
