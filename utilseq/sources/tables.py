"""Table access: explicit columns, so that scans read nothing else."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """``{sf_dir}/{name}.parquet`` (a file or a folder, in any store Spark reads), narrowed to ``columns`` if given."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df
