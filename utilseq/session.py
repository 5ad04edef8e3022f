"""Session helpers: the shared folder, lineage cuts, schema checks."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """Folder every executor can reach: ``spark.checkpoint.dir`` where the cluster names one.

    Only where it is unset and everything runs in one process (tests, laptops) a temporary folder is made and kept for
    the session; on a cluster executors could not see it, so that is an error.
    """
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        master = spark.sparkContext.master
        if not master.startswith("local") or master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        named = tempfile.mkdtemp(prefix="utilseq-shared-")
        spark.sparkContext.setCheckpointDir(named)
    elif not spark.sparkContext.getCheckpointDir():
        spark.sparkContext.setCheckpointDir(named)
    return named


def cut(df: DataFrame) -> DataFrame:
    """Materialise ``df`` once in the shared folder and forget its lineage (survives lost executors)."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def scratch_path(spark: SparkSession, name: str) -> str:
    """A fresh path below the shared folder for a table that one job writes and reads back."""
    path = f"{shared_dir(spark).rstrip('/')}/utilseq/{name}-{uuid.uuid4().hex}"
    _MADE.append(path)
    return path


#: Scratch paths of this process.
_MADE: list[str] = []


def clear_scratch(spark: SparkSession) -> int:
    """Remove the scratch tables this process has made; results that still read them must be written first."""
    n = len(_MADE)
    while _MADE:
        drop_scratch(spark, _MADE[-1])
    return n


def drop_scratch(spark: SparkSession, path: str) -> None:
    """Remove one scratch table that nothing reads any more."""
    _MADE.remove(path)
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def written(df: DataFrame, name: str, partition_by: tuple[str, ...] = ()) -> DataFrame:
    """Write ``df`` as Parquet into the shared folder and read it back (columnar, compressed lineage cut)."""
    spark, path = df.sparkSession, scratch_path(df.sparkSession, name)
    writer = df.write.option("compression", "zstd")
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def release(spark: SparkSession) -> None:
    """Let the driver drop what finished steps held: plans, broadcasts, and shuffles with their files on the executors.

    Spark frees these only when the driver's garbage is collected. Until then they pile up with every cut step, and the
    driver's heap grows to its limit although little of it is alive.
    """
    gc.collect()  # Python's frames keep their plans alive in the JVM
    spark._jvm.System.gc()


def require_columns(df: DataFrame, *names: str) -> DataFrame:
    """Fail early, by name, when an input misses a column an operator needs."""
    missing = [n for n in names if n not in df.columns]
    if missing:
        raise ValueError(f"missing columns {missing}; got {df.columns}")
    return df


def ship(spark: SparkSession) -> SparkSession:
    """Send this package to the Python workers, once per application, so that tasks can import it anywhere."""
    sc = spark.sparkContext
    if getattr(sc, "_utilseq_shipped", None) is None:
        import os
        import shutil

        root = os.path.dirname(os.path.abspath(__file__))
        base = os.path.join(tempfile.mkdtemp(prefix="utilseq-ship-"), "utilseq")
        archive = shutil.make_archive(base, "zip", os.path.dirname(root), "utilseq")
        sc.addPyFile(archive)
        sc._utilseq_shipped = archive
    return spark
