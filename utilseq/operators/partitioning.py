"""Logical partitions of a sequence database. A sequence never splits: utilities are per-sequence maxima."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from utilseq.session import cut


#: Cells that one Python worker mines without strain: about 100 bytes each at the peak.
WORKER_CELLS = 20_000_000


#: Cells of a partition that a plan makes where nothing ties it to the partitions given: what two workers beside one
#: another can mine in half a gigabyte each.
TASK_CELLS = 400_000


def divided(cells: DataFrame, task_cells: int) -> tuple[DataFrame, int]:
    """Cells whose pids are each divided by a hash of the sequence until about ``task_cells`` are in one, and how many pids
    that makes (0: none needed it and their numbers are not dense). Costs a count of the cells."""
    most = cells.groupBy("pid").agg(F.count("*").alias("n")).agg(F.max("n"), F.max("pid"), F.min("pid"), F.count("*")).first()
    k = -(-(most[0] or 0) // task_cells)
    if k <= 1:
        return cells, most[1] + 1 if most[3] and most[2] >= 0 and most[1] < 2 * most[3] else 0
    # a second key, so that pids which are themselves hashes of the sequence are divided
    return cells.withColumn("pid", (F.col("pid") * k + F.pmod(F.xxhash64("seq", F.lit(k)), F.lit(k))).cast("int")), (most[1] + 1) * k


def fitted(cells: DataFrame, at_least: int = 1, worker_cells: int = WORKER_CELLS) -> DataFrame:
    """Cells dealt by hash over as many partitions as keep each within ``worker_cells``, from a count of the cells.

    More partitions lower each local threshold, so no more than needed are made beyond ``at_least`` (tasks to keep busy).
    """
    return assign(cells, max(at_least, -(-cells.count() // worker_cells)), "hash")


def assign(cells: DataFrame, m: int, how: str = "mod", column: str | None = None) -> DataFrame:
    """Replace ``pid``: 'mod' (pmod of seq), 'hash', 'range' (contiguous seq blocks), 'ordinal' (dense rank of the
    sequence key modulo m), 'balanced' (near-equal cells per partition), 'by_column', 'single'."""
    if m < 1:
        raise ValueError("at least one partition")
    plain = {
        "mod": lambda: F.pmod("seq", F.lit(m)),
        "hash": lambda: F.pmod(F.xxhash64("seq"), F.lit(m)),
        "single": lambda: F.lit(0),
        "by_column": lambda: F.pmod(F.xxhash64(column), F.lit(m)),
    }
    if how in plain:
        return cells.withColumn("pid", plain[how]().cast("int"))
    if how == "range":
        return cells.drop("pid").join(ordinals(cells, "seq"), "seq").withColumn("pid", F.expr(f"cast(n * {m} div total as int)")).select(cells.columns)
    if how == "ordinal":
        return cells.drop("pid").join(ordinals(cells), "seq").withColumn("pid", F.pmod("n", F.lit(m)).cast("int")).select(cells.columns)
    if how == "balanced":
        return cells.drop("pid").join(_balanced(cells, m), "seq").select(cells.columns)
    raise ValueError(f"unknown partitioner {how}")


def ordinals(cells: DataFrame, key: str = "cast(seq as string)") -> DataFrame:
    """(seq, n, total): dense position of each sequence in the order of ``key`` and their number, by ranges instead of one
    global sort task."""
    keys = cells.select("seq", F.expr(key).alias("k")).distinct()
    ranged = cut(keys.repartitionByRange("k", "seq").select("seq", "k", F.spark_partition_id().alias("part")))
    counts = ranged.groupBy("part").agg(F.count("*").alias("c"))
    # one row per range partition
    before = counts.withColumn("b", F.sum("c").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1))).withColumn("total", F.sum("c").over(Window.partitionBy()))
    number = F.row_number().over(Window.partitionBy("part").orderBy("k", "seq"))
    return ranged.withColumn("r", number).join(F.broadcast(before), "part").select("seq", (F.col("r") - 1 + F.coalesce("b", F.lit(0))).alias("n"), "total")


def _balanced(cells: DataFrame, m: int, shares: int = 64) -> DataFrame:
    """(seq, pid): sequences fall into m*shares hash bins, and whole bins are dealt to partitions, largest first.

    The driver sees m*shares bin weights, never sequences.
    """
    per_seq = cells.groupBy("seq").agg(F.count("*").alias("cells"))
    binned = per_seq.withColumn("bin", F.pmod(F.xxhash64("seq"), F.lit(m * shares)).cast("int"))
    weights = sorted(((r["w"], r["bin"]) for r in binned.groupBy("bin").agg(F.sum("cells").alias("w")).collect()), reverse=True)
    load, deal = [0] * m, []
    for w, b in weights:
        k = load.index(min(load))
        load[k] += w
        deal.append((b, k))
    table = cells.sparkSession.createDataFrame(deal or [(0, 0)], "bin int, pid int")
    return binned.join(F.broadcast(table), "bin").select("seq", "pid")
