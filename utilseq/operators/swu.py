"""Sequence-weighted utility: an over-estimate that shrinks under extension, so it may prune."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from utilseq.functions.threshold import Threshold


def item_lswu(cells: DataFrame) -> DataFrame:
    """(pid, item, lswu): per partition, summed utility of the sequences that hold the item.

    Groups by sequence first (cells of a sequence are already together), carries its utility to each distinct item,
    then one partial/final sum: what a task emits per item is its combined share.
    """
    return per_sequence(cells).select("pid", "su", F.explode("items").alias("item")).groupBy("pid", "item").agg(F.sum("su").alias("lswu"))


def global_(lswu: DataFrame) -> DataFrame:
    """(item, gswu): summed over partitions."""
    return lswu.groupBy("item").agg(F.sum("lswu").alias("gswu"))


def per_sequence(cells: DataFrame) -> DataFrame:
    """(seq, pid, su, items): a sequence's utility and its distinct items."""
    return cells.groupBy("seq", "pid").agg(F.sum("u").alias("su"), F.collect_set("item").alias("items"))


def item_stats(cells: DataFrame) -> DataFrame:
    """(pid, item, u, lswu, max_su): per item and partition its own utility, the utility of the sequences that hold it,
    and the largest of these; the relational form of what ``localmine.item_stats`` gives over laid-out cells."""
    held = cells.groupBy("seq", "pid", "item").agg(F.sum("u").alias("u"))
    su = held.withColumn("su", F.sum("u").over(Window.partitionBy("seq")))
    return su.groupBy("pid", "item").agg(F.sum("u").alias("u"), F.sum("su").alias("lswu"), F.max("su").alias("max_su"))


def partition_totals(stats: DataFrame, threshold: Threshold) -> DataFrame:
    """(pid, total, max_su, cells, kept, kept_max, kept_cells): totals of every partition with all items, and with the
    promising ones alone. One pass over item statistics: the database's total is a sum of the same rows."""
    gswu = F.sum("lswu").over(Window.partitionBy("item")).cast("decimal(38,0)")
    if threshold.absolute is not None:
        good = gswu >= F.lit(threshold.absolute)
    else:
        stats = stats.crossJoin(F.broadcast(stats.agg(F.sum("u").alias("grand"))))
        good = (gswu * F.lit(threshold.den).cast("decimal(18,0)") >= F.col("grand").cast("decimal(20,0)") * F.lit(threshold.num).cast("decimal(18,0)")) & (gswu > 0)
    kept = lambda c: F.when(F.col("good"), F.col(c))
    rows = stats.withColumn("good", good)
    sums = [F.sum("u").alias("total"), F.max("max_su").alias("max_su"), F.sum("cells").alias("cells")]
    return rows.groupBy("pid").agg(*sums, F.sum(kept("u")).alias("kept"), F.max(kept("max_su")).alias("kept_max"), F.sum(kept("cells")).alias("kept_cells"))


def gswu_of(per_seq: DataFrame) -> DataFrame:
    """(item, gswu) from ``per_sequence`` rows: one exchange of at most one row per item and task."""
    return per_seq.select("su", F.explode("items").alias("item")).groupBy("item").agg(F.sum("su").alias("gswu"))


def item_gswu(cells: DataFrame) -> DataFrame:
    """(item, gswu) straight from cells."""
    return gswu_of(per_sequence(cells))


def high(gswu: DataFrame, min_util: int) -> DataFrame:
    """Items that may still belong to an answer."""
    return gswu.where(F.col("gswu") >= min_util)


def unpromising(gswu: DataFrame, min_util: int) -> DataFrame:
    """Items no answer can contain."""
    return gswu.where(F.col("gswu") < min_util)


def of_pattern(cells: DataFrame, pattern: str, threshold: Threshold | None = None) -> DataFrame:
    """(pid, lswu) of one pattern: utility of the sequences that contain it."""
    from utilseq.functions import patterns as P
    from utilseq.operators import sequences

    want = [body.split(",") for body in pattern.strip("{}").split("}{")]
    rows = sequences.packed(cells).select("seq", F.transform("elements", lambda s: F.transform(s, lambda x: x["item"])).alias("sets"))
    holds = rows.where(P.contains(F.col("sets"), want)).select("seq")
    return cells.join(holds, "seq", "left_semi").groupBy("pid").agg(F.sum("u").alias("lswu"))
