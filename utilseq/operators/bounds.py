"""Upper bounds on a pattern's global utility from its local rows alone, in exact integers."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from utilseq.functions import patterns as P
from utilseq.functions.threshold import Threshold

WIDE = "decimal(38,0)"


def _times(col: Column, factor: int) -> Column:
    return col.cast("decimal(20,0)") * F.lit(factor).cast("decimal(18,0)")


def max_local(su: Column, total: Column, threshold: Threshold) -> Column:
    """Bound of one partition, scaled by the threshold's denominator: its utility where local, else the local limit."""
    return F.greatest(_times(su, threshold.den), _times(total, threshold.num))


def max_global(local_df: DataFrame, totals: DataFrame | dict[int, int], threshold: Threshold) -> DataFrame:
    """(pattern, bound, known, pids): den * bound on global utility, one aggregation by pattern.

    Every partition contributes its limit; local rows add what they exceed it by. So no pattern x partition product is
    formed. ``totals``: one row per partition (pid, total), joined by broadcast, or a driver's dictionary of few
    partitions, which becomes part of the expression.
    """
    if isinstance(totals, dict) and len(totals) <= 256:
        pairs = [F.lit(x).cast(t) for pid, total in totals.items() for x, t in ((pid, "int"), (total, "bigint"))]
        rows, total = local_df, F.try_element_at(F.create_map(*pairs), F.col("pid")) if pairs else F.lit(0)
        base = F.lit(str(threshold.num * sum(totals.values()))).cast(WIDE)
        return _over(rows, total, threshold).select("pattern", (F.col("over") + base).cast(WIDE).alias("bound"), "known", "pids")
    if isinstance(totals, dict):
        totals = local_df.sparkSession.createDataFrame(list(totals.items()), "pid int, total bigint")
    limits = F.broadcast(totals.select("pid", "total"))
    everywhere = totals.agg(F.sum(_times(F.col("total"), threshold.num)).cast(WIDE).alias("base"))
    agg = _over(local_df.join(limits, "pid"), F.col("total"), threshold)
    return agg.crossJoin(F.broadcast(everywhere)).select("pattern", (F.col("over") + F.col("base")).cast(WIDE).alias("bound"), "known", "pids")


def _over(rows: DataFrame, total: Column, threshold: Threshold) -> DataFrame:
    over = rows.select("pattern", "pid", "su", (_times(F.col("su"), threshold.den) - _times(total, threshold.num)).cast(WIDE).alias("over"))
    return over.groupBy("pattern").agg(F.sum("over").alias("over"), F.sum("su").alias("known"), F.collect_list("pid").alias("pids"))


def tight_global(local_df: DataFrame, totals: DataFrame, lswu: DataFrame, threshold: Threshold) -> DataFrame:
    """(pattern, bound, known, pids) where a partition without the pattern counts min(largest non-local utility, least item weight).

    The pattern's utility there cannot exceed the weighted bound of any of its items; an item that never occurs there
    makes it zero.
    """
    scaled_limit = F.ceil(_times(F.col("total"), threshold.num) / F.lit(threshold.den)).cast("bigint") - 1
    limits = totals.select("pid", F.greatest(scaled_limit, F.lit(0)).alias("most"))
    items = local_df.select("pattern").distinct().select("pattern", F.explode(F.array_distinct(F.flatten(P.parse(F.col("pattern"))))).alias("item"))
    held = items.join(lswu, "item").groupBy("pattern", "pid").agg(F.min("lswu").alias("least"), F.count("*").alias("n"))
    asked = items.groupBy("pattern").agg(F.count("*").alias("items"))
    # partitions where every item occurs; the others contribute nothing
    rest = held.join(asked, "pattern").where("n = items").join(local_df.select("pattern", "pid"), ["pattern", "pid"], "left_anti").join(F.broadcast(limits), "pid")
    none = F.lit(None).cast("int")
    parts = rest.select("pattern", none.alias("pid"), F.least("least", "most").alias("su"), F.lit(0).cast("bigint").alias("known")).unionByName(local_df.select("pattern", "pid", "su", F.col("su").alias("known")))
    return parts.groupBy("pattern").agg((F.sum("su").cast("decimal(20,0)") * F.lit(threshold.den).cast("decimal(18,0)")).cast(WIDE).alias("bound"), F.sum("known").alias("known"), F.collect_list("pid").alias("pids"))


def candidates(local_df: DataFrame, totals: DataFrame | dict[int, int], threshold: Threshold, grand_total: int, mode: str = "paper", lswu: DataFrame | None = None) -> DataFrame:
    """Local patterns whose bound reaches the global threshold: (pattern, bound, known, pids), with the utility that is
    known and the partitions that reported it. Mode 'off' keeps all."""
    if mode == "off":
        return local_df.groupBy("pattern").agg(F.lit(None).cast(WIDE).alias("bound"), F.sum("su").alias("known"), F.collect_list("pid").alias("pids"))
    if mode == "tight" and isinstance(totals, dict):
        totals = local_df.sparkSession.createDataFrame(list(totals.items()), "pid int, total bigint")
    rows = max_global(local_df, totals, threshold) if mode == "paper" else tight_global(local_df, totals, lswu, threshold)
    return rows.where(F.col("bound") >= F.lit(str(threshold.num * grand_total)).cast(WIDE))
