"""Utilities of given itemsets and patterns, as relational plans."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def _sets(pattern: str) -> list[list[str]]:
    return [body.split(",") for body in pattern.strip("{}").split("}{")]


def itemset(cells: DataFrame, items: list[str]) -> DataFrame:
    """(seq, pid, e, util): elements that hold every item of ``items``, with their summed utility."""
    rows = cells.where(F.col("item").isin(items)).groupBy("seq", "pid", "e").agg(F.sum("u").alias("util"), F.count("*").alias("n"))
    return rows.where(F.col("n") == len(set(items))).drop("n")


def occurrences(cells: DataFrame, pattern: str) -> DataFrame:
    """Every occurrence of a pattern: (seq, pid, positions, util). For diagnostics: their number can be exponential."""
    out = None
    for k, items in enumerate(_sets(pattern)):
        step = itemset(cells, items).select("seq", "pid", F.col("e").alias("e2"), F.col("util").alias("util2"))
        if out is None:
            out = step.select("seq", "pid", F.array("e2").alias("positions"), F.col("util2").alias("util"), F.col("e2").alias("e"))
        else:
            out = out.join(step, ["seq", "pid"]).where("e2 > e").select("seq", "pid", F.concat("positions", F.array("e2")).alias("positions"), (F.col("util") + F.col("util2")).alias("util"), F.col("e2").alias("e"))
    return out.drop("e")


def sequence_utility(cells: DataFrame, pattern: str) -> DataFrame:
    """(seq, pid, su): best occurrence per sequence, in one pass over the pattern's itemsets.

    Per element the utilities of each itemset, then for each next itemset the running best of strictly earlier ends:
    the state stays one row per element, never one per occurrence.
    """
    sets = _sets(pattern)
    names = sorted({x for s in sets for x in s})
    elem = cells.where(F.col("item").isin(names)).groupBy("seq", "pid", "e").agg(
        *[F.max(F.when(F.col("item") == x, F.col("u"))).alias(f"i{k}") for k, x in enumerate(names)]
    )
    at = {x: F.col(f"i{k}") for k, x in enumerate(names)}
    earlier = Window.partitionBy("seq", "pid").orderBy("e").rowsBetween(Window.unboundedPreceding, -1)
    best = None
    for items in sets:
        here = sum((at[x] for x in items[1:]), at[items[0]])  # null when an item is absent
        elem = elem.withColumn("best", here if best is None else F.max("best").over(earlier) + here)
        best = True
    return elem.where("best is not null").groupBy("seq", "pid").agg(F.max("best").alias("su"))


def local(cells: DataFrame, patterns: list[str]) -> DataFrame:
    """(pattern, pid, su): local utilities of given patterns."""
    parts = [sequence_utility(cells, p).groupBy("pid").agg(F.sum("su").alias("su")).select(F.lit(p).alias("pattern"), "pid", "su") for p in patterns]
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out


def global_(local_df: DataFrame) -> DataFrame:
    """(pattern, utility): local utilities summed over partitions."""
    return local_df.groupBy("pattern").agg(F.sum("su").alias("utility"))


def totals(cells: DataFrame) -> DataFrame:
    """Per partition: total utility, number of sequences, largest sequence utility."""
    return totals_of(cells.groupBy("seq", "pid").agg(F.sum("u").alias("su")))


def totals_of(per_seq: DataFrame) -> DataFrame:
    """The same from rows (seq, pid, su)."""
    return per_seq.groupBy("pid").agg(F.sum("su").alias("total"), F.count("*").alias("n_seq"), F.max("su").alias("max_su"))


def grand_totals(cells: DataFrame) -> DataFrame:
    """Partition totals and the database total (pid null) from one rollup."""
    return cells.rollup("pid").agg(F.sum("u").alias("total"))
