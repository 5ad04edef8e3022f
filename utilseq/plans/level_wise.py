"""Rejected design kept for comparison: one round of joins per pattern length, all relational.

Utility is not monotone, so a prefix survives a round by its upper bound, never by its utility. Spills like any join
and needs no partition to fit a worker, at the price of a shuffle and a driver round trip per length. A round's projections
are columns on disk until the next round's are written.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from utilseq.functions.threshold import Threshold
from utilseq.operators import matrix, swu
from utilseq.session import cut, drop_scratch, scratch_path


def mine_level_wise(cells: DataFrame, threshold, *, max_len: int | None = None) -> DataFrame:
    """(pattern, utility) of all answers up to ``max_len`` items."""
    total = cells.agg(F.sum("u")).first()[0] or 0
    limit = Threshold.of(threshold).resolve(total).min_util(total)
    kept = matrix.prune(cells, swu.unpromising(swu.item_gswu(cells), limit))
    base = cut(matrix.build(kept.select("seq", "e", "item", "u")))
    grown = base.select(F.concat(F.lit("{"), "item", F.lit("}")).alias("pattern"), "seq", "e", F.col("item").alias("last"), F.col("u").alias("best"), "ru")
    answers, depth, last, spark = None, 1, None, cells.sparkSession
    while True:
        path = scratch_path(spark, "level")
        grown.write.option("compression", "zstd").parquet(path)
        if last:
            drop_scratch(spark, last)
            spark.sparkContext._jvm.System.gc()  # shuffle files of the round before stay until the driver collects its plan
        grown, last = spark.read.schema(grown.schema).parquet(path), path
        per_seq = grown.groupBy("pattern", "seq").agg(F.max("best").alias("su"), F.max(F.when(F.col("ru") > 0, F.col("best") + F.col("ru")).otherwise(F.lit(0))).alias("more"))
        measured = cut(per_seq.groupBy("pattern").agg(F.sum("su").alias("utility"), F.sum("more").alias("more")).where((F.col("utility") >= limit) | (F.col("more") >= limit)))
        hits = measured.where(F.col("utility") >= limit).select("pattern", "utility")
        answers = hits if answers is None else answers.unionByName(hits)
        frontier = measured.where(F.col("more") >= limit).select("pattern")
        if (max_len is not None and depth >= max_len) or frontier.isEmpty():
            drop_scratch(spark, last)
            return answers
        grown = _next(grown.join(frontier, "pattern", "left_semi"), base)
        depth += 1


def _next(live: DataFrame, base: DataFrame) -> DataFrame:
    """Project every live pattern one item further: a later item of the ending element joins its itemset, an item of a later
    element starts the next one. Both come from one join by sequence, whose layout the aggregation keeps."""
    cell = base.select("seq", F.col("e").alias("e2"), "item", "u", F.col("ru").alias("ru2"))
    inside = live.e == cell.e2
    both = live.join(cell, (live.seq == cell.seq) & ((cell.e2 > live.e) | (inside & (cell.item > live["last"]))))
    name = F.when(inside, F.concat(F.expr("substring(pattern, 1, length(pattern) - 1)"), F.lit(","), "item", F.lit("}"))).otherwise(F.concat("pattern", F.lit("{"), "item", F.lit("}")))
    rows = both.select(name.alias("pattern"), live.seq, "e2", "item", (F.col("best") + F.col("u")).alias("best"), "ru2")
    most = rows.groupBy("pattern", "seq", "e2", "item").agg(F.max("best").alias("best"), F.max("ru2").alias("ru"))
    return most.select("pattern", "seq", F.col("e2").alias("e"), F.col("item").alias("last"), "best", "ru")
