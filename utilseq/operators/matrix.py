"""Utility matrices in long form: each cell with the utility that remains after it."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def build(cells: DataFrame) -> DataFrame:
    """Add ``ru``: utility of later items of the element (label order) and of all later elements.

    A reverse running sum per sequence; reuses a hash(seq) layout where the cells already have one.
    """
    w = Window.partitionBy("seq").orderBy(F.desc("e"), F.desc("item")).rowsBetween(Window.unboundedPreceding, -1)
    return cells.withColumn("ru", F.coalesce(F.sum("u").over(w), F.lit(0)).cast("bigint"))


def prune(cells: DataFrame, unpromising: DataFrame) -> DataFrame:
    """Drop cells of unpromising items. Emptied elements and sequences vanish with their cells.

    A left anti join: Catalyst broadcasts the item list while its measured size is below the session's limit and
    shuffles both sides by item beyond it. ``ru`` must be built after this.
    """
    return cells.join(unpromising.select("item"), "item", "left_anti").select(cells.columns)


def to_grids(cells: DataFrame) -> DataFrame:
    """(seq, item, grid): per sequence and item one line of the dense item x element view, ``u/ru`` per element of the
    sequence, '-' where the item is absent. One aggregation by sequence."""
    built = build(cells)
    line = F.struct("e", F.concat_ws("/", F.col("u").cast("string"), F.col("ru").cast("string")).alias("text"))
    per_item = built.groupBy("seq", "item").agg(F.map_from_entries(F.collect_list(line)).alias("at"))
    elements = cells.groupBy("seq").agg(F.array_sort(F.collect_set("e")).alias("es"))
    text = F.transform("es", lambda e: F.coalesce(F.try_element_at("at", e), F.lit("-")))
    return per_item.join(elements, "seq").select("seq", "item", F.array_join(text, "|").alias("grid"))
