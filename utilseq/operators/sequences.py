"""Turn fact rows into utility cells: one row per (sequence, element, item) with its utility."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from utilseq.functions.patterns import escape
from utilseq.session import require_columns


def product(weight: Column, qty: Column) -> Column:
    """The default utility function: external times internal utility."""
    return weight * qty


def total(weight: Column, qty: Column) -> Column:
    """An additive utility function."""
    return weight + qty


def build(
    facts: DataFrame,
    *,
    seq: str,
    order_by: Sequence[str],
    item: str,
    qty: str,
    weight: str | None = None,
    utility_fn: Callable[[Column, Column], Column] = product,
    partitions: int = 4,
) -> DataFrame:
    """Cells (seq, pid, e, item, u) from fact rows.

    One shuffle, by sequence: the sum over repeated items and the element ranks both reuse that layout.
    ``e`` is the dense rank of ``order_by`` inside the sequence, so ties broken by a key stay apart. Rows with a
    null sequence, item or utility, and rows of utility <= 0, hold no utility and are left out. ``pid`` is
    ``pmod(seq, partitions)``, a logical partition that every engine computes alike.
    """
    require_columns(facts, seq, item, qty, *order_by)
    w = F.lit(1) if weight is None else F.col(weight)
    rows = facts.select(
        F.col(seq).cast("bigint").alias("seq"),
        *[F.col(c).alias(f"o{k}") for k, c in enumerate(order_by)],
        escape(F.col(item)).alias("item"),
        utility_fn(w, F.col(qty)).cast("bigint").alias("u"),
    ).where("seq is not null and item is not null and u > 0")
    order = [f"o{k}" for k in range(len(order_by))]
    summed = rows.repartition("seq").groupBy("seq", *order, "item").agg(F.sum("u").alias("u"))
    ranked = summed.withColumn("e", F.dense_rank().over(Window.partitionBy("seq").orderBy(*order)))
    return ranked.select("seq", F.pmod("seq", F.lit(partitions)).cast("int").alias("pid"), F.col("e").cast("int"), "item", "u")


def stats(cells: DataFrame) -> DataFrame:
    """Per sequence: number of elements, number of items over all elements, utility of the whole sequence."""
    return cells.groupBy("seq").agg(F.countDistinct("e").alias("size"), F.count("*").alias("length"), F.sum("u").alias("su"))


def packed(cells: DataFrame) -> DataFrame:
    """One row per sequence: elements in order, each a sorted array of (item, u)."""
    elements = cells.groupBy("seq", "e").agg(F.array_sort(F.collect_list(F.struct("item", "u"))).alias("items"))
    rows = elements.groupBy("seq").agg(F.array_sort(F.collect_list(F.struct("e", "items"))).alias("elements"))
    return rows.select("seq", F.transform("elements", lambda x: x["items"]).alias("elements"))


def item_dictionary(cells: DataFrame) -> DataFrame:
    """(item, code): dense codes in label order, without a single-task sort.

    Items are range-partitioned, numbered inside each range, and shifted by the count of earlier ranges; only one
    count per range meets in one place.
    """
    from utilseq.session import cut

    ranged = cut(cells.select("item").distinct().repartitionByRange("item").select("item", F.spark_partition_id().alias("part")))
    counts = ranged.groupBy("part").agg(F.count("*").alias("n"))
    # one row per range partition: bounded by the number of shuffle partitions
    before = counts.withColumn("before", F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)))
    number = F.row_number().over(Window.partitionBy("part").orderBy("item"))
    return ranged.withColumn("k", number).join(F.broadcast(before), "part").select("item", (F.col("k") - 1 + F.coalesce("before", F.lit(0))).cast("int").alias("code"))
