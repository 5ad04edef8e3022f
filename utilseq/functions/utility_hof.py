"""A pattern's utility in one packed sequence as a single Column of higher-order functions: no Python, no join."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from utilseq.functions.patterns import parse


def _itemset_utility(element: Column, wanted: Column) -> Column:
    """Summed utility of ``wanted`` in an element (array<struct<item,u>>), null unless it holds them all."""
    hit = F.filter(element, lambda x: F.array_contains(wanted, x["item"]))
    total = F.aggregate(hit, F.lit(0).cast("bigint"), lambda a, x: a + x["u"])
    return F.when(F.size(hit) == F.size(wanted), total)


def best_utility(elements: Column, pattern: Column) -> Column:
    """Best occurrence utility of ``pattern`` in ``elements`` (array<array<struct<item,u>>>); null if it does not occur.

    Folds over the itemsets. The accumulator holds, per element, the best utility of the prefix ending there; the next
    itemset may start after the running maximum of strictly earlier elements, carried through a second fold.
    """
    start = F.transform(elements, lambda _: F.lit(None).cast("bigint"))
    state = F.struct(F.lit(True).alias("first"), start.alias("best"))

    def step(acc, wanted):
        here = F.transform(elements, lambda s: _itemset_utility(s, wanted))
        top = F.struct(F.lit(None).cast("bigint").alias("top"), F.array().cast("array<bigint>").alias("out"))
        shifted = F.aggregate(
            acc["best"],
            top,
            lambda a, b: F.struct(F.greatest(a["top"], b).alias("top"), F.concat(a["out"], F.array(a["top"])).alias("out")),
        )["out"]
        grown = F.zip_with(shifted, here, lambda a, b: a + b)
        return F.struct(F.lit(False).alias("first"), F.when(acc["first"], here).otherwise(grown).alias("best"))

    return F.array_max(F.aggregate(parse(pattern), state, step)["best"])
