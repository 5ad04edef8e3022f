"""Patterns as canonical text: ``{b}{a,c}`` is itemset {b} followed later by itemset {a,c}."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def escape(item: Column) -> Column:
    """Make an item label safe inside a pattern: the four characters ``% { } ,`` become percent codes."""
    out = item.cast("string")
    for ch, code in (("%", "%25"), ("{", "%7B"), ("}", "%7D"), (",", "%2C")):
        out = F.replace(out, F.lit(ch), F.lit(code))
    return out


def size(pattern: Column) -> Column:
    """Number of itemsets."""
    return (F.length(pattern) - F.length(F.replace(pattern, F.lit("{"), F.lit("")))).cast("int")


def length(pattern: Column) -> Column:
    """Number of items over all itemsets."""
    return (F.length(pattern) - F.length(F.replace(pattern, F.lit(","), F.lit(""))) + size(pattern)).cast("int")


def parse(pattern: Column) -> Column:
    """Pattern text as array<array<string>>."""
    bodies = F.split(F.substring(pattern, 2, 1 << 30), r"\{")
    return F.transform(bodies, lambda b: F.split(F.regexp_replace(b, r"\}$", ""), ","))


def render(itemsets: Column) -> Column:
    """array<array<string>> back to pattern text."""
    return F.array_join(F.transform(itemsets, lambda s: F.concat(F.lit("{"), F.array_join(s, ","), F.lit("}"))), "")


def steps(pattern: Column) -> Column:
    """Growth path: array<struct<item, step>> with step 'S' for an itemset's first item, 'I' for the others."""
    path = F.transform(
        parse(pattern),
        lambda s: F.transform(s, lambda x, k: F.struct(x.alias("item"), F.when(k == 0, F.lit("S")).otherwise(F.lit("I")).alias("step"))),
    )
    return F.flatten(path)


def extend(pattern: Column, item: Column, step: str) -> Column:
    """Append ``item``: step 'S' as a new itemset, step 'I' into the last itemset (item must sort after its items)."""
    if step == "S":
        return F.concat(pattern, F.lit("{"), item, F.lit("}"))
    return F.concat(F.expr("''"), F.regexp_replace(pattern, r"\}$", ""), F.lit(","), item, F.lit("}"))


def contains(itemsets: Column, pattern: list[list[str]]) -> Column:
    """Is ``pattern`` a sub-sequence of ``itemsets`` (array<array<string>>, in order)?

    Greedy: fold over the elements, advancing when the element holds the pattern's next itemset; the earliest
    match is always good enough for containment.
    """
    want = F.array(*[F.array(*[F.lit(x) for x in s]) for s in pattern])
    matched = F.aggregate(
        itemsets,
        F.lit(0),
        lambda done, have: F.when(
            (done < len(pattern)) & (F.size(F.array_except(F.element_at(want, F.least(done + 1, F.lit(len(pattern)))), have)) == 0),
            done + 1,
        ).otherwise(done),
    )
    return matched == len(pattern)
