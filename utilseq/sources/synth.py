"""Distributed generator of synthetic sequence databases: rows come from hashes of their keys, so any task can make them."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def _unit(*keys) -> Column:
    """A number in (0, 1) that depends on the keys alone."""
    return (F.pmod(F.xxhash64(*keys), F.lit(1 << 40)) + 0.5) / F.lit(float(1 << 40))


def lognormal_weight(key: Column, mean: float = 2.5, sigma: float = 0.9) -> Column:
    """Integer in 1..100, log-normal in shape (Box-Muller on two hashes)."""
    normal = F.sqrt(-2 * F.log(_unit(key, F.lit("w1")))) * F.cos(2 * math.pi * _unit(key, F.lit("w2")))
    return F.greatest(F.lit(1), F.least(F.lit(100), F.floor(F.exp(mean + sigma * normal)))).cast("bigint")


def uniform_qty(*keys: Column) -> Column:
    """Integer in 1..100."""
    return (F.floor(_unit(*keys, F.lit("q")) * 100) + 1).cast("bigint")


def generate(spark: SparkSession, D: int, C: float = 10, T: float = 3, S: int = 4, I: float = 3, N: int = 10_000, n_patterns: int = 100, skew: float = 2.0, seed: int = 7, m: int = 4) -> DataFrame:  # noqa: E741
    """Cells of ``D`` sequences of about ``C`` elements with about ``T`` items of ``N``.

    Each sequence plants one of ``n_patterns`` maximal patterns (``S`` elements of about ``I`` items) at its head and
    is filled up with items skewed towards low codes (``skew`` 1: evenly). Quantities are uniform, weights log-normal, both 1..100.
    """
    s = F.lit(seed)
    seqs = spark.range(D).select(F.col("id").alias("seq"), F.pmod(F.xxhash64("id", s), F.lit(n_patterns)).alias("plan"))
    count = F.greatest(F.lit(1), F.round(F.lit(C) * (0.5 + _unit(F.col("seq"), s, F.lit("c"))))).cast("int")
    elems = seqs.select("seq", "plan", F.explode(F.sequence(F.lit(1), count)).alias("e"))
    planted = F.col("e") <= S
    width = F.when(planted, F.lit(I)).otherwise(F.lit(T)) * (0.5 + _unit(F.when(planted, F.col("plan")).otherwise(F.col("seq")), "e", s, F.lit("t")))
    slots = elems.select("seq", "plan", "e", F.explode(F.sequence(F.lit(1), F.greatest(F.lit(1), F.round(width)).cast("int"))).alias("slot"))
    owner = F.when(F.col("e") <= S, -1 - F.col("plan")).otherwise(F.col("seq"))
    code = F.floor(F.pow(_unit(owner, "e", "slot", s), F.lit(skew)) * N).cast("bigint")
    rows = slots.select("seq", "e", code.alias("code")).distinct()
    u = uniform_qty(F.col("seq"), F.col("e"), F.col("code")) * lognormal_weight(F.col("code"))
    item = F.lpad(F.col("code").cast("string"), len(str(N)), "0")
    return rows.select("seq", F.pmod("seq", F.lit(m)).cast("int").alias("pid"), "e", item.alias("item"), u.alias("u"))


def shape(cells: DataFrame) -> DataFrame:
    """(sequences, elements, items): number of sequences, elements per sequence, items per element."""
    per = cells.groupBy("seq").agg(F.countDistinct("e").alias("elements"), F.count("*").alias("cells"))
    return per.agg(F.count("*").alias("sequences"), F.avg("elements").alias("elements"), (F.sum("cells") / F.sum("elements")).alias("items"))
