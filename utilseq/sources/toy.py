"""The worked example: five sequences in three partitions. Profits a=2 b=3 c=1 d=4 e=3."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from utilseq.operators import sequences
from utilseq.sources.tables import table

PROFIT = {"a": 2, "b": 3, "c": 1, "d": 4, "e": 3}
SEQUENCES = {
    1: (1, ["a2 b3 c2", "b1 c1 d1", "c3 d1"]),
    2: (1, ["b4", "a4 b5 c1"]),
    3: (2, ["b3 d1", "a4 b5 c1", "a2 c3"]),
    4: (3, ["a2 b5 c2"]),
    5: (3, ["c4"]),
}


def rows() -> list[tuple]:
    """(seq, pid, e, item, u)."""
    return [(s, p, e, x[0], int(x[1:]) * PROFIT[x[0]]) for s, (p, elems) in SEQUENCES.items() for e, t in enumerate(elems, 1) for x in t.split()]


def cells(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(rows(), "seq bigint, pid int, e int, item string, u bigint")


def cells_of_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The example's items and profits on given order lines: a part is one of the items, a customer's orders a sequence,
    quantity times profit the utility, in three partitions."""
    items = F.array(*[F.struct(F.lit(x).alias("item"), F.lit(p).alias("profit")) for x, p in PROFIT.items()])
    lines = table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_quantity").join(table(spark, sf_dir, "orders", "o_orderkey", "o_custkey"), F.expr("l_orderkey = o_orderkey"))
    facts = lines.withColumn("x", F.element_at(items, (F.col("l_partkey") % len(PROFIT) + 1).cast("int"))).select("o_custkey", "o_orderkey", "x.item", "x.profit", F.col("l_quantity").cast("bigint").alias("qty"))
    return sequences.build(facts, seq="o_custkey", order_by=["o_orderkey"], item="item", qty="qty", weight="profit", partitions=3)
