"""Experiment workloads on the given tables: baskets, clicks with dwell time, text, dialogue.

Every workload yields cells (seq, pid, e, item, u) with integer utilities and ``pid = seq mod m``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from utilseq.operators import sequences
from utilseq.sources.tables import table

#: Item names. "tail" puts parts into 5,000 items whose shares fall like a retail chain's: few sell often, most hardly
#: ever. Primes 7919 and 20011, and 20011 cubed over 5,000.
BASKET_ITEMS = {
    "brand": "p_brand",
    "type": "p_type",
    "part": "l_partkey",
    "tail": "cast(((l_partkey * 7919) % 20011) * ((l_partkey * 7919) % 20011) * ((l_partkey * 7919) % 20011) div 1602640267 as string)",
    "log": "lpad(cast(cast(floor(4 * log2(1 + p_partkey)) as int) as string), 2, '0')",
}
#: Weight of part k, log-normal in shape over 1..100. Primes 7919/1009, 104729/1013, 1299709/1019; 2.5, 1.8, 1.5.
WIDE_WEIGHT = (
    "cast(least(100, greatest(1, floor(exp(2.5 + 1.8 * ((((7919 * p_partkey) % 1009) / 1009D + ((104729 * p_partkey) % 1013) / 1013D"
    " + ((1299709 * p_partkey) % 1019) / 1019D) - 1.5))))) as bigint)"
)
CLICK_ITEMS = {"k": "lpad(cast(k as string), 2, '0')", "k20": "lpad(cast(k % 20 as string), 2, '0')", "type": "event_type"}


def basket(spark: SparkSession, sf_dir: str, kind: str = "log", m: int = 4, *, per_year: bool = True, wide: bool = False) -> DataFrame:
    """Sequence = a customer's orders of one year (or all), element = order, item by ``kind``, utility = quantity x price.

    ``wide`` takes synthetic quantities 1..100 and log-normal weights instead.
    """
    orders = table(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderdate")
    part = table(spark, sf_dir, "part", "p_partkey", "p_brand", "p_type", "p_retailprice")
    lines = table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_quantity", "l_linenumber")
    rows = lines.join(part, F.expr("l_partkey = p_partkey")).join(orders, F.expr("l_orderkey = o_orderkey"))
    qty = "1 + pmod(cast(l_quantity as bigint) * 31 + l_linenumber, 100)" if wide else "cast(l_quantity as bigint)"
    weight = WIDE_WEIGHT if wide else "cast(round(p_retailprice * 100) as bigint)"
    seq = "o_custkey * 10 + (year(o_orderdate) - 1992)" if per_year else "o_custkey"
    facts = rows.select(F.expr(seq).alias("seq"), "o_orderdate", "o_orderkey", F.expr(BASKET_ITEMS[kind]).alias("item"), F.expr(qty).alias("qty"), F.expr(weight).alias("weight"))
    return sequences.build(facts, seq="seq", order_by=["o_orderdate", "o_orderkey"], item="item", qty="qty", weight="weight", partitions=m)


def replicated(cells: DataFrame, copies: int, m: int = 4) -> DataFrame:
    """Every sequence ``copies`` times under new ids."""
    n = cells.sparkSession.range(copies).select(F.col("id").alias("copy"))
    rows = cells.crossJoin(F.broadcast(n)).withColumn("seq", F.col("seq") * copies + F.col("copy"))
    return rows.select("seq", F.pmod("seq", F.lit(m)).cast("int").alias("pid"), "e", "item", "u")


def dwell(spark: SparkSession, sf_dir: str, cap: int = 86_400) -> DataFrame:
    """Events with whole seconds to the user's next event, between 1 and ``cap``; a user's last event is dropped."""
    ev = table(spark, sf_dir, "events", "event_id", "ts", "user_id", "event_type", "props")
    nxt = F.lead("ts").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    rows = ev.withColumn("next_ts", nxt).where("next_ts is not null")
    secs = F.expr(f"greatest(1, least(timestampdiff(SECOND, ts, next_ts), {cap}))").cast("bigint")
    return rows.select("event_id", "user_id", "ts", "event_type", F.from_json("props", "k int")["k"].alias("k"), secs.alias("dwell"))


def freshness(spark: SparkSession, sf_dir: str, kind: str = "k20", cap: int = 86_400) -> DataFrame:
    """Dwell rows with their item and ``weight``: 1000 over the days since the item was first seen plus one, rounded down."""
    ev = table(spark, sf_dir, "events", "ts", "event_type", "props").withColumn("k", F.from_json("props", "k int")["k"])
    first = ev.select(F.expr(CLICK_ITEMS[kind]).alias("item"), "ts").groupBy("item").agg(F.min("ts").alias("first_ts"))
    rows = dwell(spark, sf_dir, cap).withColumn("item", F.expr(CLICK_ITEMS[kind])).join(first, "item")
    return rows.withColumn("weight", F.expr("cast(1000 div (datediff(ts, first_ts) + 1) as bigint)"))


def click(spark: SparkSession, sf_dir: str, kind: str = "k20", m: int = 4, *, aged: bool = False, cap: int = 86_400) -> DataFrame:
    """Sequence = a user's ISO week, element = event, utility = dwell seconds, times a freshness weight if ``aged``."""
    if aged:
        rows = freshness(spark, sf_dir, kind, cap)
    else:
        rows = dwell(spark, sf_dir, cap).select("*", F.expr(CLICK_ITEMS[kind]).alias("item"), F.lit(1).cast("bigint").alias("weight"))
    week = "cast(datediff(date_trunc('week', ts), date'2024-01-01') div 7 as bigint)"
    facts = rows.select(F.expr(f"user_id * 1000 + {week}").alias("seq"), "ts", "event_id", "item", "dwell", "weight")
    return sequences.build(facts, seq="seq", order_by=["ts", "event_id"], item="item", qty="dwell", weight="weight", partitions=m)


def words(spark: SparkSession, sf_dir: str, m: int = 4) -> DataFrame:
    """Sequence = a document, element = line, item = word, utility = count x length."""
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    lines = docs.select("doc_id", F.posexplode(F.split("text", "\n")).alias("line", "body"))
    rows = lines.select("doc_id", "line", F.explode(F.regexp_extract_all(F.lower("body"), F.lit("([a-z]+)"), F.lit(1))).alias("word"))
    return sequences.build(rows.withColumn("qty", F.length("word")), seq="doc_id", order_by=["line"], item="word", qty="qty", partitions=m)


def roles(spark: SparkSession, sf_dir: str, m: int = 4) -> DataFrame:
    """Sequence = conversation, element = turn, item = role, utility = length of the turn's text."""
    rows = table(spark, sf_dir, "conversations", "conv_id", "turn", "role", "text").withColumn("qty", F.length("text"))
    return sequences.build(rows, seq="conv_id", order_by=["turn"], item="role", qty="qty", partitions=m)


def genes(spark: SparkSession, sf_dir: str, m: int = 4) -> DataFrame:
    """Gene-like sequences: a benchmark item's text as letters of an alphabet of four (code point modulo 4), three to a
    codon; sequence = item, element = codon, item = its letters, utility = its number of different letters."""
    texts = table(spark, sf_dir, "benchmark", "item_id", "text").where("length(text) >= 3")
    at = texts.select("item_id", "text", F.explode(F.expr("sequence(0, length(text) div 3 - 1)")).alias("codon"))
    letters = [F.pmod(F.ascii(F.substring(F.col("text"), F.col("codon") * 3 + k, 1)), F.lit(4)) for k in (1, 2, 3)]
    rows = at.select("item_id", "codon", F.concat(*[x.cast("string") for x in letters]).alias("letters"), F.size(F.array_distinct(F.array(*letters))).alias("qty"))
    return sequences.build(rows, seq="item_id", order_by=["codon"], item="letters", qty="qty", partitions=m)
