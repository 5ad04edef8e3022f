"""Frequency instead of utility: the contrast class of sequential patterns."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from utilseq.functions import patterns as P
from utilseq.operators import sequences


def frequent_sequences(cells: DataFrame, min_support: int, *, max_len: int) -> DataFrame:
    """(pattern, support): patterns that occur in at least ``min_support`` sequences, by Spark ML's PrefixSpan."""
    from pyspark.ml.fpm import PrefixSpan

    rows = sequences.packed(cells).select(F.transform("elements", lambda s: F.transform(s, lambda x: x["item"])).alias("sequence"))
    n = rows.count()
    miner = PrefixSpan(minSupport=min_support / max(n, 1), maxPatternLength=max_len, sequenceCol="sequence")
    found = miner.findFrequentSequentialPatterns(rows)
    text = P.render(F.transform("sequence", lambda s: F.array_sort(s)))
    return found.where(F.col("freq") >= min_support).select(text.alias("pattern"), F.col("freq").alias("support"))
