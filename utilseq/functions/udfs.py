"""Python-side functions for users who want them in expressions and SQL; the Column forms are the fast path."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from utilseq.operators import kernel


def _best(elements, pattern: str) -> int | None:
    rows = [(0, e, x["item"], x["u"]) for e, items in enumerate(elements) for x in items]
    return kernel.fill(kernel.pack(*zip(*rows, strict=True)), [pattern]).get(pattern) if rows else None


def pattern_utility_udf():
    """Arrow UDF (elements, pattern) -> best utility; null where the pattern does not occur."""

    def run(elements: pa.Array, pattern: pa.Array) -> pa.Array:
        return pa.array([_best(e, p) for e, p in zip(elements.to_pylist(), pattern.to_pylist(), strict=True)], pa.int64())

    return F.arrow_udf(run, T.LongType())


def summed_utility_udaf():
    """Grouped sum of per-sequence utilities, nulls as zero."""

    def run(su: pd.Series) -> int:
        return int(su.dropna().sum())

    return F.pandas_udf(run, T.LongType())


class PatternSteps:
    """Table function: growth path of a pattern as rows (position, item, step)."""

    def eval(self, pattern: str):
        for k, (kind, item) in enumerate(kernel.steps(pattern or "")):
            yield k, item, "S" if kind == kernel.SEQUENCE else "I"


class ExpandOccurrences:
    """Table function: all occurrences of a pattern in packed elements as rows (positions, util)."""

    def eval(self, elements, pattern: str):
        sets = [body.split(",") for body in pattern.strip("{}").split("}{")]
        have = [{x["item"]: x["u"] for x in items} for items in elements]

        def walk(k, start, done, util):
            if k == len(sets):
                yield done, util
                return
            for e in range(start, len(have)):
                if all(x in have[e] for x in sets[k]):
                    yield from walk(k + 1, e + 1, [*done, e + 1], util + sum(have[e][x] for x in sets[k]))

        yield from walk(0, 0, [], 0)


def register(spark: SparkSession) -> None:
    """Make the functions callable from SQL."""
    spark.udf.register("pattern_utility", pattern_utility_udf())
    spark.udtf.register("pattern_steps", F.udtf(PatternSteps, returnType="position int, item string, step string"))
    spark.udtf.register("expand_occurrences", F.udtf(ExpandOccurrences, returnType="positions array<int>, util bigint"))
