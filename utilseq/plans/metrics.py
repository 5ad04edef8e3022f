"""Cost measures: time by phase, candidate counters, pruning ratios, shuffle volume, scaling."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession

from utilseq.plans import four_phase


def timed(run) -> tuple[object, float]:
    """Result of ``run()`` and its wall seconds."""
    began = time.monotonic()
    out = run()
    return out, time.monotonic() - began


def counters(cells: DataFrame, threshold, **options) -> dict:
    """Counters of one run with measuring on: unpromising items, tree nodes, local rows, candidates, pending, answers."""
    return four_phase.mine(cells, threshold, measure=True, **options).counters


def counters_frame(spark: SparkSession, named: dict[str, dict]) -> DataFrame:
    """Counters of several runs as rows (run, counter, value)."""
    rows = [(run, k, int(v)) for run, c in named.items() for k, v in c.items()]
    return spark.createDataFrame(rows, "run string, counter string, value bigint")


def shuffle_bytes(spark: SparkSession, run) -> dict:
    """Shuffle bytes and records written while ``run()`` executes, from the status store of the application."""
    store = spark.sparkContext._jsc.sc().statusStore()
    seen = {(s.stageId(), s.attemptId()) for s in _stages(store)}
    run()
    new = [s for s in _stages(store) if (s.stageId(), s.attemptId()) not in seen]
    return {"shuffle_bytes": sum(s.shuffleWriteBytes() for s in new), "shuffle_records": sum(s.shuffleWriteRecords() for s in new), "stages": len(new)}


def _stages(store):
    seq = store.stageList(None, False, False, getattr(store, "stageList$default$4")(), getattr(store, "stageList$default$5")())
    it = seq.iterator()
    while it.hasNext():
        yield it.next()
