"""Complete the utilities a partition has not reported, then sum and decide."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from utilseq.functions import patterns as P
from utilseq.functions.utility_hof import best_utility
from utilseq.operators import kernel, sequences
from utilseq.operators.localmine import CELL, _to_cells, each_pid
from utilseq.schema import LOCAL
from utilseq.session import cut


#: Largest list of candidates, in bytes, that is sent to every task; beyond it cells and pairs meet by shuffle.
SENT_BYTES = 64 << 20


def pending(candidates: DataFrame, totals: DataFrame, local_df: DataFrame, stats: DataFrame | None = None) -> DataFrame:
    """(pattern, pid) pairs whose utility is still unknown: candidates x partitions, minus local rows.

    With ``stats`` (pid, item, ...) only partitions that hold every item of a pattern are asked, by a join on items, so
    the product is never formed; elsewhere the utility is 0. Without, the partition list is one row per pid and the
    product is candidates x m by construction.
    """
    names = candidates.select("pattern")
    if stats is None:
        pairs = names.crossJoin(F.broadcast(totals.select("pid")))
    else:
        items = names.select("pattern", F.array_distinct(F.flatten(P.parse(F.col("pattern")))).alias("items"))
        held = items.select("pattern", F.size("items").alias("need"), F.explode("items").alias("item")).join(stats.select("pid", "item"), "item")
        pairs = held.groupBy("pattern", "pid", "need").agg(F.count("*").alias("n")).where("n = need").select("pattern", "pid")
    told = local_df.select(F.col("pattern").alias("told"), F.col("pid").alias("by"))
    return pairs.join(told, (F.col("pattern") == F.col("told")) & (F.col("pid") == F.col("by")), "left_anti")


def _filled(pid: int, rows: pa.Table | list[pa.RecordBatch], patterns: pa.Array, variant: str) -> Iterator[pa.Table]:
    if len(patterns):
        for names, su in kernel.filled(_to_cells(rows), patterns, shared=variant == "trie"):
            yield pa.table({"pattern": names, "pid": pa.array([pid] * len(su), pa.int32()), "su": su})


#: Pairs that one task asks for at most, as its share of a partition's: about 40 bytes each, and its cells beside them.
ASKED = 1_000_000


def fill(cells: DataFrame, asked: DataFrame, variant: str = "trie") -> DataFrame:
    """(pattern, pid, su) of the pairs asked for: cells and pairs meet by pid, one task walks only the asked paths.

    'trie' walks the patterns of a partition as prefix trees, 'chain' each pattern's path alone. Pairs that do not
    occur give no row (utility 0). A partition that is asked for more than ``ASKED`` patterns meets its cells once for each
    share of them, by a hash of the pattern.
    """
    asked = cut(asked)
    shares = -(-(asked.groupBy("pid").count().agg(F.max("count")).first()[0] or 0) // ASKED) or 1

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        pid = left.column("pid")[0].as_py() if left.num_rows else right.column("by")[0].as_py()
        found = list(_filled(pid, left, right.column("pattern").combine_chunks(), variant)) if left.num_rows else []
        return pa.concat_tables(found) if found else pa.table({"pattern": pa.array([], pa.string()), "pid": pa.array([], pa.int32()), "su": pa.array([], pa.int64())})

    left = cells.select("pid", "seq", "e", "item", "u").withColumn("share", F.explode(F.sequence(F.lit(0), F.lit(shares - 1))))
    right = asked.select(F.col("pid").alias("by"), F.pmod(F.xxhash64("pattern"), F.lit(shares)).cast("int").alias("part"), "pattern")
    return left.groupBy("pid", "share").cogroup(right.groupBy("by", "part")).applyInArrow(run, LOCAL)


def asked_cells(laid: DataFrame, patterns: list[str]) -> DataFrame:
    """The cells of items that some pattern holds, as laid out. No other cell changes a pattern's utility, and the rest
    never reaches a Python worker."""
    names = pa.table({"item": pa.array(sorted({x for p in patterns for _, x in kernel.steps(p)}), pa.string())})
    return laid.join(F.broadcast(laid.sparkSession.createDataFrame(names)), "item", "left_semi").select(*CELL)


def fill_sent(laid: DataFrame, candidates: DataFrame, variant: str = "trie") -> DataFrame:
    """The same over laid-out cells, which stay where they are: candidates (pattern, pids) go to every task, which asks
    for those its partition has not reported. For lists of at most ``SENT_BYTES``, which the caller checks."""
    known = candidates.select("pattern", "pids").toArrow()
    names, pids = known.column(0).combine_chunks(), known.column(1).combine_chunks()
    places, told = pc.list_parent_indices(pids).to_numpy(), pc.list_flatten(pids).to_numpy(zero_copy_only=False)
    # Arrow arrays: as Python objects the list takes many times its bytes in every worker
    sent = laid.sparkSession.sparkContext.broadcast((names, places, told))

    def asked(pid: int) -> pa.Array:
        names, places, told = sent.value
        keep = np.ones(len(names), bool)
        keep[places[told == pid]] = False
        return names.filter(pa.array(keep))

    return each_pid(asked_cells(laid, names.to_pylist()), lambda pid, r: _filled(pid, r, asked(pid), variant), LOCAL)


def fill_sql(cells: DataFrame, asked: DataFrame) -> DataFrame:
    """The same without Python: sequences meet the pairs of their partition, a higher-order fold gives the utility."""
    rows = sequences.packed(cells).join(cells.select("seq", "pid").distinct(), "seq")
    su = best_utility(F.col("elements"), F.col("pattern"))
    return rows.join(asked, "pid").select("pattern", "pid", su.alias("su")).where("su is not null").groupBy("pattern", "pid").agg(F.sum("su").alias("su"))


def finish(candidates: DataFrame, filled: DataFrame, is_answer: Column) -> DataFrame:
    """(pattern, utility) of the answers: known and filled utilities summed; ``is_answer`` is a test on ``utility``."""
    known = candidates.select("pattern", F.col("known").alias("su"))
    return known.unionByName(filled.select("pattern", "su")).groupBy("pattern").agg(F.sum("su").alias("utility")).where(is_answer)
