"""Local mining: cells are laid out once, one partition per pid, and every pass over them runs inside Arrow tasks."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from utilseq.operators import kernel
from utilseq.schema import MINED

CELL = ("pid", "seq", "e", "item", "u")
STATS = "pid int, item string, u bigint, lswu bigint, max_su bigint, cells bigint"


def lay_out(cells: DataFrame, parts: int | None = None, ordered: bool = False) -> DataFrame:
    """Narrow cells with all rows of a pid in one partition, in the order of pids: the plan's only shuffle of cells.

    The pid itself names the partition, so pids below ``parts`` (default: the session's shuffle partitions) never share
    one; beyond it a task works on its pids one after another and holds one at a time. ``ordered``: cells of a pid are put in
    the order the miner takes them in, once for all passes over the layout.
    """
    parts = parts or int(cells.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return cells.select(*CELL).repartitionById(parts, "pid").sortWithinPartitions(*(("pid", "seq", "e", "item") if ordered else ("pid",)))


def by_pid(batches) -> Iterator[tuple[int, list[pa.RecordBatch]]]:
    """Whole pids of a partition that is ordered by pid. The list is the caller's to empty: nothing else holds its rows."""
    held: list[pa.RecordBatch] = []
    now = None
    for b in batches:
        if not b.num_rows:
            continue
        pid = b.column(b.schema.get_field_index("pid")).to_numpy(zero_copy_only=False)
        edges = [0, *(np.flatnonzero(np.diff(pid)) + 1).tolist(), len(pid)]
        for lo, hi in zip(edges[:-1], edges[1:], strict=True):
            if held and pid[lo] != now:
                whole, held = held, []
                yield now, whole
            now = int(pid[lo])
            held.append(b.slice(lo, hi - lo))
    b = pid = None
    if held:
        yield now, held


def each_pid(laid: DataFrame, fn: Callable[[int, list[pa.RecordBatch]], pa.Table | Iterable[pa.Table]], schema) -> DataFrame:
    """``fn`` (pid, rows) -> a table, or several one after another, over every pid of laid-out cells, without a further
    shuffle. Rows that ``fn`` has made cells of are let go."""

    def run(batches):
        for pid, held in by_pid(batches):
            out = fn(pid, held)
            for table in (out,) if isinstance(out, pa.Table) else out:
                yield from table.to_batches()

    return laid.mapInArrow(run, schema)


def _to_cells(rows: pa.Table | list[pa.RecordBatch]) -> kernel.Cells:
    """Columns to cells; labels become codes in Arrow and only distinct ones are ordered. A list is emptied."""
    table = rows if isinstance(rows, pa.Table) else pa.Table.from_batches(rows)
    if table is not rows:
        rows.clear()
    coded = table.column("item").dictionary_encode().unify_dictionaries()
    labels = coded.chunk(0).dictionary.to_pylist() if coded.num_chunks else []
    order = sorted(range(len(labels)), key=labels.__getitem__)
    rank = np.empty(len(labels), np.int32)
    rank[order] = np.arange(len(labels))
    index = np.concatenate([c.indices.to_numpy(zero_copy_only=False) for c in coded.chunks]) if labels else np.zeros(0, np.int64)
    columns = [table.column(n).to_numpy() for n in ("u", "e", "seq")]
    del table, coded
    pa.default_memory_pool().release_unused()
    # handed over one by one, so that only the sorted columns stay
    return kernel.pack_codes(columns.pop(), columns.pop(), [labels[k] for k in order], rank[index], columns.pop())


def item_stats(laid: DataFrame) -> DataFrame:
    """Rows of ``STATS``: per item and partition its utility, the utility of the sequences that hold it, the largest of
    these, and its cells. One pass that packs each partition as the miner will; what leaves a task is a row per item."""

    def run(pid: int, rows: list[pa.RecordBatch]) -> pa.Table:
        cells = _to_cells(rows)
        own, sums, most = kernel.item_weights(cells)
        n = np.bincount(cells.item, minlength=len(own))
        cols = [np.full(len(own), pid, np.int32), pa.array(cells.labels, pa.string()), own, sums, most, n]
        return pa.table(dict(zip(("pid", "item", "u", "lswu", "max_su", "cells"), cols, strict=True)))

    return each_pid(laid, run, STATS)


def _rows(found: Iterable[kernel.Found], pid: int) -> Iterator[pa.Table]:
    """Patterns part by part, so that a task never holds all of them, then the nodes of all parts."""

    def table(kind: str, names: list[str], su: list[int]) -> pa.Table:
        n = len(names)
        cols = pa.array([kind] * n, pa.string()), pa.array(names, pa.string()), pa.array([pid] * n, pa.int32()), pa.array(su, pa.int64())
        return pa.table(dict(zip(("kind", "pattern", "pid", "su"), cols, strict=True)))

    nodes = 0
    for part in found:
        nodes += part.nodes
        if part.patterns:
            yield table("pattern", part.patterns, part.su)
    yield table("counter", ["nodes"], [nodes])


def span(cells: DataFrame, min_utils: dict[int, int], *, max_len=None, max_size=None, width=True, depth=True, early=False, tasks=None, laid=False) -> DataFrame:
    """Rows of ``schema.MINED``: local patterns of every pid with utility >= ``min_utils[pid]``, and node counters.

    ``laid``: the cells come from ``lay_out`` already, so nothing is shuffled. A partition must fit one Python worker,
    which is what the number of partitions is chosen for (``partitioning.fitted``). ``tasks`` bounds how many
    partitions are mined at a time (1: the single-node baseline).
    """
    options = {"max_len": max_len, "max_size": max_size, "width": width, "depth": depth, "early": early}
    rows = cells if laid else lay_out(cells)
    if tasks:
        rows = rows.coalesce(tasks)
    return each_pid(rows, lambda pid, r: _rows(kernel.blocks(_to_cells(r), min_utils[pid], **options), pid), MINED)


def node_counts(cells: DataFrame, min_utils: dict[int, int]) -> DataFrame:
    """(counter, pid, value): nodes of the search of ``span`` in every pid, without its patterns. Cells are laid out with a
    task per pid of ``min_utils``."""
    mined = each_pid(lay_out(cells, max(min_utils, default=0) + 1), lambda pid, r: _rows(kernel.blocks(_to_cells(r), min_utils[pid], named=False), pid), MINED)
    return counters_of(mined)


STEP = "seq bigint, e int, best bigint"


def step_utility(cells: DataFrame, first: str, item: str, sequence: bool) -> DataFrame:
    """(seq, e, best): the miner's own growth step of pattern ``{first}`` by ``item``, as a sequence step or into its
    itemset: the best utility that ends in each element."""

    def run(pid: int, rows: list[pa.RecordBatch]) -> pa.Table:
        table = pa.Table.from_batches(rows)
        packed = _to_cells(table)
        order = np.lexsort((table.column("e").to_numpy(), table.column("seq").to_numpy()))
        seqs = np.unique(table.column("seq").to_numpy())
        places = np.unique(np.stack([table.column(c).to_numpy()[order] for c in ("seq", "e")]), axis=1)[1]
        element = np.cumsum(np.concatenate(([False], packed.elem_start[1:] != packed.elem_start[:-1])))
        at = np.flatnonzero(packed.item == packed.labels.index(first)) if first in packed.labels else np.zeros(0, np.int64)
        one = np.ones(1, np.int64)
        node, kind, code, cell, best = kernel._extend(packed, kernel.Chunk([f"{{{first}}}"], one, one, np.zeros(len(at), np.int64), at, packed.u[at]), None, None)
        keep = (kind == (kernel.SEQUENCE if sequence else kernel.ITEMSET)) & (code == (packed.labels.index(item) if item in packed.labels else -1))
        return pa.table({"seq": seqs[packed.seq[cell[keep]]], "e": pa.array(places[element[cell[keep]]], pa.int32()), "best": best[keep]})

    return each_pid(lay_out(cells.where(F.col("item").isin(first, item))), run, STEP)


def brute(cells: DataFrame, *, max_len=None, max_size=None) -> DataFrame:
    """Rows of ``schema.MINED``: every pattern that occurs in each partition. Exponential: give ``max_len``."""

    return each_pid(lay_out(cells), lambda pid, r: _rows([kernel.brute(_to_cells(r), max_len=max_len, max_size=max_size)], pid), MINED)


def patterns_of(mined: DataFrame) -> DataFrame:
    return mined.where(F.col("kind") == "pattern").select("pattern", "pid", "su")


def counters_of(mined: DataFrame) -> DataFrame:
    return mined.where(F.col("kind") == "counter").select(F.col("pattern").alias("counter"), "pid", F.col("su").alias("value"))
