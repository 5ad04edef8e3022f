"""The four-phase exact plan and its two baselines.

A: one pass lays cells out by partition and gives totals and items' weighted utility.  B: local mining on pruned cells.
C: drop local patterns whose upper bound misses the global threshold.  D: fill in utilities of other partitions, sum.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import pyarrow as pa
import pyarrow.compute as pc
from pyspark import StorageLevel
from pyspark.sql import DataFrame, Observation, Row
from pyspark.sql import functions as F

from utilseq.functions import patterns as P
from utilseq.functions.threshold import Threshold
from utilseq.operators import bounds, globalmine, localmine, matrix, partitioning, swu, utility
from utilseq.session import cut


class ExplosionError(ValueError):
    """The local threshold is so low that single sequences would report all their sub-sequences."""


@dataclass
class MiningResult:
    """Answers plus what each phase saw. Intermediate frames stay available for inspection; ``filled`` is computed anew."""

    patterns: DataFrame
    threshold: Threshold
    total: int
    local: DataFrame | None = None
    candidates: DataFrame | None = None
    filled: DataFrame | None = None
    totals: DataFrame | None = None
    counters: dict = field(default_factory=dict)
    seconds: dict = field(default_factory=dict)

    def decode(self) -> DataFrame:
        """Answers with size, length and share of the database's utility."""
        p = F.col("pattern")
        return self.patterns.select("pattern", P.length(p).alias("length"), P.size(p).alias("size"), "utility", (F.col("utility") / F.lit(self.total)).alias("share"))


def _guard(totals, threshold: Threshold, limit: float, max_len) -> list[int]:
    """Partitions whose local threshold is not above ``limit`` times their largest sequence."""
    if max_len is not None:
        return []
    return [r["pid"] for r in totals if threshold.min_util(r["total"]) <= limit * r["max_su"]]


#: Rows of item statistics that the driver sums itself, and promising items that are sent to tasks; beyond it both are
#: joins and aggregations.
SENT_ITEMS = 2_000_000


@dataclass
class Prepared:
    """Cells divided and laid out by partition, and their item statistics (``sums``: the same rows on the driver, None beyond
    ``SENT_ITEMS``): what every threshold and method starts from, and the seconds that making it took."""

    laid: DataFrame
    stats: DataFrame
    sums: pa.Table | None = None
    seconds: float = 0.0


def prepare(cells: DataFrame, partitions: int | None = None, task_cells: int | None = partitioning.TASK_CELLS, tasks: int | None = None) -> Prepared:
    """``cells`` for several runs of ``mine`` with these options; the caller drops ``laid`` from the cache, which is on disk
    alone: over many runs it would hold the executors' heap, which the workers beside it need. Its seconds are added to
    those of each run's first phase."""
    began = time.monotonic()
    if task_cells is not None:
        cells, pids = partitioning.divided(cells, task_cells)
        partitions = max(partitions or 0, pids) or None  # a task per pid: more would only be empty
    laid = localmine.lay_out(cells, partitions, ordered=True).persist(StorageLevel.DISK_ONLY)
    return Prepared(laid, *_gathered(localmine.item_stats(laid.coalesce(tasks) if tasks else laid)), time.monotonic() - began)


def _gathered(stats: DataFrame) -> tuple[DataFrame, pa.Table | None]:
    """Item statistics in the shared folder, and on the driver where they are at most ``SENT_ITEMS`` rows."""
    seen = Observation()
    stats = cut(stats.observe(seen, F.count(F.lit(1)).alias("n")))
    return stats, stats.toArrow() if seen.get["n"] <= SENT_ITEMS else None


def mine(
    cells: DataFrame | Prepared,
    threshold,
    *,
    local_total: str = "updated",
    bound: str = "paper",
    prune_items: bool = True,
    prune_candidates: bool = True,
    fill: str = "trie",
    max_len: int | None = None,
    max_size: int | None = None,
    width: bool = True,
    depth: bool = True,
    tasks: int | None = None,
    on_explosion: str = "merge",
    explosion_factor: float = 1.0,
    partitions: int | None = None,
    worker_cells: int = partitioning.WORKER_CELLS,
    task_cells: int | None = partitioning.TASK_CELLS,
    measure: bool = False,
) -> MiningResult:
    """All patterns whose utility over the database reaches ``threshold``, with exact utilities.

    ``cells``: (seq, pid, e, item, u), or what ``prepare`` made of them; ``partitions``: how many tasks they are laid out over (pids below it never share
    one; default: as many as there are pids, or where their numbers are not dense the session's shuffle partitions); ``tasks``: at most so many of them at a time (1: the single node). Pids
    of more than ``task_cells`` cells are divided first (None: they are mined as given). Cells are shuffled once, by pid; every phase is a pass over that
    layout. ``local_total`` says which partition total sets the local threshold: 'updated' (after unpromising items are
    gone, so that the bound of phase C can prune) or 'original' (with which the bound provably never prunes). ``bound``:
    'paper' or 'tight'. ``prune_items`` drops items by their global weighted utility from the cells, and by their local
    one from a partition's extensions. The answer is the same under every option.

    A local threshold below one sequence's utility makes every sub-sequence of that sequence local. Such partitions are
    detected before mining; ``on_explosion`` 'merge' halves the number of partitions until none is left (and raises at
    one, or where a merged partition would hold more than ``worker_cells`` cells), 'raise' stops at once, 'ignore' goes
    on.

    The driver sees one row per partition, counters, the promising items (at most the items of the longest sequence over
    the share, so few at any size) and, when small, the candidates; never sequences.
    """
    if bound not in ("paper", "tight") or local_total not in ("updated", "original") or fill not in ("trie", "chain", "sql"):
        raise ValueError("unknown option")
    threshold, clock, seconds, counters = Threshold.of(threshold), time.monotonic(), {}, {}

    def lap(name: str) -> None:
        nonlocal clock
        seconds[name], clock = round(time.monotonic() - clock, 3), time.monotonic()

    shared = cells if isinstance(cells, Prepared) else None
    spark = (shared.laid if shared else cells).sparkSession
    if shared is None and task_cells is not None:
        cells, pids = partitioning.divided(cells, task_cells)
        partitions = max(partitions or 0, pids) or None  # a task per pid: more would only be empty
    laid = kept = shared.laid if shared else localmine.lay_out(cells, partitions).persist()
    stats, sums = (shared.stats, shared.sums) if shared else _gathered(localmine.item_stats(laid.coalesce(tasks) if tasks else laid))
    first = _initialise(stats, sums, threshold, prune_items)
    before, total = first.before, sum(r["total"] for r in first.before)
    share = threshold.resolve(total)
    if not before:
        if shared is None:
            laid.unpersist()
        empty = spark.createDataFrame([], "pattern string, utility bigint")
        return MiningResult(empty, share, 0, counters={"answers": 0}, seconds=seconds)
    pruned, after = laid, before
    if prune_items:
        counters["unpromising"] = first.unpromising
        after = first.after
        if first.good is None:
            pruned = localmine.lay_out(matrix.prune(laid, cut(swu.unpromising(swu.global_(first.stats), share.min_util(total)))), partitions).persist()
        elif first.unpromising:
            names = spark.createDataFrame(pa.table({"item": first.good}))
            pruned = laid.join(F.broadcast(names), "item", "left_semi").select(*localmine.CELL)
    lap("A_initialise")
    if shared:
        seconds["A_initialise"] = round(seconds["A_initialise"] + shared.seconds, 3)

    use = after if local_total == "updated" else _original(before, after)
    m, held = len(use), sum(r["cells"] for r in use)
    while bad_pids := _guard(use, share, explosion_factor, max_len):
        if on_explosion == "ignore":
            break
        if on_explosion == "raise" or m <= 1 or held / max(1, m // 2) > worker_cells:
            raise ExplosionError(f"partitions {bad_pids[:5]}: local threshold below the utility of one sequence; give max_len, fewer partitions or a higher threshold")
        m = max(1, m // 2)
        merged = lambda df, m=m: localmine.lay_out(partitioning.assign(df, m, "hash"), m)
        last, laid, pruned = pruned, merged(laid), merged(pruned).persist()
        before, after = utility.totals(laid).collect(), utility.totals(pruned).collect()
        use = after if local_total == "updated" else _original(before, after)
        if last is not kept:
            last.unpersist()
    counters["partitions"] = len(use)
    limits = {r["pid"]: share.min_util(r["total"]) for r in use}
    totals = spark.createDataFrame([(r["pid"], r["total"]) for r in use], "pid int, total bigint")
    seen = Observation()
    mined = localmine.span(pruned, limits, max_len=max_len, max_size=max_size, width=width, depth=depth, early=prune_items and width and depth, tasks=tasks, laid=True)
    mined = cut(mined.observe(seen, F.sum(F.length("pattern") + 48).alias("bytes")))
    local_df = localmine.patterns_of(mined)
    lap("B_local")

    mode = bound if prune_candidates else "off"
    lswu = swu.item_lswu(pruned) if mode == "tight" else None
    chosen = bounds.candidates(local_df, {r["pid"]: r["total"] for r in use}, share, total, mode, lswu)
    chosen = cut(chosen.coalesce(tasks) if tasks else chosen)
    lap("C_candidates")

    source = pruned.coalesce(tasks) if tasks else pruned
    if fill == "sql":
        filled = globalmine.fill_sql(pruned, globalmine.pending(chosen, totals, local_df))
    elif (seen.get["bytes"] or 0) <= globalmine.SENT_BYTES:
        filled = globalmine.fill_sent(source, chosen, fill)
    else:
        filled = globalmine.fill(source, globalmine.pending(chosen, totals, local_df, pruned.select("pid", "item").distinct()), fill)
    is_answer = F.col("utility") >= F.lit(share.min_util(total))
    answers = cut(globalmine.finish(chosen, filled, is_answer))
    lap("D_global")
    if measure:
        asked = globalmine.pending(chosen, totals, local_df)
        counters |= {"tree_nodes": localmine.counters_of(mined).agg(F.sum("value")).first()[0] or 0, "local_rows": local_df.count(), "local_patterns": local_df.select("pattern").distinct().count(), "candidates": chosen.count(), "pending": asked.count(), "answers": answers.count()}
    for df in (kept, pruned):
        if shared is None or df is not kept:
            df.unpersist()
    return MiningResult(answers, share, total, local_df, chosen, filled, totals, counters, seconds)


@dataclass
class _First:
    """What the first phase knows: totals per partition before and after pruning, promising items (None: too many)."""

    stats: DataFrame
    before: list
    after: list
    good: pa.Array | None
    unpromising: int


def _initialise(stats: DataFrame, table: pa.Table | None, threshold: Threshold, prune: bool) -> _First:
    """Totals and promising items from item statistics, which are few rows: where the driver has them as ``table`` it sums
    them, else the same sums are two aggregations."""
    row = lambda r, a="total", b="max_su", c="cells": Row(pid=r["pid"], total=r[a], max_su=r[b], cells=r[c])
    sums = [("u", "sum"), ("max_su", "max"), ("cells", "sum")]
    if table is not None:
        before = [row(r, "u_sum", "max_su_max", "cells_sum") for r in table.group_by("pid").aggregate(sums).to_pylist()]
        if not prune or not before:
            return _First(stats, before, before, None, 0)
        total = sum(r["total"] for r in before)
        weights = table.group_by("item").aggregate([("lswu", "sum")])
        good = weights.filter(pc.greater_equal(weights.column("lswu_sum"), threshold.resolve(total).min_util(total))).column("item").combine_chunks()
        kept = table.filter(pc.is_in(table.column("item"), value_set=good)).group_by("pid").aggregate(sums).to_pylist()
        return _First(stats, before, [row(r, "u_sum", "max_su_max", "cells_sum") for r in kept], good, len(weights) - len(good))
    if not prune:
        found = stats.groupBy("pid").agg(F.sum("u").alias("total"), F.max("max_su").alias("max_su"), F.sum("cells").alias("cells")).collect()
        return _First(stats, [row(r) for r in found], [row(r) for r in found], None, 0)
    found = swu.partition_totals(stats, threshold).collect()
    before = [row(r) for r in found]
    total = sum(r["total"] for r in before)
    limit = threshold.resolve(total).min_util(total)
    weights = swu.global_(stats)
    good = swu.high(weights, limit).limit(SENT_ITEMS + 1).toArrow().column("item").combine_chunks()
    after = [row(r, "kept", "kept_max", "kept_cells") for r in found if r["kept"]]
    return _First(stats, before, after, good if len(good) <= SENT_ITEMS else None, swu.unpromising(weights, limit).count())


def _original(before, after):
    """Partitions that still hold cells, with the totals they had before pruning."""
    alive = {r["pid"] for r in after}
    return [r for r in before if r["pid"] in alive]


def mine_basic(cells: DataFrame, threshold, **options) -> MiningResult:
    """Baseline without item pruning and without candidate pruning: every local pattern goes to the last phase."""
    return mine(cells, threshold, **{"prune_items": False, "prune_candidates": False, **options})


def mine_single_node(cells: DataFrame, threshold, **options) -> MiningResult:
    """Baseline: the full plan with all mining in one task."""
    return mine(cells, threshold, **{"tasks": 1, **options})


def mine_local_exact(cells: DataFrame, threshold, **options) -> DataFrame:
    """The local miner alone over the whole database as one partition: (pattern, utility)."""
    whole = partitioning.assign(cells, 1, "single")
    total = whole.agg(F.sum("u")).first()[0] or 0
    share = Threshold.of(threshold).resolve(total)
    mined = localmine.span(whole, {0: share.min_util(total)}, **options)
    return localmine.patterns_of(mined).select("pattern", F.col("su").alias("utility"))


def mine_exhaustive(cells: DataFrame, threshold, *, max_len: int) -> DataFrame:
    """Rejected design: every pattern of every partition, summed by pattern, then filtered. Needs ``max_len``."""
    total = cells.agg(F.sum("u")).first()[0] or 0
    share = Threshold.of(threshold).resolve(total)
    found = localmine.patterns_of(localmine.brute(cells, max_len=max_len))
    return utility.global_(found).where(F.col("utility") >= share.min_util(total))


def mine_topk(cells: DataFrame, k: int, *, start="0.1", max_len=None, **options) -> DataFrame:
    """The k patterns of largest utility: halve the threshold until k answers are found, then rank.

    Exact: once at least k patterns reach a threshold, the k best are among them. The last threshold is a utility of one,
    which every pattern has: then all there are come out. Ties at rank k go to the smaller pattern text.
    """
    from fractions import Fraction

    share = Fraction(start)
    while True:
        got = mine(cells, Threshold.of(delta=share), max_len=max_len, **options)
        if share * got.total <= 1 or got.patterns.limit(k).count() >= k:
            return got.patterns.orderBy(F.desc("utility"), "pattern").limit(k)
        share /= 2
