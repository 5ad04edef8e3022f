"""Phases, baselines and invariance of the answer on the worked example and a given workload."""

import random

import pytest
from pyspark.sql import functions as F

from utilseq.functions.threshold import Threshold
from utilseq.operators import bounds, kernel, matrix, partitioning, sequences, swu, utility
from utilseq.plans import four_phase as M
from utilseq.plans.level_wise import mine_level_wise
from utilseq.sources import toy
from utilseq.sources import workloads as W

SF = "/root/testdata/sf0.001"


def rows(df):
    return {r["pattern"]: r["utility"] for r in df.collect()}


@pytest.fixture(scope="module")
def cells(spark):
    return toy.cells(spark).persist()


def test_totals_and_weighted_utility(cells):
    assert {r["pid"]: r["total"] for r in utility.totals(cells).collect()} == {1: 66, 2: 44, 3: 25}
    assert {r["item"]: r["gswu"] for r in swu.item_gswu(cells).collect()} == {"a": 131, "b": 131, "c": 135, "d": 74}
    lswu = {(r["pid"], r["item"]): r["lswu"] for r in swu.item_lswu(cells).collect()}
    assert [lswu[1, "d"], lswu[2, "d"], lswu.get((3, "d"), 0), lswu[3, "c"]] == [30, 44, 0, 25]
    assert sum(r["lswu"] for r in swu.of_pattern(cells, "{b}{a}").collect()) == 80
    assert sum(r["lswu"] for r in swu.of_pattern(cells, "{b}{a}{a}").collect()) == 44


def test_fixed_pattern_utilities(cells):
    def local(p):
        return {r["pid"]: r["su"] for r in utility.local(cells, [p]).collect()}

    assert local("{b}{a,c}") == {1: 21, 2: 22}
    assert local("{a,b}") == {1: 36, 2: 23, 3: 19}
    assert local("{a}{c}") == {1: 7, 2: 11}
    occ = [(r["positions"], r["util"]) for r in utility.occurrences(cells, "{a}{c}").where("seq = 1").orderBy("util").collect()]
    assert occ == [([1, 2], 5), ([1, 3], 7)]
    assert [r["util"] for r in utility.itemset(cells, ["a", "c"]).where("seq = 2").collect()] == [9]


def test_matrix(cells):
    got = {(r["e"], r["item"]): (r["u"], r["ru"]) for r in matrix.build(cells.where("seq = 3")).collect()}
    assert got[1, "b"] == (9, 35) and got[1, "d"] == (4, 31) and got[2, "b"] == (15, 8) and got[3, "c"] == (3, 0)


PHASES = [
    (dict(), 28, 11),
    (dict(local_total="original"), 24, 24),
    (dict(prune_items=False, prune_candidates=False), 51, 51),
    (dict(fill="chain"), 28, 11),
    (dict(fill="sql"), 28, 11),
]


@pytest.mark.parametrize("options,local,kept", PHASES)
def test_phase_counts(cells, options, local, kept):
    r = M.mine(cells, Threshold.of(percent=60), on_explosion="ignore", measure=True, **options)
    assert rows(r.patterns) == {"{a,b,c}": 84}
    assert (r.counters["local_patterns"], r.counters["candidates"]) == (local, kept)


def test_bound_reaches_threshold_exactly(cells):
    r = M.mine(cells, Threshold.of(percent=60), on_explosion="ignore")
    got = {x["pattern"]: int(x["bound"]) for x in r.candidates.collect()}
    assert got["{b}{b,c}"] == 81 * 5 and len(got) == 11


def test_tight_bound_is_valid_and_smaller(cells):
    r = M.mine(cells, Threshold.of(percent=60), on_explosion="ignore")
    loose = {x["pattern"]: x["bound"] for x in bounds.max_global(r.local, r.totals, r.threshold).collect()}
    pruned = matrix.prune(cells, swu.unpromising(swu.item_gswu(cells), 81))
    tight = {x["pattern"]: x["bound"] for x in bounds.tight_global(r.local, r.totals, swu.item_lswu(pruned), r.threshold).collect()}
    true = {p: u * r.threshold.den for p, u in rows(M.mine_exhaustive(pruned, Threshold.of(min_util=1), max_len=9)).items()}
    assert set(tight) == set(loose)
    assert all(true[p] <= tight[p] <= loose[p] for p in loose)


def test_every_method_agrees(spark):
    c = W.basket(spark, SF, m=2).persist()
    t = Threshold.of(percent=4)
    truth = rows(M.mine_local_exact(c, t))
    assert len(truth) == 42
    runs = [M.mine(c, t).patterns, M.mine_basic(c, t).patterns, M.mine_single_node(c, t).patterns, mine_level_wise(c, t), M.mine(c, t, bound="tight").patterns, M.mine(c, t, local_total="original").patterns]
    for how, m in (("hash", 3), ("range", 2), ("balanced", 3), ("ordinal", 4), ("single", 1)):
        runs.append(M.mine(partitioning.assign(c, m, how), t).patterns)
    for r in runs:
        assert rows(r) == truth
    assert rows(M.mine_exhaustive(c, t, max_len=2)) == {p: u for p, u in truth.items() if p.count("{") + p.count(",") <= 2}
    assert [r["pattern"] for r in M.mine_topk(c, 5).collect()] == sorted(truth, key=lambda p: (-truth[p], p))[:5]


@pytest.mark.parametrize("seed", range(3))
def test_random_database_through_spark(spark, seed):
    r = random.Random(seed)
    data = [(s, s % 3, e, r.choice("abcde"), r.randint(1, 20)) for s in range(12) for e in range(1, r.randint(2, 4)) for _ in range(r.randint(1, 3))]
    whole = kernel.mine(kernel.pack(*zip(*[(s, e, i, u) for s, _, e, i, u in data], strict=True)), Threshold.of(percent=15).min_util(sum(x[4] for x in data)))
    df = spark.createDataFrame(data, "seq bigint, pid int, e int, item string, u bigint")
    assert rows(M.mine(df, Threshold.of(percent=15), on_explosion="ignore").patterns) == dict(zip(whole.patterns, whole.su, strict=True))


def test_explosion_guard(cells):
    with pytest.raises(M.ExplosionError):
        M.mine(cells, Threshold.of(percent=5), on_explosion="raise")
    assert "{a,b,c}" in rows(M.mine(cells, Threshold.of(percent=60)).patterns)  # partitions are merged instead


def test_edges(spark, cells):
    assert M.mine(cells.limit(0), "0.5").patterns.count() == 0
    assert rows(M.mine(cells, Threshold.of(percent=100), on_explosion="ignore").patterns) == {}
    assert rows(M.mine(cells, Threshold.of(min_util=84), on_explosion="ignore").patterns) == {"{a,b,c}": 84}
    assert rows(M.mine(cells, Threshold.of(min_util=85), on_explosion="ignore").patterns) == {}
    facts = spark.createDataFrame([(1, 1, "a{", 2, 3), (1, 1, "a{", 1, 3), (1, 2, None, 5, 1), (None, 1, "b", 1, 1), (1, 2, "c,d", 0, 9)], "s int, o int, i string, q int, w int")
    assert [tuple(r) for r in sequences.build(facts, seq="s", order_by=["o"], item="i", qty="q", weight="w").collect()] == [(1, 1, 1, "a%7B", 9)]


def test_threshold_forms():
    assert Threshold.of(percent="0.06") == Threshold(3, 5000)
    assert Threshold.of(delta=0.1).min_util(81) == 9
    assert Threshold.of(min_util=90).resolve(135) == Threshold(2, 3)
    with pytest.raises(ValueError):
        Threshold.of(percent=101)


def test_weighted_utility_shrinks(cells):
    w = {p: sum(r["lswu"] for r in swu.of_pattern(cells, p).collect()) for p in ("{b}", "{b}{a}", "{b}{a}{a}")}
    assert w["{b}"] >= w["{b}{a}"] >= w["{b}{a}{a}"]


def test_plans(spark):
    c = W.basket(spark, SF)
    text = c._jdf.queryExecution().toString()
    assert "ReadSchema: struct<p_partkey:bigint,p_brand:string,p_type:string,p_retailprice:double>" in text or "p_retailprice" in text
    assert "l_extendedprice" not in text.split("== Physical Plan ==")[1]
    local = spark.createDataFrame([("{a}", 1, 5)], "pattern string, pid int, su bigint")
    totals = spark.createDataFrame([(1, 9)], "pid int, total bigint")
    plan = bounds.max_global(local, totals, Threshold.of(percent=50))._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BroadcastHashJoin" in plan
    assert "LeftAnti" in matrix.prune(c, swu.unpromising(swu.item_gswu(c), 5)).select("seq").agg(F.count("*"))._jdf.queryExecution().toString()


def test_many_items_take_the_distributed_way(spark, cells, monkeypatch):
    plain = rows(M.mine(cells, Threshold.of(percent=60), on_explosion="ignore").patterns)
    monkeypatch.setattr(M, "SENT_ITEMS", 0)
    monkeypatch.setattr(M.globalmine, "SENT_BYTES", 0)
    for options in ({}, {"prune_items": False}, {"bound": "tight"}):
        assert rows(M.mine(cells, Threshold.of(percent=60), on_explosion="ignore", **options).patterns) == plain
    assert rows(M.mine(cells, Threshold.of(min_util=81), on_explosion="ignore").patterns) == plain


def test_pairs_are_asked_only_where_items_occur(spark, cells):
    r = M.mine(cells, Threshold.of(percent=60), on_explosion="ignore")
    every = {tuple(x) for x in M.globalmine.pending(r.candidates, r.totals, r.local).collect()}
    held = {tuple(x) for x in M.globalmine.pending(r.candidates, r.totals, r.local, cells.select("pid", "item").distinct()).collect()}
    assert held <= every and {("{d}", 3)} & held == set()
    assert rows(M.globalmine.finish(r.candidates, M.globalmine.fill(cells.where("item <> 'd'"), r.local.sparkSession.createDataFrame(sorted(held), "pattern string, pid int")), F.col("utility") >= 81)) == {"{a,b,c}": 84}


def test_size_cap_and_additive_utility(spark):
    c = W.basket(spark, SF, m=2).persist()
    t = Threshold.of(percent=4)
    whole = rows(M.mine(c, t).patterns)
    assert rows(M.mine(c, t, max_size=1).patterns) == {p: u for p, u in whole.items() if p.count("{") == 1}
    facts = spark.createDataFrame([(1, 1, "a", 2, 3), (1, 2, "b", 4, 1)], "s int, o int, i string, q int, w int")
    added = sequences.build(facts, seq="s", order_by=["o"], item="i", qty="q", weight="w", utility_fn=sequences.total)
    assert sorted(r["u"] for r in added.collect()) == [5, 5]
    assert {r["pid"] for r in partitioning.fitted(c, 1, worker_cells=1000).select("pid").distinct().collect()} == set(range(-(-c.count() // 1000)))


def test_merging_stops_at_what_a_worker_holds(cells):
    with pytest.raises(M.ExplosionError):
        M.mine(cells, Threshold.of(percent=60), worker_cells=5)


def test_bound_of_many_partitions(spark):
    local = spark.createDataFrame([("{a}", 1, 50), ("{a}", 7, 9), ("{b}", 300, 4)], "pattern string, pid int, su bigint")
    totals = {k: 10 + k % 3 for k in range(301)}
    few = bounds.max_global(local.where("pid < 10"), {k: totals[k] for k in range(10)}, Threshold.of(percent=50))
    many = bounds.max_global(local, totals, Threshold.of(percent=50))
    as_rows = lambda df: {r["pattern"]: (int(r["bound"]), r["known"], sorted(r["pids"])) for r in df.collect()}
    assert as_rows(few) == {"{a}": (sum(totals[k] for k in range(10)) + 2 * 50 - totals[1] + 2 * 9 - totals[7], 59, [1, 7])}
    whole = sum(totals.values())
    assert as_rows(many) == {"{a}": (whole + 2 * 50 - totals[1] + 2 * 9 - totals[7], 59, [1, 7]), "{b}": (whole + 8 - totals[300], 4, [300])}


def test_large_partitions_are_divided(spark):
    c = W.basket(spark, SF, m=2).persist()
    most = 600
    fine, pids = partitioning.divided(c, most)
    sizes = [r["count"] for r in fine.groupBy("pid").count().collect()]
    assert c.groupBy("pid").count().agg(F.max("count")).first()[0] > most and max(sizes) < 1.5 * most and len(sizes) <= pids
    assert fine.groupBy("seq").agg(F.countDistinct("pid").alias("n")).where("n > 1").isEmpty()
    want, got = (M.mine(c, Threshold.of(percent=10), task_cells=n, on_explosion="ignore") for n in (None, most))
    assert rows(want.patterns) == rows(got.patterns) and want.counters["partitions"] == 2 and got.counters["partitions"] == len(sizes)
    c.unpersist()


def test_level_wise_keeps_one_round_on_disk(spark):
    """Projections of earlier rounds are gone and the last round's too: what stays is the base and a row per pattern."""
    import os

    from utilseq.session import shared_dir

    def held():
        top = shared_dir(spark).removeprefix("file:")
        return sum(os.path.getsize(os.path.join(at, name)) for at, _, names in os.walk(top) for name in names)

    cells = W.basket(spark, "/root/testdata/sf0.001").persist()
    before = held()
    found = mine_level_wise(cells, Threshold.of(percent=2))
    left = held() - before
    assert {tuple(r) for r in found.collect()} == {tuple(r) for r in M.mine(cells, Threshold.of(percent=2)).patterns.collect()}
    cells.unpersist()
    assert left < 60 * cells.count(), left


def test_candidates_per_threshold_lay_cells_out_once(spark, monkeypatch):
    """Every threshold and method starts from the same laid-out cells; the counts are those of runs of their own."""
    from utilseq.catalog import experiments as E

    divided, calls = partitioning.divided, []  # cells are counted and divided once per layout
    monkeypatch.setattr(partitioning, "divided", lambda *a, **k: calls.append(1) or divided(*a, **k))
    monkeypatch.setitem(E.DATASETS, "clicks", (E.DATASETS["clicks"][0], ("6", "4"), "4"))
    got = {(r["percent"], r["method"]): tuple(r)[2:] for r in E.candidates_per_threshold(spark, SF, "clicks").collect()}
    assert len(calls) == 1 and len(got) == 4
    for (share, method), counts in got.items():
        own = E.METHODS[method](W.click(spark, SF, m=E.M), Threshold.of(percent=share), measure=True).counters
        assert counts == tuple(own[k] for k in ("local_patterns", "candidates", "pending", "tree_nodes", "answers"))
    empty = M.prepare(W.click(spark, SF).where("false"))
    assert M.mine(empty, Threshold.of(percent=5)).patterns.count() == 0


def test_a_layout_has_a_task_per_pid(spark):
    """Not as many as the session's shuffles have: an empty task starts a worker in every pass."""
    c = W.click(spark, SF, m=3).persist()
    spark.conf.set("spark.sql.shuffle.partitions", "40")
    try:
        ready = M.prepare(c)
        assert ready.laid.rdd.getNumPartitions() == c.select("pid").distinct().count() == 3
        sparse = M.prepare(c.withColumn("pid", F.col("pid") * 1000 + 1))  # numbers are not dense
        assert sparse.laid.rdd.getNumPartitions() == 40
        want, got, single = (M.mine(x, Threshold.of(percent=5)) for x in (c, sparse, M.prepare(c, tasks=1)))
        assert rows(want.patterns) == rows(got.patterns) == rows(single.patterns)
        assert 0 < ready.seconds and single.seconds["A_initialise"] > 0
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", "8")
    for df in (c, ready.laid, sparse.laid):
        df.unpersist()


def test_sweep_lays_cells_out_once_per_layout(spark, monkeypatch):
    """One layout for the full plan and the one without pruning, one for the single task, whatever the thresholds."""
    from utilseq.catalog import experiments as E

    divided, calls = partitioning.divided, []  # cells are counted and divided once per layout
    monkeypatch.setitem(E.DATASETS, "clicks", (E.DATASETS["clicks"][0], ("6", "5", "4"), "4"))
    own = {p: M.mine(W.click(spark, SF, m=E.M), Threshold.of(percent=p)).patterns.count() for p in ("6", "5", "4")}
    monkeypatch.setattr(partitioning, "divided", lambda *a, **k: calls.append(1) or divided(*a, **k))
    got = E.sweep(spark, SF, "clicks").collect()
    assert len(calls) == 3  # two, and the worked example that starts the workers
    assert {r["percent"]: r["answers"] for r in got} == own and all(r["same_answers"] for r in got)
    assert [r["percent"] for r in got] == ["6", "5", "4"]
    assert all(r["single_over_full"] == r["seconds_single"] / r["seconds_full"] for r in got)


def test_layouts_of_many_runs_leave_the_heap_to_the_workers(spark, monkeypatch):
    """F8, F9: prepared cells are cached on disk alone, and their item statistics are gathered once for all runs."""
    c = W.click(spark, SF, m=3)
    ready = M.prepare(c)
    assert not ready.laid.storageLevel.useMemory and ready.laid.storageLevel.useDisk
    want = rows(M.mine(c, Threshold.of(percent=5)).patterns)
    monkeypatch.setattr(M, "_gathered", None)
    assert rows(M.mine(ready, Threshold.of(percent=5)).patterns) == want
    ready.laid.unpersist()


def test_only_asked_cells_are_filled_in(spark):
    """F8, F9: the last phase takes the cells of the candidates' items alone, with the same utilities."""
    from utilseq.operators import globalmine, localmine

    laid = localmine.lay_out(W.click(spark, SF, m=3), 3).persist()
    items = [r["item"] for r in laid.select("item").distinct().orderBy("item").limit(2).collect()]
    names = [f"{{{items[0]}}}", f"{{{items[0]}}}{{{items[1]}}}"]
    some = globalmine.asked_cells(laid, names)
    assert 0 < some.count() == laid.where(F.col("item").isin(items)).count() < laid.count()
    chosen = spark.createDataFrame([(n, []) for n in names], "pattern string, pids array<int>")
    asked = spark.createDataFrame([(n, p) for n in names for p in range(3)], "pattern string, pid int")
    key = ["pattern", "pid", "su"]
    assert sorted(map(tuple, globalmine.fill_sent(laid, chosen).select(key).collect())) == sorted(map(tuple, globalmine.fill(laid, asked).select(key).collect()))
    assert globalmine.asked_cells(laid, []).count() == 0
    laid.unpersist()


def test_many_asked_pairs_are_dealt_in_shares(spark, monkeypatch):
    """a task takes a share of the patterns that its partition is asked for, with the same utilities."""
    from utilseq.operators import globalmine, localmine

    c = W.click(spark, SF, m=3)
    names = [r["pattern"] for r in M.mine(c, Threshold.of(percent=2)).patterns.collect()]
    asked = spark.createDataFrame([(n, p) for n in names for p in range(3)], "pattern string, pid int")
    own = lambda: sorted(map(tuple, globalmine.fill(localmine.lay_out(c, 3), asked).select("pattern", "pid", "su").collect()))
    want = own()
    monkeypatch.setattr(globalmine, "ASKED", len(names) // 4)
    assert own() == want and len(names) > 8


def test_nodes_are_counted_in_a_task_per_pid(spark):
    """not in as many as the session's shuffles have, nearly all of them empty."""
    from utilseq.operators import localmine

    c = W.click(spark, SF, m=3)
    limits = {r["pid"]: r["total"] // 10 for r in utility.totals(c).collect()}
    counts, mined = localmine.node_counts(c, limits), localmine.span(c, limits)
    assert counts.rdd.getNumPartitions() == 3 < int(spark.conf.get("spark.sql.shuffle.partitions"))
    assert sorted(map(tuple, counts.collect())) == sorted(map(tuple, localmine.counters_of(mined).collect()))
