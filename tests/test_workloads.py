"""Workloads, generator, scaling options, streams of several batches: against brute force on small tables."""

import re
from collections import Counter

import pytest
from pyspark.sql import functions as F

from utilseq import session
from utilseq.functions.threshold import Threshold
from utilseq.operators import kernel, partitioning
from utilseq.plans import four_phase as M
from utilseq.sources import synth
from utilseq.sources import workloads as W
from utilseq.streaming import pipelines

SF = "/root/testdata/sf0.001"


def test_word_pairs_of_whole_texts(spark, tmp_path):
    texts = [(1, "Red fox\nblue fox runs"), (2, None), (3, ""), (4, "fox red\n\nred fox fox"), (5, "x " * 500 + "\nfox"), (5, "again")]
    spark.createDataFrame(texts, "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    rows = Counter()
    for i, t in texts:
        for line, body in enumerate((t or "").lower().split("\n")):
            for w in re.findall("[a-z]+", body):
                rows[i, line, w] += len(w)
    cells = kernel.pack(*zip(*[(i, line, w, u) for (i, line, w), u in rows.items()], strict=True))
    whole = kernel.brute(cells, max_len=2)
    limit = Threshold.of(percent=1).min_util(sum(rows.values()))
    want = {p: u for p, u in zip(whole.patterns, whole.su, strict=True) if u >= limit}
    got = {r["pattern"]: r["utility"] for r in M.mine(W.words(spark, str(tmp_path), m=2), Threshold.of(percent=1), max_len=2).patterns.collect()}
    assert got == want and "{x}{fox}" in want


def test_generated_databases(spark):
    r = synth.shape(synth.generate(spark, 300, C=15, T=2.5, S=4, I=2.25, skew=3.0)).first()
    assert r["sequences"] == 300 and 13 < r["elements"] < 17 and 1.8 < r["items"] < 2.8
    a, b = (sorted(map(tuple, synth.generate(spark, 50).collect())) for _ in range(2))
    assert a == b


def test_tasks_in_flight_change_no_answer(spark):
    c = partitioning.assign(W.basket(spark, SF, m=2), 4, "hash").persist()
    runs = [M.mine(c, Threshold.of(percent=6), tasks=n).patterns.collect() for n in (None, 1, 2)]
    assert runs[0] and len({frozenset(map(tuple, r)) for r in runs}) == 1
    c.unpersist()


def test_topk_has_no_floor(spark):
    rows = [(1, 0, 1, "a", 1_000_000_000), *((2, 0, e, "b", 1) for e in (1, 2))]
    cells = spark.createDataFrame(rows, "seq bigint, pid int, e int, item string, u bigint")
    got = [(r["pattern"], r["utility"]) for r in M.mine_topk(cells, 5, on_explosion="ignore").collect()]
    assert got == [("{a}", 1_000_000_000), ("{b}{b}", 2), ("{b}", 1)]


def test_a_batch_that_comes_again_is_mined_once(spark):
    c = W.basket(spark, SF, m=2).persist()
    miner = pipelines.IncrementalMiner(Threshold.of(percent=6))
    for k in (0, 1, 1, 0):
        miner.add(c.where(F.col("pid") == k), k)
    want = {tuple(r) for r in M.mine(c, Threshold.of(percent=6)).patterns.collect()}
    assert {tuple(r) for r in miner.answers().collect()} == want
    assert pipelines.IncrementalMiner("0.5").answers() is None
    c.unpersist()


def test_streams_arrive_in_several_batches(spark):
    seen = []
    stream = pipelines.events(spark, SF)
    stream.writeStream.foreachBatch(lambda df, b: seen.append(df.count())).option("checkpointLocation", session.scratch_path(spark, "t")).trigger(availableNow=True).start().awaitTermination()
    assert len(seen) == pipelines.SLICES and sum(seen) == spark.read.parquet(f"{SF}/events.parquet").count()


def test_shared_folder_is_never_guessed_on_a_cluster():
    class Context:
        master = "spark://host:7077"

        def getCheckpointDir(self):
            return None

    class Session:
        sparkContext = Context()
        conf = {"spark.checkpoint.dir": None}

    with pytest.raises(RuntimeError):
        session.shared_dir(Session())


def test_scratch_tables_can_be_removed(spark):
    made = session.written(spark.range(3).toDF("x"), "gone")
    assert made.count() == 3 and session.clear_scratch(spark) >= 1
    with pytest.raises(Exception):
        spark.read.parquet(made.inputFiles()[0]).count()
