"""The reference's experiments as queries: threshold sweeps of three methods, candidates per threshold, time by phase,
strong and weak scaling over four workloads. Times are rows of a result; answers that SQL can say have reference SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from utilseq.catalog import sqltext as S
from utilseq.functions.threshold import Threshold
from utilseq.operators import partitioning
from utilseq.plans import four_phase, metrics
from utilseq.sources import synth, toy
from utilseq.sources import workloads as W
from utilseq.sources.tables import table

QUERIES: dict = {}
SQL: dict[str, str] = {}
M = 4
METHODS: dict[str, Callable] = {"full": four_phase.mine, "basic": four_phase.mine_basic, "single": four_phase.mine_single_node}


def _sequences(s: SparkSession, d: str) -> int:
    """Size of a generated database: twice the customers, so it grows with the tables."""
    return 2 * table(s, d, "customer", "c_custkey").count()


def retail(s: SparkSession, d: str, copies: int = 5) -> DataFrame:
    """A customer's whole history of long-tailed items, each sequence five times."""
    return W.replicated(W.basket(s, d, "tail", m=M, per_year=False), copies, M)


def synthetic1(s: SparkSession, d: str) -> DataFrame:
    return synth.generate(s, _sequences(s, d), C=10, T=3, S=4, I=3, n_patterns=1000, skew=3.0, m=M)


def synthetic2(s: SparkSession, d: str) -> DataFrame:
    return synth.generate(s, _sequences(s, d), C=15, T=2.5, S=4, I=2.25, n_patterns=1000, skew=3.0, m=M)


#: Workload, its five thresholds in percent (largest first), and the one that scaling runs take.
DATASETS: dict[str, tuple[Callable, tuple[str, ...], str]] = {
    "clicks": (lambda s, d: W.click(s, d, m=M), ("6", "5", "4", "3", "2.5"), "3"),
    "retail": (retail, ("4", "3.5", "3", "2.5", "2"), "2"),
    "synthetic1": (synthetic1, ("1.5", "1.2", "1", "0.8", "0.6"), "0.8"),
    "synthetic2": (synthetic2, ("2", "1.5", "1.2", "1", "0.8"), "1"),
}


def add(name: str, fn, sql: str | None = None) -> None:
    QUERIES[name] = fn
    if sql is not None:
        SQL[name] = sql


def _digest(patterns: DataFrame) -> tuple[int, int]:
    r = patterns.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.xxhash64("pattern", "utility").cast("decimal(38,0)")), F.lit(0)).alias("h")).first()
    return int(r["n"]), int(r["h"])


#: Methods that start from one layout of the cells, with the tasks that make it.
LAYOUTS: tuple[tuple[int | None, tuple[str, ...]], ...] = ((None, ("full", "basic")), (1, ("single",)))


def _laid_out(cells: DataFrame):
    """Method and what it starts from. A layout is made and timed once; no threshold changes it. The worked example starts the
    workers first, whose start would else be counted in one layout."""
    cells.count()
    four_phase.mine(toy.cells(cells.sparkSession), Threshold.of(percent=60), on_explosion="ignore")
    for tasks, methods in LAYOUTS:
        ready = four_phase.prepare(cells, tasks=tasks)
        for method in methods:
            yield method, ready
        ready.laid.unpersist()


def sweep(s: SparkSession, d: str, name: str) -> DataFrame:
    """One row per threshold: seconds of the full plan, without pruning and in one task, their ratios, and the answers. A
    method's seconds are those of its layout, which is measured once, and of the rest of its plan."""
    make, shares, _ = DATASETS[name]
    cells = make(s, d).persist(StorageLevel.DISK_ONLY)
    seconds, found = {}, {share: set() for share in shares}
    for method, ready in _laid_out(cells):
        for share in shares:
            answer, own = metrics.timed(lambda: _digest(METHODS[method](ready, Threshold.of(percent=share)).patterns))  # noqa: B023
            found[share].add(answer)
            seconds[method, share] = ready.seconds + own
    cells.unpersist()
    rows = []
    for share in shares:
        took = {m: float(seconds[m, share]) for m in METHODS}
        rows.append((share, next(iter(found[share]))[0], len(found[share]) == 1, *took.values(), took["basic"] / took["full"], took["single"] / took["full"]))
    return s.createDataFrame(rows, "percent string, answers bigint, same_answers boolean, seconds_full double, seconds_basic double, seconds_single double, basic_over_full double, single_over_full double")


def candidates_per_threshold(s: SparkSession, d: str, name: str) -> DataFrame:
    """Local patterns, candidates, pending pairs, tree nodes and answers of the full plan and without pruning, over cells that
    are laid out once."""
    make, shares, _ = DATASETS[name]
    cells = make(s, d).persist(StorageLevel.DISK_ONLY)
    ready = four_phase.prepare(cells)
    cells.unpersist()
    rows = []
    for share in shares:
        for method in ("full", "basic"):
            c = METHODS[method](ready, Threshold.of(percent=share), measure=True).counters
            rows.append((share, method, *(int(c[k]) for k in ("local_patterns", "candidates", "pending", "tree_nodes", "answers"))))
    ready.laid.unpersist()
    return s.createDataFrame(rows, "percent string, method string, local_patterns bigint, candidates bigint, pending bigint, tree_nodes bigint, answers bigint")


def answers_per_threshold(s: SparkSession, d: str, name: str) -> DataFrame:
    """(percent, n): one run at the lowest threshold tells all."""
    make, shares, _ = DATASETS[name]
    found = four_phase.mine(make(s, d), Threshold.of(percent=shares[-1]))
    counts = [F.count(F.when(F.col("utility") >= Threshold.of(percent=p).min_util(found.total), 1)).alias(f"n{k}") for k, p in enumerate(shares)]
    each = F.array(*[F.struct(F.lit(p).alias("percent"), F.col(f"n{k}").alias("n")) for k, p in enumerate(shares)])
    return found.patterns.agg(*counts).select(F.explode(each).alias("x")).select("x.percent", "x.n")


def phase_seconds(s: SparkSession, d: str, name: str) -> DataFrame:
    """Seconds of each phase and method; the first phase's include those of the layout."""
    make, _, share = DATASETS[name]
    cells = make(s, d).persist(StorageLevel.DISK_ONLY)
    rows = [(method, phase, float(x)) for method, ready in _laid_out(cells) for phase, x in METHODS[method](ready, Threshold.of(percent=share)).seconds.items()]
    cells.unpersist()
    return s.createDataFrame(rows, "method string, phase string, seconds double")


#: Workers at a time and the share of the data, in percent, that weak scaling gives them.
WORKERS = ((2, 25), (4, 50), (6, 100))


def scaling(s: SparkSession, d: str, name: str, weak: bool) -> DataFrame:
    """(workers, percent, sequences, seconds): ``workers`` tasks in flight over twelve partitions; strong scaling keeps the
    data, weak scaling gives more workers more of it."""
    make, _, share = DATASETS[name]
    rows, whole = [], partitioning.assign(make(s, d), 12, "hash").persist()
    for workers, percent in WORKERS:
        some = weak and percent < 100
        cells = whole.where(F.pmod(F.xxhash64("seq"), F.lit(100)) < percent).persist() if some else whole
        n = cells.select("seq").distinct().count()
        _, seconds = metrics.timed(lambda cells=cells, workers=workers: four_phase.mine(cells, Threshold.of(percent=share), tasks=workers).patterns.count())
        rows.append((workers, percent if weak else 100, n, float(seconds)))
        if some:
            cells.unpersist()
    whole.unpersist()
    return s.createDataFrame(rows, "workers int, percent int, sequences bigint, seconds double")


def _counted(source: str, shares: tuple[str, ...], max_len: int) -> str:
    """Answers per threshold by unpruned enumeration to one item more than any answer has."""
    lowest = Threshold.of(percent=shares[-1])
    each = " UNION ALL ".join(f"SELECT '{p}' AS percent, count(CASE WHEN utility::HUGEINT * {(t := Threshold.of(percent=p)).den} >= {t.num} * (SELECT sum(u) FROM cells) THEN 1 END) AS n FROM a" for p in shares)
    return (
        f"WITH RECURSIVE {source}, {S.occurrences(max_len)}, a AS (SELECT pattern, CAST(sum(su) AS BIGINT) AS utility FROM loc GROUP BY 1"
        f" HAVING sum(su) * {lowest.den} >= {lowest.num} * (SELECT sum(u) FROM cells)) {each}"
    )


for name in DATASETS:
    add(f"sweep_{name}", lambda s, d, n=name: sweep(s, d, n))
    add(f"candidates_per_threshold_{name}", lambda s, d, n=name: candidates_per_threshold(s, d, n))
    add(f"phase_seconds_{name}", lambda s, d, n=name: phase_seconds(s, d, n))
    add(f"strong_scaling_{name}", lambda s, d, n=name: scaling(s, d, n, False))
    add(f"weak_scaling_{name}", lambda s, d, n=name: scaling(s, d, n, True))
add("answers_per_threshold_clicks", lambda s, d: answers_per_threshold(s, d, "clicks"), _counted(S.click(), DATASETS["clicks"][1], 4))
# five copies of every sequence change no share, so the enumeration takes each once
add("answers_per_threshold_retail", lambda s, d: answers_per_threshold(s, d, "retail"), _counted(S.basket("tail", False), DATASETS["retail"][1], 3))
for name in ("synthetic1", "synthetic2"):
    add(f"answers_per_threshold_{name}", lambda s, d, n=name: answers_per_threshold(s, d, n))
# shapes are those of given tables, beside which the generated ones are set: histories of long-tailed items, and years of brands
SHAPES = {"synthetic1": dict(kind="tail", per_year=False), "synthetic2": dict(kind="brand")}
for name, options in SHAPES.items():
    add(
        f"shape_{name}",
        lambda s, d, o=options: synth.shape(W.basket(s, d, **o)),
        f"WITH {S.basket(**options)}, p AS (SELECT seq, count(DISTINCT e) AS elements, count(*) AS cells FROM cells GROUP BY 1)"
        " SELECT count(*) AS sequences, avg(elements) AS elements, sum(cells) / sum(elements) AS items FROM p",
    )
