"""Queries for the definitions, phases, baselines and measures, each with reference SQL where SQL can say it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from utilseq.catalog import sqltext as S
from utilseq.functions import patterns as P
from utilseq.functions.threshold import Threshold
from utilseq.functions.utility_hof import best_utility
from utilseq.operators import bounds, globalmine, localmine, matrix, partitioning, sequences, swu, utility
from utilseq.plans import four_phase, metrics, support
from utilseq.plans.level_wise import mine_level_wise
from utilseq.sources import toy
from utilseq.sources import workloads as W
from utilseq.sources.tables import table

QUERIES: dict = {}
SQL: dict[str, str] = {}
#: The pattern most single-pattern queries ask about, and its itemsets, in the log-binned basket workload.
ASKED, ASKED_S, ASKED_I = "{40}{41}", "{40}{41}", "{40,41}"


def add(name: str, fn, sql: str | None = None) -> None:
    QUERIES[name] = fn
    if sql is not None:
        SQL[name] = sql


def _cells(fn):
    return lambda s, d: fn(W.basket(s, d))


def _with(source: str, body: str) -> str:
    return f"WITH {source} {body}"


# ---- data ----
B = S.basket()
add("cells_basket", _cells(lambda c: c), _with(B, "SELECT * FROM cells"))
add("cells_basket_brand", lambda s, d: W.basket(s, d, "brand"), _with(S.basket("brand"), "SELECT * FROM cells"))
add("cells_click", lambda s, d: W.click(s, d), _with(S.click(), "SELECT * FROM cells"))
add("cells_click_aged", lambda s, d: W.click(s, d, "type", aged=True), _with(S.click("type", True), "SELECT * FROM cells"))
add("cells_words", lambda s, d: W.words(s, d), _with(S.words(), "SELECT * FROM cells"))
add("cells_roles", lambda s, d: W.roles(s, d), _with(S.roles(), "SELECT * FROM cells"))
add("cells_genes", lambda s, d: W.genes(s, d), _with(S.genes(), "SELECT * FROM cells"))
add("cells_wide", lambda s, d: W.basket(s, d, wide=True), _with(S.basket(wide=True), "SELECT * FROM cells"))
STATS = "SELECT seq, count(DISTINCT e) AS size, count(*) AS length, CAST(sum(u) AS BIGINT) AS su FROM cells GROUP BY 1"
add("seq_stats_basket", _cells(sequences.stats), _with(B, STATS))
add("seq_stats_click", lambda s, d: sequences.stats(W.click(s, d)), _with(S.click(), STATS))
add("item_dictionary", _cells(sequences.item_dictionary), _with(B, "SELECT item, CAST(row_number() OVER (ORDER BY item) - 1 AS INT) AS code FROM (SELECT DISTINCT item FROM cells)"))
RU = "SELECT *, CAST(coalesce(sum(u) OVER (PARTITION BY seq ORDER BY e DESC, item DESC ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS ru FROM cells"
add("utility_matrix_basket", _cells(matrix.build), _with(B, RU))
add(
    "utility_grids",
    _cells(matrix.to_grids),
    _with(
        B,
        f", m AS ({RU}), g AS (SELECT i.seq, i.item, x.e, coalesce(m.u || '/' || m.ru, '-') AS v FROM (SELECT DISTINCT seq, item FROM m) i JOIN (SELECT DISTINCT seq, e FROM m) x ON x.seq = i.seq"
        " LEFT JOIN m ON m.seq = i.seq AND m.item = i.item AND m.e = x.e) SELECT seq, item, string_agg(v, '|' ORDER BY e) AS grid FROM g GROUP BY ALL",
    ),
)
add("dwell_utility", lambda s, d: W.dwell(s, d).select("event_id", "user_id", "dwell"), _with(S.dwell(), "SELECT event_id, user_id, dwell FROM dwell"))
add("dwell_capped_15min", lambda s, d: W.dwell(s, d, 900).select("event_id", "dwell"), _with(S.dwell(900), "SELECT event_id, dwell FROM dwell"))
add("click_age_weight", lambda s, d: W.freshness(s, d).select("event_id", "item", "weight"), _with(S.freshness(), "SELECT event_id, item, weight FROM fresh"))
add("replicated_baskets", _cells(lambda c: W.replicated(c, 5)), _with(B, "SELECT seq * 5 + r AS seq, CAST((seq * 5 + r) % 4 AS INT) AS pid, e, item, u FROM cells, range(5) t(r)"))
SHAPE = ", p AS (SELECT seq, count(DISTINCT e) AS elements, count(*) AS cells FROM cells GROUP BY 1)"
add(
    "synthetic_shape",
    lambda s, d: W.click(s, d, "k").groupBy("seq").agg(F.countDistinct("e").alias("elements"), F.count("*").alias("cells")).agg(F.count("*").alias("sequences"), F.avg("elements").alias("elements"), F.avg("cells").alias("cells")),
    _with(S.click("k"), SHAPE + " SELECT count(*) AS sequences, avg(elements) AS elements, avg(cells) AS cells FROM p"),
)
# the worked example's items and profits on the given order lines
PROFITS = "CASE l_partkey % 5 " + " ".join(f"WHEN {k} THEN '{x}'" for k, x in enumerate(toy.PROFIT)) + " END", "CASE l_partkey % 5 " + " ".join(f"WHEN {k} THEN {x}" for k, x in enumerate(toy.PROFIT.values())) + " END"
add(
    "toy_cells",
    lambda s, d: toy.cells_of_lines(s, d),
    f"WITH facts AS (SELECT o_custkey AS seq, o_orderkey, {PROFITS[0]} AS item, sum(CAST(l_quantity AS BIGINT) * {PROFITS[1]}) AS u FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL)"
    " SELECT CAST(seq AS BIGINT) AS seq, CAST(seq % 3 AS INT) AS pid, CAST(dense_rank() OVER (PARTITION BY seq ORDER BY o_orderkey) AS INT) AS e, item, CAST(u AS BIGINT) AS u FROM facts WHERE u > 0",
)

# ---- totals and weighted utility ----
add("partition_totals", _cells(utility.totals), _with(B, ", p AS (SELECT seq, pid, sum(u) AS su FROM cells GROUP BY ALL) SELECT pid, CAST(sum(su) AS BIGINT) AS total, count(*) AS n_seq, CAST(max(su) AS BIGINT) AS max_su FROM p GROUP BY 1"))
add("total_rollup", _cells(utility.grand_totals), _with(B, "SELECT pid, CAST(sum(u) AS BIGINT) AS total FROM cells GROUP BY ROLLUP (pid)"))
add("item_lswu", _cells(swu.item_lswu), _with(B, f", {S.gswu()} SELECT pid, item, CAST(sum(su) AS BIGINT) AS lswu FROM (SELECT DISTINCT seq, pid, item FROM cells) JOIN persu USING (seq) GROUP BY ALL"))
add("item_gswu", _cells(swu.item_gswu), _with(B, f", {S.gswu()} SELECT * FROM gswu"))
add("item_stats", _cells(swu.item_stats), _with(B, f", {S.gswu()}, h AS (SELECT seq, pid, item, sum(u) AS iu FROM cells GROUP BY ALL) SELECT pid, item, CAST(sum(iu) AS BIGINT) AS u, CAST(sum(su) AS BIGINT) AS lswu, CAST(max(su) AS BIGINT) AS max_su FROM h JOIN persu USING (seq) GROUP BY ALL"))
add("item_gswu_from_lswu", _cells(lambda c: swu.global_(swu.item_lswu(c))), _with(B, f", {S.gswu()} SELECT * FROM gswu"))


def _limit(c: DataFrame, percent) -> int:
    return Threshold.of(percent=percent).min_util(c.agg(F.sum("u")).first()[0] or 0)


add("high_gswu_items", _cells(lambda c: swu.high(swu.item_gswu(c), _limit(c, 2))), _with(B, f", {S.gswu()} SELECT * FROM gswu WHERE gswu * 50 >= (SELECT sum(u) FROM cells)"))
add("unpromising_items", _cells(lambda c: swu.unpromising(swu.item_gswu(c), _limit(c, 2))), _with(B, f", {S.gswu()} SELECT * FROM gswu WHERE gswu * 50 < (SELECT sum(u) FROM cells)"))


def _pruned(c: DataFrame, percent=2) -> DataFrame:
    return matrix.prune(c, swu.unpromising(swu.item_gswu(c), _limit(c, percent)))


add("pruned_cells", _cells(_pruned), _with(B, f", {S.pruned(1, 50)} SELECT seq, pid, e, item, u FROM base"))
add("updated_partition_totals", _cells(lambda c: utility.totals(_pruned(c)).select("pid", "total")), _with(B, f", {S.pruned(1, 50)} SELECT pid, CAST(sum(u) AS BIGINT) AS total FROM base GROUP BY 1"))
PAIR = ", ps AS (SELECT DISTINCT a.seq, a.item AS x, b.item AS y FROM cells a JOIN cells b ON a.seq = b.seq AND {c}) SELECT x, y, CAST(sum(su) AS BIGINT) AS gswu FROM ps JOIN persu USING (seq) GROUP BY ALL"


def _pair_gswu(c: DataFrame, cond: str) -> DataFrame:
    a, b = c.select("seq", "e", F.col("item").alias("x")), c.select("seq", F.col("e").alias("e2"), F.col("item").alias("y"))
    su = c.groupBy("seq").agg(F.sum("u").alias("su"))
    return a.join(b, "seq").where(cond).select("seq", "x", "y").distinct().join(su, "seq").groupBy("x", "y").agg(F.sum("su").alias("gswu"))


add("pair_gswu_s", _cells(lambda c: _pair_gswu(c, "e2 > e")), _with(B, f", {S.gswu()}" + PAIR.format(c="b.e > a.e")))
add("pair_gswu_i", _cells(lambda c: _pair_gswu(c, "e2 = e and y > x")), _with(B, f", {S.gswu()}" + PAIR.format(c="b.e = a.e AND b.item > a.item")))
add("pattern_lswu", _cells(lambda c: swu.of_pattern(c, ASKED)), _with(B, ", h AS (SELECT DISTINCT a.seq FROM cells a JOIN cells b ON a.seq = b.seq AND b.e > a.e WHERE a.item = '40' AND b.item = '41') SELECT pid, CAST(sum(u) AS BIGINT) AS lswu FROM cells JOIN h USING (seq) GROUP BY 1"))

# ---- utilities of given patterns ----
ITEMSET = ", i AS (SELECT seq, pid, e, CAST(sum(u) AS BIGINT) AS util FROM cells WHERE item IN ('40', '41') GROUP BY ALL HAVING count(*) = 2)"
OCC = ", o AS (SELECT a.seq, a.pid, a.e AS e1, b.e AS e2, a.u + b.u AS util FROM cells a JOIN cells b ON a.seq = b.seq AND b.e > a.e WHERE a.item = '40' AND b.item = '41')"
SU = OCC + ", s AS (SELECT seq, pid, CAST(max(util) AS BIGINT) AS su FROM o GROUP BY ALL)"
add("itemset_utility", _cells(lambda c: utility.itemset(c, ["40", "41"])), _with(B, ITEMSET + " SELECT * FROM i"))
add("pattern_occurrences", _cells(lambda c: utility.occurrences(c, ASKED).select("seq", "pid", F.array_join(F.transform("positions", lambda x: x.cast("string")), ",").alias("positions"), "util")), _with(B, OCC + " SELECT seq, pid, e1 || ',' || e2 AS positions, util FROM o"))
add("pattern_utility_per_sequence", _cells(lambda c: utility.sequence_utility(c, ASKED)), _with(B, SU + " SELECT * FROM s"))
LOCAL_SQL = _with(B, SU + f" SELECT '{ASKED}' AS pattern, pid, CAST(sum(su) AS BIGINT) AS su FROM s GROUP BY pid")
GLOBAL_SQL = _with(B, SU + f" SELECT '{ASKED}' AS pattern, CAST(sum(su) AS BIGINT) AS utility FROM s")
add("pattern_local_utility", _cells(lambda c: utility.local(c, [ASKED])), LOCAL_SQL)
add("pattern_global_utility", _cells(lambda c: utility.global_(utility.local(c, [ASKED]))), GLOBAL_SQL)


def _packed(c: DataFrame) -> DataFrame:
    return sequences.packed(c).withColumn("pattern", F.lit(ASKED))


def _contains(c: DataFrame) -> DataFrame:
    sets = F.transform("elements", lambda s: F.transform(s, lambda x: x["item"]))
    return sequences.packed(c).select("seq", P.contains(sets, [["40"], ["41"]]).alias("holds"))


def _hof(c: DataFrame) -> DataFrame:
    return _packed(c).select("seq", best_utility(F.col("elements"), F.col("pattern")).alias("su")).where("su is not null")


def _udf(c: DataFrame) -> DataFrame:
    from utilseq.functions.udfs import pattern_utility_udf

    return _packed(c).select("seq", pattern_utility_udf()("elements", "pattern").alias("su")).where("su is not null")


def _udaf(c: DataFrame) -> DataFrame:
    from utilseq.functions.udfs import summed_utility_udaf

    per = utility.sequence_utility(c, ASKED)
    return per.groupBy("pid").agg(summed_utility_udaf()("su").alias("su")).select(F.lit(ASKED).alias("pattern"), "pid", "su")


def _udtf(c: DataFrame) -> DataFrame:
    from utilseq.functions.udfs import register

    s = c.sparkSession
    register(s)
    _packed(c.where(F.col("item").isin("40", "41"))).createOrReplaceTempView("packed_sequences")
    return s.sql("SELECT seq, util FROM packed_sequences, LATERAL expand_occurrences(elements, pattern)")


def _steps(s: SparkSession, d: str) -> DataFrame:
    from utilseq.functions.udfs import register

    register(s)
    table(s, d, "part", "p_partkey", "p_brand", "p_type", "p_size").createOrReplaceTempView("utilseq_step_parts")
    return s.sql("SELECT p_partkey, position, item, step FROM utilseq_step_parts, LATERAL pattern_steps(concat('{', p_brand, '}{', p_type, ',s', p_size, '}'))")


PER_SEQ = _with(B, SU + " SELECT seq, su FROM s")
add("pattern_contains", _cells(_contains), _with(B, SU + " SELECT DISTINCT cells.seq, s.seq IS NOT NULL AS holds FROM cells LEFT JOIN s ON s.seq = cells.seq"))
add("pattern_utility_hof", _cells(_hof), PER_SEQ)
add("pattern_utility_udf", _cells(_udf), PER_SEQ)
add("pattern_utility_udaf", _cells(_udaf), LOCAL_SQL)
add("pattern_occurrences_udtf", _cells(_udtf), _with(B, OCC + " SELECT seq, util FROM o"))
add(
    "pattern_steps_udtf",
    _steps,
    "SELECT p_partkey, position, item, step FROM (SELECT p_partkey, unnest([0, 1, 2]) AS position, unnest([p_brand, p_type, 's' || p_size]) AS item, unnest(['S', 'S', 'I']) AS step FROM part WHERE p_brand IS NOT NULL AND p_type IS NOT NULL AND p_size IS NOT NULL)",
)


STEP = "SELECT a.seq, b.e, CAST(max(a.u + b.u) AS BIGINT) AS best FROM cells a JOIN cells b ON a.seq = b.seq AND {c} WHERE a.item = '40' AND b.item = '41' GROUP BY ALL"
add("i_step_utility", _cells(lambda c: localmine.step_utility(c, "40", "41", False)), _with(B, STEP.format(c="b.e = a.e")))
add("s_step_utility", _cells(lambda c: localmine.step_utility(c, "40", "41", True)), _with(B, STEP.format(c="b.e > a.e")))


def _extended(c: DataFrame) -> DataFrame:
    items = c.select("item").distinct()
    base = F.lit("{00}")
    return items.select(P.extend(base, F.col("item"), "S").alias("s_extension"), F.when(F.col("item") > "00", P.extend(base, F.col("item"), "I")).alias("i_extension"))


add("pattern_extensions", _cells(_extended), _with(B, "SELECT DISTINCT '{00}{' || item || '}' AS s_extension, CASE WHEN item > '00' THEN '{00,' || item || '}' END AS i_extension FROM cells"))

# ---- phases ----


def _run(percent, source=W.basket, **options):
    args = options.pop("args", {})
    return lambda s, d: four_phase.mine(source(s, d, **args), Threshold.of(percent=percent), **options)


def _phases(percent, **options):
    """A run whose frames are shown by partition, so that pids stay as the workload gives them."""
    return _run(percent, task_cells=None, **options)


def _local(s, d, **o):
    return _phases(2, **o)(s, d).local


L2 = S.locals_(B, 1, 50, 5)
add("local_patterns_basket_log", _local, L2 + " SELECT * FROM hu")


def _bound(s, d, mode="updated"):
    r = _phases(2, local_total=mode)(s, d)
    out = bounds.max_global(r.local, r.totals, r.threshold)
    return out.select("pattern", F.col("bound").cast("bigint").alias("bound"), "known")


def _tight(s, d):
    r = _phases(2)(s, d)
    out = bounds.tight_global(r.local, r.totals, swu.item_lswu(_pruned(W.basket(s, d))), r.threshold)
    return out.select("pattern", F.col("bound").cast("bigint").alias("bound"), "known")


ORIG = (
    f"WITH RECURSIVE {B}, {S.pruned(1, 50)}, {S.occurrences(5, 'base')}, tots AS (SELECT pid, CAST(sum(u) AS BIGINT) AS total FROM cells GROUP BY 1),"
    " hu AS (SELECT pattern, pid, su FROM loc JOIN tots USING (pid) WHERE su * 50 >= total)"
)
TIGHT = (
    ", lsw AS (SELECT pid, item, sum(su) AS lswu FROM (SELECT DISTINCT seq, pid, item FROM base) JOIN (SELECT seq, sum(u) AS su FROM base GROUP BY 1) USING (seq) GROUP BY ALL),"
    " its AS (SELECT DISTINCT pattern, unnest(regexp_extract_all(pattern, '[^{},]+')) AS item FROM hu),"
    " need AS (SELECT pattern, count(*) AS k FROM its GROUP BY 1),"
    " held AS (SELECT pattern, pid, min(lswu) AS least, count(*) AS n FROM its JOIN lsw USING (item) GROUP BY ALL),"
    " rest AS (SELECT h.pattern, least(h.least, greatest((total + 49) // 50 - 1, 0)) AS su, 0 AS known FROM held h JOIN need USING (pattern) JOIN tots USING (pid)"
    " WHERE h.n = k AND NOT EXISTS (SELECT 1 FROM hu WHERE hu.pattern = h.pattern AND hu.pid = h.pid)),"
    " alls AS (SELECT pattern, su, su AS known FROM hu UNION ALL SELECT pattern, su, known FROM rest)"
    " SELECT pattern, CAST(sum(su) * 50 AS BIGINT) AS bound, CAST(sum(known) AS BIGINT) AS known FROM alls GROUP BY 1"
)
add("max_bound_basket_log", lambda s, d: _bound(s, d, "original"), ORIG + S.bounded(1, 50) + " SELECT * FROM cand")
add("max_bound_updated", _bound, L2 + S.bounded(1, 50) + " SELECT * FROM cand")
add("max_bound_tight", _tight, L2 + TIGHT)
add("max_bound_per_partition", lambda s, d: (lambda r: r.local.join(r.totals, "pid").select("pattern", "pid", bounds.max_local(F.col("su"), F.col("total"), r.threshold).cast("bigint").alias("bound")))(_phases(2)(s, d)), L2 + " SELECT pattern, pid, CAST(greatest(su * 50, total) AS BIGINT) AS bound FROM hu JOIN tots USING (pid)")
PASS = S.bounded(1, 50) + ", good AS (SELECT * FROM cand WHERE bound >= (SELECT sum(u) FROM cells))"
add("candidates_basket_log", lambda s, d: _phases(2)(s, d).candidates.select("pattern", F.col("bound").cast("bigint").alias("bound"), "known"), L2 + PASS + " SELECT * FROM good")
PEND = PASS + ", pend AS (SELECT pattern, pid FROM good, (SELECT pid FROM tots) EXCEPT SELECT pattern, pid FROM hu)"


def _pending(s, d):
    r = _phases(2)(s, d)
    return globalmine.pending(r.candidates, r.totals, r.local)


def _pending_held(s, d):
    """Only partitions that hold every item of a pattern."""
    r = _phases(2)(s, d)
    return globalmine.pending(r.candidates, r.totals, r.local, swu.item_stats(_pruned(W.basket(s, d))))


add("pending_pairs", _pending, L2 + PEND + " SELECT * FROM pend")
HELD = ", its AS (SELECT DISTINCT pattern, unnest(regexp_extract_all(pattern, '[^{},]+')) AS item FROM good), need AS (SELECT pattern, count(*) AS k FROM its GROUP BY 1), own AS (SELECT pattern, pid, count(*) AS n FROM its JOIN (SELECT DISTINCT pid, item FROM base) USING (item) GROUP BY ALL)"
add("pending_pairs_held", _pending_held, L2 + PEND + HELD + " SELECT pend.pattern, pend.pid FROM pend JOIN own USING (pattern, pid) JOIN need USING (pattern) WHERE n = k")
FILLED = L2 + PEND + " SELECT pattern, pid, su FROM loc JOIN pend USING (pattern, pid)"
for variant in ("chain", "trie", "sql"):
    add(f"filled_utilities_{variant}", lambda s, d, v=variant: _phases(2, fill=v)(s, d).filled, FILLED)

# ---- answers per workload ----
A2 = S.answers(B, 1, 50, 5)


def _answers(percent, source=W.basket, **o):
    return lambda s, d: _run(percent, source, **o)(s, d).patterns


add("global_basket_log_4pct", _answers(4), S.answers(B, 1, 25, 5))
add("global_basket_log_2pct", _answers(2), A2)
add("global_basket_log_1pct", _answers(1), S.answers(B, 1, 100, 6))
add("global_basket_brand_1pct", _answers(1, args={"kind": "brand"}), S.answers(S.basket("brand"), 1, 100, 4))
add("global_basket_type_5pct", _answers(5, args={"kind": "type"}), S.answers(S.basket("type"), 1, 20, 5))
add("global_basket_part_len2", _answers("0.06", args={"kind": "part", "per_year": False}, max_len=2), S.answers(S.basket("part", False), 6, 10000, 2))
add("global_click_type_20pct", _answers(20, W.click, args={"kind": "type"}), S.answers(S.click("type"), 1, 5, 6))
add("global_click_type_aged_20pct", _answers(20, W.click, args={"kind": "type", "aged": True}), S.answers(S.click("type", True), 1, 5, 6))
add("global_click_k20_4pct", _answers(4, W.click), S.answers(S.click(), 1, 25, 4))
add("global_click_k20_aged_4pct", _answers(4, W.click, args={"aged": True}), S.answers(S.click("k20", True), 1, 25, 4))
add("global_click_k_1pct", _answers(1, W.click, args={"kind": "k"}), S.answers(S.click("k"), 1, 100, 4))
add("global_click_15min_2pct", _answers(2, W.click, args={"cap": 900}), S.answers(S.click(cap=900), 1, 50, 4))
for pct in (4, 2, 1):
    add(f"global_wide_log_{pct}pct", _answers(pct, args={"wide": True}), S.answers(S.basket(wide=True), pct, 100, 6))
# turns are few, so the enumeration is complete
add("global_conversation_roles", _answers(20, W.roles), S.answers(S.roles(), 1, 5, 99))
# pairs over whole texts are too many for the enumeration; tests/test_workloads.py has brute force on a small table
add("global_words_len2", _answers(1, W.words, max_len=2))
add("global_genes_len2", _answers(1, W.genes, max_len=2), S.answers(S.genes(), 1, 100, 2))
add("max_size_basket_log_1", _answers(2, max_size=1), f"WITH a AS ({A2}) SELECT * FROM a WHERE pattern NOT LIKE '%}}{{%'")
add("max_len_basket_log_2", _answers(2, max_len=2), S.answers(B, 1, 50, 2))
add("global_replicated_2pct", lambda s, d: four_phase.mine(W.replicated(W.basket(s, d), 3), Threshold.of(percent=2)).patterns, f"WITH a AS ({A2}) SELECT pattern, utility * 3 AS utility FROM a")
add("global_min_util_absolute", lambda s, d: four_phase.mine(W.basket(s, d), Threshold.of(min_util=2_000_000_000)).patterns if d else None, f"WITH RECURSIVE {B}, {S.occurrences(5)} SELECT pattern, CAST(sum(su) AS BIGINT) AS utility FROM loc GROUP BY 1 HAVING sum(su) >= 2000000000")
add("global_decoded", lambda s, d: _run(2)(s, d).decode().drop("share"), f"WITH a AS ({A2}) SELECT pattern, CAST(length(pattern) - length(replace(pattern, '{{', '')) + length(pattern) - length(replace(pattern, ',', '')) AS INT) AS length, CAST(length(pattern) - length(replace(pattern, '{{', '')) AS INT) AS size, utility FROM a")

# ---- baselines, variants ----
add("basic_basket_log", lambda s, d: four_phase.mine_basic(W.basket(s, d), Threshold.of(percent=2)).patterns, A2)
add("single_node_basket_log", lambda s, d: four_phase.mine_single_node(W.basket(s, d), Threshold.of(percent=2)).patterns, A2)
add("level_wise_basket_log", lambda s, d: mine_level_wise(W.basket(s, d), Threshold.of(percent=2)), A2)
add("exhaustive_basket_log_len3", lambda s, d: four_phase.mine_exhaustive(W.basket(s, d), Threshold.of(percent=2), max_len=3), S.answers(B, 1, 50, 3))
add("span_whole_basket_log", lambda s, d: four_phase.mine_local_exact(W.basket(s, d), Threshold.of(percent=2)), A2)
add("variant_original_totals", _answers(2, local_total="original"), A2)
add("variant_tight_bound", _answers(2, bound="tight"), A2)
add("variant_items_only", _answers(2, prune_candidates=False), A2)
add("variant_candidates_only", _answers(2, prune_items=False), A2)
add("variant_no_width_no_depth_len3", _answers(2, width=False, depth=False, max_len=3), S.answers(B, 1, 50, 3))
for how in ("hash", "range", "balanced", "ordinal", "single"):
    add(f"partitioner_{how}", lambda s, d, h=how: four_phase.mine(partitioning.assign(W.basket(s, d), 1 if h == "single" else 4, h), Threshold.of(percent=2)).patterns, A2)
add("partitioner_fitted", lambda s, d: four_phase.mine(partitioning.fitted(W.basket(s, d), 2), Threshold.of(percent=2)).patterns, A2)


def _by_column(s, d):
    """Sequences dealt by a column of their own: the customer, so that a customer's years stay together."""
    c = W.basket(s, d).withColumn("customer", F.expr("seq div 10"))
    return four_phase.mine(partitioning.assign(c, 4, "by_column", "customer"), Threshold.of(percent=2)).patterns


add("partitioner_by_column", _by_column, A2)


def _additive(s, d):
    """The general utility function: quantity plus weight instead of their product."""
    lines = table(s, d, "lineitem", "l_orderkey", "l_partkey", "l_quantity").join(table(s, d, "orders", "o_orderkey", "o_custkey"), F.expr("l_orderkey = o_orderkey"))
    facts = lines.selectExpr("o_custkey", "l_orderkey", "l_partkey % 40 as item", "cast(l_quantity as bigint) as qty", "l_partkey % 7 + 1 as weight")
    return sequences.build(facts, seq="o_custkey", order_by=["l_orderkey"], item="item", qty="qty", weight="weight", utility_fn=sequences.total)


add(
    "cells_additive_utility",
    _additive,
    "WITH f AS (SELECT o_custkey AS seq, l_orderkey, CAST(l_partkey % 40 AS VARCHAR) AS item, sum(CAST(l_quantity AS BIGINT) + l_partkey % 7 + 1) AS u FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL)"
    " SELECT seq, CAST(seq % 4 AS INT) AS pid, CAST(dense_rank() OVER (PARTITION BY seq ORDER BY l_orderkey) AS INT) AS e, item, CAST(u AS BIGINT) AS u FROM f",
)
add("mined_additive_utility", lambda s, d: four_phase.mine(_additive(s, d), Threshold.of(percent=4)).patterns, None)
add("topk_patterns", lambda s, d: four_phase.mine_topk(W.basket(s, d), 20), f"WITH RECURSIVE {B}, {S.occurrences(5)} SELECT pattern, CAST(sum(su) AS BIGINT) AS utility FROM loc GROUP BY 1 ORDER BY utility DESC, pattern LIMIT 20")
add("frequent_sequences_support", _cells(lambda c: support.frequent_sequences(c, 60, max_len=3)), f"WITH RECURSIVE {B}, {S.occurrences(3)} SELECT pattern, count(DISTINCT seq) AS support FROM occ GROUP BY 1 HAVING count(DISTINCT seq) >= 60")

# ---- measures ----


def _counters(s, d):
    c = W.basket(s, d)
    return metrics.counters_frame(s, {"full": metrics.counters(c, Threshold.of(percent=2)), "basic": metrics.counters(c, Threshold.of(percent=2), prune_items=False, prune_candidates=False)})


add("candidate_counters", _counters)
add("pruning_ratio", lambda s, d: _with_counts(s, d), _with(B, f", {S.pruned(1, 50)} SELECT (SELECT count(*) FROM gswu) AS items, (SELECT count(DISTINCT item) FROM base) AS kept_items, (SELECT count(*) FROM cells) AS cells, (SELECT count(*) FROM base) AS kept_cells"))


def _with_counts(s, d):
    c = W.basket(s, d)
    whole = c.agg(F.countDistinct("item").alias("items"), F.count("*").alias("cells"))
    kept = _pruned(c).agg(F.countDistinct("item").alias("kept_items"), F.count("*").alias("kept_cells"))
    return whole.crossJoin(kept).select("items", "kept_items", "cells", "kept_cells")


def _false(s, d):
    r = _phases(2)(s, d)
    return r.candidates.select("pattern").exceptAll(r.patterns.select("pattern"))


add("false_candidates", _false, L2 + PASS + " SELECT pattern FROM good EXCEPT SELECT pattern FROM (SELECT pattern FROM loc GROUP BY 1 HAVING sum(su) * 50 >= (SELECT sum(u) FROM cells))")
add("patterns_by_length", lambda s, d: _run(2)(s, d).decode().groupBy("length").agg(F.count("*").alias("n")), f"WITH a AS ({A2}) SELECT CAST(length(pattern) - length(replace(pattern, '{{', '')) + length(pattern) - length(replace(pattern, ',', '')) AS INT) AS length, count(*) AS n FROM a GROUP BY 1")
SWEEP = (8, 6, 4, 3, 2)


def _sweep(s, d):
    lowest = _run(min(SWEEP))(s, d)
    counts = [F.sum(F.when(F.col("utility") >= Threshold.of(percent=p).min_util(lowest.total), 1).otherwise(0)).alias(f"p{p}") for p in SWEEP]
    return lowest.patterns.agg(*counts).select(F.explode(F.array(*[F.struct(F.lit(p).alias("percent"), F.col(f"p{p}").alias("n")) for p in SWEEP])).alias("x")).select("x.percent", "x.n")


add("patterns_per_threshold", _sweep, f"WITH a AS ({A2}), t AS (SELECT unnest([8, 6, 4, 3, 2]) AS percent), tt AS (SELECT sum(u) AS t FROM (WITH {B} SELECT u FROM cells)) SELECT percent, count(CASE WHEN utility * 100 >= percent * tt.t THEN 1 END) AS n FROM t, tt, a GROUP BY 1")


def _shuffled(s, d):
    c = W.basket(s, d)
    out = {"full": metrics.shuffle_bytes(s, lambda: four_phase.mine(c, Threshold.of(percent=4))), "basic": metrics.shuffle_bytes(s, lambda: four_phase.mine_basic(c, Threshold.of(percent=4)))}
    return metrics.counters_frame(s, out)


add("shuffle_bytes", _shuffled)
add("kernel_node_counters", lambda s, d: localmine.node_counts(W.basket(s, d), dict.fromkeys(range(4), 700_000_000)))
