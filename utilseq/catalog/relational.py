"""Relational, window, set, array, string, date and interchange operators around the methods, each with reference SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from utilseq.catalog import sqltext as S
from utilseq.functions import patterns as P
from utilseq.operators import sequences
from utilseq.sources import formats
from utilseq.sources import workloads as W
from utilseq.sources.tables import table
from utilseq.streaming import pipelines as st

QUERIES: dict = {}
SQL: dict[str, str] = {}
B = S.basket()


def add(name: str, fn, sql: str | None = None) -> None:
    QUERIES[name] = fn
    if sql is not None:
        SQL[name] = sql


def _b(fn):
    return lambda s, d: fn(W.basket(s, d))


def _w(body: str) -> str:
    return f"WITH {B} {body}"


ORD = ("o_orderkey", "o_custkey", "o_orderdate")
add("scan_lineitem_pruned", lambda s, d: table(s, d, "lineitem", "l_orderkey", "l_quantity").where("l_quantity >= 45"), "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity >= 45")
for fmt in ("csv", "json", "orc", "parquet"):
    add(f"sink_source_roundtrip_{fmt}", _b(lambda c, f=fmt: formats.round_trip(c, f)), _w("SELECT * FROM cells"))
add("sequence_text_roundtrip", _b(formats.text_round_trip), _w("SELECT seq, e, item, u FROM cells"))
add("sequence_text_lines", _b(formats.to_sequence_text), _w(", el AS (SELECT seq, e, string_agg(item || '[' || u || ']', ' ' ORDER BY item) AS t, sum(u) AS eu FROM cells GROUP BY ALL) SELECT seq, string_agg(t || ' -1', ' ' ORDER BY e) || ' -2 SUtility:' || CAST(sum(eu) AS BIGINT) AS value FROM el GROUP BY 1"))
add("sink_partitioned_by_pid", _b(formats.partitioned_by_pid), _w("SELECT * FROM cells"))
add("sink_bucketed_by_seq", _b(lambda c: formats.bucketed(c, "utilseq_cells_bucketed").groupBy("seq").agg(F.sum("u").alias("su"))), _w("SELECT seq, CAST(sum(u) AS BIGINT) AS su FROM cells GROUP BY 1"))
add("filter_in_between_like", lambda s, d: table(s, d, "part", "p_partkey", "p_brand", "p_size").where("p_brand in ('Brand#11', 'Brand#12') or p_size between 10 and 20 or p_brand like '%3'"), "SELECT p_partkey, p_brand, p_size FROM part WHERE p_brand IN ('Brand#11', 'Brand#12') OR p_size BETWEEN 10 AND 20 OR p_brand LIKE '%3'")
add("filter_null_safe", lambda s, d: table(s, d, "documents", "doc_id", "lang").where(~F.col("lang").eqNullSafe("en")), "SELECT doc_id, lang FROM documents WHERE lang IS DISTINCT FROM 'en'")

# joins
JOINS = {"inner": "JOIN", "left": "LEFT JOIN", "right": "RIGHT JOIN", "full": "FULL JOIN"}


def _orders_lines(s, d, how):
    lines = table(s, d, "lineitem", "l_orderkey").groupBy("l_orderkey").agg(F.count("*").alias("n"))
    return table(s, d, "orders", "o_orderkey").join(lines, F.expr("o_orderkey = l_orderkey"), how).select("o_orderkey", "l_orderkey", "n")


for how, word in JOINS.items():
    add(f"join_{how}", lambda s, d, h=how: _orders_lines(s, d, h), f"SELECT o_orderkey, l_orderkey, n FROM orders {word} (SELECT l_orderkey, count(*) AS n FROM lineitem GROUP BY 1) ON o_orderkey = l_orderkey")
add("join_sort_merge", lambda s, d: table(s, d, "orders", "o_orderkey").hint("merge").join(table(s, d, "lineitem", "l_orderkey", "l_linenumber"), F.expr("o_orderkey = l_orderkey")).select("l_orderkey", "l_linenumber"), "SELECT l_orderkey, l_linenumber FROM lineitem JOIN orders ON o_orderkey = l_orderkey")
add("join_broadcast_dimension", lambda s, d: table(s, d, "customer", "c_custkey", "c_nationkey").join(F.broadcast(table(s, d, "nation", "n_nationkey", "n_name")), F.expr("c_nationkey = n_nationkey")).select("c_custkey", "n_name"), "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey")
add("seq_with_item", _b(lambda c: c.select("seq").distinct().join(c.where("item = '40'").select("seq"), "seq", "left_semi")), _w("SELECT DISTINCT seq FROM cells WHERE item = '40'"))
add("prune_unpromising", _b(lambda c: c.join(c.groupBy("item").agg(F.count("*").alias("n")).where("n < 200"), "item", "left_anti").select("seq", "e", "item")), _w("SELECT seq, e, item FROM cells WHERE item NOT IN (SELECT item FROM cells GROUP BY 1 HAVING count(*) < 200)"))
add("join_labels_semi", lambda s, d: table(s, d, "documents", "doc_id", "source").join(table(s, d, "labels", "doc_id", "quality").where("quality = 1"), "doc_id", "left_semi"), "SELECT doc_id, source FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)")
add("pairs_s_extension", _b(lambda c: _pairs(c, "e2 > e")), _w("SELECT a.item AS x, b.item AS y, count(*) AS n FROM cells a JOIN cells b ON a.seq = b.seq AND b.e > a.e GROUP BY ALL"))
add("pairs_i_extension", _b(lambda c: _pairs(c, "e2 = e and y > x")), _w("SELECT a.item AS x, b.item AS y, count(*) AS n FROM cells a JOIN cells b ON a.seq = b.seq AND b.e = a.e AND b.item > a.item GROUP BY ALL"))


def _pairs(c: DataFrame, cond: str) -> DataFrame:
    a, b = c.select("seq", "e", F.col("item").alias("x")), c.select("seq", F.col("e").alias("e2"), F.col("item").alias("y"))
    return a.join(b, "seq").where(cond).groupBy("x", "y").agg(F.count("*").alias("n"))


add("join_cross_small", lambda s, d: table(s, d, "nation", "n_name").crossJoin(F.broadcast(table(s, d, "region", "r_name"))), "SELECT n_name, r_name FROM nation CROSS JOIN region")
add("join_nested_loop", lambda s, d: table(s, d, "nation", "n_nationkey").alias("a").join(F.broadcast(table(s, d, "region", "r_regionkey")), F.expr("n_nationkey % 7 > r_regionkey")), "SELECT n_nationkey, r_regionkey FROM nation JOIN region ON n_nationkey % 7 > r_regionkey")


def _asof(s: SparkSession, d: str) -> DataFrame:
    """Last event of another kind before each purchase of the user: one window, no join."""
    ev = table(s, d, "events", "event_id", "user_id", "ts", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    prev = F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(w)
    return ev.withColumn("prev_click", prev).where("event_type = 'purchase'").select("event_id", "prev_click")


add("join_asof", _asof, "SELECT event_id, prev_click FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'click' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS prev_click FROM events) WHERE event_type = 'purchase'")


def _interval(s: SparkSession, d: str) -> DataFrame:
    """Pairs of a user's events at most one hour apart: equi-join on hour buckets, exact test inside."""
    ev = table(s, d, "events", "event_id", "user_id", "ts").withColumn("h", F.expr("timestampdiff(HOUR, timestamp_ntz'2020-01-01 00:00:00', ts)"))
    left = ev.select(F.col("event_id").alias("a"), "user_id", F.col("ts").alias("t1"), F.explode(F.array("h", F.expr("h + 1"))).alias("h"))
    right = ev.select(F.col("event_id").alias("b"), "user_id", F.col("ts").alias("t2"), "h")
    return left.join(right, ["user_id", "h"]).where("t2 > t1 and t2 <= t1 + interval 1 hour").select("a", "b")


add("join_interval", _interval, "SELECT x.event_id AS a, y.event_id AS b FROM events x JOIN events y ON x.user_id = y.user_id AND y.ts > x.ts AND y.ts <= x.ts + INTERVAL 1 HOUR")

# aggregates
add("agg_rollup", _b(lambda c: c.rollup("pid", "item").agg(F.sum("u").alias("total"))), _w("SELECT pid, item, CAST(sum(u) AS BIGINT) AS total FROM cells GROUP BY ROLLUP (pid, item)"))
add("agg_cube", _b(lambda c: c.cube("pid", "item").agg(F.sum("u").alias("total"))), _w("SELECT pid, item, CAST(sum(u) AS BIGINT) AS total FROM cells GROUP BY CUBE (pid, item)"))


def _grouping_sets(c: DataFrame) -> DataFrame:
    c.createOrReplaceTempView("cells_for_sets")
    return c.sparkSession.sql("SELECT pid, e, item, count(*) AS n FROM cells_for_sets GROUP BY GROUPING SETS ((pid), (e, item), ())")


add("agg_grouping_sets", _b(_grouping_sets), _w("SELECT pid, e, item, count(*) AS n FROM cells GROUP BY GROUPING SETS ((pid), (e, item), ())"))
add("agg_distinct", _b(lambda c: c.groupBy("pid").agg(F.countDistinct("item").alias("items"), F.countDistinct("seq").alias("seqs"))), _w("SELECT pid, count(DISTINCT item) AS items, count(DISTINCT seq) AS seqs FROM cells GROUP BY 1"))
add("agg_approx_distinct", _b(lambda c: c.groupBy("pid").agg(F.approx_count_distinct("seq").alias("seqs"))))
add("agg_percentile", _b(lambda c: c.groupBy("pid").agg(F.percentile("u", F.lit(0.5)).alias("p50"))), _w("SELECT pid, quantile_cont(u, 0.5) AS p50 FROM cells GROUP BY 1"))
add("agg_collect_packed", _b(lambda c: sequences.packed(c).select("seq", F.array_join(F.transform("elements", lambda s: F.array_join(F.transform(s, lambda x: x["item"]), ",")), ";").alias("items"))), _w(", el AS (SELECT seq, e, string_agg(item, ',' ORDER BY item) AS t FROM cells GROUP BY ALL) SELECT seq, string_agg(t, ';' ORDER BY e) AS items FROM el GROUP BY 1"))
add("agg_having", _b(lambda c: c.groupBy("item").agg(F.sum("u").alias("total")).where("total > 1000000000")), _w("SELECT item, CAST(sum(u) AS BIGINT) AS total FROM cells GROUP BY 1 HAVING sum(u) > 1000000000"))

# windows
def SEQ():  # noqa: N802  a window needs a session, so it is made when asked for
    return Window.partitionBy("seq").orderBy("e", "item")



def _win(name, expr, sql):
    add(f"win_{name}", _b(lambda c: c.select("seq", "e", "item", expr().alias("v"))), _w(f"SELECT seq, e, item, {sql} AS v FROM cells"))


OVER = "OVER (PARTITION BY seq ORDER BY e, item)"
_win("row_number", lambda: F.row_number().over(SEQ()).cast("bigint"), f"row_number() {OVER}")
_win("rank", lambda: F.rank().over(Window.partitionBy("seq").orderBy("e")).cast("bigint"), "rank() OVER (PARTITION BY seq ORDER BY e)")
_win("dense_rank", lambda: F.dense_rank().over(Window.partitionBy("seq").orderBy(F.desc("u"))).cast("bigint"), "dense_rank() OVER (PARTITION BY seq ORDER BY u DESC)")
_win("lag", lambda: F.lag("u").over(SEQ()), f"lag(u) {OVER}")
_win("lead", lambda: F.lead("u").over(SEQ()), f"lead(u) {OVER}")
_win("running", lambda: F.sum("u").over(SEQ().rowsBetween(Window.unboundedPreceding, 0)), "CAST(sum(u) OVER (PARTITION BY seq ORDER BY e, item ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT)")
_win("reverse_running", lambda: F.sum("u").over(SEQ().rowsBetween(1, Window.unboundedFollowing)), "CAST(sum(u) OVER (PARTITION BY seq ORDER BY e, item ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING) AS BIGINT)")
_win("prefix_max", lambda: F.max("u").over(SEQ().rowsBetween(Window.unboundedPreceding, -1)), "max(u) OVER (PARTITION BY seq ORDER BY e, item ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)")
_win("range_frame", lambda: F.sum("u").over(Window.partitionBy("seq").orderBy("e").rangeBetween(-1, 0)), "CAST(sum(u) OVER (PARTITION BY seq ORDER BY e RANGE BETWEEN 1 PRECEDING AND CURRENT ROW) AS BIGINT)")
_win("ntile", lambda: F.ntile(4).over(SEQ()).cast("bigint"), f"ntile(4) {OVER}")
_win("percent_rank", lambda: F.percent_rank().over(SEQ()), f"percent_rank() {OVER}")
_win("first", lambda: F.first("item").over(SEQ()), f"first_value(item) {OVER}")
add("win_topn_per_sequence", _b(lambda c: c.withColumn("r", F.row_number().over(Window.partitionBy("seq").orderBy(F.desc("u"), "e", "item"))).where("r <= 2").select("seq", "e", "item")), _w("SELECT seq, e, item FROM cells QUALIFY row_number() OVER (PARTITION BY seq ORDER BY u DESC, e, item) <= 2"))
add("sort_limit_topk", _b(lambda c: c.groupBy("item").agg(F.sum("u").alias("total")).orderBy(F.desc("total"), "item").limit(10)), _w("SELECT item, CAST(sum(u) AS BIGINT) AS total FROM cells GROUP BY 1 ORDER BY total DESC, item LIMIT 10"))

# sets
SETS = {"union_all": ("UNION ALL", lambda a, b: a.unionAll(b)), "union": ("UNION", lambda a, b: a.union(b).distinct()), "intersect": ("INTERSECT", lambda a, b: a.intersect(b)), "intersect_all": ("INTERSECT ALL", lambda a, b: a.intersectAll(b)), "except": ("EXCEPT", lambda a, b: a.subtract(b)), "except_all": ("EXCEPT ALL", lambda a, b: a.exceptAll(b))}
for name, (word, fn) in SETS.items():
    add(f"set_{name}", _b(lambda c, f=fn: f(c.where("e = 1").select("item"), c.where("e > 1").select("item"))), _w(f"SELECT item FROM cells WHERE e = 1 {word} SELECT item FROM cells WHERE e > 1"))

# strings, dates, numbers, arrays, maps, documents
PAT = "SELECT '{' || item || '}{' || lower(item) || ',x}' AS p FROM (SELECT DISTINCT item FROM cells)"
add("pattern_key_parse", _b(lambda c: c.select(F.concat(F.lit("{"), "item", F.lit("}{"), F.lower("item"), F.lit(",x}")).alias("p")).distinct().select("p", P.render(P.parse(F.col("p"))).alias("again"), P.size(F.col("p")).alias("size"), P.length(F.col("p")).alias("length"))), _w(f"SELECT p, p AS again, 2::INT AS size, 3::INT AS length FROM ({PAT})"))
add("string_functions", lambda s, d: table(s, d, "part", "p_partkey", "p_brand").select("p_partkey", F.lower("p_brand").alias("low"), F.lpad(F.col("p_partkey").cast("string"), 6, "0").alias("padded"), F.regexp_extract("p_brand", r"(\d)", 1).alias("digit"), F.concat_ws("-", "p_brand", F.col("p_partkey").cast("string")).alias("joined")), "SELECT p_partkey, lower(p_brand) AS low, lpad(CAST(p_partkey AS VARCHAR), 6, '0') AS padded, regexp_extract(p_brand, '(\\d)', 1) AS digit, concat_ws('-', p_brand, CAST(p_partkey AS VARCHAR)) AS joined FROM part")
add("url_host_counts", lambda s, d: table(s, d, "pages", "url").select(F.regexp_extract("url", "://([^/?#]*)", 1).alias("host")).groupBy("host").agg(F.count("*").alias("n")), "SELECT regexp_extract(url, '://([^/?#]*)', 1) AS host, count(*) AS n FROM pages GROUP BY 1")
add("date_functions", lambda s, d: table(s, d, "orders", "o_orderkey", "o_orderdate").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.datediff("o_orderdate", F.lit("1992-01-01").cast("date")).alias("days")), "SELECT o_orderkey, CAST(year(o_orderdate) AS INT) AS y, CAST(month(o_orderdate) AS INT) AS m, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS INT) AS days FROM orders")
add("math_functions", lambda s, d: table(s, d, "part", "p_partkey").select("p_partkey", F.expr("cast(ceil(p_partkey * 2 / 100) as bigint)").alias("up"), F.pmod(F.col("p_partkey") * -1, F.lit(7)).alias("m"), F.greatest(F.lit(5).cast("bigint"), "p_partkey").alias("g"), F.expr("cast(floor(log2(p_partkey + 1)) as bigint)").alias("l")), "SELECT p_partkey, CAST(ceil(p_partkey * 2 / 100) AS BIGINT) AS up, ((-p_partkey) % 7 + 7) % 7 AS m, greatest(5, p_partkey) AS g, CAST(floor(log2(p_partkey + 1)) AS BIGINT) AS l FROM part")
add("array_functions", _b(lambda c: _arrays(c)), _w(", a AS (SELECT seq, list(u ORDER BY e, item) AS us FROM cells GROUP BY 1) SELECT seq, len(us) AS n, CAST(list_sum(list_filter(us, lambda x: x > 10000000)) AS BIGINT) AS big, list_max(us) AS top, len(list_filter(us, lambda x: x < 1000000)) > 0 AS small FROM a"))


def _arrays(c: DataFrame) -> DataFrame:
    a = c.groupBy("seq").agg(F.transform(F.array_sort(F.collect_list(F.struct("e", "item", "u"))), lambda x: x["u"]).alias("us"))
    big = F.aggregate(F.filter("us", lambda x: x > 10_000_000), F.lit(None).cast("bigint"), lambda t, x: F.coalesce(t, F.lit(0).cast("bigint")) + x)
    return a.select("seq", F.size("us").cast("bigint").alias("n"), big.alias("big"), F.array_max("us").alias("top"), F.exists("us", lambda x: x < 1_000_000).alias("small"))


add("map_weights", lambda s, d: table(s, d, "part", "p_brand", "p_size").groupBy("p_brand").agg(F.map_from_entries(F.array_sort(F.collect_set(F.struct("p_size", (F.col("p_size") * 2).alias("w"))))).alias("m")).select("p_brand", F.size("m").cast("bigint").alias("n"), F.try_element_at("m", F.lit(10)).cast("bigint").alias("ten")), "SELECT p_brand, count(DISTINCT p_size) AS n, CAST(max(CASE WHEN p_size = 10 THEN 20 END) AS BIGINT) AS ten FROM part GROUP BY 1")
add("json_props", lambda s, d: table(s, d, "events", "event_id", "props").select("event_id", F.from_json("props", "k int")["k"].alias("k")), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events")
add("struct_access", lambda s, d: table(s, d, "nation", "n_nationkey", "n_name").select(F.struct("n_nationkey", F.struct(F.upper("n_name").alias("up")).alias("x")).alias("r")).select("r.n_nationkey", "r.x.up"), "SELECT n_nationkey, upper(n_name) AS up FROM nation")
add("embedding_label_sequences", lambda s, d: sequences.stats(sequences.build(table(s, d, "embeddings", "vec_id", "label").selectExpr("vec_id", "vec_id div 10 as seq", "label", "1 as qty"), seq="seq", order_by=["vec_id"], item="label", qty="qty")), "SELECT vec_id // 10 AS seq, count(*) AS size, count(*) AS length, CAST(count(*) AS BIGINT) AS su FROM embeddings WHERE label IS NOT NULL GROUP BY 1")


def _sql_surface(s: SparkSession, d: str) -> DataFrame:
    W.basket(s, d).createOrReplaceTempView("cells_view")
    return s.sql("WITH p AS (SELECT seq, sum(u) AS su FROM cells_view GROUP BY seq), t AS (SELECT sum(su) AS total FROM p), i AS (SELECT DISTINCT seq, item FROM cells_view), g AS (SELECT item, sum(su) AS gswu FROM i JOIN p USING (seq) GROUP BY item) SELECT item, gswu FROM g CROSS JOIN t WHERE gswu * 50 >= total")


add("sql_phase_a", _sql_surface, _w(f", {S.gswu()} SELECT item, gswu FROM gswu WHERE gswu * 50 >= (SELECT sum(u) FROM cells)"))


def _recursive(s: SparkSession, d: str) -> DataFrame:
    W.basket(s, d).createOrReplaceTempView("cells_rec")
    s.conf.set("spark.sql.cteRecursionRowLimit", "-1")  # a step makes more rows than the session's limit of a million
    return s.sql(
        "WITH RECURSIVE occ(seq, e, item, util, len) AS (SELECT seq, e, item, u, 1 FROM cells_rec UNION ALL SELECT o.seq, c.e, c.item, o.util + c.u, o.len + 1 FROM occ o JOIN cells_rec c ON c.seq = o.seq AND (c.e > o.e OR (c.e = o.e AND c.item > o.item)) WHERE o.len < 2)"
        " SELECT len, count(*) AS n, sum(util) AS util FROM occ GROUP BY len"
    )


add("sql_recursive_occurrences", _recursive, f"WITH RECURSIVE {B}, {S.occurrences(2)} SELECT len, count(*) AS n, CAST(sum(util) AS BIGINT) AS util FROM occ GROUP BY 1")

# streams
add("stream_tumbling", st.tumbling, "SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS day, event_type, count(*) AS n FROM events GROUP BY ALL")
add("stream_sliding", st.sliding, "SELECT CAST(date_trunc('day', ts) - to_days(CAST(k AS INT)) AS TIMESTAMP) AS day, count(*) AS n FROM events, range(2) t(k) GROUP BY 1")
add("stream_sessions", st.sessions, "WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS s FROM events) SELECT user_id, CAST(sum(s) AS BIGINT) AS sessions, count(*) AS events FROM g GROUP BY 1")
add("stream_deduplicated", st.deduplicated, "SELECT DISTINCT user_id, event_type FROM events")
add("stream_item_utility", st.running_item_utility, "SELECT event_type, CAST(count(*) * count(DISTINCT user_id) AS BIGINT) AS utility FROM events GROUP BY 1")
add("stream_interval_join", st.purchase_after_click, "SELECT x.event_id AS a, y.event_id AS b FROM events x JOIN events y ON x.user_id = y.user_id AND y.ts > x.ts AND y.ts <= x.ts + INTERVAL 1 HOUR AND x.event_type <> y.event_type")
add("stream_stateful", st.stateful_sequences, "SELECT user_id, count(*) AS n, string_agg(event_type, '>' ORDER BY ts, event_id) AS path FROM events GROUP BY 1")
add("stream_late_rows", st.late_rows_dropped, "WITH k AS (SELECT *, CAST(date_trunc('day', ts) AS TIMESTAMP) AS day FROM events WHERE event_id % 10 <> 0) SELECT day, count(*) AS n FROM k GROUP BY 1 HAVING day + INTERVAL 1 DAY <= (SELECT max(ts) FROM k) - INTERVAL 1 HOUR")


def _stream_mine(s: SparkSession, d: str) -> DataFrame:
    """Conversations arrive as closed sequences in three micro-batches; each is one more partition."""
    raw = st.arrivals(table(s, d, "conversations"), F.pmod(F.xxhash64("conv_id"), F.lit(st.SLICES)))
    make = lambda df: sequences.build(df.withColumn("qty", F.length("text")), seq="conv_id", order_by=["turn"], item="role", qty="qty")
    return st.mine_stream(raw, make, "0.2")


add("stream_mining", _stream_mine, S.answers(S.roles(), 1, 5, 99))
