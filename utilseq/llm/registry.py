"""Queries of the training-data operators over the given tables, with reference SQL where SQL can say it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from utilseq.llm import cdc_dedup, lsm_dedup, mixing, pii_bootstrap, simhash_trie, suffix_decontam, suffix_dedup, token_rollup, toxicity_knn, url_templates


def _t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_rollup.count_documents(_t(spark, sf_dir, "documents"))


def exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lsm_dedup.deduplicate(_t(spark, sf_dir, "documents"), keep="max")


def decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_decontam.contamination(_t(spark, sf_dir, "documents"), _t(spark, sf_dir, "benchmark")).drop("longest_words", "item_ids", "matches")


def page_labels(labels: DataFrame) -> DataFrame:
    """Pages carry their document's label: bad is low quality."""
    return labels.select(F.col("doc_id").alias("page_id"), (1 - F.col("quality")).alias("bad"))


def url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = url_templates.filter_urls(_t(spark, sf_dir, "pages"), page_labels(_t(spark, sf_dir, "labels")))
    return out.select("page_id", "host", "path", "rule", "verdict", "template")


def personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii_bootstrap.extract(_t(spark, sf_dir, "documents"))


def source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _t(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")
    return mixing.mix(docs).select("doc_id", F.col("leaf_domain").alias("domain"), "lang", "source", "epoch", "n_tokens")


def chunk_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cdc_dedup.report(_t(spark, sf_dir, "documents"))


def near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash_trie.near_duplicates(_t(spark, sf_dir, "documents"))


def substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.report(_t(spark, sf_dir, "documents"))


def toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity_knn.score(_t(spark, sf_dir, "documents"), _t(spark, sf_dir, "labels"))


QUERIES = {
    "op1_token_rollup": token_counts,
    "op2_lsm_dedup": exact_dedup,
    "op3_suffix_decontamination": decontamination,
    "op4_url_templates": url_filter,
    "op5_pii_bootstrap": personal_data,
    "op6_source_mix": source_mix,
    "op7_chunk_dedup": chunk_dedup,
    "op8_simhash_trie": near_dedup,
    "op9_suffix_dedup": substring_dedup,
    "op10_toxicity_knn": toxicity,
}

OP2 = (
    "WITH t AS (SELECT doc_id, coalesce(text, '') AS t FROM documents), g AS (SELECT t, max(doc_id) AS keep_id, count(*) AS n FROM t GROUP BY t)"
    " SELECT doc_id, keep_id, n AS group_size, doc_id = keep_id AS kept, sha256(t) AS text_sha256 FROM t JOIN g USING (t)"
)
_WORDS = "regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"
OP3 = (
    f"WITH d AS (SELECT doc_id, row_number() OVER () AS rid, {_WORDS} AS w FROM documents), b AS (SELECT item_id, {_WORDS} AS w FROM benchmark),"
    " i AS (SELECT item_id, w, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS p FROM b WHERE len(w) > 0),"
    " win AS (SELECT DISTINCT item_id, list_slice(w, p, p + 9) AS g, least(len(w), 10) AS k FROM i), ks AS (SELECT DISTINCT k FROM win),"
    " dp AS (SELECT rid, w, k, unnest(range(1, len(w) - k + 2)) AS p FROM d, ks WHERE len(w) >= k),"
    " occ AS (SELECT dp.rid, dp.p, dp.k, win.item_id FROM dp JOIN win ON win.k = dp.k AND win.g = list_slice(dp.w, dp.p, dp.p + dp.k - 1)),"
    " hit AS (SELECT rid, count(DISTINCT q) AS n_hit FROM (SELECT rid, unnest(range(p, p + k)) AS q FROM (SELECT DISTINCT rid, p, k FROM occ)) GROUP BY 1),"
    " its AS (SELECT rid, count(*) AS n_items, string_agg(x, ',' ORDER BY x) AS ids FROM (SELECT DISTINCT rid, CAST(item_id AS VARCHAR) AS x FROM occ) GROUP BY 1)"
    " SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated"
    " FROM d LEFT JOIN hit USING (rid) LEFT JOIN its USING (rid)"
)


def _op4(depth: int = 8) -> str:
    """``depth``: levels that the SQL spells out; at least those of the deepest url of the tables, which have two."""
    low = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    url = "(?s)^.*?://([^/?#]*)([^?#]*)"
    sql = (
        f"WITH u AS (SELECT page_id, {low.format(f"regexp_extract(coalesce(url, ''), '{url}', 1)")} AS host, regexp_extract(coalesce(url, ''), '{url}', 2) AS path FROM pages),"
        " l0 AS (SELECT *, list_filter(string_split(path, '/'), lambda s: s <> '') AS segs, host AS t0 FROM u)"
    )
    for k in range(1, depth + 1):
        sql += (
            f", s{k} AS (SELECT *, CASE WHEN segs[{k}] IS NULL THEN NULL WHEN regexp_matches(segs[{k}], '{url_templates.VARIABLE}') THEN '*' ELSE segs[{k}] END AS s FROM l{k - 1}),"
            f" w{k} AS (SELECT t{k - 1} AS wide FROM s{k} WHERE s IS NOT NULL AND s <> '*' GROUP BY 1 HAVING count(DISTINCT s) > {url_templates.MAX_CHILDREN}),"
            f" l{k} AS (SELECT * EXCLUDE (s, wide), CASE WHEN s IS NULL THEN t{k - 1} WHEN wide IS NOT NULL THEN t{k - 1} || '/*' ELSE t{k - 1} || '/' || s END AS t{k} FROM s{k} LEFT JOIN w{k} ON t{k - 1} = wide)"
        )
    path = f"list_filter([{', '.join(f't{k}' for k in range(depth + 1))}], lambda x, i: i = 1 OR x <> [{', '.join(f't{k}' for k in range(depth + 1))}][i - 1])"
    z2, prior = url_templates.Z2, url_templates.PRIOR
    sql += (
        f", rows AS (SELECT *, {path} AS nodes FROM l{depth}), marks AS (SELECT doc_id, max(1 - quality) AS bad FROM labels WHERE quality IS NOT NULL GROUP BY 1),"
        " st AS (SELECT node, count(*) AS n, sum(bad) AS b FROM (SELECT bad, unnest(nodes) AS node FROM rows JOIN marks ON doc_id = page_id) GROUP BY 1),"
        " wh AS (SELECT sum(n) AS wn, sum(b) AS wb FROM st WHERE node IN (SELECT t0 FROM rows)),"
        f" tp AS (SELECT DISTINCT t{depth} AS template, nodes FROM rows), ch AS (SELECT template, nodes, unnest(range(1, len(nodes) + 1)) AS level FROM tp),"
        " j AS (SELECT template, level, nodes[level] AS node, s.n, s.b, p.n AS pn, p.b AS pb, CASE WHEN coalesce(wn, 0) > 0 THEN wb::DOUBLE / wn::DOUBLE ELSE 0 END AS base FROM ch CROSS JOIN wh LEFT JOIN st s ON s.node = nodes[level] LEFT JOIN st p ON level > 1 AND p.node = nodes[level - 1]),"
        f" k AS (SELECT *, (coalesce(pb, 0)::DOUBLE + {prior}::DOUBLE * base) / (coalesce(pn, 0)::DOUBLE + {prior}::DOUBLE) AS p0 FROM j), g AS (SELECT *, b::DOUBLE / n::DOUBLE - p0 AS gap FROM k),"
        f" e AS (SELECT template, arg_max(coalesce(n, 0), level) AS n, arg_max(coalesce(b, 0), level) AS b, max(base) AS base FROM g WHERE level = 1 OR coalesce(gap * gap * n::DOUBLE > {z2}::DOUBLE * p0 * (1 - p0), false) GROUP BY 1),"
        f" v AS (SELECT template, (b::DOUBLE + {prior}::DOUBLE * base) / (n::DOUBLE + {prior}::DOUBLE) >= {url_templates.REJECT}::DOUBLE AS rejected FROM e)"
    )
    rule = "CASE "
    for _, text in sorted(url_templates.RULES, key=lambda r: (-len(r[1]), r[1])):
        domain, start = text.split("/", 1)
        rule += f"WHEN (host = '{domain}' OR ends_with(host, '.{domain}')) AND starts_with(path, '/{start}') THEN '{text}' "
    rule += "END"
    what = "CASE rule " + " ".join(f"WHEN '{t}' THEN '{w}'" for w, t in url_templates.RULES) + " ELSE CASE WHEN rejected THEN 'block' ELSE 'allow' END END"
    return sql + f", r AS (SELECT *, {rule} AS rule FROM rows) SELECT page_id, host, path, rule, {what} AS verdict, t{depth} AS template FROM r LEFT JOIN v ON template = t{depth}"


def _fill(name: str, source: str, parents: str, key: str) -> str:
    """Water filling of one level as CTEs; mirrors nothing but the definition: capped prefix by cap per weight."""
    order = f"PARTITION BY {parents} ORDER BY cap::DOUBLE / weight::DOUBLE, {key}"
    return (
        f"{name}1 AS (SELECT *, CAST(coalesce(sum(cap) OVER ({order} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS HUGEINT) AS bef, CAST(sum(weight) OVER ({order} ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS HUGEINT) AS onward FROM {source}),"
        f" {name}2 AS (SELECT *, cap * onward <= weight * (amount - bef) AS isfull FROM {name}1),"
        f" {name}3 AS (SELECT *, CAST(coalesce(sum(CASE WHEN isfull THEN cap END) OVER (PARTITION BY {parents}), 0) AS HUGEINT) AS capped, CAST(coalesce(sum(CASE WHEN NOT isfull THEN weight END) OVER (PARTITION BY {parents}), 1) AS HUGEINT) AS open FROM {name}2),"
        f" {name} AS (SELECT * EXCLUDE (bef, onward, isfull, capped, open), CASE WHEN isfull THEN cap ELSE (weight * (amount - capped)) // open END AS given FROM {name}3)"
    )


def _op6(table: str = "documents") -> str:
    t = mixing.Targets()
    weight = lambda col, known: f"CAST(CASE {' '.join(f"WHEN {col} = '{k}' THEN {w}" for k, w in known.items())} ELSE {t.other} END AS HUGEINT)" if known else f"{t.other}::HUGEINT"
    return (
        f"WITH r AS (SELECT doc_id, lang, source, coalesce({t.domain_of}, 'none') AS d, coalesce(lang, 'none') AS l, coalesce(source, 'none') AS s, CAST(coalesce(len(regexp_extract_all(text, '{mixing.WORD}')), 0) AS BIGINT) AS n FROM {table}),"
        f" leaf AS (SELECT d, l, s, CAST(sum(n) AS HUGEINT) AS tokens, CAST(sum(n) * {t.max_epochs} AS HUGEINT) AS cap FROM r GROUP BY ALL HAVING sum(n) > 0),"
        " la AS (SELECT d, l, CAST(sum(cap) AS HUGEINT) AS cap FROM leaf GROUP BY ALL), dm AS (SELECT d, CAST(sum(cap) AS HUGEINT) AS cap FROM la GROUP BY ALL),"
        f" goal AS (SELECT CAST(least((sum(tokens) * {t.share}) // 100, sum(cap)) AS HUGEINT) AS amount FROM leaf),"
        f" x0 AS (SELECT d, cap, {weight('d', t.domains)} AS weight, amount, 0 AS root FROM dm, goal), {_fill('x', 'x0', 'root', 'd')},"
        f" y0 AS (SELECT la.d, l, la.cap, {weight('l', t.langs)} AS weight, CAST(x.given AS HUGEINT) AS amount FROM la JOIN x ON x.d = la.d), {_fill('y', 'y0', 'd', 'l')},"
        f" z0 AS (SELECT leaf.d, leaf.l, s, tokens, leaf.cap, {weight('s', t.sources)} AS weight, CAST(y.given AS HUGEINT) AS amount FROM leaf JOIN y ON y.d = leaf.d AND y.l = leaf.l), {_fill('z', 'z0', 'd, l', 's')},"
        f" k AS (SELECT r.*, CAST(given // tokens AS BIGINT) AS whole, given % tokens AS rest, md5(concat_ws('|', '{t.seed}', CAST(CAST(given // tokens AS BIGINT) AS VARCHAR), coalesce(CAST(doc_id AS VARCHAR), 'none'))) AS key FROM r JOIN z ON z.d = r.d AND z.l = r.l AND z.s = r.s),"
        " c AS (SELECT *, sum(n) OVER (PARTITION BY d, l, s ORDER BY key) AS cum FROM k), q AS (SELECT *, unnest(range(0, whole + 1)) AS epoch FROM c)"
        " SELECT doc_id, d AS domain, lang, source, epoch, n AS n_tokens FROM q WHERE epoch < whole OR cum <= rest"
    )


SQL = {"op2_lsm_dedup": OP2, "op3_suffix_decontamination": OP3, "op4_url_templates": _op4(), "op6_source_mix": _op6()}
