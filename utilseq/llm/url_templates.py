"""URL filtering by a path-template tree, in DataFrame functions only.

Per host the path's segments form a tree. A position is variable, and becomes a wildcard, where its values look like
identifiers (digits, with or without an extension, or long hexadecimal) or where a node has more than ``max_children``
different values. A branch whose share of bad labels does not differ from its parent's (one-sample z test on the
branch) merges into the parent; it stays where it differs. A template is rejected when the smoothed bad share of the
node it ends in reaches ``reject``. Explicit rules go first; the longest that fits wins.

The tree is as deep as the urls. A node that holds no more pages than ``max_children`` can widen nowhere below, so its
pages are finished at once and only busy nodes go on to the next level. Labels are a table of (page_id,
bad) rows; null labels and pages without one count for structure only. A null url or one without '://' has an empty host
and path, and the template of that host. Repeated rows each get a verdict; labels repeated for a page count once, by the
largest. An empty table gives no rows.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from utilseq.llm.common import ascii_lower, small
from utilseq.session import cut, written

MAX_CHILDREN = 24
Z2 = 6.63  # squared normal quantile of 99 %
PRIOR = 8.0
REJECT = 0.5
RULES = (("block", "net/"), ("allow", "example.net/en/"), ("block", "example.com/de/"), ("allow", "org/fr/"))
URL = r"(?s)^.*?://([^/?#]*)([^?#]*)"
VARIABLE = r"^([0-9]+([._-][A-Za-z0-9]+)?|[0-9a-fA-F-]{16,})$"


def parts(url: Column) -> tuple[Column, Column]:
    """(host, path): host lower-cased in A-Z, path up to '?' or '#'; both empty without '://'."""
    whole = F.coalesce(url, F.lit(""))
    return ascii_lower(F.regexp_extract(whole, URL, 1)), F.regexp_extract(whole, URL, 2)


def rule_of(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """(rule, verdict) of the longest rule that fits the host or a parent domain and the path's start; else nulls."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for what, text in sorted(rules, key=lambda r: (len(r[1]), r[1])):
        domain, start = text.split("/", 1)
        fits = ((host == domain) | host.endswith("." + domain)) & path.startswith("/" + start)
        rule, verdict = F.when(fits, text).otherwise(rule), F.when(fits, what).otherwise(verdict)
    return rule, verdict


def _prefixes(k: int) -> Column:
    """Prefixes of every level from the k-th on, below ``node``."""
    return F.transform(F.sequence(F.lit(k), F.size("segs")), lambda i: F.concat("node", F.lit("/"), F.array_join(F.slice("segs", k, i - (k - 1)), "/")))


def templates(urls: DataFrame, max_children: int = MAX_CHILDREN) -> DataFrame:
    """``urls`` (host, path, ...) with ``nodes``: the template's prefix of every level, from the host down to itself.

    One aggregation by (prefix, value) per level; a hot host's rows combine before they are shuffled.
    """
    raw = F.filter(F.split("path", "/"), lambda s: s != "")
    segs = F.transform(raw, lambda s: F.when(s.rlike(VARIABLE), F.lit("*")).otherwise(s))
    live = urls.select("*", segs.alias("segs"), F.array("host").alias("nodes"))
    done, k = [live.where(F.size("segs") == 0)], 0
    live = live.where(F.size("segs") > 0)
    while not live.isEmpty():
        k += 1
        at = live.withColumn("node", F.element_at("nodes", -1)).withColumn("s", F.element_at("segs", k))
        kids = at.groupBy("node", "s").agg(F.count("*").alias("n"))
        stat = kids.groupBy("node").agg(F.sum("n").alias("n"), F.count(F.when(F.col("s") != "*", 1)).alias("kids"))
        busy = cut(stat.where(F.col("n") > max_children).select(F.col("node").alias("busy"), (F.col("kids") > max_children).alias("wide")))
        rows = at.join(small(busy, F.length("busy") + 32), F.col("node") == F.col("busy"), "left")
        rest = _prefixes(k)
        step = F.concat("node", F.lit("/"), F.when(F.col("wide"), "*").otherwise(F.col("s")))
        grown = F.when(F.col("busy").isNull(), F.concat("nodes", rest)).otherwise(F.concat("nodes", F.array(step)))
        rows = written(rows.withColumn("nodes", grown).drop("node", "s", "busy", "wide"), "templates")
        done.append(rows.where(F.size("nodes") > F.size("segs")))
        live = rows.where(F.size("nodes") <= F.size("segs"))
    return reduce(DataFrame.unionByName, done).drop("segs")


def judged_templates(rows: DataFrame, labels: DataFrame, z2: float = Z2, prior: float = PRIOR, reject: float = REJECT) -> DataFrame:
    """(template, node, purity, rejected): each template with the node it merges into and that node's bad share."""
    marks = labels.select(F.col("page_id").alias("marked"), F.col("bad").cast("int").alias("bad")).where("bad is not null").groupBy("marked").agg(F.max("bad").alias("bad"))
    marked = rows.join(marks, F.col("page_id") == F.col("marked"))
    stats = cut(marked.select("bad", F.explode("nodes").alias("node")).groupBy("node").agg(F.count("*").alias("n"), F.sum("bad").alias("b")))
    whole = stats.join(rows.select(F.col("nodes")[0].alias("node")).distinct(), "node", "left_semi").agg(F.sum("n").alias("wn"), F.sum("b").alias("wb"))
    distinct = rows.groupBy("nodes").agg(F.count("*").alias("pages"))
    chain = distinct.select(F.element_at("nodes", -1).alias("template"), F.posexplode("nodes").alias("level", "node"), F.col("nodes").alias("path"))
    chain = chain.withColumn("parent", F.when(F.col("level") > 0, F.try_element_at("path", F.greatest(F.col("level"), F.lit(1))))).drop("path")
    up = stats.select(F.col("node").alias("parent"), F.col("n").alias("pn"), F.col("b").alias("pb"))
    joined = chain.join(stats, "node", "left").join(up, "parent", "left").crossJoin(F.broadcast(whole))
    base = F.when(F.coalesce("wn", F.lit(0)) > 0, F.col("wb") / F.col("wn")).otherwise(F.lit(0.0))
    p0 = (F.coalesce("pb", F.lit(0)) + prior * base) / (F.coalesce("pn", F.lit(0)) + prior)
    gap = F.col("b") / F.col("n") - p0
    differs = F.coalesce(gap * gap * F.col("n") > z2 * p0 * (1 - p0), F.lit(False))
    stays = F.when((F.col("level") == 0) | differs, F.struct("level", "node", F.coalesce("n", F.lit(0)).alias("n"), F.coalesce("b", F.lit(0)).alias("b"), base.alias("base")))
    end = joined.select("template", stays.alias("x")).groupBy("template").agg(F.max("x").alias("x"))
    purity = (F.col("x.b") + prior * F.col("x.base")) / (F.col("x.n") + prior)
    return end.select("template", F.col("x.node").alias("node"), purity.alias("purity"), (purity >= reject).alias("rejected"))


def filter_urls(pages: DataFrame, labels: DataFrame, rules=RULES, max_children: int = MAX_CHILDREN, reject: float = REJECT) -> DataFrame:
    """(page_id, host, path, rule, verdict, template, purity) for every page."""
    host, path = parts(F.col("url"))
    base = written(pages.select(F.col("page_id"), host.alias("host"), path.alias("path")), "urls")
    rows = templates(base, max_children)
    verdicts = cut(judged_templates(rows, labels, reject=reject))
    rule, fixed = rule_of(F.col("host"), F.col("path"), rules)
    learned = F.when(F.col("rejected"), "block").otherwise("allow")
    out = rows.withColumn("own", F.element_at("nodes", -1)).join(small(verdicts, F.length("template") + F.length("node") + 64), F.col("own") == F.col("template"), "left")
    return out.select("page_id", "host", "path", rule.alias("rule"), F.coalesce(fixed, learned).alias("verdict"), F.col("own").alias("template"), "purity")
