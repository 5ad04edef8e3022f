"""Mixing sources to target weights by hierarchical budgets, in DataFrame functions only.

Weights descend a domain - language - source tree. A node can use at most its documents' tokens times ``max_epochs``.
From the top, a node's budget is filled into its children by weight; a child that cannot use its share is capped and the
rest goes to its siblings. Only what all siblings together cannot use is missing one level up, where capacities are sums
of the children's: so siblings are asked before ancestors.

A leaf with budget b and t tokens takes b div t whole epochs and, from the next one, the longest prefix of documents in
that epoch's seeded order whose tokens fit the rest. The prefix ends at a cut key that is found from sums per hash bucket
and one bucket's rows, so no leaf is ever sorted in one task.

Documents without tokens are taken with the epoch's prefix they fall in (they cost nothing), unless their whole leaf has none. Null lang or source is the
leaf 'none'; null text has no tokens; repeated rows count each; a budget of zero or an empty table gives no rows.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from utilseq.llm.common import small
from utilseq.session import cut, written

WORD = r"[^\x20\x09-\x0D]+"
INT = "decimal(38,0)"


@dataclass(frozen=True)
class Targets:
    """Weights by node name; ``other`` where a name is not listed. ``share`` of all tokens is the budget, in percent."""

    domains: dict = field(default_factory=lambda: {"web": 60, "curated": 40})
    langs: dict = field(default_factory=lambda: {"en": 50, "de": 20, "fr": 20, "es": 10})
    sources: dict = field(default_factory=dict)
    other: int = 10
    share: int = 50
    max_epochs: int = 2
    seed: int = 17
    #: Domain of a source: numbered sources below ten are crawled, the others curated.
    domain_of: str = "case when try_cast(substring(source, 4) as int) < 10 then 'web' else 'curated' end"


def _weight(col: str, known: dict, other: int) -> Column:
    out = F.lit(other)
    for name, w in known.items():
        out = F.when(F.col(col) == name, w).otherwise(out)
    return out.cast(INT)


def water_fill(nodes: DataFrame, parent: list[str], name: str) -> DataFrame:
    """Give each group of siblings its ``amount``: column ``given`` from (parent..., name, weight, cap, amount).

    Siblings in the order of cap per weight are capped as long as their proportional share of what is left reaches their
    cap; the rest split what remains by weight, rounded down.
    """
    ratio = F.col("cap").cast("double") / F.col("weight").cast("double")
    by = Window.partitionBy(*parent).orderBy("ratio", name)
    rows = nodes.withColumn("ratio", ratio)
    rows = rows.withColumn("before", F.coalesce(F.sum("cap").over(by.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).cast(INT))
    rows = rows.withColumn("from_here", F.sum("weight").over(by.rowsBetween(0, Window.unboundedFollowing)).cast(INT))
    full = F.col("cap") * F.col("from_here") <= F.col("weight") * (F.col("amount") - F.col("before"))
    rows = rows.withColumn("full", full)
    whole = Window.partitionBy(*parent)
    rows = rows.withColumn("capped", F.coalesce(F.sum(F.when(F.col("full"), F.col("cap"))).over(whole), F.lit(0)).cast(INT))
    rows = rows.withColumn("open", F.coalesce(F.sum(F.when(~F.col("full"), F.col("weight"))).over(whole), F.lit(1)).cast(INT))
    given = F.when(F.col("full"), F.col("cap")).otherwise(F.expr("cast((weight * (amount - capped)) div open as decimal(38,0))"))
    return rows.withColumn("given", given.cast(INT)).drop("ratio", "before", "from_here", "full", "capped", "open")


def leaf_budgets(leaves: DataFrame, t: Targets) -> DataFrame:
    """(domain, lang, source, tokens, budget) from (domain, lang, source, tokens)."""
    cap = (F.col("tokens") * t.max_epochs).cast(INT)
    leaf = leaves.select("domain", "lang", "source", F.col("tokens").cast(INT).alias("tokens"), cap.alias("cap"))
    lang = leaf.groupBy("domain", "lang").agg(F.sum("cap").cast(INT).alias("cap"))
    domain = lang.groupBy("domain").agg(F.sum("cap").cast(INT).alias("cap"))
    total = leaf.agg(F.coalesce(F.sum("tokens"), F.lit(0)).cast(INT).alias("tokens"), F.coalesce(F.sum("cap"), F.lit(0)).cast(INT).alias("allcap"))
    goal = total.select(F.least(F.expr(f"cast((tokens * {t.share}) div 100 as decimal(38,0))"), "allcap").cast(INT).alias("amount"))
    d = water_fill(domain.crossJoin(F.broadcast(goal)).withColumn("weight", _weight("domain", t.domains, t.other)).withColumn("root", F.lit(0)), ["root"], "domain")
    d = d.select("domain", F.col("given").alias("amount"))
    ln = water_fill(lang.join(d, "domain").withColumn("weight", _weight("lang", t.langs, t.other)), ["domain"], "lang")
    ln = ln.select("domain", "lang", F.col("given").alias("amount"))
    out = water_fill(leaf.join(ln, ["domain", "lang"]).withColumn("weight", _weight("source", t.sources, t.other)), ["domain", "lang"], "source")
    return out.select("domain", "lang", "source", F.col("tokens").cast("bigint").alias("tokens"), F.col("given").cast("bigint").alias("budget"))


def with_leaf(docs: DataFrame, t: Targets) -> DataFrame:
    """``docs`` columns plus leaf_domain, leaf_lang, leaf_source and leaf_tokens."""
    domain = F.coalesce(F.expr(t.domain_of), F.lit("none"))
    return docs.select(
        *docs.columns, domain.alias("leaf_domain"), F.coalesce(F.col("lang").cast("string"), F.lit("none")).alias("leaf_lang"),
        F.coalesce(F.col("source").cast("string"), F.lit("none")).alias("leaf_source"), F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("bigint").alias("leaf_tokens"),
    )


LEAF = ["leaf_domain", "leaf_lang", "leaf_source"]


def order_key(t: Targets, epoch: Column, doc_id: Column) -> Column:
    """A document's place in an epoch: a seeded digest, then the padded id."""
    return F.md5(F.concat_ws("|", F.lit(str(t.seed)), epoch.cast("string"), F.coalesce(doc_id.cast("string"), F.lit("none"))))


def cuts(rows: DataFrame, t: Targets) -> DataFrame:
    """Per leaf with documents: epochs taken whole and the last key of the next epoch's prefix (null: no prefix).

    ``rows``: leaf columns, leaf_tokens, doc_id. Sums per leaf and bucket come first; the running sum over at most 4096
    buckets finds the one the cut falls in, and only that bucket's rows are put in order.
    """
    leaves = rows.groupBy(*LEAF).agg(F.sum("leaf_tokens").alias("tokens")).where("tokens > 0")
    named = leaves.select(F.col("leaf_domain").alias("domain"), F.col("leaf_lang").alias("lang"), F.col("leaf_source").alias("source"), "tokens")
    plan = leaf_budgets(named, t).select(F.col("domain").alias("leaf_domain"), F.col("lang").alias("leaf_lang"), F.col("source").alias("leaf_source"), "tokens", "budget")
    plan = cut(plan.select(*LEAF, "tokens", "budget", F.expr("budget div tokens").alias("whole"), F.expr("budget % tokens").alias("rest")))
    keyed = rows.join(small(plan.select(*LEAF, "whole", "rest"), 160), LEAF).withColumn("key", order_key(t, F.col("whole"), F.col("doc_id"))).withColumn("bucket", F.substring("key", 1, 3))
    sums = keyed.groupBy(*LEAF, "bucket", "rest").agg(F.sum("leaf_tokens").alias("n"))
    upto = F.sum("n").over(Window.partitionBy(*LEAF).orderBy("bucket").rowsBetween(Window.unboundedPreceding, 0))
    running = cut(sums.withColumn("upto", upto).withColumn("before", F.col("upto") - F.col("n")))
    edge = running.where("before <= rest and upto > rest").groupBy(*LEAF, "rest").agg(F.min(F.struct("bucket", "before")).alias("x")).select(*LEAF, F.col("x.bucket").alias("bucket"), F.col("x.before").alias("before"))
    inside = keyed.join(small(edge, 160), [*LEAF, "bucket"])
    place = Window.partitionBy(*LEAF, "bucket").orderBy("key").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    stop = inside.withColumn("sum", F.col("before") + F.sum("leaf_tokens").over(place)).where("sum <= rest").groupBy(*LEAF).agg(F.max("key").alias("key"))
    last = edge.select(*LEAF, F.col("bucket").alias("edge"))
    return plan.join(last, LEAF, "left").join(stop, LEAF, "left").select(*LEAF, "tokens", "budget", "whole", "rest", F.coalesce("key", "edge").alias("stop"))


def mix(docs: DataFrame, targets: Targets | None = None) -> DataFrame:
    """Chosen documents, one row per epoch they are taken in: columns of ``docs`` plus leaf_domain, n_tokens, epoch.

    ``text`` is read once for counting and once for the output; it is shuffled only if the leaves' table is too large to
    broadcast. Rows with the same doc_id stand at one place of the order and are taken or left together. Input columns
    named like an output column of this operator are replaced by it.
    """
    t = targets or Targets()
    docs = docs.drop(*LEAF, "leaf_tokens", "n_tokens", "epoch")
    rows = with_leaf(docs, t)
    counted = written(rows.select("doc_id", *LEAF, "leaf_tokens"), "leaf-tokens")
    plan = cut(cuts(counted, t)).select(*LEAF, F.col("whole").alias("leaf_whole_epochs"), F.col("stop").alias("leaf_last_key"))
    out = rows.select(*[F.col(f"`{c}`").alias(f"in_{k}") for k, c in enumerate(docs.columns)], *LEAF, "leaf_tokens", F.col("doc_id").alias("leaf_doc")).join(small(plan, F.lit(96) + F.length("leaf_domain") + F.length("leaf_lang") + F.length("leaf_source")), LEAF)
    whole = F.col("leaf_whole_epochs")
    each = out.withColumn("epoch", F.explode(F.sequence(F.lit(0).cast("bigint"), whole)))
    inside = (F.col("epoch") < whole) | (order_key(t, whole, F.col("leaf_doc")) <= F.col("leaf_last_key"))
    return each.where(inside).select(*[F.col(f"in_{k}").alias(c) for k, c in enumerate(docs.columns)], "leaf_domain", F.col("leaf_tokens").alias("n_tokens"), F.col("epoch"))
