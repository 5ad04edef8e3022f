"""Token counts: a rollup by source, language and tokenizer version that signed deltas keep up to date.

Inserts add, deletes subtract, a revised row is a delete of its old text and an insert of the new one. Each batch is
folded into one delta row per key and committed under its batch id; a batch id that is already committed changes
nothing, so a replay after a failure is safe. Totals are the sum of committed deltas; compaction folds them into a base
that names the batches it holds, in one commit, so a stop at any point counts no batch twice.

Null text counts as empty (0 tokens, 1 document); a null source or language is a key of its own; repeated rows count
each time; an empty table commits an empty delta.
"""

from __future__ import annotations

import ast
import base64
from collections import Counter
from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from utilseq.session import scratch_path

TOKENIZERS = "/opt/tokenizers"
DELTA = "source string, lang string, tokenizer string, n_docs bigint, n_tokens bigint, n_bytes bigint"
KEYS = ("source", "lang", "tokenizer")
#: A base has the folded totals, and one row with nothing but its id for every batch they hold.
BASE = DELTA + ", batch string"
SUMS = ("n_docs", "n_tokens", "n_bytes")
#: Words of more than this many distinct pieces are kept in a worker's table before it is emptied.
CACHE = 400_000


def load_vocabulary(path: str, name: str = "byte_bpe_50k.tiktoken") -> bytes:
    """Rank file of a public tokenizer; about a megabyte, read on the driver and sent once per executor."""
    with open(f"{path}/{name}", "rb") as f:
        return f.read()


def piece_pattern(path: str) -> str:
    """The pre-tokenizer pattern published beside the vocabulary: a constant of its package, read and not run."""
    with open(f"{path}/__init__.py", encoding="utf-8") as f:
        tree = ast.parse(f.read())
    return next(ast.literal_eval(n.value) for n in tree.body if isinstance(n, ast.Assign) and n.targets[0].id == "PATTERN")


class PieceCounter:
    """Tokens of a text: pieces are independent, so a piece's count is computed once and remembered."""

    def __init__(self, ranks: bytes, pattern: str):
        import regex
        import tiktoken

        table = {base64.b64decode(a): int(b) for a, b in (line.split() for line in ranks.splitlines() if line)}
        self.encoding = tiktoken.Encoding("counter", pat_str=pattern, mergeable_ranks=table, special_tokens={})
        self.split, self.seen = regex.compile(pattern).findall, {}

    def count(self, text: str) -> int:
        n, seen = 0, self.seen
        for piece, k in Counter(self.split(text)).items():
            c = seen.get(piece)
            if c is None:
                if len(seen) >= CACHE:
                    seen.clear()
                c = len(self.encoding.encode_ordinary(piece))
                if len(piece) <= 64:
                    seen[piece] = c
            n += c * k
        return n


def delta_of(changes: DataFrame, version: str = "byte_bpe_50k", path: str = TOKENIZERS) -> DataFrame:
    """One row per key: signed sums over ``changes`` (sign +1 or -1, text, source, lang).

    Texts are counted where they are read; what a task sends on is one row per key and batch of rows.
    """
    sc = changes.sparkSession.sparkContext
    ranks, pattern = sc.broadcast(load_vocabulary(path)), piece_pattern(path)

    def run(batches):
        counter = PieceCounter(ranks.value, pattern)
        for b in batches:
            sums: dict = {}
            for sign, text, source, lang in zip(*(b.column(k).to_pylist() for k in range(4)), strict=True):
                row = sums.setdefault((source, lang), [0, 0, 0])
                row[0] += sign
                row[1] += sign * counter.count(text)
                row[2] += sign * len(text.encode())
            keys = list(sums)
            yield pa.RecordBatch.from_arrays(
                [pa.array([k[0] for k in keys], pa.string()), pa.array([k[1] for k in keys], pa.string()), pa.array([version] * len(keys), pa.string()), *[pa.array([sums[k][i] for k in keys], pa.int64()) for i in range(3)]],
                names=["source", "lang", "tokenizer", "n_docs", "n_tokens", "n_bytes"],
            )

    narrow = changes.select(F.col("sign").cast("bigint"), F.coalesce("text", F.lit("")), F.col("source").cast("string"), F.col("lang").cast("string"))
    return narrow.mapInArrow(run, DELTA).groupBy(*KEYS).agg(*[F.sum(c).alias(c) for c in ("n_docs", "n_tokens", "n_bytes")])


class TokenRollup:
    """Rollup in a folder of the shared store: committed deltas under ``deltas/batch=<id>``, folded ones under ``base``."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def _fs(self, where: str):
        jvm = self.spark._jvm
        p = jvm.org.apache.hadoop.fs.Path(where)
        return p.getFileSystem(self.spark._jsc.hadoopConfiguration()), p

    def _complete(self, folder: str) -> list[str]:
        """Names below a folder whose write was committed, in order."""
        fs, p = self._fs(f"{self.path}/{folder}")
        names = sorted(s.getPath().getName() for s in fs.listStatus(p)) if fs.exists(p) else []
        return [n for n in names if fs.exists(self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/{folder}/{n}/_SUCCESS"))]

    def _base(self) -> tuple[DataFrame | None, set[str]]:
        """The latest complete base and the batches it holds."""
        names = self._complete("base")
        if not names:
            return None, set()
        base = self.spark.read.schema(BASE).parquet(f"{self.path}/base/{names[-1]}")
        return base.where("batch is null").drop("batch"), {r["batch"] for r in base.where("batch is not null").select("batch").collect()}

    def batches(self) -> set[str]:
        """Ids of all committed batches, folded or not."""
        return {n.split("=", 1)[1] for n in self._complete("deltas")} | self._base()[1]

    def commit(self, batch_id: str, changes: DataFrame, **options) -> bool:
        """Fold ``changes`` into one delta under ``batch_id``; False, with nothing done, if it was committed before.

        The delta counts once its success marker exists; a write that died without it is overwritten by the retry.
        """
        if batch_id in self.batches():
            return False
        delta_of(changes, **options).write.mode("overwrite").parquet(f"{self.path}/deltas/batch={batch_id}")
        return True

    def _parts(self) -> tuple[DataFrame, set[str]]:
        """Rows that add up to the totals, and the batches in them."""
        base, folded = self._base()
        fresh = [n for n in self._complete("deltas") if n.split("=", 1)[1] not in folded]
        rows = [base] if base is not None else []
        rows += [self.spark.read.schema(DELTA).parquet(*[f"{self.path}/deltas/{n}" for n in fresh])] if fresh else []
        rows = rows or [self.spark.createDataFrame([], DELTA)]
        return reduce(DataFrame.unionByName, rows), folded | {n.split("=", 1)[1] for n in fresh}

    def totals(self) -> DataFrame:
        """Current totals; keys whose every count fell to zero are gone."""
        agg = self._parts()[0].groupBy(*KEYS).agg(*[F.sum(c).alias(c) for c in SUMS])
        return agg.where("n_docs <> 0 or n_tokens <> 0 or n_bytes <> 0")

    def compact(self) -> None:
        """Fold committed deltas into a new base; their ids stay known, so replays still change nothing.

        Base rows and ids are one write: before its success marker the old base and deltas count, after it the new base
        alone, and only then are the folded deltas removed.
        """
        rows, held = self._parts()
        ids = self.spark.createDataFrame([(i,) for i in sorted(held)], "batch string")
        sums = rows.groupBy(*KEYS).agg(*[F.sum(c).alias(c) for c in SUMS]).withColumn("batch", F.lit(None).cast("string"))
        fs, p = self._fs(f"{self.path}/base")
        n = len(list(fs.listStatus(p))) if fs.exists(p) else 0
        sums.unionByName(ids, allowMissingColumns=True).write.parquet(f"{self.path}/base/{n:08d}")
        for i in held:
            fs, p = self._fs(f"{self.path}/deltas/batch={i}")
            fs.delete(p, True)


def revised(old: DataFrame, new: DataFrame) -> DataFrame:
    """Changes that replace rows ``old`` by ``new`` (text, source, lang): deletes and inserts."""
    cols = ("text", "source", "lang")
    return old.select(F.lit(-1).alias("sign"), *cols).unionByName(new.select(F.lit(1).alias("sign"), *cols))


def count_documents(docs: DataFrame, **options) -> DataFrame:
    """Totals of a whole table, the way rows arrive: rows without a language are first counted under 'und'.

    The load is committed, a replay of it changes nothing, the base is folded, and a second batch revises the rows of
    'und': deleted there and inserted under null.
    """
    rollup = TokenRollup(docs.sparkSession, scratch_path(docs.sparkSession, "token-rollup"))
    rows = docs.select("text", "source", F.col("lang").cast("string").alias("lang"))
    given = rows.withColumn("lang", F.coalesce("lang", F.lit("und")))
    inserts = given.select(F.lit(1).alias("sign"), "*")
    rollup.commit("load", inserts, **options)
    rollup.commit("load", inserts, **options)
    rollup.compact()
    unknown = rows.where("lang is null")
    rollup.commit("languages", revised(unknown.withColumn("lang", F.lit("und")), unknown), **options)
    return rollup.totals()
