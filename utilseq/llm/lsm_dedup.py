"""Exact deduplication through a log-structured merge index of text digests.

Tasks gather (digest, id) in a bounded memtable that combines equal digests; a full one is flushed as a run sorted by
shard and digest, with a Bloom filter per shard. Compaction merges runs level by level, ``FANOUT`` at a time, to one
entry per digest with the identifier that stays (smallest by default) and the number of rows. Digests with more than one
row are hits; the last level keeps filters of its hits per shard. A row asks the filters first: what they exclude is
alone and decided where it is read, the rest looks its digest up among the hits. Hits are compared byte by byte: texts
that differ under one digest are told apart.

Null text counts as empty; a null doc_id never stays over another; a table without rows gives none. Rows repeated with
the same doc_id are one document: all carry the same keep_id and kept.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from utilseq.llm.common import BROADCAST_BYTES
from utilseq.session import cut, scratch_path, written

SHARDS = 64
MEMTABLE = 200_000
RUN = "kind string, run string, shard int, digest binary, keep_id bigint, n bigint, filter binary"
HASHES = 5
#: Runs that one merge takes.
FANOUT = 64


def text_digest(text=None):
    """SHA-256 of the UTF-8 text as 32 bytes."""
    return F.unhex(F.sha2(F.coalesce(F.col("text") if text is None else text, F.lit("")), 256))


def _bits(digests: np.ndarray, size: int) -> np.ndarray:
    """Filter positions of digests (n x 32 bytes): double hashing on two words of the digest itself."""
    words = digests.view(np.uint64)
    k = np.arange(HASHES, dtype=np.uint64)
    return (words[:, :1] + k * (words[:, 1:2] | np.uint64(1))) % np.uint64(size)


def bloom(digests: np.ndarray) -> bytes:
    """Filter of about ten bits an entry."""
    size = max(64, len(digests) * 10 // 8 * 8)
    bits = np.zeros(size, bool)
    bits[_bits(digests, size).ravel()] = True
    return np.packbits(bits).tobytes()


def maybe(filter_: bytes, digests: np.ndarray) -> np.ndarray:
    """Which digests the filter may hold; never misses one it holds."""
    bits = np.unpackbits(np.frombuffer(filter_, np.uint8)).astype(bool)
    return bits[_bits(digests, len(bits))].all(axis=1) if len(digests) else np.zeros(0, bool)


def _matrix(digests: list[bytes]) -> np.ndarray:
    return np.frombuffer(b"".join(digests), np.uint8).reshape(-1, 32)


def _better(a, b, largest: bool):
    if a is None or b is None:
        return b if a is None else a
    return max(a, b) if largest else min(a, b)


def memtable_runs(batches, largest: bool, shards: int = SHARDS, limit: int = MEMTABLE):
    """Flushed runs of one task: entry rows sorted by (shard, digest), then one filter row per shard."""
    from pyspark import TaskContext

    task = TaskContext.get()
    table: dict[bytes, list] = {}
    flushed = 0

    def flush():
        nonlocal flushed, table
        run = f"{task.partitionId() if task else 0}-{flushed}"
        rows = sorted((int.from_bytes(d[:4], "big") % shards, d, *v) for d, v in table.items())
        flushed, table = flushed + 1, {}
        by: dict[int, list] = {}
        for r in rows:
            by.setdefault(r[0], []).append(r[1])
        out = [("entry", run, s, d, keep, n, None) for s, d, keep, n in rows]
        out += [("filter", run, s, None, None, len(d), bloom(_matrix(d))) for s, d in by.items()]
        cols = list(zip(*out, strict=True)) or [()] * 7
        kinds = [pa.string(), pa.string(), pa.int32(), pa.binary(), pa.int64(), pa.int64(), pa.binary()]
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=["kind", "run", "shard", "digest", "keep_id", "n", "filter"])

    for b in batches:
        for i, d in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
            row = table.get(d)
            if row is None:
                table[d] = [i, 1]
                if len(table) >= limit:
                    yield flush()
            else:
                row[0] = _better(row[0], i, largest)
                row[1] += 1
    if table:
        yield flush()


class LsmIndex:
    """The index in a folder of the shared store: level 0 under ``runs``, merged entries under ``level``."""

    def __init__(self, spark: SparkSession, path: str | None = None, keep: str = "min"):
        self.spark, self.largest = spark, keep == "max"
        self.path = (path or scratch_path(spark, "lsm")).rstrip("/")
        self.batches = 0

    def ingest(self, digests: DataFrame) -> None:
        """Flush (doc_id, digest) rows as sorted runs of a new batch."""
        largest = self.largest
        rows = digests.select(F.col("doc_id").cast("bigint"), "digest").mapInArrow(lambda it: memtable_runs(it, largest), RUN)
        rows.write.parquet(f"{self.path}/runs/batch={self.batches:06d}")
        self.batches += 1

    def _runs(self) -> DataFrame:
        return self.spark.read.schema(RUN).parquet(*[f"{self.path}/runs/batch={k:06d}" for k in range(self.batches)])

    def filters(self) -> DataFrame:
        """(run, shard, filter) of level 0."""
        return self._runs().where("kind = 'filter'").select("run", "shard", "filter")

    def compact(self) -> DataFrame:
        """Merge all runs: (digest, keep_id, n), one row per digest. A hot digest brings one row per memtable."""
        best = F.max("keep_id") if self.largest else F.min("keep_id")
        merged = [best.alias("keep_id"), F.sum("n").alias("n")]
        entries = self._runs().where("kind = 'entry'").select("run", "digest", "keep_id", "n")
        runs = self.filters().select("run").distinct().count()
        while runs > FANOUT:
            runs = -(-runs // FANOUT)
            group = F.pmod(F.xxhash64("run"), F.lit(runs)).cast("string").alias("run")
            entries = written(entries.groupBy(group, "digest").agg(*merged), "lsm-level")
        return written(entries.groupBy("digest").agg(*merged), "lsm-level")

    def screen(self, digests: DataFrame, entries: DataFrame) -> DataFrame:
        """``digests`` (with a column digest) plus ``maybe``: false where no entry can hold the digest, by filters.

        Filters of ``entries`` are made per shard and sent to every task if all fit the broadcast limit; otherwise every
        row may be held.
        """
        if entries.count() * 10 // 8 > BROADCAST_BYTES:
            return digests.withColumn("maybe", F.lit(True))
        shard = F.pmod(F.conv(F.hex(F.substring("digest", 1, 4)), 16, 10).cast("bigint"), F.lit(SHARDS)).cast("int")

        def made(table: pa.Table) -> pa.Table:
            found = table.column("digest").to_pylist()
            return pa.table({"shard": table.column("shard").slice(0, 1), "filter": pa.array([bloom(_matrix(found))], pa.binary())})

        filters = entries.select(shard.alias("shard"), "digest").groupBy("shard").applyInArrow(made, "shard int, filter binary")
        sent = self.spark.sparkContext.broadcast({r["shard"]: bytes(r["filter"]) for r in filters.collect()})
        at = digests.columns.index("digest")

        def ask(batches):
            for b in batches:
                d = b.column(at).to_pylist()
                of = np.array([int.from_bytes(x[:4], "big") % SHARDS for x in d], dtype=np.int64)
                ok = np.zeros(len(d), bool)
                for s in np.unique(of).tolist():
                    if s in sent.value:
                        mine = np.flatnonzero(of == s)
                        ok[mine] = maybe(sent.value[s], _matrix([d[k] for k in mine]))
                yield pa.RecordBatch.from_arrays([*b.columns, pa.array(ok)], names=[*b.schema.names, "maybe"])

        return digests.mapInArrow(ask, digests.withColumn("maybe", F.lit(True)).schema)

    def probe(self, digests: DataFrame) -> DataFrame:
        """(doc_id, digest, keep_id) of rows whose digest the index holds; filters decide first."""
        entries = self.compact()
        rows = self.screen(digests.select("doc_id", "digest"), entries).where("maybe")
        return rows.join(entries.select("digest", "keep_id"), "digest").select("doc_id", "digest", "keep_id")


def deduplicate(docs: DataFrame, keep: str = "max", digest=None) -> DataFrame:
    """(doc_id, keep_id, group_size, kept, text_sha256) for every row of ``docs``.

    Reads texts twice: once for digests, once for the byte comparison of hits. No text is shuffled except one per hit
    digest and task. ``digest`` (a function of the text column giving 32 bytes) is for tests that force collisions.
    """
    of = digest or text_digest
    spark = docs.sparkSession
    digests = written(docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), of(F.col("text")).alias("digest"), F.sha2(F.coalesce("text", F.lit("")), 256).alias("text_sha256")), "digests")
    index = LsmIndex(spark, keep=keep)
    index.ingest(digests)
    hits = written(index.compact().where("n > 1"), "lsm-hits")
    n_hits = hits.count()
    asked = written(index.screen(digests, hits), "lsm-asked")
    alone = _decide(asked.where(~F.col("maybe")).drop("maybe").withColumn("keep_id", F.lit(None).cast("bigint")).withColumn("n", F.lit(None).cast("bigint")))
    digests = asked.where("maybe").drop("maybe")
    wide = F.broadcast(hits.select("digest")) if n_hits * 64 <= BROADCAST_BYTES else hits.select("digest")
    texts = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text")).withColumn("digest", of(F.col("text")))
    # equal bytes throughout a group exactly when its smallest and largest text agree; combines before the shuffle
    compared = texts.join(wide, "digest", "left_semi").groupBy("digest").agg(F.min("text").alias("lo"), F.max("text").alias("hi"))
    clashes = cut(compared.where("lo <> hi").select("digest"))
    side = F.broadcast(hits) if n_hits * 96 <= BROADCAST_BYTES else hits
    if clashes.isEmpty():
        return alone.unionByName(_decide(digests.join(side, "digest", "left")))
    plain = _decide(digests.join(clashes, "digest", "left_anti").join(side, "digest", "left"))
    odd = texts.join(clashes, "digest", "left_semi")
    best = F.max("doc_id") if keep == "max" else F.min("doc_id")
    groups = odd.groupBy("text").agg(best.alias("keep_id"), F.count("*").alias("n"))
    return alone.unionByName(plain).unionByName(_decide(odd.join(groups, "text").withColumn("text_sha256", F.sha2("text", 256))))


def _decide(rows: DataFrame) -> DataFrame:
    alone = F.col("n").isNull()
    keep_id = F.when(alone, F.col("doc_id")).otherwise(F.col("keep_id"))
    return rows.select("doc_id", keep_id.alias("keep_id"), F.coalesce("n", F.lit(1)).cast("bigint").alias("group_size"), F.col("doc_id").eqNullSafe(keep_id).alias("kept"), "text_sha256")
