"""Substring deduplication by content-defined chunking.

A gear hash rolls over the bytes of a text; a chunk ends where its top bits are zero, but not before ``min_size`` bytes;
if that does not happen within ``max_size`` bytes, it ends at the smallest hash among them. Boundaries depend on the last 64 bytes only, so an insertion shifts the chunks around it and
no others. Of chunks with equal digests the one in the smallest (doc_id, position) stays; all others are removed, joined
to runs where they touch.

Chunks shorter than ``min_size`` (a text's tail, or a whole text that short) are never removed. Null or empty texts have no chunks and lose nothing;
rows sharing a doc_id are separate texts, the first by row key stays; a chunk of a row without doc_id stays only if no
other row has it; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from utilseq.llm.common import KEY, body, gear_hash, small, with_row_key
from utilseq.session import written

MIN_SIZE, MAX_SIZE, MASK_BITS = 32, 1024, 5
#: Bytes of a run of repeated chunks from which it is removed: all are.
MIN_RUN = 1
#: A digest is hot when more than one in HEAVY chunk rows carries it; its rows are dealt over SALTS keys.
HEAVY, SALTS = 1024, 64
CHUNK = "rid bigint, doc_id bigint, start int, stop int, d1 bigint, d2 bigint"
OUT = "doc_id bigint, n_bytes bigint, n_chunks bigint, n_dup_chunks bigint, n_removed bigint, spans string"


def boundaries(text: bytes, min_size: int = MIN_SIZE, max_size: int = MAX_SIZE, bits: int = MASK_BITS) -> list[int]:
    """Ends of the chunks of ``text``."""
    n = len(text)
    if not n:
        return []
    cuts: list[int] = []
    last = 0
    for at in range(0, n, 1 << 20):  # long texts in blocks, with the window before each block
        lo = max(0, at - 63)
        h = gear_hash(np.frombuffer(text, np.uint8, min(n, at + (1 << 20)) - lo, lo))
        for c in (np.flatnonzero((h >> np.uint64(64 - bits)) == 0) + lo + 1).tolist():
            if c <= at and at:
                continue
            while c - last > max_size:
                last = _forced(text, last, min_size, max_size)
                cuts.append(last)
            if c - last >= min_size:
                last = c
                cuts.append(c)
    while n - last > max_size:
        last = _forced(text, last, min_size, max_size)
        cuts.append(last)
    if last < n:
        cuts.append(n)
    return cuts


def _forced(text: bytes, last: int, min_size: int, max_size: int) -> int:
    """End of a chunk where no boundary comes in time: after the leftmost smallest hash, so that periodic text is cut at
    the same places of its period wherever it starts."""
    lo = max(0, last + min_size - 64)
    h = gear_hash(np.frombuffer(text, np.uint8, last + max_size - lo, lo))
    return last + min_size + int(np.argmin(h[last + min_size - 1 - lo :]))


def chunks(docs: DataFrame) -> DataFrame:
    """One row per chunk with a 128-bit digest in two numbers; ``docs`` has rid, doc_id, text."""

    def run(batches):
        md5 = hashlib.md5
        for b in batches:
            rid, ids, starts, stops, digests = [], [], [], [], []
            held = 0
            for r, i, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), strict=True):
                t = t.as_py()
                ends = boundaries(t)
                begins = [0, *ends[:-1]]
                rid += [r] * len(ends)
                ids += [i] * len(ends)
                starts += begins[: len(ends)]
                stops += ends
                digests += [md5(t[x:y], usedforsecurity=False).digest() for x, y in zip(begins, ends, strict=False)]
                held += len(ends)
                if held > 200_000:
                    yield _chunk_batch(rid, ids, starts, stops, digests)
                    rid, ids, starts, stops, digests, held = [], [], [], [], [], 0
            if held:
                yield _chunk_batch(rid, ids, starts, stops, digests)

    return docs.select("rid", F.col("doc_id").cast("bigint"), body(docs)).mapInArrow(run, CHUNK)


def _chunk_batch(rid, ids, starts, stops, digests) -> pa.RecordBatch:
    words = np.frombuffer(b"".join(digests), np.int64).reshape(-1, 2)
    cols = [pa.array(rid, pa.int64()), pa.array(ids, pa.int64()), pa.array(starts, pa.int32()), pa.array(stops, pa.int32()), pa.array(np.ascontiguousarray(words[:, 0])), pa.array(np.ascontiguousarray(words[:, 1]))]
    return pa.RecordBatch.from_arrays(cols, names=[c.split()[0] for c in CHUNK.split(", ")])


def repeats(docs: DataFrame, min_size: int = MIN_SIZE, heavy: int = HEAVY) -> tuple[DataFrame, DataFrame]:
    """(all chunks, repeated chunks): repeated ones are not the first of their digest and of ``min_size`` or more.

    The first of a digest is a minimum, combined before the shuffle; chunk rows then meet only digests that occur twice.
    Both grow with the corpus, so they meet by shuffle at every size. Digests that hold over one in ``heavy`` chunk rows,
    of which there are fewer than ``heavy``, are known to every task: their rows are dealt over ``SALTS`` keys by row, and
    their firsts are repeated under each.
    """
    rows = written(chunks(docs), "chunks")
    long = rows.where(F.col("stop") - F.col("start") >= min_size)
    place = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "rid", "start")  # a null id never stays over another
    firsts = written(long.groupBy("d1", "d2").agg(F.count("*").alias("n"), F.min(place).alias("first")).where("n > 1"), "first-chunks")
    many = F.col("n") * heavy > F.lit(rows.count())
    hot = firsts.where(many).select("d1", "d2", F.lit(SALTS).alias("salts"))
    salted = firsts.select("d1", "d2", "first", F.explode(F.sequence(F.lit(0), F.when(many, SALTS - 1).otherwise(0))).alias("salt"))
    salt = F.when(F.col("salts").isNull(), 0).otherwise(F.pmod(F.xxhash64("rid", "start"), F.lit(SALTS)).cast("int"))
    dealt = long.join(F.broadcast(hot), ["d1", "d2"], "left").withColumn("salt", salt)
    again = dealt.join(salted.hint("merge"), ["d1", "d2", "salt"]).where(place != F.col("first")).select("rid", "start", "stop")
    return rows, again


def _runs(pairs, min_run: int) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for a, b in sorted(pairs):
        if out and a == out[-1][1]:
            out[-1][1] = b
        else:
            out.append([a, b])
    return [(a, b) for a, b in out if b - a >= min_run]


def _cuts(again: DataFrame, min_run: int) -> DataFrame:
    """(rid, n_dup_chunks, cuts, n_removed, spans) per document with repeated chunks: runs to remove as numbers and text."""
    per_doc = again.groupBy("rid").agg(F.collect_list(F.struct("start", "stop")).alias("again"))

    def run(batches):
        for b in batches:
            rows = b.column(1).to_pylist()
            found = [_runs([(x["start"], x["stop"]) for x in v], min_run) for v in rows]
            cols = [
                b.column(0),
                pa.array([len(v) for v in rows], pa.int64()),
                pa.array([[y for s in v for y in s] for v in found], pa.list_(pa.int64())),
                pa.array([sum(y - x for x, y in v) for v in found], pa.int64()),
                pa.array([",".join(f"{x}:{y}" for x, y in v) for v in found], pa.string()),
            ]
            yield pa.RecordBatch.from_arrays(cols, names=["rid", "n_dup_chunks", "cuts", "n_removed", "spans"])

    return per_doc.mapInArrow(run, "rid bigint, n_dup_chunks bigint, cuts array<bigint>, n_removed bigint, spans string")


def report(docs: DataFrame, min_run: int = MIN_RUN) -> DataFrame:
    """Per document: bytes, chunks, repeated chunks, bytes removed and their spans ``start:end`` (end exclusive)."""
    keyed = with_row_key(docs, "doc_id", "text")
    rows, again = repeats(keyed)
    sizes = rows.groupBy("rid").agg(F.count("*").alias("n_chunks"), F.max("stop").cast("bigint").alias("n_bytes"))
    ids = keyed.select("rid", F.col("doc_id").cast("bigint").alias("doc_id"))
    out = ids.join(sizes, "rid", "left").join(_cuts(again, min_run), "rid", "left")
    counts = [F.coalesce(F.col(c), F.lit(0)).cast("bigint").alias(c) for c in ("n_bytes", "n_chunks", "n_dup_chunks", "n_removed")]
    return out.select("doc_id", *counts, F.coalesce("spans", F.lit("")).alias("spans"))


def remove(docs: DataFrame, min_run: int = MIN_RUN) -> DataFrame:
    """``docs`` with repeated runs cut out of ``text``; other columns unchanged. A run never starts or ends inside a
    character: its edges move inwards to character starts."""
    keyed = with_row_key(docs, *docs.columns, name=KEY)
    _, again = repeats(keyed.select(F.col(KEY).alias("rid"), "doc_id", "text"))
    spans = written(_cuts(again, min_run).select(F.col("rid").alias(f"{KEY}_cut"), F.col("cuts").alias(f"{KEY}_spans")), "cut-spans")
    rows = keyed.join(small(spans, F.size(f"{KEY}_spans") * 8 + 64), F.col(KEY) == F.col(f"{KEY}_cut"), "left")

    def apply(texts: pa.Array, cuts: pa.Array) -> pa.Array:
        return pa.array([t if not c else without(t, c) for t, c in zip(texts.to_pylist(), cuts.to_pylist(), strict=True)], pa.string())

    new = F.arrow_udf(apply, "string")("text", f"{KEY}_spans")
    return rows.select(*[new.alias(c) if c == "text" else F.col(f"`{c}`") for c in docs.columns])


def without(text: str | None, cuts: list[int]) -> str | None:
    if text is None:
        return None
    raw, out, last = text.encode(), [], 0
    for a, b in zip(cuts[::2], cuts[1::2], strict=True):
        while a < b and a < len(raw) and raw[a] & 0xC0 == 0x80:
            a += 1
        while b > a and b < len(raw) and raw[b] & 0xC0 == 0x80:
            b -= 1
        out.append(raw[last:a])
        last = b
    return b"".join([*out, raw[last:]]).decode()
