"""Benchmark decontamination with suffix arrays over the training words.

Each batch of training documents is a shard: its words become numbers of the benchmark's vocabulary and its suffixes are
sorted by their leading words. Every test suffix (each window of an item) is binary-searched in every shard; the range of
equal suffixes gives all verbatim matches and their places. Matches of one item whose places keep their distance extend
each other, which gives the longest verbatim matches with item, both places and length. The array of a shard is sparse: a
suffix enters it only if its first words start some test suffix, since no other can ever match.

The benchmark is sent in blocks of a fixed number of words. One block is read once over all documents; more are sent one
after another, each one's results are written and its broadcast destroyed before the next is built, so what the driver
and a task hold does not grow with the benchmark. Then results meet by document.

Words: after lower-casing A-Z, runs of digits, a-z and all non-ASCII characters. Null or empty texts have no words and no
hits; an item without words has no windows; items sharing an id are one item; an item without id hits words but is not
counted or named; repeated rows, null ids among them, each give a result; an empty benchmark contaminates nothing.
"""

from __future__ import annotations

import hashlib
from functools import reduce
from itertools import chain, repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from utilseq.llm.common import body, keep_rows, with_row_key
from utilseq.session import written

WINDOW = 10
BLOCK_WORDS = 2_000_000
SHARD_WORDS = 1_500_000
HEAD = 3
_TABLE = bytes(b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else b + 32 if 65 <= b <= 90 else 32 for b in range(256))
OUT = "doc_id bigint, n_words bigint, n_hit bigint, n_items bigint, items_sha256 string, contaminated boolean, longest_words bigint, item_ids array<string>, matches array<struct<item_id:string,doc_word:int,item_word:int,words:int>>"
#: What one block gives per document with hits: covered words as flat intervals (first, end), items, matches.
PART = "rid bigint, n_words bigint, spans array<int>, item_ids array<string>, matches array<struct<item_id:string,doc_word:int,item_word:int,words:int>>"
#: (occurrence, owner) pairs that are extended at a time.
PAIRS = 4_000_000
_MATCH = pa.list_(pa.struct([("item_id", pa.string()), ("doc_word", pa.int32()), ("item_word", pa.int32()), ("words", pa.int32())]))


def words_of(text: bytes) -> list[bytes]:
    return text.translate(_TABLE).split()


class TestSuffixes:
    """One block of the benchmark: vocabulary and the sorted distinct windows, each with its items and places in them."""

    __test__ = False

    def __init__(self, items: list[tuple[str | None, bytes]], window: int = WINDOW):
        self.window = window
        self.vocab: dict[bytes, int] = {}
        owners: dict[tuple[int, ...], list[tuple[int, int]]] = {}
        for number, (_, text) in enumerate(items):
            ids = [self.vocab.setdefault(w, len(self.vocab) + 1) for w in words_of(text)]
            for k in range(max(1, len(ids) - window + 1) if ids else 0):
                owners.setdefault(tuple(ids[k : k + window]), []).append((number, k))
        wins = sorted(owners)
        self.names = [i for i, _ in items]
        self.owner_start = np.cumsum([0, *(len(owners[w]) for w in wins)])
        pairs = np.array([p for w in wins for p in owners[w]], np.int64).reshape(-1, 2)
        self.owner_item, self.owner_place = pairs[:, 0], pairs[:, 1]
        self.lengths = np.array([len(w) for w in wins], dtype=np.int64)
        padded = np.zeros((len(wins), window), np.uint32)
        for k, w in enumerate(wins):
            padded[k, : len(w)] = w
        self.low = _keys(padded)
        top = padded.copy()
        top[np.arange(window)[None, :] >= self.lengths[:, None]] = 0xFFFFFFFF
        self.high = _keys(top)
        self.heads = {}
        for n in range(1, HEAD + 1):
            use = padded[np.minimum(self.lengths, HEAD) == n][:, :n]
            if len(use):
                self.heads[n] = np.unique(_head(use.T.astype(np.uint64)))


def _keys(rows: np.ndarray) -> np.ndarray:
    """Rows of words as byte strings whose order is the order of the rows."""
    return np.ascontiguousarray(rows.astype(">u4")).view(f"S{rows.shape[1] * 4}").ravel() if len(rows) else np.zeros(0, f"S{rows.shape[1] * 4}")


def _head(cols) -> np.ndarray:
    out = cols[0].copy()
    for c in cols[1:]:
        out = out * np.uint64(1 << 21) + c
    return out


def _member(sorted_values: np.ndarray, x: np.ndarray) -> np.ndarray:
    at = np.searchsorted(sorted_values, x)
    at[at == len(sorted_values)] = 0
    return sorted_values[at] == x


def shard_array(ids: np.ndarray, tests: TestSuffixes) -> tuple[np.ndarray, np.ndarray]:
    """Sorted suffixes (keys of leading words, positions) of a shard that can match a test suffix."""
    n = len(ids)
    padded = np.concatenate((ids, np.zeros(tests.window, ids.dtype)))
    keep = np.zeros(n, bool)
    for k, values in tests.heads.items():
        here = np.flatnonzero(padded[:n] > 0)
        code = _head([padded[here + j].astype(np.uint64) for j in range(k)])
        keep[here[_member(values, code)]] = True
    pos = np.flatnonzero(keep)
    keys = _keys(padded[pos[:, None] + np.arange(tests.window)].astype(np.uint32))
    order = np.argsort(keys, kind="stable")
    return keys[order], pos[order]


def search(keys: np.ndarray, pos: np.ndarray, tests: TestSuffixes) -> tuple[np.ndarray, np.ndarray]:
    """All occurrences (window number, position): binary search of both ends of each window's range."""
    lo, hi = np.searchsorted(keys, tests.low, "left"), np.searchsorted(keys, tests.high, "right")
    n = np.maximum(hi - lo, 0)
    win = np.repeat(np.arange(len(n)), n)
    return win, pos[np.arange(int(n.sum())) - (np.cumsum(n) - n)[win] + lo[win]] if len(win) else win


def extended(win: np.ndarray, at: np.ndarray, tests: TestSuffixes) -> np.ndarray:
    """Longest verbatim matches (item number, place in the shard, place in the item, words) from occurrences: neighbours of
    one item at one distance are one match. An item's places are those of its row in the benchmark."""
    n = tests.owner_start[win + 1] - tests.owner_start[win]
    own = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n - tests.owner_start[win], n)
    item, place, here = tests.owner_item[own], tests.owner_place[own], np.repeat(at, n)
    length = np.repeat(tests.lengths[win], n)
    order = np.lexsort((here, here - place, item))
    item, place, here, length = item[order], place[order], here[order], length[order]
    new = np.concatenate((np.ones(min(len(item), 1), bool), (item[1:] != item[:-1]) | (np.diff(here - place) != 0) | (np.diff(here) != 1)))
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(item)) - 1
    return np.stack((item[first], here[first], place[first], here[last] - here[first] + length[last]), axis=1) if len(first) else np.zeros((0, 4), np.int64)


def _shard_parts(counts: list[int], words: list[list[bytes]], tests: TestSuffixes) -> list[tuple]:
    """Per document of a shard: (covered intervals, item names, matches)."""
    n_docs, total = len(counts), sum(counts)
    start = np.concatenate(([0], np.cumsum(np.array(counts, np.int64) + 1)))  # one gap between documents ends every match
    out: list[tuple] = [((), (), ())] * n_docs
    if not len(tests.lengths):
        return out
    ids = np.zeros(total + n_docs, np.int32)
    for k, w in enumerate(words):
        ids[start[k] : start[k] + counts[k]] = np.fromiter(map(tests.vocab.get, w, repeat(0)), np.int32, counts[k])
    win, at = search(*shard_array(ids, tests), tests)
    doc = np.searchsorted(start, at, "right") - 1
    order = np.argsort(doc, kind="stable")
    win, at, doc = win[order], at[order], doc[order]
    sizes = np.cumsum(tests.owner_start[win + 1] - tests.owner_start[win]) if len(win) else np.zeros(0, np.int64)
    lo = 0
    while lo < len(doc):  # whole documents, as many as fit
        hi = int(np.searchsorted(doc, doc[lo], "right"))
        hi = max(hi, int(np.searchsorted(sizes, (sizes[lo - 1] if lo else 0) + PAIRS)))
        hi = int(np.searchsorted(doc, doc[hi - 1], "right"))
        found = extended(win[lo:hi], at[lo:hi], tests)
        owner = np.searchsorted(start, found[:, 1], "right") - 1
        for d in np.unique(owner).tolist():
            mine = found[owner == d]
            mine[:, 1] -= start[d]
            mine = mine[np.lexsort((mine[:, 0], mine[:, 2], mine[:, 1]))]
            names = sorted({tests.names[k] for k in np.unique(mine[:, 0]).tolist()} - {None})
            matches = [{"item_id": tests.names[i], "doc_word": a, "item_word": b, "words": c} for i, a, b, c in mine.tolist()]
            out[d] = (_union(zip(mine[:, 1].tolist(), (mine[:, 1] + mine[:, 3]).tolist(), strict=True)), names, matches)
        lo = hi
    return out


def _union(intervals) -> list[int]:
    """Sorted disjoint intervals as a flat list (first, end, ...)."""
    out: list[int] = []
    for a, b in sorted(intervals):
        if out and a <= out[-1]:
            out[-1] = max(out[-1], b)
        else:
            out += (a, b)
    return out


def parts(batches, tests: TestSuffixes):
    """Rows of ``PART`` for every document of Arrow batches (rid, text bytes), gathered into shards of bounded words."""
    for b in batches:
        texts, first, held, counts, words = b.column(1), 0, 0, [], []
        for k in range(len(texts)):
            w = words_of(texts[k].as_py())
            words.append(w)
            counts.append(len(w))
            held += len(w)
            if held >= SHARD_WORDS or k == len(texts) - 1:
                rows = _shard_parts(counts, words, tests)
                cols = [pa.array([r[0] for r in rows], pa.list_(pa.int32())), pa.array([r[1] for r in rows], pa.list_(pa.string())), pa.array([r[2] for r in rows], _MATCH)]
                yield pa.RecordBatch.from_arrays([b.column(0).slice(first, k + 1 - first), pa.array(counts, pa.int64()), *cols], names=["rid", "n_words", "spans", "item_ids", "matches"])
                first, held, counts, words = k + 1, 0, [], []


def _reported(b: pa.RecordBatch) -> pa.RecordBatch:
    """Rows of ``OUT`` from rows of ``PART`` whose first column is the document's id."""
    spans, names, matches = (b.column(k).to_pylist() for k in (2, 3, 4))
    covered = [_union(zip(x[::2], x[1::2], strict=True)) for x in spans]
    hits = [sum(x[1::2]) - sum(x[::2]) for x in covered]
    names = [sorted(set(x)) for x in names]
    cols = [
        b.column(0), b.column(1), pa.array(hits, pa.int64()), pa.array([len(x) for x in names], pa.int64()), pa.array([hashlib.sha256(",".join(x).encode()).hexdigest() for x in names], pa.string()),
        pa.array([h > 0 for h in hits], pa.bool_()), pa.array([max((m["words"] for m in x), default=0) for x in matches], pa.int64()), pa.array(names, pa.list_(pa.string())), pa.array(matches, _MATCH),
    ]
    return pa.RecordBatch.from_arrays(cols, names=[c.split()[0] for c in OUT.split(", ")])


def blocks_of(benchmark: DataFrame, window: int = WINDOW, block_words: int = BLOCK_WORDS):
    """The benchmark in blocks of at most about ``block_words`` words (one item is never split), built one at a time."""
    items, held = [], 0
    rows = benchmark.select(F.col("item_id").cast("string").alias("i"), body(benchmark).alias("t"))
    for r in rows.toLocalIterator():
        items.append((r["i"], bytes(r["t"])))
        held += len(items[-1][1]) // 4 + 1
        if held >= block_words:
            yield TestSuffixes(items, window)
            items, held = [], 0
    if items:
        yield TestSuffixes(items, window)


def _one_or_more(benchmark: DataFrame, window: int, block_words: int):
    """(first block, iterator of the others or None)."""
    blocks = blocks_of(benchmark, window, block_words)
    first = next(blocks, None) or TestSuffixes([], window)
    second = next(blocks, None)
    return first, None if second is None else chain([second], blocks)


def contamination(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, block_words: int = BLOCK_WORDS) -> DataFrame:
    """Per document: words, words inside matches, items matched, digest of their ids, longest verbatim match, and all
    longest verbatim matches with item, first word in document and item, and length."""
    sc = docs.sparkSession.sparkContext
    first, others = _one_or_more(benchmark, window, block_words)
    if others is None:
        sent = sc.broadcast(first)
        rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), body(docs).alias("body"))
        return rows.mapInArrow(lambda it: map(_reported, parts(it, sent.value)), OUT)
    keyed = with_row_key(docs, F.col("doc_id").cast("bigint").alias("doc_id"), body(docs).alias("body"))
    found = []
    for k, tests in enumerate(chain([first], others)):
        sent = sc.broadcast(tests)
        rows = keyed.select("rid", "body").mapInArrow(lambda it, sent=sent: parts(it, sent.value), PART)
        found.append(written(rows if not k else rows.where("size(spans) > 0"), "contamination"))
        sent.destroy()
    every = reduce(DataFrame.unionByName, found).groupBy("rid").agg(F.max("n_words").alias("n_words"), *[F.flatten(F.collect_list(c)).alias(c) for c in ("spans", "item_ids", "matches")])
    rows = keyed.select("rid", "doc_id").join(every, "rid").select("doc_id", "n_words", "spans", "item_ids", "matches")
    return rows.mapInArrow(lambda it: map(_reported, it), OUT)


def decontaminate(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, block_words: int = BLOCK_WORDS) -> DataFrame:
    """``docs`` without contaminated documents, columns unchanged. With one block, removal happens where the text is read."""
    first, others = _one_or_more(benchmark, window, block_words)
    if others is not None:
        return keep_rows(docs, lambda rows: contamination(rows, benchmark, window, block_words).select("doc_id", (~F.col("contaminated")).alias("kept")))
    sent, at = docs.sparkSession.sparkContext.broadcast(first), docs.columns.index("text")

    def keep(batches):
        for b in batches:
            ids = pa.array(range(b.num_rows), pa.int64())
            rows = pa.RecordBatch.from_arrays([ids, b.column(at).fill_null("").cast(pa.binary())], names=["rid", "body"])
            clean = [not x for out in parts([rows], sent.value) for x in out.column("spans").to_pylist()]
            yield b.filter(pa.array(clean, pa.bool_()))

    return docs.mapInArrow(keep, docs.schema)
