"""Toxicity by nearest labelled examples: exact TF-IDF cosine over a block-max inverted index.

The examples are a sample of labelled rows of a documented size (``fit_rows``); every word that two of them hold is
indexed, nothing is chosen by label. A word weighs (1 + log tf) x idf, with document frequencies over all documents, times
its relevance: the smoothed odds of label 1 among examples that hold it over the odds among all, at least 1. Without the
last factor a handful of telling words is lost among hundreds of others of a long text (README has the figures).

A query's neighbours are exact: common words have a row of weights over all examples and give each example its share by
one matrix product; for the others, the index keeps each word's largest weight per block of 64 examples. A block's bound
is its best share plus these. The blocks of largest bound are scored first, then all others whose bound reaches the k-th
best cosine. Votes are weighted by the
squared cosine; the share of label 1 is calibrated by isotonic regression on the sample itself, each row judged without
its own vote. A text that shares no word with any example gets the label rate of such texts, or of all.

Scores depend on texts alone; doc_id is only used to look up labels of the sample. Null texts are empty; labels that are
null or missing are not used; a null doc_id has no label and is never held out; a doc_id labelled twice counts with its
largest label; repeated rows each get a score; equal cosines go to the smaller example. With no usable label every score
is the prior, 0. An empty table gives no rows. Other columns of the inputs are never read, whatever they are called.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from utilseq.session import cut, release, written

FIT_ROWS = 4_000
NEIGHBOURS = 15
BLOCK = 64
#: Blocks scored before the k-th best cosine decides about the others.
FIRST_BLOCKS = 6
#: Examples that must hold a word, and pseudo-examples behind its relevance.
MIN_DF, SMOOTH = 2, 10.0
#: A word that more than one in so many examples holds has a full row of weights; texts scored at a time.
COMMON, BATCH = 12, 64
REJECT = 0.3
WORD = re.compile(r"[^\W\d_]+")
OUT = "doc_id bigint, held_out boolean, score double, predicted int, evidence array<bigint>"


def counted(text: str) -> Counter:
    return Counter(WORD.findall(text.lower()))


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def sample(labels: DataFrame, rows: int = FIT_ROWS, seed: int = 5) -> DataFrame:
    """(label_id, toxic): at most ``rows`` labelled rows outside the held-out part, by a seeded hash."""
    usable = labels.select(F.col("doc_id").cast("bigint").alias("label_id"), F.col("toxic").cast("int").alias("toxic")).where("label_id is not null and toxic is not null")
    kept = usable.where(~held_out(F.col("label_id"))).groupBy("label_id").agg(F.max("toxic").alias("toxic"))
    return kept.orderBy(F.xxhash64("label_id", F.lit(seed)), "label_id").limit(rows)


@dataclass
class Vocabulary:
    """Words of the sample in order, how many examples with label 0 and 1 hold each, and how many there are."""

    words: list[str]
    held: np.ndarray  # words x 2
    examples: tuple[int, int]

    def relevance(self) -> np.ndarray:
        """Smoothed odds of label 1 among a word's examples over the odds among all; at least 1."""
        q, p = self.examples
        if not p or not q:
            return np.ones(len(self.words))
        rate = p / (p + q)
        return np.maximum(1.0, (self.held[:, 1] + SMOOTH * rate) / (self.held[:, 0] + SMOOTH * (1 - rate)) * q / p)


def vocabulary(docs: DataFrame, chosen: DataFrame) -> Vocabulary:
    """Words that at least ``MIN_DF`` texts of the sample hold. ``chosen`` is bounded, so it is broadcast."""
    rows = docs.select("doc_id", "text").join(F.broadcast(chosen), F.col("doc_id") == F.col("label_id")).select("toxic", F.coalesce("text", F.lit("")).alias("text"))

    def run(batches):
        for b in batches:
            sums: dict[str, list[int]] = {}
            totals = [0, 0]
            for y, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                totals[y > 0] += 1
                for w in counted(t):
                    sums.setdefault(w, [0, 0])[y > 0] += 1
            sums[""] = totals
            yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.string()), *[pa.array([v[k] for v in sums.values()], pa.int64()) for k in (0, 1)]], names=["word", "neg", "pos"])

    sums = rows.mapInArrow(run, "word string, neg bigint, pos bigint").groupBy("word").agg(F.sum("neg").alias("neg"), F.sum("pos").alias("pos"))
    found = sorted((r["word"], r["neg"], r["pos"]) for r in sums.where(F.col("neg") + F.col("pos") >= MIN_DF).collect())
    examples = (found[0][1], found[0][2]) if found and found[0][0] == "" else (0, 0)
    found = [f for f in found if f[0]]
    return Vocabulary([f[0] for f in found], np.array([f[1:] for f in found], float).reshape(-1, 2), examples)


def vector(text: str, known: dict[str, int]) -> tuple[np.ndarray, np.ndarray]:
    """Word numbers, ascending, and their counts."""
    found = sorted((known[w], c) for w, c in counted(text).items() if w in known)
    return np.array([f for f, _ in found], np.int32), np.array([c for _, c in found], np.int32)


def vectors(docs: DataFrame, words: list[str]) -> DataFrame:
    """(doc_id, ids, tfs) for every document, from one read of the texts; vectors are arrays of int32 as bytes."""
    sent = docs.sparkSession.sparkContext.broadcast({w: k for k, w in enumerate(words)})

    def run(batches):
        known = sent.value
        for b in batches:
            rows = [vector(t, known) for t in b.column(1).to_pylist()]
            cols = [pa.array([r[k].tobytes() for r in rows], pa.binary()) for k in (0, 1)]
            yield pa.RecordBatch.from_arrays([b.column(0), *cols], names=["doc_id", "ids", "tfs"])

    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.coalesce("text", F.lit(""))).mapInArrow(run, "doc_id bigint, ids binary, tfs binary")


def document_frequencies(rows: DataFrame, words: int) -> tuple[np.ndarray, int]:
    """How many documents hold each word, and how many there are; a task sends one row per word it met."""

    def run(batches):
        df, n = np.zeros(words, np.int64), 0
        for b in batches:
            n += b.num_rows
            for ids in b.column(0):
                df[np.frombuffer(ids.as_buffer(), np.int32)] += 1
        at = np.flatnonzero(df)
        yield pa.RecordBatch.from_arrays([pa.array(np.append(at, -1)), pa.array(np.append(df[at], n))], names=["word", "n"])

    table = rows.select("ids").mapInArrow(run, "word bigint, n bigint").groupBy("word").agg(F.sum("n").alias("n")).toArrow()
    sums = dict(zip(table.column(0).to_pylist(), table.column(1).to_pylist(), strict=True))
    n = sums.pop(-1, 0)
    out = np.zeros(words)
    out[list(sums)] = list(sums.values())
    return out, n


def _spans(lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Concatenated ranges lo[k]..hi[k]-1 and, per value, its k."""
    n = hi - lo
    owner = np.repeat(np.arange(len(lo)), n)
    return np.arange(int(n.sum())) - (np.cumsum(n) - n)[owner] + lo[owner], owner


@dataclass
class Model:
    """Index of labelled examples, their labels and ids, and the calibration curve."""

    weight_of: np.ndarray  # per word: idf times relevance
    labels: np.ndarray
    ids: np.ndarray
    row: np.ndarray  # per word: its row of ``dense``, or -1
    dense: np.ndarray  # common words x examples
    entry: np.ndarray  # per word: its first block entry
    block: np.ndarray  # per entry: block number, largest weight, first posting
    top: np.ndarray
    posting: np.ndarray
    place: np.ndarray  # per posting: example, weight
    weight: np.ndarray
    prior: float
    empty: float
    curve_x: np.ndarray
    curve_y: np.ndarray

    def weights(self, ids: np.ndarray, tfs: np.ndarray) -> np.ndarray:
        w = (1 + np.log(tfs)) * self.weight_of[ids]
        return w / math.sqrt(float(w @ w))

    def shares(self, queries: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
        """What common words add to the cosine of each query (word numbers, weights) and example."""
        by = np.zeros((len(queries), len(self.dense)))
        for k, (ids, w) in enumerate(queries):
            rows = self.row[ids]
            by[k, rows[rows >= 0]] = w[rows >= 0]
        return by @ self.dense

    def neighbours(self, ids: np.ndarray, weights: np.ndarray, k: int = NEIGHBOURS, skip: int = -1, share: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """The k examples of largest cosine > 0 and the cosines; ties to the smaller number."""
        n = len(self.labels)
        if not len(ids) or not n:
            return np.zeros(0, np.int64), np.zeros(0)
        share = self.shares([(ids, weights)])[0] if share is None else share
        rare = self.row[ids] < 0
        ids, weights = ids[rare], weights[rare]
        entries, owner = _spans(self.entry[ids], self.entry[ids + 1])
        blocks, w = self.block[entries], weights[owner]
        starts = np.arange(0, n, BLOCK)
        bound = np.bincount(blocks, weights=w * self.top[entries], minlength=len(starts)) + np.maximum.reduceat(share, starts)
        order = np.argsort(-bound, kind="stable")
        best_at, best = np.zeros(0, np.int64), np.zeros(0)
        lo, hi = 0, min(FIRST_BLOCKS, len(order))
        while hi > lo:
            if hi - lo == len(order):
                use, inside = slice(None), slice(None)
            else:
                live = np.zeros(len(bound), bool)
                live[order[lo:hi]] = True
                use, inside = live[blocks], np.repeat(live, BLOCK)[:n]
            posts, of = _spans(self.posting[entries[use]], self.posting[entries[use] + 1])
            score = np.bincount(self.place[posts], weights=w[use][of] * self.weight[posts], minlength=n).astype(float)
            score[inside] += share[inside]
            if skip >= 0:
                score[skip] = 0
            at = np.flatnonzero(score > 1e-15)
            if len(at) > 4 * k:
                at = at[score[at] >= np.partition(score[at], -k)[-k] - 1e-9]
            every, places = np.concatenate((best, score[at])), np.concatenate((best_at, at))
            keep = np.lexsort((places, -np.round(every, 12)))[:k]
            best, best_at = every[keep], places[keep]
            if lo:
                break
            limit = best[-1] - 1e-9 if len(best) == k else 0.0
            lo, hi = hi, int(np.searchsorted(-bound[order], -limit, "right"))
        return best_at, best

    def vote(self, at: np.ndarray, cosine: np.ndarray) -> float:
        w = cosine * cosine
        return float((w @ self.labels[at] + 0.05 * self.prior) / (w.sum() + 0.05))

    def scores(self, texts: list[tuple[np.ndarray, np.ndarray]]) -> list[tuple[float, list[int]]]:
        """(score, up to three nearest examples) of texts given as (word numbers, counts)."""
        out: list[tuple[float, list[int]]] = [(self.empty, [])] * len(texts)
        live = [k for k, (ids, _) in enumerate(texts) if len(ids)]
        for lo in range(0, len(live), BATCH):
            some = live[lo : lo + BATCH]
            queries = [(texts[k][0], self.weights(*texts[k])) for k in some]
            for k, (ids, w), share in zip(some, queries, self.shares(queries), strict=True):
                at, cosine = self.neighbours(ids, w, share=share)
                if len(at):
                    out[k] = float(np.interp(self.vote(at, cosine), self.curve_x, self.curve_y)), [int(x) for x in self.ids[at[:3]]]
        return out


def isotonic(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pool adjacent violators: knots of a rising curve through (x, y), smoothed by one pseudo-count at each end."""
    order = np.argsort(x, kind="stable")
    pools: list[list[float]] = []
    for a, b in zip(x[order], y[order], strict=True):
        pools.append([b, 1.0, a, a])
        while len(pools) > 1 and pools[-2][0] / pools[-2][1] >= pools[-1][0] / pools[-1][1]:
            last = pools.pop()
            pools[-1] = [pools[-1][0] + last[0], pools[-1][1] + last[1], pools[-1][2], last[3]]
    xs = [v for p in pools for v in (p[2], p[3])]
    ys = [v for p in pools for v in [(p[0] + 0.1) / (p[1] + 0.2)] * 2]
    return np.array(xs), np.maximum.accumulate(np.array(ys))


def build(examples: list[tuple[int, int, np.ndarray, np.ndarray]], weight_of: np.ndarray) -> Model:
    """Model from sample rows (id, label, word numbers, counts) and the words' weights."""
    y_all = np.array([e[1] > 0 for e in examples], float)
    prior = float(y_all.mean()) if len(y_all) else 0.0
    blank = np.array([not len(e[2]) for e in examples], bool)
    empty = float((y_all[blank].sum() + prior) / (blank.sum() + 1)) if len(y_all) else 0.0
    unit = []
    for i, y, ids, tfs in examples:
        if len(ids):
            w = (1 + np.log(tfs)) * weight_of[ids]
            unit.append((int(ids[np.argmax(w)]), i, y, ids, tfs, w / math.sqrt(float(w @ w))))
    unit.sort(key=lambda e: e[:2])  # examples with the same heaviest word share blocks
    sizes = np.array([len(e[3]) for e in unit], np.int64)
    word = np.concatenate([e[3] for e in unit]).astype(np.int64) if unit else np.zeros(0, np.int64)
    weight = np.concatenate([e[5] for e in unit]) if unit else np.zeros(0)
    place = np.repeat(np.arange(len(unit)), sizes)
    order = np.argsort(word, kind="stable")
    word, weight, place = word[order], weight[order], place[order]
    blocks = max(1, -(-len(unit) // BLOCK))
    common = np.flatnonzero(np.bincount(word, minlength=len(weight_of)) * COMMON > len(unit))
    row = np.full(len(weight_of), -1)
    row[common] = np.arange(len(common))
    dense, many = np.zeros((len(common), len(unit))), row[word] >= 0
    dense[row[word[many]], place[many]] = weight[many]
    word, weight, place = word[~many], weight[~many], place[~many]
    key = word * blocks + place // BLOCK
    first = np.flatnonzero(np.concatenate((np.ones(min(len(key), 1), bool), key[1:] != key[:-1])))
    top = np.maximum.reduceat(weight, first) if len(first) else np.zeros(0)
    entry = np.searchsorted(word[first], np.arange(len(weight_of) + 1))
    y = np.array([e[2] > 0 for e in unit], float)
    ids = np.array([e[1] for e in unit], np.int64)
    model = Model(weight_of, y, ids, row, dense, entry, (key[first] % blocks), top, np.append(first, len(key)), place, weight, prior, empty, np.array([0.0, 1.0]), np.array([0.0, 1.0]))
    votes = []
    for k, e in enumerate(unit):
        at, cosine = model.neighbours(e[3], e[5], skip=k)
        votes.append(model.vote(at, cosine) if len(at) else empty)
    if unit:
        model.curve_x, model.curve_y = isotonic(np.array(votes), y)
    return model


def fit(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS) -> tuple[Model, DataFrame, list[str]]:
    """The model, vectors of all documents (kept in the shared folder) and the words. The driver gathers the bounded sample only."""
    chosen = cut(sample(labels, fit_rows))
    known = vocabulary(docs, chosen)
    rows = written(vectors(docs, known.words), "word-vectors")
    df, n = document_frequencies(rows, len(known.words))
    weight_of = (np.log((n + 1) / (df + 1)) + 1) * known.relevance()
    picked = rows.join(F.broadcast(chosen), F.col("doc_id") == F.col("label_id"))
    one = picked.groupBy("label_id", "toxic").agg(F.min(F.struct("ids", "tfs")).alias("v")).select("label_id", "toxic", "v.ids", "v.tfs").toArrow().to_pylist()
    release(docs.sparkSession)
    examples = [(r["label_id"], r["toxic"], np.frombuffer(r["ids"], np.int32), np.frombuffer(r["tfs"], np.int32)) for r in one]
    return build(examples, weight_of), rows, known.words


class _Remembered:
    """Scores of texts, those met lately from memory."""

    def __init__(self, model: Model, most: int = 20_000):
        self.model, self.most, self.seen = model, most, {}

    def __call__(self, texts: list[tuple[bytes, bytes]]) -> list[tuple[float, list[int]]]:
        """``texts``: word numbers and counts as bytes."""
        keys = [hashlib.md5(b"|".join(t), usedforsecurity=False).digest() for t in texts]
        fresh = {k: t for k, t in zip(keys, texts, strict=True) if k not in self.seen}
        got = self.model.scores([tuple(np.frombuffer(x, np.int32) for x in t) for t in fresh.values()])
        out = self.seen | dict(zip(fresh, got, strict=True)) if len(fresh) < len(keys) else dict(zip(fresh, got, strict=True))
        if len(self.seen) >= self.most:
            self.seen.clear()
        self.seen.update(zip(fresh, got, strict=True))
        return [out[k] for k in keys]


def score(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS) -> DataFrame:
    """(doc_id, held_out, score, predicted, evidence) for every row; evidence names up to three nearest examples."""
    model, rows, _ = fit(docs, labels, fit_rows)
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        judge = _Remembered(sent.value)
        for b in batches:
            got = judge(list(zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True)))
            s = [g[0] for g in got]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(s, pa.float64()), pa.array([int(x >= REJECT) for x in s], pa.int32()), pa.array([g[1] for g in got], pa.list_(pa.int64()))], names=["doc_id", "score", "predicted", "evidence"])

    out = rows.mapInArrow(run, "doc_id bigint, score double, predicted int, evidence array<bigint>")
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", "predicted", "evidence")


def drop_toxic(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS) -> DataFrame:
    """``docs`` without texts scored at or above the limit, columns unchanged; texts are judged where they are read."""
    model, _, words = fit(docs, labels, fit_rows)
    sent = docs.sparkSession.sparkContext.broadcast((model, {w: k for k, w in enumerate(words)}))
    at = docs.columns.index("text")

    def keep(batches):
        model, known = sent.value
        judge = _Remembered(model)
        for b in batches:
            texts = [tuple(v.tobytes() for v in vector(t or "", known)) for t in b.column(at).to_pylist()]
            ok = [s < REJECT for s, _ in judge(texts)]
            yield b.filter(pa.array(ok, pa.bool_()))

    return docs.mapInArrow(keep, docs.schema)
