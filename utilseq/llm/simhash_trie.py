"""SimHash near-duplicates by a binary trie joined with itself.

Fingerprints: words between ASCII white space after lower-casing A-Z, shingles of four words with repeats (fewer words:
the whole sequence), XXH64 (seed 42) of each; a bit is set if it is set in more than half of the shingles. No words:
fingerprint zero, linked like any other. Fingerprints link at up to ``bits`` differing bits.

The join walks pairs of trie nodes together, adds up differing bits on the way and drops a pair whose errors exceed the
budget. Two tries are walked: by pigeonhole, two linked fingerprints differ in at most half of the budget in one half of
the bits, so one trie starts with the upper half and allows bits//2 errors there, the other with the lower half and
allows (bits-1)//2. Node pairs below a common prefix length are dealt to tasks, hot ones after a split at longer prefixes. A task reports a spanning forest of its
links, never all pairs: pairs of nodes already in one component are skipped, and nodes whose remaining bits fit the
remaining budget are linked whole.

Null text is empty. A null doc_id is never a component's name unless all its rows have none. Repeated rows share a
component; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from fractions import Fraction
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from utilseq.llm.common import HELD_EDGES, body, components, small
from utilseq.session import cut, release, written

#: Distinct fingerprints that a node pair's side may hold on average.
NODE = 65_536
#: Keys of a node pair beyond which it is split, and by how many bits at a time.
HOT, STEP = 1_048_576, 6
CHUNK = 150_000
LEAF = 6


def fingerprint(text: bytes, words: int = 4) -> int:
    """Fingerprint of one UTF-8 text as an unsigned 64-bit number."""
    from xxhash import xxh64_intdigest

    tokens = text.lower().split()
    if not tokens:
        return 0
    joined = b" ".join(tokens)
    if len(tokens) <= words:
        return xxh64_intdigest(joined, 42)
    ends = np.cumsum(np.fromiter(map(len, tokens), np.int64, len(tokens)) + 1) - 1
    starts = np.concatenate(([0], ends[: -words] + 1)).tolist()
    hashes = np.fromiter([xxh64_intdigest(joined[a:b], 42) for a, b in zip(starts, ends[words - 1 :].tolist(), strict=True)], np.uint64, len(starts))
    n, total = len(hashes), np.zeros(64, np.int64)
    for lo in range(0, n, 65_536):
        block = hashes[lo : lo + 65_536]
        total += np.unpackbits(block.byteswap().view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * total > n).tobytes(), "big")


def fingerprints(docs: DataFrame, words: int = 4) -> DataFrame:
    """(doc_id, fp) with fp as a signed 64-bit number."""

    def run(batches):
        for b in batches:
            fps = np.array([fingerprint(t, words) for t in b.column(1).to_pylist()], dtype=np.uint64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fps.view(np.int64))], names=["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("bigint"), body(docs)).mapInArrow(run, "doc_id bigint, fp bigint")


class Forest:
    """Components of array positions under links, by hooking to the smaller root and jumping pointers."""

    def __init__(self, n: int):
        self.root = np.arange(n)
        self.links: list[tuple[np.ndarray, np.ndarray]] = []
        self.stale = True

    def add(self, a: np.ndarray, b: np.ndarray) -> None:
        root = self.root
        while True:
            ra, rb = root[a], root[b]
            apart = ra != rb
            if not apart.any():
                return
            a, b, hi, lo = a[apart], b[apart], np.maximum(ra, rb)[apart], np.minimum(ra, rb)[apart]
            _, first = np.unique(hi, return_index=True)  # one hook per root and round keeps the links a forest
            self.links.append((a[first], b[first]))
            root[hi[first]] = lo[first]
            while True:
                up = root[root]
                if (up == root).all():
                    break
                root[:] = up
            self.stale = True

    def changes(self) -> np.ndarray:
        if self.stale:
            self.change = np.concatenate(([0], np.cumsum(self.root[1:] != self.root[:-1])))
            self.stale = False
        return self.change

    def same(self, alo, ahi, blo, bhi) -> np.ndarray:
        """Ranges that already lie in one component together."""
        c = self.changes()
        return (c[ahi - 1] == c[alo]) & (c[bhi - 1] == c[blo]) & (self.root[alo] == self.root[blo])


def _halves(keys, lo, hi, depth):
    """Where each node's range splits on the bit below ``depth``."""
    shift = np.uint64(64 - depth)
    prefix = (keys[lo] >> shift) << shift if depth else np.zeros(len(lo), np.uint64)
    return np.clip(np.searchsorted(keys, prefix | np.uint64(1 << (63 - depth))), lo, hi)


def trie_links(keys: np.ndarray, bits: int, start: list[tuple[int, int, int, int, int]], depth: int, half: int, turn: int = 32, bottom: int = 64, close=None, forest: Forest | None = None) -> list[tuple[np.ndarray, np.ndarray]]:
    """Spanning links between sorted ``keys`` at up to ``bits`` differing bits, from node pairs ``start`` (ranges and
    errors so far) at ``depth``; the first ``turn`` bits allow ``half`` errors, bits below ``bottom`` are zero.

    Without ``close`` keys are distinct and near keys are links. With it keys may repeat, and of the pairs (i, j) of
    array positions only those link that ``close(i, j)`` returns, best first; pairs that are in one component already are
    not asked for. A ``forest`` given is grown, so that its links count from the start.
    """
    forest = Forest(len(keys)) if forest is None else forest
    stack = [(depth, np.array(start, dtype=np.int64).reshape(-1, 5))]
    while stack:
        d, f = stack.pop()
        if len(f) > CHUNK:
            stack += [(d, f[k : k + CHUNK]) for k in range(0, len(f), CHUNK)]
            continue
        alo, ahi, blo, bhi, err = f.T
        live = (ahi > alo) & (bhi > blo) & (err <= (half if d <= turn else bits)) & ~((alo == blo) & (ahi - alo < 2))
        f = f[live]
        if len(f):
            f = f[~forest.same(*f[:, :4].T)]
        if not len(f):
            continue
        alo, ahi, blo, bhi, err = f.T
        whole = 64 - d <= bits - err if d >= turn and close is None else np.zeros(len(f), bool)
        for a0, a1, b0, b1 in f[whole][:, :4]:
            at = np.concatenate((np.arange(a0, a1), np.arange(b0, b1)))
            forest.add(np.full(len(at) - 1, at[0]), at[1:])
        leaf = ~whole & ((ahi - alo) * (bhi - blo) <= LEAF * LEAF)
        if d == bottom and close is not None:
            for pair in f[~leaf][:, :4]:
                _pivots(forest, *pair, close)
            f, leaf, whole = f[leaf], leaf[leaf], whole[leaf]
            alo, ahi, blo, bhi, err = f.T
        if leaf.any():
            a0, na, b0, nb = alo[leaf], (ahi - alo)[leaf], blo[leaf], (bhi - blo)[leaf]
            n = na * nb
            owner = np.repeat(np.arange(len(n)), n)
            k = np.arange(int(n.sum())) - (np.cumsum(n) - n)[owner]
            i, j = a0[owner] + k // nb[owner], b0[owner] + k % nb[owner]
            near = (i != j) & (np.bitwise_count(keys[i] ^ keys[j]) <= bits)
            i, j = i[near], j[near]
            if close is not None and len(i):
                i, j = close(i, j)
            forest.add(i, j)
        f = f[~whole & ~leaf]
        if not len(f):
            continue
        alo, ahi, blo, bhi, err = f.T
        am, bm, own = _halves(keys, alo, ahi, d), _halves(keys, blo, bhi, d), alo == blo
        grown = [np.stack(x, axis=1) for x in ((alo, am, blo, bm, err), (am, ahi, bm, bhi, err), (alo, am, bm, bhi, err + 1), (am, ahi, blo, bm, err + 1))]
        grown[3] = grown[3][~own]
        stack.append((d + 1, np.concatenate(grown)))
    return forest.links


def _pivots(forest: Forest, a0: int, a1: int, b0: int, b1: int, close) -> None:
    """Link two ranges of candidates: one row after the other meets those not yet in its component, until all are."""
    other = np.arange(b0, b1)
    for i in range(a0, a1):
        j = other[forest.root[other] != forest.root[i]]
        if not len(j):
            if forest.same(*(np.array([x]) for x in (a0, a1, b0, b1)))[0]:
                return
            continue
        forest.add(*close(np.full(len(j), i), j))


def _masks(width: int, errors: int) -> list[int]:
    return [m for m in range(1 << width) if m.bit_count() <= errors]


def _split(rows: DataFrame, width: int, budgets: dict[int, int], limit: int) -> list[DataFrame]:
    """``rows`` (trie, width, lo, hi, key) of node pairs, those of more than ``limit`` keys taken to longer prefixes.

    A pair's children are the pairs of their nodes ``STEP`` bits further down whose errors stay within the trie's budget,
    so a hot prefix spreads over many tasks and no link is lost. The budgets hold for the first 32 bits; there it ends.
    """
    group, calm = ["trie", "lo", "hi"], []
    own_errors = F.bit_count(F.col("lo").bitwiseXOR(F.col("hi")))
    while width < 32:
        hot = cut(rows.groupBy(*group).agg(F.count("*").alias("n")).where(F.col("n") > limit).select(*group))
        held = hot.count()
        if not held:
            break
        hot, step = small(hot, 48, held), min(STEP, 32 - width)
        calm.append(rows.join(hot, group, "left_anti"))
        width += step
        spare = F.coalesce(*[F.when(F.col("trie") == t, F.lit(n)) for t, n in budgets.items()]) - own_errors
        choices = [F.when(spare == k, F.array(*[F.lit(m).cast("bigint") for m in _masks(step, k)])) for k in range(max(budgets.values()) + 1)]
        own = F.shiftrightunsigned("key", 64 - width)
        other = own.bitwiseXOR(F.shiftleft(F.col("lo").bitwiseXOR(F.col("hi")), step)).bitwiseXOR(F.col("mask"))
        grown = rows.join(hot, group, "left_semi").withColumn("mask", F.explode(F.coalesce(*choices)))
        rows = cut(grown.select("trie", F.lit(width).alias("width"), F.least(own, other).alias("lo"), F.greatest(own, other).alias("hi"), "key"))
    return [*calm, rows]


def links(fps: DataFrame, bits: int = 4, n: int | None = None, limit: int = HOT) -> DataFrame:
    """Edges (a, b) between distinct fingerprints (column fp) that span every component of the link graph.

    Node pairs of more than ``limit`` keys are split further down the tries before any task walks them.
    """
    n = fps.count() if n is None else n
    width = min(14, max(5, (max(n, 1) // NODE).bit_length()))
    budgets = {trie: half for trie, half in ((0, bits // 2), (1, (bits - 1) // 2)) if half >= 0}
    parts = []
    for trie, half in budgets.items():
        key = F.col("fp") if trie == 0 else F.shiftleft("fp", 32).bitwiseOR(F.shiftrightunsigned("fp", 32))
        masks = F.array(*[F.lit(m).cast("bigint") for m in _masks(width, half)])
        rows = fps.select(key.alias("key")).select("key", F.shiftrightunsigned("key", 64 - width).alias("head"), F.explode(masks).alias("mask"))
        other = F.col("head").bitwiseXOR(F.col("mask"))
        parts.append(rows.select(F.lit(trie).alias("trie"), F.lit(width).alias("width"), F.least("head", other).alias("lo"), F.greatest("head", other).alias("hi"), "key"))
    both = reduce(DataFrame.unionByName, parts)
    if n > limit:  # no pair can hold more than all keys
        both = reduce(DataFrame.unionByName, _split(both, width, budgets, limit))

    def join(table: pa.Table) -> pa.Table:
        trie, width, lo, hi = (table.column(c)[0].as_py() for c in ("trie", "width", "lo", "hi"))
        keys = np.sort(table.column("key").to_numpy().view(np.uint64))
        cut_at = len(keys) if lo == hi else int(np.searchsorted(keys, np.uint64(hi << (64 - width))))
        start = (0, cut_at, 0, cut_at, 0) if lo == hi else (0, cut_at, cut_at, len(keys), (lo ^ hi).bit_count())
        found = trie_links(keys, bits, [start], width, budgets[trie])
        a, b = (np.concatenate([keys[x[k]] for x in found]) if found else np.zeros(0, np.uint64) for k in (0, 1))
        if trie:
            a, b = ((x << np.uint64(32)) | (x >> np.uint64(32)) for x in (a, b))
        return pa.table({"a": a.view(np.int64), "b": b.view(np.int64)})

    return both.groupBy("trie", "width", "lo", "hi").applyInArrow(join, "a bigint, b bigint")


def near_duplicates(docs: DataFrame, bits: int = 4, words: int = 4) -> DataFrame:
    """(doc_id, fingerprint, component_id) for every row: component_id is the smallest doc_id reachable over links."""
    fps = written(fingerprints(docs, words), "fingerprints")
    nodes = cut(fps.groupBy("fp").agg(F.min("doc_id").alias("first")))
    roots = components(cut(links(nodes.select("fp"), bits, nodes.count())))
    named = nodes.join(roots, F.col("fp") == F.col("node"), "left").withColumn("root", F.coalesce("root", "fp"))
    names = named.groupBy("root").agg(F.min("first").alias("component_id"))
    lookup = cut(named.join(small(cut(names), 32), "root").select("fp", "component_id"))
    text = F.lower(F.lpad(F.hex("fp"), 16, "0"))
    return fps.join(small(lookup, 32), "fp").select("doc_id", text.alias("fingerprint"), F.coalesce("component_id", "doc_id").alias("component_id"))


#: Documents among which common shingles are looked for, in how many of these one counts as common, and how many are kept.
SAMPLE, COMMON, HELD = 20_000, 3, 200_000
#: Texts whose shingle sets a task holds at a time.
TEXTS = 500
#: Prefix shingles that a task groups, and pairs that it makes at a time.
TASK, BLOCK = 500_000, 500_000
#: Rounds of the search: documents whose scrambled id ends in so many zero bits meet the others, if a group is large enough.
ROUNDS = (8, 4, 0)
#: Bits of a set's signature, and rows of a shingle from which pairs are first told apart by it.
SIGNATURE, CROWD = 1024, 32


def slices(batches):
    """The same rows, at most ``TEXTS`` texts at a time: their shingles are many times what a batch holds."""
    for b in batches:
        for k in range(0, b.num_rows, TEXTS):
            yield b.slice(k, TEXTS)


def shingle_set(text: bytes, words: int = 5) -> np.ndarray:
    """Sorted digests of a text's distinct shingles of ``words`` words (fewer words: the whole sequence; none: empty)."""
    from xxhash import xxh64_intdigest

    tokens = text.lower().split()
    if not tokens:
        return np.zeros(0, np.uint64)
    joined = b" ".join(tokens)
    if len(tokens) <= words:
        return np.array([xxh64_intdigest(joined, 42)], np.uint64)
    ends = np.cumsum(np.fromiter(map(len, tokens), np.int64, len(tokens)) + 1) - 1
    starts = np.concatenate(([0], ends[:-words] + 1)).tolist()
    return np.unique(np.fromiter((xxh64_intdigest(joined[a:b], 42) for a, b in zip(starts, ends[words - 1 :].tolist(), strict=True)), np.uint64, len(starts)))


def common_shingles(docs: DataFrame, words: int = 5) -> np.ndarray:
    """Digests of shingles that several documents of a sample hold, from the rarest to the most common.

    They only set the order in which a set's shingles are taken; any order finds the same pairs.
    """
    step = max(1, docs.count() // SAMPLE)

    def run(batches):
        for b in slices(batches):
            held = [shingle_set(t, words) for t in b.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(held).view(np.int64))], names=["token"])

    seen = docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(step)) == 0).select(body(docs).alias("body")).mapInArrow(run, "token bigint")
    often = seen.groupBy("token").agg(F.count("*").alias("n")).where(F.col("n") >= COMMON).orderBy(F.desc("n"), "token").limit(HELD)
    return often.select("token").toArrow().column(0).to_numpy()[::-1].view(np.uint64)  # no rows of Python objects on the driver


def signature(hashes: np.ndarray) -> bytes:
    """Parity of the set's hashes in ``SIGNATURE`` bins. Two sets differ in at least as many shingles as their signatures
    do in bits."""
    counts = np.bincount((hashes >> np.uint64(64 - SIGNATURE.bit_length() + 1)).astype(np.int64), minlength=SIGNATURE)
    return np.packbits(counts & 1).tobytes()


def set_prefixes(docs: DataFrame, ratio: Fraction, common: np.ndarray, words: int = 5) -> DataFrame:
    """(doc_id, n, d1, d2, prefix, sig): size, digest and signature of the shingle set, and as many of its first shingles
    as it takes.

    All sets are put in one order, ``common`` shingles last. A set similar to another of n shingles lacks at most
    n - ceil(ratio * n) of these, so both hold one of the first n - ceil(ratio * n) + 1 among their own first.
    """
    order = np.argsort(common, kind="stable")
    known = common[order]

    def first(hashes: np.ndarray) -> np.ndarray:
        n = len(hashes)
        if not n:
            return hashes
        if len(known):
            at = np.minimum(np.searchsorted(known, hashes), len(known) - 1)
            hashes = hashes[np.argsort(np.where(known[at] == hashes, order[at] + 1, 0), kind="stable")]
        return hashes[: n + (-ratio.numerator * n // ratio.denominator) + 1]

    def run(batches):
        for b in slices(batches):
            sets = [shingle_set(t, words) for t in b.column(1).to_pylist()]
            digests = np.frombuffer(b"".join(hashlib.md5(s.tobytes(), usedforsecurity=False).digest() for s in sets), np.int64).reshape(-1, 2)
            cols = [b.column(0), pa.array([len(s) for s in sets], pa.int32()), *(pa.array(np.ascontiguousarray(digests[:, k])) for k in (0, 1))]
            prefixes = pa.array([first(s).view(np.int64) for s in sets], pa.list_(pa.int64()))
            sigs = pa.array([signature(s) for s in sets], pa.binary())
            yield pa.RecordBatch.from_arrays([*cols, prefixes, sigs], names=["doc_id", "n", "d1", "d2", "prefix", "sig"])

    return docs.select(F.col("doc_id").cast("bigint"), body(docs)).mapInArrow(run, "doc_id bigint, n int, d1 bigint, d2 bigint, prefix array<bigint>, sig binary")


def _columns(batches, *names: str) -> list[np.ndarray]:
    held = list(batches)
    table = pa.Table.from_batches(held) if held else None
    return [np.concatenate([c.to_numpy() for c in table.column(k).chunks]) if table else np.zeros(0, np.int64) for k in names]


def _signatures(batches) -> tuple[np.ndarray, np.ndarray]:
    """Per row the number of its signature (-1: none), and the signatures as words."""
    cols = [b.column(b.schema.get_field_index("sig")) for b in batches]
    given = np.concatenate([c.is_valid().to_numpy(zero_copy_only=False) for c in cols])
    raw = b"".join(x.as_buffer().to_pybytes() for c in cols for x in c if x.is_valid)
    return np.where(given, np.cumsum(given) - 1, -1), np.frombuffer(raw, np.uint64).reshape(-1, SIGNATURE // 64)


def _groups(token: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and end of the group of every row of sorted ``token``."""
    starts = np.flatnonzero(np.concatenate(([True], token[1:] != token[:-1])))
    size = np.diff(np.append(starts, len(token)))
    return np.repeat(starts, size), np.repeat(starts + size, size)


def shared_tokens(rows: DataFrame, parts: int) -> DataFrame:
    """The ``rows`` (token, id, n) whose token occurs more than once, with its number of rows as ``held``."""

    def run(batches):
        token, ids, n = _columns(batches, "token", "id", "n")
        if not len(token):
            return
        order = np.argsort(token, kind="stable")
        token, ids, n = token[order], ids[order], n[order]
        lo, hi = _groups(token)
        at = np.flatnonzero(hi - lo > 1)
        for k in range(0, len(at), BLOCK):
            x = at[k : k + BLOCK]
            yield pa.RecordBatch.from_arrays([pa.array(v) for v in (token[x], ids[x], n[x].astype(np.int32), (hi - lo)[x])], names=["token", "id", "n", "held"])

    return rows.repartition(parts, "token").mapInArrow(run, "token bigint, id bigint, n int, held bigint")


def asked_pairs(shared: DataFrame, parts: int, ratio: Fraction, zeros: int, before: int) -> DataFrame:
    """(a, b, na, nb) for every prefix token that two documents of ``shared`` (token, id, n, root, sig) hold, one of them a
    pivot.

    A pivot's scrambled id ends in ``zeros`` zero bits; those that end in ``before`` have met all others already. Documents
    of one root are not paired, nor are sets too different in size to be similar, nor, where both carry a signature, sets
    whose signatures differ in more bits than similar sets can differ in shingles.
    """
    num, den = ratio.numerator, ratio.denominator

    def run(batches):
        from utilseq.llm.common import mix

        held = [b for b in batches if b.num_rows]
        token, ids, n, root = _columns(held, "token", "id", "n", "root")
        if not len(token):
            return
        known, sigs = _signatures(held)
        order = np.lexsort((root, token))
        token, ids, n, root, known = token[order], ids[order], n[order].astype(np.int64), root[order], known[order]
        low = mix(ids.view(np.uint64) + np.uint64(0x9E3779B97F4A7C15))
        rank = np.where(low & np.uint64((1 << before) - 1) == 0, 0, np.where(low & np.uint64((1 << zeros) - 1) == 0, 1, 2)) if before else np.where(low & np.uint64((1 << zeros) - 1) == 0, 1, 2)
        lo, hi = _groups(token)
        fresh = np.concatenate(([True], (root[1:] != root[:-1]) | (token[1:] != token[:-1])))
        own = np.flatnonzero(fresh)
        width = np.diff(np.append(own, len(token)))
        own_lo, own_hi = np.repeat(own, width), np.repeat(own + width, width)
        pivots = np.flatnonzero((rank == 1) & (hi - lo > own_hi - own_lo))
        meets = (hi - lo - (own_hi - own_lo))[pivots]
        ends = np.cumsum(meets)
        k = 0
        while k < len(pivots):
            stop = max(k + 1, int(np.searchsorted(ends, (ends[k - 1] if k else 0) + BLOCK, "right")))
            x, m = pivots[k:stop], meets[k:stop]
            i = np.repeat(x, m)
            j = lo[i] + np.arange(len(i)) - np.repeat(np.cumsum(m) - m, m)
            j = np.where(j >= own_lo[i], j + (own_hi - own_lo)[i], j)
            later = (rank[j] == 2) | ((rank[j] == 1) & (ids[j] > ids[i]))
            near = later & (np.minimum(n[i], n[j]) * den >= np.maximum(n[i], n[j]) * num)
            i, j = i[near], j[near]
            told = (known[i] >= 0) & (known[j] >= 0)
            if told.any():
                apart = np.bitwise_count(sigs[known[i[told]]] ^ sigs[known[j[told]]]).sum(axis=1, dtype=np.int64)
                told[told] = apart * (den + num) > (n[i[told]] + n[j[told]]) * (den - num)
                i, j = i[~told], j[~told]
            swap = ids[i] > ids[j]
            i, j = np.where(swap, j, i), np.where(swap, i, j)
            if len(i):
                yield pa.RecordBatch.from_arrays([pa.array(v) for v in (ids[i], ids[j], n[i], n[j])], names=["a", "b", "na", "nb"])
            k = stop

    return shared.repartition(parts, "token").mapInArrow(run, "a bigint, b bigint, na bigint, nb bigint")


def likely(pairs: DataFrame, ratio: Fraction) -> DataFrame:
    """Pairs (a, b) that share prefix tokens enough to be similar: beyond its prefix a set has ceil(ratio * n) - 1 shingles."""
    num, den = ratio.numerator, ratio.denominator
    needed = F.expr(f"({num} * (na + nb) + {num + den - 1}) div {num + den}")
    beyond = F.expr(f"({num} * greatest(na, nb) + {den - 1}) div {den} - 1")
    return pairs.groupBy("a", "b", "na", "nb").agg(F.count("*").alias("both")).where(F.col("both") >= needed - beyond).select("a", "b")


def similar_enough(edges: DataFrame, docs: DataFrame, similarity: float, words: int) -> DataFrame:
    """The ``edges`` (a, b) whose documents' shingle sets have a Jaccard similarity of ``similarity`` or more."""
    ratio = Fraction(str(similarity))

    def run(batches):
        for b in slices(batches):
            sets = [shingle_set(t, words).view(np.int64) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(sets, pa.list_(pa.int64()))], names=["id", "shingles"])

    asked = edges.select(F.explode(F.array("a", "b")).alias("id")).distinct()
    texts = docs.select(F.col("doc_id").cast("bigint").alias("id"), body(docs).alias("body")).join(small(cut(asked), 32), "id", "left_semi")
    sets = written(texts.mapInArrow(run, "id bigint, shingles array<bigint>"), "shingle-sets")
    left, right = (sets.select(F.col("id").alias(k), F.col("shingles").alias(f"{k}_set")) for k in ("a", "b"))
    both = F.size(F.array_intersect("a_set", "b_set"))
    shared = edges.join(left, "a").join(right, "b").select("a", "b", both.alias("both"), (F.size("a_set") + F.size("b_set") - both).alias("either"))
    return shared.where(F.col("both") * ratio.denominator >= F.col("either") * ratio.numerator).select("a", "b")


def trie_edges(docs: DataFrame, ids: DataFrame, bits: int = 4) -> DataFrame:
    """Edges (a, b) between documents of ``ids`` (doc_id) that the joined tries link: equal fingerprints meet the first of
    them, linked fingerprints by their first documents. They span every component at ``bits`` differing bits."""
    fps = written(fingerprints(docs).join(small(ids.select("doc_id"), 32), "doc_id", "left_semi"), "near-fingerprints")
    nodes = cut(fps.groupBy("fp").agg(F.min("doc_id").alias("first"), F.count("*").alias("k")))
    same = fps.join(small(cut(nodes.where("k > 1")), 32), "fp").where("doc_id <> first").select(F.col("first").alias("a"), F.col("doc_id").alias("b"))
    left, right = (small(nodes.select(F.col("fp").alias(fp), F.col("first").alias(i)), 32) for fp, i in (("a", "i"), ("b", "j")))
    linked = cut(links(nodes.select("fp"), bits, nodes.count())).join(left, "a").join(right, "b")
    return same.unionByName(linked.select(F.least("i", "j").alias("a"), F.greatest("i", "j").alias("b")))


def similar_documents(docs: DataFrame, similarity: float = 0.8, words: int = 5) -> DataFrame:
    """(doc_id, component_id): groups of documents whose shingle sets are similar, by the smallest doc_id.

    ``doc_id`` must be unique. The joined fingerprint tries give the first links, and those whose shingle sets are similar
    join documents. No other similar pair is lost: every two documents that share a prefix token are compared on their
    whole shingle sets, unless verified links have joined them or their sizes or prefixes exclude it. A few pivots meet
    the others first, so that large groups need no pairs. Texts without words are one group.
    """
    ratio = Fraction(str(similarity))
    sets = written(set_prefixes(docs, ratio, common_shingles(docs, words), words), "set-prefixes")
    same = sets.groupBy("d1", "d2").agg(F.count("*").alias("k"), F.min("doc_id").alias("first")).where("k > 1")
    copies = cut(sets.join(same, ["d1", "d2"]).where("doc_id <> first").select("doc_id", "first"))
    single = sets.where("n > 0").join(small(copies.select("doc_id"), 32), "doc_id", "left_anti")
    tokens = sets.agg(F.sum(F.size("prefix"))).first()[0] or 0
    parts = max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), tokens // TASK + 1)
    shared = written(shared_tokens(single.select(F.explode("prefix").alias("token"), F.col("doc_id").alias("id"), "n"), parts), "shared-tokens")
    largest = shared.agg(F.max("held")).first()[0] or 0
    # documents of crowded shingles bring their signatures; the others' rows stay narrow
    crowded = written(shared.where(F.col("held") > CROWD).join(sets.select(F.col("doc_id").alias("id"), "sig"), "id"), "crowded-tokens")
    shared = shared.where(F.col("held") <= CROWD).withColumn("sig", F.lit(None).cast("binary")).unionByName(crowded.select("token", "id", "n", "held", "sig"))
    joined = cut(similar_enough(cut(trie_edges(docs, single)), docs, similarity, words))
    release(docs.sparkSession)
    roots, before = cut(components(joined, HELD_EDGES)), 0
    for zeros in ROUNDS:
        if zeros and largest <= 2 << zeros:
            continue
        named = small(roots.select(F.col("node").alias("id"), F.col("root").alias("named")), 32)
        open_ = shared.join(named, "id", "left").withColumn("root", F.coalesce("named", "id"))
        pairs = cut(likely(asked_pairs(open_.select("token", "id", "n", "root", "sig"), parts, ratio, zeros, before), ratio))
        found = cut(similar_enough(pairs, docs, similarity, words))
        joined = joined.unionByName(found)
        roots, before = cut(components(joined, HELD_EDGES)), zeros
        del open_, named, pairs, found  # only the edges and their components go on
        release(docs.sparkSession)
    named = sets.select("doc_id").join(small(copies, 32), "doc_id", "left").select("doc_id", F.coalesce("first", "doc_id").alias("node"))
    return named.join(small(roots, 32), "node", "left").select("doc_id", F.coalesce("root", "node").alias("component_id"))
