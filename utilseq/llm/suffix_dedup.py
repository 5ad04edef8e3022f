"""Exact substring deduplication by suffix arrays, in shards that together see every repeat.

Every byte covered by a string of ``length`` bytes that also starts anywhere else is removed. Strings are judged on the
input. A start position is dealt to a shard by content: the smallest hash among the 64-byte windows of its string is its
anchor, equal strings have equal anchors at equal offsets, so equal strings meet in one shard. Runs of neighbouring
starts share an anchor and travel as one segment of text.

Each string holds a longer window on one side of its anchor: on the right where the anchor is in its first half, else on
the left. A window whose hash occurs once in the corpus cannot belong to a repeat, and its starts stay at home; which
hashes repeat is told by a bit map, whose false positives only send a segment in vain. Beyond what a map of bounded size
can hold, rows meet their repeated hashes by shuffle instead. Anchors that hold a large share of all runs are dealt
further by the distance of the start, which equal strings share too. Equal segments collapse into one with a count
before they are sorted, so thousands of copies weigh like one. A segment that is alone around its anchor has nothing to
be compared with but its own copies; all others meet in their anchor's shard, where an external induced sort orders the
suffixes with their common prefixes; starts whose common prefix reaches ``length`` repeat.

Beside this, ``report`` counts repeated passages: windows of 160 bytes, chosen by content so that every 300 bytes of a
text hold one, that occur anywhere else. They are counted, not removed.

Matches never cross rows. Null texts are empty. Rows sharing a doc_id are separate texts, so a repeated row repeats all
its strings. Texts shorter than ``length`` are whole. An empty table gives no rows.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from utilseq.llm.common import KEY, body, gear_hash, mix, small, with_row_key
from utilseq.llm.induced_sort import Workspace, suffix_array
from utilseq.session import written

LENGTH, GRAM = 400, 64
#: Repeated passages: every string of so many bytes holds a chosen window of so many.
PASSAGE, WINDOW = 300, 160
BLOCK = 1 << 18
SHARD_BYTES = 6 << 20
#: Bits of the map of repeated hashes, at most (32 MB), and bits it needs for each.
MAP_BITS, BITS_EACH = 28, 16
#: A hash is hot when more than one in so many runs has it; its starts are dealt in strips of so many bytes.
HEAVY, STRIP = 2048, 56
KEYS = "k bigint, rid bigint"
SEGMENT = "rid bigint, start int, digest binary, n int, segment binary"
OUT = "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string, n_passages bigint"
_A, _B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


def _pieces(texts: pa.Array, length: int):
    """Texts of at least ``length`` bytes, packed to about ``BLOCK`` bytes; longer ones in overlapping pieces.

    Yields (bytes, [(row, offset in the text, place in the piece, size)]).
    """
    held, parts, size = [], [], 0
    for row in range(len(texts)):
        t = texts[row].as_py()
        n = len(t)
        if n < length:
            continue
        for lo in range(0, n - length + 1, BLOCK):
            part = t[lo : lo + BLOCK + length - 1]
            held.append(part)
            parts.append((row, lo, size, len(part)))
            size += len(part)
            if size >= BLOCK:
                yield b"".join(held), parts
                held, parts, size = [], [], 0
    if size:
        yield b"".join(held), parts


def grams(data: np.ndarray, gram: int = GRAM) -> np.ndarray:
    """Hash of the ``gram`` bytes from each position on."""
    return mix(gear_hash(data, gram))[gram - 1 :]


def spread(h: np.ndarray, at: np.ndarray, lo: int, hi: int, gram: int = GRAM) -> np.ndarray:
    """Hash of bytes at+lo..at+hi, from the hashes of grams that cover them (places outside are moved to the edge)."""
    out = np.zeros(len(at), np.uint64)
    for x in sorted({*range(lo, hi - gram, gram), hi - gram}):
        out = mix(out * _A + h[np.clip(at + x, 0, len(h) - 1)])
    return out


def chosen(values: np.ndarray, parts, length: int, gram: int):
    """Runs of starts of strings of ``length`` whose smallest gram value is at one place: arrays of the place, the text's
    row, what to add for its offset in the text, first and last start, and where its text begins and ends."""
    key = (values >> np.uint64(24) << np.uint64(24)) | np.arange(len(values), dtype=np.uint64)  # ties to the leftmost
    width, span, low = length - gram + 1, 1, key
    while span * 2 <= width:
        low = np.minimum(low[:-span], low[span:])
        span *= 2
    if width > span:
        low = np.minimum(low[: len(low) - (width - span)], low[width - span :])
    anchor = (low & np.uint64((1 << 24) - 1)).astype(np.int64)  # of the string that starts at each position
    valid = np.zeros(len(anchor), bool)
    owner = np.zeros(len(anchor), np.int64)
    for k, (_, _, place, size) in enumerate(parts):
        valid[place : max(place, place + size - length + 1)] = True
        owner[place : place + size] = k
    at = np.flatnonzero(valid)
    if not len(at):
        return (np.zeros(0, np.int64),) * 5
    new = np.concatenate(([True], (np.diff(anchor[at]) != 0) | (np.diff(at) != 1)))
    first = at[new]
    last = np.append(at[np.flatnonzero(new)[1:] - 1], at[-1])
    table = np.array([(row, lo - place) for row, lo, place, _ in parts], np.int64)[owner[first]]
    return anchor[first], table[:, 0], table[:, 1], first, last


def _sides(h: np.ndarray, anchor, first, last, length: int, gram: int):
    """(first start whose string holds the window on the right of its anchor, hashes of the right and left windows).

    Hashes are even; a side without starts has hash 0."""
    reach = (length - gram + 1) // 2
    mid = anchor - reach
    right = np.where(last >= mid, spread(h, anchor, 0, length - reach, gram) & ~np.uint64(1), np.uint64(0))
    left = np.where(first < mid, mix(spread(h, anchor, gram - length + reach, gram, gram) ^ _B) & ~np.uint64(1), np.uint64(0))
    return mid, right, left


def anchored_keys(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, passage: int = PASSAGE, window: int = WINDOW) -> DataFrame:
    """(k, rid): hashes of the side windows of all runs (even, without rid) and of the chosen passages (odd, with it)."""

    def run(batches):
        for b in batches:
            rid = np.array(b.column(0).to_pylist(), dtype=np.int64)
            upto: dict[int, int] = {}
            for raw, parts in _pieces(b.column(1), min(length, passage)):
                data = np.frombuffer(raw, np.uint8)
                h = grams(data, gram)
                anchor, _, _, first, last = chosen(h, parts, length, gram)
                _, right, left = _sides(h, anchor, first, last, length, gram)
                sides = np.concatenate((right, left))
                sides = sides[sides != 0]
                wide = spread(h, np.arange(len(h) - (window - gram)), 0, window, gram)
                place, row, shift, _, _ = chosen(wide, parts, passage, window)
                fresh = np.ones(len(place), bool)
                for r in {r for r, lo, _, _ in parts if lo or r in upto}:  # pieces of one text overlap
                    mine = row == r
                    fresh[mine] = (place + shift)[mine] > upto.get(r, -1)
                if len(place):
                    upto[int(row[-1])] = max(upto.get(int(row[-1]), -1), int((place + shift)[-1]))
                place, row = place[fresh], row[fresh]
                keys = np.concatenate((sides, mix(wide[place] ^ _A) | np.uint64(1)))
                rids = pa.array(np.concatenate((np.zeros(len(sides), np.int64), rid[row])), mask=np.arange(len(keys)) < len(sides))
                yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), rids], names=["k", "rid"])

    return docs.select("rid", "body").mapInArrow(run, KEYS)


def repeated_map(twice: DataFrame, n: int) -> np.ndarray:
    """Bit map of ``n`` repeated hashes (column k), sized by their number up to ``MAP_BITS``.

    Words of the map are ORed on the executors; what reaches the driver is bounded by the map's size.
    """
    bits = min(MAP_BITS, max(16, (n * 64).bit_length()))
    place = F.shiftrightunsigned("k", 64 - bits)
    words = twice.select(F.shiftright(place, 5).cast("int").alias("w"), F.pow(F.lit(2.0), place.bitwiseAND(F.lit(31).cast("bigint"))).cast("bigint").alias("b"))
    out = np.zeros(1 << (bits - 5), np.uint32)
    table = words.groupBy("w").agg(F.bit_or("b").alias("b")).toArrow()
    out[table.column("w").to_numpy()] = table.column("b").to_numpy().astype(np.uint32)
    return out


def _in_map(map_: np.ndarray, h: np.ndarray) -> np.ndarray:
    bits = int(len(map_)).bit_length() - 1 + 5
    place = h >> np.uint64(64 - bits)
    return (map_[(place >> np.uint64(5)).astype(np.int64)] >> (place & np.uint64(31)).astype(np.uint32)) & np.uint32(1) == 1


def segments(docs: DataFrame, map_: np.ndarray | None, hot: np.ndarray, length: int = LENGTH, gram: int = GRAM) -> DataFrame:
    """Occurrences of segments that may hold a repeat; the first of a digest in a batch carries bytes and the count.

    Without a map, ``docs`` has the repeated hashes of each row in a column ``held``. ``hot``: sorted hot hashes.
    """
    sent = docs.sparkSession.sparkContext.broadcast((map_, hot))

    def run(batches):
        map_, hot = sent.value
        for b in batches:
            rid = b.column(0).to_pylist()
            seen: dict[bytes, int] = {}
            rows: list[list] = []
            for raw, parts in _pieces(b.column(1), length):
                h = grams(np.frombuffer(raw, np.uint8), gram)
                anchor, row, shift, first, last = chosen(h, parts, length, gram)
                mid, right, left = _sides(h, anchor, first, last, length, gram)
                if map_ is None:
                    held = np.unique(np.array([x for r in {r for r, _, _, _ in parts} for x in b.column(2)[r].as_py() or ()], np.int64).view(np.uint64))
                    told = lambda k, held=held: np.isin(k, held)
                else:
                    told = lambda k: _in_map(map_, k)
                on_right, on_left = told(right) & (right != 0), told(left) & (left != 0)
                lo = np.where(on_left, first, np.maximum(first, mid))
                hi = np.where(on_right, last, np.minimum(last, mid - 1))
                hot_right, hot_left = np.isin(right, hot), np.isin(left, hot)
                for k in np.flatnonzero((on_right | on_left) & (lo <= hi)).tolist():
                    for a, z, shard in _dealt(int(anchor[k]), int(mid[k]), int(lo[k]), int(hi[k]), bool(hot_left[k]), bool(hot_right[k])):
                        seg = raw[a : z + length]
                        d = (int(h[anchor[k]]) + shard * 0x9E3779B97F4A7C15 & 0xFFFFFFFFFFFFFFFF).to_bytes(8, "little") + hashlib.md5(seg, usedforsecurity=False).digest()
                        if d in seen:
                            rows[seen[d]][3] += 1
                            rows.append([rid[row[k]], a + int(shift[k]), d, None, None])
                        else:
                            seen[d] = len(rows)
                            rows.append([rid[row[k]], a + int(shift[k]), d, 1, seg])
            if rows:
                cols = list(zip(*rows, strict=True))
                kinds = (pa.int64(), pa.int32(), pa.binary(), pa.int32(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=["rid", "start", "digest", "n", "segment"])

    return docs.mapInArrow(run, SEGMENT)


def _dealt(anchor: int, mid: int, lo: int, hi: int, hot_left: bool, hot_right: bool):
    """Parts (first, last, strip number) of a run of starts: whole, but for a side whose window is hot, which is cut by the
    distance from the anchor. Equal strings lie on the same side with the same window, so they are cut alike."""
    if not hot_left and not hot_right:
        yield lo, hi, 0
        return
    for a, z, hot in ((lo, min(hi, mid - 1), hot_left), (max(lo, mid), hi, hot_right)):
        if a <= z and not hot:
            yield a, z, 0
        elif a <= z:
            for k in range((anchor - z) // STRIP, (anchor - a) // STRIP + 1):
                yield max(a, anchor - (k + 1) * STRIP + 1), min(z, anchor - k * STRIP), k + 1


def repeated_starts(sizes: np.ndarray, counts: np.ndarray, read, length: int, space: Workspace) -> list[tuple[int, list[int]]]:
    """(segment number, intervals first, last, ... of its repeated starts) of the distinct segments of one shard.

    ``sizes``, ``counts``: bytes and occurrences of each; ``read`` gives their bytes in order.
    """
    begin = np.cumsum(sizes + 1) - sizes - 1
    n = int((sizes + 1).sum()) + 1
    low, top = 2, 254
    text = space.array(n, np.uint8)  # UTF-8 leaves room for two more symbols
    weight = space.array(n, np.int32)  # occurrences of the string that starts here; 0 where another segment owns the start
    for k, seg in enumerate(read()):
        data = np.frombuffer(seg, np.uint8)
        if text.dtype == np.uint8 and len(data) and int(data.max()) >= top:  # not text: wider symbols
            wide = space.array(n, np.uint16)
            for lo, hi in space.blocks(n):
                wide[lo:hi] = text[lo:hi]
            text = wide
        b = int(begin[k])
        text[b : b + len(data)] = data.astype(text.dtype) + text.dtype.type(low)
        text[b + len(data)] = 1
        weight[b : b + len(data) - length + 1] = counts[k]
    text[n - 1] = 0
    sa, lcp = suffix_array(text, length, space, alphabet=258)
    marked = space.array(n, bool)
    open_at, open_sum = 0, 0  # the group that is not yet closed

    def close(lo: int, hi: int) -> None:
        if open_sum > 1:
            for a, z in space.blocks(hi - lo):
                marked[sa[lo + a : lo + z]] = True

    for lo, hi in space.blocks(n):
        suffix, heads = np.asarray(sa[lo:hi]), np.flatnonzero(np.asarray(lcp[lo:hi]) < length)
        w = np.asarray(weight[suffix], np.int64)
        if not len(heads):
            open_sum += int(w.sum())
            continue
        open_sum += int(w[: heads[0]].sum())
        close(open_at, lo + int(heads[0]))
        sums = np.add.reduceat(w, heads)
        group = np.cumsum(np.isin(np.arange(int(heads[0]), int(heads[-1])), heads)) - 1
        marked[suffix[int(heads[0]) : int(heads[-1])][sums[group] > 1]] = True
        open_at, open_sum = lo + int(heads[-1]), int(sums[-1])
    close(open_at, n)
    out: dict[int, list[int]] = {}
    before, since = False, 0
    for lo, hi in space.blocks(n):
        on = np.asarray(marked[lo:hi]) & (np.asarray(weight[lo:hi]) > 0)
        edges = np.flatnonzero(np.diff(np.concatenate(([before], on)).astype(np.int8)) != 0) + lo
        for e in edges.tolist():
            if before:
                o = int(np.searchsorted(begin, since, "right")) - 1
                out.setdefault(o, []).extend((since - int(begin[o]), e - 1 - int(begin[o])))
            before, since = not before, e
    return list(out.items())


def decisions(occurrences: DataFrame, length: int = LENGTH, shard_bytes: int = SHARD_BYTES, memory: int | None = None) -> DataFrame:
    """(digest, starts): repeated start intervals of every distinct segment that has any. One partition is one shard.

    A task writes its segments to a scratch file as they arrive and holds their digests; only segments with rivals around
    their anchor are sorted.
    """
    distinct = occurrences.where("segment is not null").groupBy("digest").agg(F.sum("n").cast("int").alias("n"), F.first("segment").alias("segment"))
    total = occurrences.where("segment is not null").agg(F.sum(F.length("segment"))).first()[0] or 0

    def run(batches):
        space = Workspace(memory) if memory else Workspace()
        try:
            digests, counts, sizes = [], [], []
            spool = space.path()
            with open(spool, "wb") as f:
                for b in batches:
                    digests.append(np.array(b.column(0).to_pylist(), "S24"))
                    counts.append(b.column(1).to_numpy())
                    sizes.append(np.array([f.write(s.as_buffer()) for s in b.column(2)], np.int64))
            if not digests:
                return
            digest, n, size = np.concatenate(digests), np.concatenate(counts), np.concatenate(sizes)
            names = digest.view(np.uint8).reshape(-1, 24)
            _, anchor, of = np.unique(np.ascontiguousarray(names[:, :8]).view(np.uint64).ravel(), return_inverse=True, return_counts=True)
            rivals = of[anchor]
            alone = np.flatnonzero((rivals == 1) & (n > 1))
            found = [(int(k), [0, int(size[k]) - length]) for k in alone]
            with_rivals = np.flatnonzero(rivals > 1)
            place = np.cumsum(size) - size

            def read():
                with open(spool, "rb") as f:
                    for k in with_rivals.tolist():
                        f.seek(int(place[k]))
                        yield f.read(int(size[k]))

            if len(with_rivals):
                found += [(int(with_rivals[k]), v) for k, v in repeated_starts(size[with_rivals], n[with_rivals], read, length, space)]
            for k in range(0, len(found), 10_000):
                part = found[k : k + 10_000]
                yield pa.RecordBatch.from_arrays([pa.array([names[x].tobytes() for x, _ in part], pa.binary()), pa.array([v for _, v in part], pa.list_(pa.int32()))], names=["digest", "starts"])
        finally:
            space.close()

    shards = max(1, -(-int(total) // shard_bytes))
    dealt = distinct.select("digest", "n", "segment").repartition(shards, F.substring("digest", 1, 8))
    return dealt.mapInArrow(run, "digest binary, starts array<int>")


def _merged(intervals: list[int], length: int) -> list[tuple[int, int]]:
    """Byte runs covered by strings that start in the given intervals."""
    out: list[list[int]] = []
    for a, b in sorted(zip(intervals[::2], intervals[1::2], strict=True)):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b + length)
        else:
            out.append([a, b + length])
    return [tuple(x) for x in out]


def removals(keyed: DataFrame, length: int = LENGTH, shard_bytes: int = SHARD_BYTES, passages: bool = False) -> tuple[DataFrame, DataFrame | None]:
    """(rid, starts): per row with repeats, flat list of repeated start intervals; and (rid, n_passages) if asked for.
    ``keyed`` has rid and body."""
    every = written(anchored_keys(keyed, length), "anchors")
    twice = written(every.groupBy("k").agg(F.count("*").alias("n")).where("n > 1"), "repeated-anchors")
    sides = twice.where("k & 1 = 0")
    n, runs = sides.count(), every.count()
    hot = np.sort(np.array([r["k"] for r in sides.where(F.col("n") * HEAVY > runs).select("k").collect()], np.int64).view(np.uint64))  # fewer than HEAVY
    rows = keyed.select("rid", "body")
    if n * BITS_EACH <= 1 << MAP_BITS:
        occ = segments(rows, repeated_map(sides, n), hot, length)
    else:
        occ = segments(_with_held(rows, sides, length), None, hot, length)
    occ = written(occ, "segments")
    found = written(decisions(occ, length, shard_bytes), "repeats")
    places = occ.select("rid", "start", "digest").join(found.hint("merge"), "digest")  # both grow with the corpus
    moved = F.transform("starts", lambda x: x + F.col("start"))
    cuts = places.select("rid", moved.alias("starts")).groupBy("rid").agg(F.flatten(F.collect_list("starts")).alias("starts"))
    if not passages:
        return cuts, None
    odd = twice.where("k & 1 = 1").select("k")
    return cuts, every.where("rid is not null").join(odd, "k", "left_semi").groupBy("rid").agg(F.count("*").alias("n_passages"))


def _with_held(rows: DataFrame, sides: DataFrame, length: int) -> DataFrame:
    """``rows`` (rid, body) with their repeated side hashes: more of these than a map holds, so they meet by shuffle."""

    def run(batches):
        for b in batches:
            rid = np.array(b.column(0).to_pylist(), dtype=np.int64)
            for raw, parts in _pieces(b.column(1), length):
                h = grams(np.frombuffer(raw, np.uint8))
                anchor, row, _, first, last = chosen(h, parts, length, GRAM)
                _, right, left = _sides(h, anchor, first, last, length, GRAM)
                keys = np.concatenate((right, left))
                yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(np.tile(rid[row], 2))], names=["k", "held_rid"])

    held = rows.mapInArrow(run, "k bigint, held_rid bigint").where("k <> 0").join(sides.select("k"), "k", "left_semi")
    per_row = held.groupBy("held_rid").agg(F.collect_set("k").alias("held"))
    return rows.join(per_row, F.col("rid") == F.col("held_rid")).select("rid", "body", "held")


def report(docs: DataFrame, length: int = LENGTH, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """Per document: bytes, bytes removed, maximal removed runs, digest of what is left, repeated passages."""
    keyed = with_row_key(docs, F.col("doc_id").cast("bigint").alias("doc_id"), body(docs).alias("body"))
    cuts, passages = removals(keyed, length, shard_bytes, passages=True)
    cuts = written(cuts.join(passages, "rid", "full"), "removals").select(F.col("rid").alias("cut_rid"), "starts", "n_passages")
    sized = small(cuts, F.greatest(F.size("starts"), F.lit(0)) * 4 + 64)
    rows = keyed.join(sized, F.col("rid") == F.col("cut_rid"), "left").select("doc_id", "body", "starts", F.coalesce("n_passages", F.lit(0)).cast("bigint").alias("n_passages"))

    def run(batches):
        for b in batches:
            out = []
            for t, starts in zip(b.column(1), b.column(2).to_pylist(), strict=True):
                t = t.as_py()
                spans = _merged(starts, length) if starts else []
                kept, last = hashlib.sha256(), 0
                for x, y in spans:
                    kept.update(t[last:x])
                    last = y
                kept.update(t[last:])
                out.append((len(t), sum(y - x for x, y in spans), len(spans), kept.hexdigest()))
            cols = list(zip(*out, strict=True)) or [()] * 4
            yield pa.RecordBatch.from_arrays([b.column(0), *[pa.array(c, pa.int64()) for c in cols[:3]], pa.array(cols[3], pa.string()), b.column(3)], names=[c.split()[0] for c in OUT.split(", ")])

    return rows.mapInArrow(run, OUT)


def remove(docs: DataFrame, length: int = LENGTH) -> DataFrame:
    """``docs`` with the repeated bytes cut out of ``text`` (span edges move inwards to character starts)."""
    from utilseq.llm.cdc_dedup import without

    keyed = with_row_key(docs, *docs.columns, name=KEY)
    cuts, _ = removals(keyed.select(F.col(KEY).alias("rid"), body(keyed).alias("body")), length)
    cuts = written(cuts, "removals").select(F.col("rid").alias(f"{KEY}_cut"), F.col("starts").alias(f"{KEY}_starts"))
    rows = keyed.join(small(cuts, F.size(f"{KEY}_starts") * 4 + 64), F.col(KEY) == F.col(f"{KEY}_cut"), "left")

    def apply(texts: pa.Array, starts: pa.Array) -> pa.Array:
        return pa.array([t if not s else without(t, [y for x in _merged(s, length) for y in x]) for t, s in zip(texts.to_pylist(), starts.to_pylist(), strict=True)], pa.string())

    new = F.arrow_udf(apply, "string")("text", f"{KEY}_starts")
    return rows.select(*[new.alias(c) if c == "text" else F.col(f"`{c}`") for c in docs.columns])
