"""External induced suffix sorting with common-prefix values, one shard at a time.

Suffixes of type L are induced in ascending order of their first symbol, type S in descending order. A monotone priority
queue keyed by the first symbol carries (suffix, common prefix with the queue's previous suffix); beyond the workspace's
memory it spills to disk, and it is emptied in blocks. Everything that is as long as the shard (text, types, seeds,
names, order, common prefixes) lives in memory while small and in mapped files beyond, and is only ever touched in
blocks, so a task's memory is bounded by the workspace however large the shard is; the text's own random reads are left
to the page cache.

The seeds, suffixes at local minima, are named by their substrings: dealt to disk by their leading symbols until a part
fits memory. Where names repeat, the string of names is sorted by the same induction one level down; once it fits
memory, prefix doubling ends the recursion.

Common prefixes are exact up to ``cap`` and order is exact on the first ``cap`` symbols: whatever agrees that far may
stand in any order.
"""

from __future__ import annotations

import os
import shutil
import tempfile

import numpy as np

#: Bytes that a task may hold for one shard before arrays and queues go to disk.
MEMORY = 256 << 20
#: Bytes that naming or doubling takes for each seed it holds in memory.
SEED_BYTES = 96


class Workspace:
    """Task-local scratch files of one shard under a memory bound, removed at the end."""

    def __init__(self, memory: int = MEMORY):
        self.memory, self.folder, self.count = memory, None, 0
        #: rows that one step works on at a time; a dozen temporary columns of these fit the bound
        self.block = max(1 << 12, memory // 128)

    def path(self) -> str:
        if self.folder is None:
            self.folder = tempfile.mkdtemp(prefix="induced-")
        self.count += 1
        return os.path.join(self.folder, str(self.count))

    def array(self, n: int, dtype) -> np.ndarray:
        """Zeros: in memory up to an eighth of the bound, else a mapped file."""
        if n * np.dtype(dtype).itemsize <= self.memory // 8:
            return np.zeros(n, dtype)
        return np.memmap(self.path(), dtype=dtype, mode="w+", shape=(n,))

    def blocks(self, n: int):
        """(start, stop) of blocks of n rows, in order."""
        return ((lo, min(n, lo + self.block)) for lo in range(0, n, self.block))

    def close(self) -> None:
        if self.folder:
            shutil.rmtree(self.folder, ignore_errors=True)


#: Groups of neighbouring symbols that a queue tells apart, and what a waiting part costs beside its rows.
GROUPS, PART_BYTES = 4096, 400


class SymbolQueue:
    """Suffixes waiting under their first symbol, in order of arrival.

    Symbols are taken in a monotone order, so parts wait by groups of neighbouring symbols; what is held spills to one
    file per overflow, and only the group whose turn it is is told apart by symbol.
    """

    def __init__(self, space: Workspace, alphabet: int):
        self.space, self.width = space, -(-alphabet // GROUPS)
        self.held: dict[int, list] = {}
        self.spilled: dict[int, list] = {}
        self.size, self.group, self.now = 0, -1, {}

    def push(self, symbols: np.ndarray, suffixes: np.ndarray, lcps: np.ndarray) -> None:
        """``symbols`` sorted; arrival order inside a symbol is array order."""
        group = symbols // self.width
        at = np.flatnonzero(np.concatenate(([True], group[1:] != group[:-1])))
        for g, a, b in zip(group[at].tolist(), at.tolist(), [*at[1:].tolist(), len(symbols)], strict=True):
            part = (symbols[a:b].copy(), suffixes[a:b].copy(), lcps[a:b].copy())
            if g == self.group:
                self._sort_in(part)
            else:
                self.held.setdefault(g, []).append(part)
                self.size += 18 * (b - a) + PART_BYTES
        if self.size > self.space.memory // 4:
            self._spill()

    def _sort_in(self, part) -> None:
        symbols, suffixes, lcps = part
        at = np.flatnonzero(np.concatenate(([True], symbols[1:] != symbols[:-1])))
        for s, a, b in zip(symbols[at].tolist(), at.tolist(), [*at[1:].tolist(), len(symbols)], strict=True):
            self.now.setdefault(s, []).append((suffixes[a:b], lcps[a:b]))

    def _spill(self) -> None:
        name, at = self.space.path(), 0
        with open(name, "wb") as f:
            for g, parts in self.held.items():
                n = sum(len(p[0]) for p in parts)
                for k in range(3):
                    for p in parts:
                        p[k].astype(np.int64).tofile(f)
                self.spilled.setdefault(g, []).append((name, at, 0, n))
                at += 24 * n
        self.held, self.size = {}, 0

    def _next(self, group: int, limit: int):
        """The oldest rows that wait under a group, ``limit`` at most: what was spilled came first."""
        parts = self.spilled.get(group)
        if parts:
            name, at, done, n = parts[0]
            take = min(n - done, limit)
            rows = [np.fromfile(name, np.int64, take, offset=at + 8 * (done + k * n)) for k in range(3)]
            parts[:1] = [(name, at, done + take, n)] if done + take < n else []
            if not parts:
                del self.spilled[group]
            return rows[0], rows[1], rows[2].astype(np.int16)
        parts = self.held.get(group)
        if not parts:
            return None
        taken, n = [], 0
        while parts and n < limit:
            p = parts.pop(0)
            self.size -= 18 * len(p[0]) + PART_BYTES
            if len(p[0]) > limit - n:
                cut = limit - n
                parts.insert(0, tuple(x[cut:] for x in p))
                self.size += 18 * len(parts[0][0]) + PART_BYTES
                p = tuple(x[:cut] for x in p)
            taken.append(p)
            n += len(p[0])
        if not parts:
            del self.held[group]
        return taken[0] if len(taken) == 1 else tuple(np.concatenate(x) for x in zip(*taken, strict=True))

    def pop(self, symbol: int) -> tuple[np.ndarray, np.ndarray]:
        """The next suffixes of a symbol, a block at most; none when it is empty."""
        none = np.zeros(0, np.int64), np.zeros(0, np.int16)
        if self.width == 1:
            rows = self._next(symbol, self.space.block)
            return none if rows is None else rows[1:]
        if symbol // self.width != self.group:
            self.group, self.now = symbol // self.width, {}
            while (rows := self._next(self.group, self.space.block)) is not None:
                order = np.argsort(rows[0], kind="stable")
                self._sort_in(tuple(x[order] for x in rows))
        parts = self.now.pop(symbol, None)
        if not parts:
            return none
        return parts[0] if len(parts) == 1 else tuple(np.concatenate(x) for x in zip(*parts, strict=True))


def _range_minima(values: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """min(values[lo..hi]) per row (lo <= hi), by a table of power-of-two spans."""
    span = hi - lo + 1
    level = np.frexp(span.astype(np.float64))[1] - 1
    out = np.empty(len(lo), values.dtype)
    table = values
    for k in range(int(level.max()) + 1 if len(level) else 0):
        at = np.flatnonzero(level == k)
        if len(at):
            out[at] = np.minimum(table[lo[at]], table[hi[at] - (1 << k) + 1])
        if len(table) > 1 << k:
            table = np.minimum(table[: -(1 << k)], table[1 << k :])
    return out


class _Inducer:
    """Reads suffixes in sorted order, bucket by bucket, and queues their predecessors with common prefixes.

    Per bucket it knows the symbols it has queued and, for each, the least common prefix read since.
    """

    def __init__(self, text, wanted, alphabet: int, cap: int, space: Workspace, with_lcp: bool):
        self.text, self.wanted, self.cap, self.with_lcp = text, wanted, cap, with_lcp
        self.queue = SymbolQueue(space, alphabet)
        self.start()

    def start(self) -> None:
        self.symbols, self.since = np.zeros(0, np.int64), np.zeros(0, np.int16)

    def read(self, suffixes: np.ndarray, lcps: np.ndarray) -> None:
        """``lcps``: common prefix with the suffix read just before, in this bucket (anything for the first)."""
        if not len(suffixes):
            return
        prev = suffixes - 1
        at = np.flatnonzero((suffixes > 0) & self.wanted(prev))
        if len(at):
            symbols = self.text[prev[at]].astype(np.int64)
            order = np.argsort(symbols, kind="stable")
            symbols, at = symbols[order], at[order]
        if not self.with_lcp:
            if len(at):
                self.queue.push(symbols, prev[at], np.zeros(len(at), np.int16))
            return
        lcps = np.asarray(lcps, np.int16)
        low = np.minimum.accumulate(lcps)
        if not len(at):
            self.since = np.minimum(self.since, low[-1])
            return
        first = np.concatenate(([True], symbols[1:] != symbols[:-1]))
        common = np.zeros(len(at), np.int16)
        follow = np.flatnonzero(~first)
        common[follow] = _range_minima(lcps, at[follow - 1] + 1, at[follow])
        heads = np.flatnonzero(first)
        mine = symbols[heads]
        place = np.minimum(np.searchsorted(self.symbols, mine), max(len(self.symbols) - 1, 0))
        known = self.symbols[place] == mine if len(self.symbols) else np.zeros(len(mine), bool)
        common[heads[known]] = np.minimum(self.since[place[known]], low[at[heads[known]]])
        self.queue.push(symbols, prev[at], np.minimum(common + 1, self.cap).astype(np.int16))
        self.since = np.minimum(self.since, low[-1])
        tails = at[np.append(heads[1:], len(at)) - 1]
        rest = np.append(np.minimum.accumulate(lcps[::-1])[::-1][1:], np.int16(32_767))[tails]
        self.since[place[known]] = rest[known]
        if not known.all():
            both = np.concatenate((self.symbols, mine[~known]))
            order = np.argsort(both)
            self.symbols, self.since = both[order], np.concatenate((self.since, rest[~known]))[order]


def classify(text: np.ndarray, space: Workspace) -> np.ndarray:
    """Is each position of type S? Blocks from the end; the last symbol is a unique smallest sentinel."""
    n = len(text)
    small = space.array(n, bool)
    after, nxt = True, None  # type and symbol behind the block
    for lo, hi in reversed(list(space.blocks(n))):
        t = np.asarray(text[lo:hi])
        right = np.append(t[1:], t[-1] if nxt is None else nxt)
        decided = t != right
        if nxt is None:
            decided[-1] = True
        place = np.where(decided, np.arange(hi - lo), hi - lo)
        place = np.minimum.accumulate(place[::-1])[::-1]
        kind = t < right
        if nxt is None:
            kind[-1] = True
        small[lo:hi] = np.append(kind, after)[place]
        after, nxt = bool(small[lo]), t[0]
    return small


def local_minima(small: np.ndarray, space: Workspace) -> np.ndarray:
    """Positions of type S whose left neighbour is of type L, ascending."""

    def found(lo, hi):
        part = np.asarray(small[max(lo - 1, 0) : hi])
        return np.flatnonzero(part[1:] & ~part[:-1]) + max(lo - 1, 0) + 1

    counts = [len(found(lo, hi)) for lo, hi in space.blocks(len(small))]
    seeds, at = space.array(sum(counts), np.int64), 0
    for (lo, hi), n in zip(space.blocks(len(small)), counts, strict=True):
        seeds[at : at + n] = found(lo, hi)
        at += n
    return seeds


def refine(rank: np.ndarray, index: np.ndarray, key: np.ndarray, bound: int | None = None) -> None:
    """Split ties: ranks are first places of groups; members ``index`` of tied groups are re-ranked by ``key`` (< bound)."""
    old = rank[index]
    if bound is not None and (int(old.max()) + 1) * bound < 1 << 62:
        order = np.argsort(old * bound + key)
    elif not old.any():
        order = np.argsort(key)
    else:
        order = np.lexsort((key, old))
    index, key, old = index[order], key[order], old[order]
    group = np.concatenate(([True], old[1:] != old[:-1]))
    part = group | np.concatenate(([True], key[1:] != key[:-1]))
    place = np.arange(len(index))
    start_of = lambda m: np.maximum.accumulate(np.where(m, place, 0))
    rank[index] = old + start_of(part) - start_of(group)


def _tied(rank: np.ndarray) -> np.ndarray:
    return np.flatnonzero(np.bincount(rank, minlength=len(rank))[rank] > 1)


class _Namer:
    """Ranks seeds by their substrings (up to and with the next seed), symbol and type compared together."""

    def __init__(self, text, small, seeds, alphabet: int, space: Workspace):
        self.text, self.small, self.seeds, self.space = text, small, seeds, space
        self.bits = int(2 * alphabet + 2).bit_length()
        self.per = max(1, 62 // self.bits)
        self.fit = max(64, space.memory // SEED_BYTES)
        self.rank, self.distinct = space.array(len(seeds), np.int64), 0

    def lengths(self, which: np.ndarray) -> np.ndarray:
        last = len(self.seeds) - 1
        return np.where(which < last, self.seeds[np.minimum(which + 1, last)] - self.seeds[which] + 1, 1)

    def keys(self, at: np.ndarray, length: np.ndarray, done: int) -> np.ndarray:
        """The next ``per`` symbols after ``done`` of the substrings at ``at``, zeros beyond their end."""
        key = np.zeros(len(at), np.uint64)
        for k in range(done, done + self.per):
            p = np.minimum(at + k, len(self.text) - 1)
            code = self.text[p].astype(np.uint64) * np.uint64(2) + self.small[p]
            key = (key << np.uint64(self.bits)) | np.where(length > k, code, np.uint64(0))
        return key

    def within(self, which: np.ndarray, done: int) -> np.ndarray:
        """Local ranks of seeds that agree on their first ``done`` symbols, in memory."""
        at, length = np.asarray(self.seeds[which]), self.lengths(which)
        rank, fresh = np.zeros(len(which), np.int64), True
        while True:
            index = np.flatnonzero(length > done)
            if not fresh:
                index = np.intersect1d(index, _tied(rank), assume_unique=True)
            if fresh and len(index) < len(which):
                index = np.arange(len(which))  # ended ones come first among equals
            if not len(index):
                return rank
            refine(rank, index, self.keys(at[index], length[index], done))
            done, fresh = done + self.per, False

    def run(self) -> None:
        self.deal(np.arange(len(self.seeds)) if len(self.seeds) <= self.fit else None, len(self.seeds), 0, 0)

    def deal(self, which, n: int, done: int, base: int) -> None:
        """Rank ``which`` (None: all) from ``base`` on; parts beyond memory go to disk by their next symbols."""
        if n <= self.fit:
            local = self.within(np.asarray(which), done)
            self.rank[which] = base + local
            self.distinct += len(np.unique(local))
            return
        blocks = list(self.space.blocks(n))
        part = lambda lo, hi: np.arange(lo, hi) if which is None else np.asarray(which[lo:hi])
        keys, longest = self.space.array(n, np.uint64), 0
        for lo, hi in blocks:
            w = part(lo, hi)
            length = self.lengths(w)
            longest = max(longest, int(length.max()))
            keys[lo:hi] = self.keys(np.asarray(self.seeds[w]), length, done)
        pivots = np.unique(keys[:: max(1, n // (8 * (n // self.fit + 2)))])
        place = lambda k: np.searchsorted(pivots, k, "left") + np.searchsorted(pivots, k, "right")  # noqa: E731  odd: equal to a pivot
        sizes = np.zeros(2 * len(pivots) + 1, np.int64)
        for lo, hi in blocks:
            sizes += np.bincount(place(keys[lo:hi]), minlength=len(sizes))
        start = np.cumsum(sizes) - sizes
        dealt, fill = self.space.array(n, np.int64), start.copy()
        for lo, hi in blocks:
            p = place(keys[lo:hi])
            order = np.argsort(p, kind="stable")
            found = np.bincount(p, minlength=len(sizes))
            dealt[np.repeat(fill - (np.cumsum(found) - found), found) + np.arange(hi - lo)] = part(lo, hi)[order]
            fill += found
        del keys
        for k, (lo, size) in enumerate(zip(start.tolist(), sizes.tolist(), strict=True)):
            if not size:
                continue
            if k % 2 and longest <= done + self.per:  # equal to the end
                for a, b in self.space.blocks(size):
                    self.rank[dealt[lo + a : lo + b]] = base + lo
                self.distinct += 1
            else:
                self.deal(dealt[lo : lo + size], size, done + self.per * (k % 2), base + lo)


def doubled(rank: np.ndarray, symbols: int) -> np.ndarray:
    """Order of the suffixes of a string given by ranks, exact on ``symbols`` symbols."""
    n, h = len(rank), 1
    rank = np.array(rank)
    while h < symbols:
        index = _tied(rank)
        if not len(index):
            break
        nxt = index + h
        refine(rank, index, np.where(nxt < n, rank[np.minimum(nxt, n - 1)] + 1, 0), n + 1)
        h *= 2
    return np.argsort(rank, kind="stable")


def common_prefixes(text, a, b, cap: int) -> np.ndarray:
    """Common prefix of suffix pairs up to ``cap``, eight bytes at a time, only where pairs still agree.

    ``text`` has at least eight bytes of zeros behind its unique smallest symbol.
    """
    size = text.dtype.itemsize
    words = np.ndarray((len(text) * size - 7,), "<u8", buffer=text, strides=(1,))
    n, step = len(words), 8 // size
    out = np.zeros(len(a), np.int64)
    live = np.arange(len(a))
    for k in range(0, cap, step):
        x, y = (a[live] + k) * size, (b[live] + k) * size
        diff = words[np.minimum(x, n - 1)] ^ words[np.minimum(y, n - 1)]
        stop = diff != 0
        low = diff[stop]
        out[live[stop]] = np.bitwise_count((low & (~low + np.uint64(1))) - np.uint64(1)).astype(np.int64) // (8 * size) + k
        live = live[~stop]
        if not len(live):
            break
    out[live] = cap
    return np.minimum(out, cap)


def suffix_array(text: np.ndarray, cap: int, space: Workspace, alphabet: int | None = None, with_lcp: bool = True, fit: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(suffixes in order, common prefix of each with the one before). ``text`` ends with a unique smallest symbol.

    ``fit``: seeds up to which their order is found in memory; by default as many as the workspace holds.
    """
    n = len(text)
    alphabet = int(text.max()) + 1 if alphabet is None else alphabet
    if n == 1:
        return np.zeros(1, np.int64), np.zeros(1, np.int16)
    padded = space.array(n + 8, text.dtype)
    for lo, hi in space.blocks(n):
        padded[lo:hi] = text[lo:hi]
    text = padded[:n]
    small = classify(text, space)
    seeds = local_minima(small, space)
    names = _Namer(text, small, seeds, alphabet, space)
    names.run()
    m, deep = len(seeds), -(-cap // 2) + 1  # a seed's substring covers at least two symbols
    order = space.array(m, np.int64)
    if names.distinct == m:
        for lo, hi in space.blocks(m):
            order[names.rank[lo:hi]] = np.arange(lo, hi)
    elif m <= (space.memory // SEED_BYTES if fit is None else fit):
        order[:] = doubled(names.rank, deep)
    else:
        reduced = space.array(m + 1, np.int64)
        for lo, hi in space.blocks(m):
            reduced[lo:hi] = names.rank[lo:hi] + 1
        below = suffix_array(reduced, deep, space, alphabet=m + 1, with_lcp=False, fit=fit)[0]
        order[:] = below[1:]  # the sentinel comes first
    sorted_seeds, lcp = space.array(m, np.int64), space.array(m, np.int16)
    for lo, hi in space.blocks(m):
        sorted_seeds[lo:hi] = seeds[order[lo:hi]]
    for lo, hi in space.blocks(m) if with_lcp else ():
        x = np.asarray(sorted_seeds[max(lo - 1, 0) : hi])
        lcp[max(lo, 1) : hi] = common_prefixes(padded, x[:-1], x[1:], cap)
    return _induce(text, small, sorted_seeds, lcp, alphabet, cap, space, with_lcp)


def _run(text, at: int, cap: int) -> int:
    """Length of the run of equal symbols from ``at`` on, up to ``cap``."""
    part = text[at : at + cap]
    other = np.flatnonzero(part != part[0])
    return int(other[0]) if len(other) else len(part)


def _tally(text, at, alphabet: int, space: Workspace) -> np.ndarray:
    """How often each symbol stands at the places ``at`` (None: everywhere)."""
    out = space.array(alphabet, np.int64)
    for lo, hi in space.blocks(len(text) if at is None else len(at)):
        symbol, n = np.unique(text[lo:hi] if at is None else text[at[lo:hi]], return_counts=True)
        out[symbol] += n
    return out


def _induce(text, small, seeds, seed_lcp, alphabet, cap, space, with_lcp) -> tuple[np.ndarray, np.ndarray]:
    n = len(text)
    counts, seed_counts, size_l = _tally(text, None, alphabet, space), _tally(text, seeds, alphabet, space), space.array(alphabet, np.int64)
    sa, lcp = space.array(n, np.int64), space.array(n, np.int16)
    seam = lambda left, right: min(_run(text, left, cap), _run(text, right, cap)) if with_lcp else 0
    present = lambda lo, hi: (np.flatnonzero(counts[lo:hi]) + lo).tolist()
    smallest = int(text[n - 1])
    up = _Inducer(text, lambda at: ~small[at], alphabet, cap, space, with_lcp)
    begin, a = 0, 0
    for c in (c for lo, hi in space.blocks(alphabet) for c in present(lo, hi)):
        up.start()
        at = begin
        while True:
            suf, com = up.queue.pop(c)
            if not len(suf):
                break
            if at == begin:
                com = com.copy()
                com[0] = 0
            sa[at : at + len(suf)], lcp[at : at + len(suf)] = suf, com
            at += len(suf)
            up.read(suf, com)
        size_l[c] = at - begin
        b = a + int(seed_counts[c])
        for lo, hi in ((a + x, a + y) for x, y in space.blocks(b - a)):
            com = np.array(seed_lcp[lo:hi])
            if lo == a:
                com[0] = seam(int(sa[at - 1]), int(seeds[a])) if at > begin else 0
            up.read(np.asarray(seeds[lo:hi]), com)
        begin, a = begin + int(counts[c]), b
    down = _Inducer(text, lambda at: small[at], alphabet, cap, space, with_lcp)
    end = n
    for c in (c for lo, hi in reversed(list(space.blocks(alphabet))) for c in reversed(present(lo, hi))):
        down.start()
        begin = end - int(counts[c])
        split = begin + int(size_l[c])
        at = end
        while True:
            suf, com = down.queue.pop(c)
            if not len(suf):
                break
            # arrival is descending; common prefixes are with the suffix above
            sa[at - len(suf) : at] = suf[::-1]
            lcp[at - len(suf) : at] = np.append(com[1:], np.int16(0))[::-1]
            if at < end:
                lcp[at] = com[0]
            at -= len(suf)
            down.read(suf, com)
        if c == smallest:
            sa[begin], lcp[begin], at = n - 1, 0, begin  # the sentinel has no successor to come from
            if at == split:
                split = begin
        above = seam(int(sa[split - 1]), int(sa[split])) if begin < split < end else 0
        if begin < split < end:
            lcp[split] = above
        elif split == begin and begin < end:
            lcp[begin] = 0
        for hi in range(split, begin, -space.block):
            lo = max(begin, hi - space.block)
            com = np.append(lcp[lo + 1 : hi], np.int16(above))[::-1].astype(np.int16)
            down.read(np.array(sa[lo:hi])[::-1], com)
            above = int(lcp[lo])
        end = begin
    return sa, lcp
