"""Lexicographic-tree search over one partition's utility cells, vectorised over whole tree levels.

Numpy and Arrow arrays, no Spark. A node is a pattern; its projection holds one row per ending cell with the best
utility of the pattern ending there (an occurrence's end matters, so never just the sequence maximum).
A chunk of sibling nodes is extended at once: itemset extension takes later cells of the ending element,
sequence extension takes cells of later elements with the running best of earlier ends.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

ITEMSET, SEQUENCE = 0, 1
_BRACES = re.compile(r"\{([^}]*)\}")


@dataclass
class Cells:
    """Cells of whole sequences, sorted by (sequence, element, item)."""

    labels: list[str]  # sorted, so code order is label order
    item: np.ndarray  # code per cell
    u: np.ndarray
    ru: np.ndarray  # utility of everything after the cell in its sequence
    seq: np.ndarray  # dense sequence number per cell
    elem_start: np.ndarray
    elem_end: np.ndarray
    seq_end: np.ndarray
    su: np.ndarray  # utility per sequence

    def __len__(self) -> int:
        return len(self.item)


def _ends(starts: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Per row, start and end of its run, given a boolean mask of run starts."""
    at = np.flatnonzero(starts).astype(_narrow(n))
    run = np.cumsum(starts, dtype=at.dtype) - 1
    return at[run], np.append(at[1:], np.array([n], at.dtype))[run]


def _narrow(n: int) -> type:
    """What places and codes below ``n`` are held in: a partition's cells have five of them each."""
    return np.int32 if n < 1 << 31 else np.int64


def pack(seq, e, item, u) -> Cells:
    """Cells from raw columns with item labels."""
    labels, code = np.unique(np.asarray(item, dtype=object).astype(str), return_inverse=True) if len(seq) else (np.array([], str), np.array([], np.int64))
    return pack_codes(seq, e, [str(x) for x in labels], code, u)


def pack_codes(seq, e, labels: list[str], code, u) -> Cells:
    """Sort (where they are not) and index columns whose items are codes of sorted ``labels``; equal (sequence, element,
    item) rows are summed."""
    seq, e, code, u = np.asarray(seq), np.asarray(e), np.asarray(code), np.asarray(u, dtype=np.int64)
    n = len(seq)
    before, same_seq, same_e = slice(None, -1), seq[1:] == seq[:-1], e[1:] == e[:-1]
    if ((seq[1:] > seq[before]) | same_seq & ((e[1:] > e[before]) | same_e & (code[1:] > code[before]))).all():
        return _indexed(labels, seq, e, code.astype(_narrow(len(labels))), u)
    order = np.lexsort((code, e, seq))
    seq, e, code, u = seq[order], e[order], code[order].astype(_narrow(len(labels))), u[order]
    del order, same_seq, same_e
    if n:
        new = np.r_[True, (seq[1:] != seq[:-1]) | (e[1:] != e[:-1]) | (code[1:] != code[:-1])]
        if not new.all():
            at = np.flatnonzero(new)
            u, seq, e, code = np.add.reduceat(u, at), seq[at], e[at], code[at]
    return _indexed(labels, seq, e, code, u)


def _indexed(labels: list[str], seq, e, code, u) -> Cells:
    """Cells from sorted columns without repeats."""
    n = len(seq)
    seq_new = np.concatenate((np.ones(min(n, 1), bool), seq[1:] != seq[:-1]))
    elem_new = seq_new | np.concatenate((np.ones(min(n, 1), bool), e[1:] != e[:-1]))
    del seq, e
    seq_end = _ends(seq_new, n)[1]
    elem_start, elem_end = _ends(elem_new, n)
    running = np.cumsum(u)
    after = running[seq_end - 1] if n else running.copy()
    after -= running
    dense = np.cumsum(seq_new, dtype=seq_end.dtype) - 1
    su = np.add.reduceat(u, np.flatnonzero(seq_new)) if n else np.zeros(0, np.int64)
    return Cells(labels, code, u, after, dense, elem_start, elem_end, seq_end, su)


@dataclass
class Chunk:
    """Sibling nodes: pattern strings (empty where nodes are only counted), caps, and projections sorted by (node, cell)."""

    patterns: list[str]
    length: np.ndarray
    size: np.ndarray
    node: np.ndarray
    cell: np.ndarray
    best: np.ndarray


@dataclass
class Found:
    patterns: list[str] = field(default_factory=list)
    su: list[int] = field(default_factory=list)
    nodes: int = 0


def _ranges(lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Concatenated ranges lo[k]..hi[k]-1 and, per value, its k."""
    n = np.maximum(hi - lo, 0)
    owner = np.repeat(np.arange(len(lo)), n)
    first = np.cumsum(n) - n
    return np.arange(int(n.sum())) - first[owner] + lo[owner], owner


def _running_best(group_new: np.ndarray, best: np.ndarray) -> np.ndarray:
    """Running maximum that restarts where ``group_new``; exact for any utilities via ranks."""
    values, rank = np.unique(best, return_inverse=True)
    group = np.cumsum(group_new) - 1
    return values[np.maximum.accumulate(group * len(values) + rank) - group * len(values)]


def _root(cells: Cells, at: np.ndarray) -> tuple:
    """One-item patterns of the cells ``at``."""
    return np.zeros(len(at), np.int64), np.full(len(at), SEQUENCE), cells.item[at], at, cells.u[at]


def _firsts(cells: Cells, chunk_rows: int) -> np.ndarray:
    """Per item, the number of the share it starts the search in: shares have about ``chunk_rows`` cells, an item only one."""
    n = np.bincount(cells.item, minlength=len(cells.labels))
    return (np.cumsum(n) - n) // chunk_rows


@dataclass
class Targets:
    """Cells that may extend a pattern: their places, and how many of them come before each cell."""

    at: np.ndarray
    before: np.ndarray

    @classmethod
    def of(cls, cells: Cells, items: np.ndarray) -> Targets:
        """Cells of the items marked in ``items``."""
        keep = items[cells.item]
        return cls(np.flatnonzero(keep), np.concatenate(([0], np.cumsum(keep))))

    def ranges(self, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The targets in lo[k]..hi[k]-1 and, per target, its k."""
        to, owner = _ranges(self.before[lo], self.before[hi])
        return self.at[to], owner


def _extend(cells: Cells, chunk: Chunk, max_len, max_size, targets: Targets | None = None) -> tuple:
    """One-item extensions of a chunk, by ``targets`` if given: (node, step kind, item, cell, best utility ending at the cell)."""
    span = _ranges if targets is None else targets.ranges
    node, cell, best = chunk.node, chunk.cell, chunk.best
    grow = np.ones(len(chunk.patterns), bool) if max_len is None else chunk.length < max_len
    keep = grow[node]
    node, cell, best = node[keep], cell[keep], best[keep]
    to, owner = span(cell + 1, cells.elem_end[cell])
    i_part = (node[owner], np.full(len(to), ITEMSET), cells.item[to], to, best[owner] + cells.u[to])
    if max_size is not None:
        keep = (chunk.size < max_size)[node]
        node, cell, best = node[keep], cell[keep], best[keep]
    if not len(node):
        return i_part
    same = (node[1:] == node[:-1]) & (cells.seq[cell[1:]] == cells.seq[cell[:-1]])
    run, end = _running_best(np.concatenate(([True], ~same)), best), cells.elem_end[cell]
    # up to the end of the next row's element, the best earlier end is this row's running best
    to, owner = span(end, np.where(np.append(same, False), np.append(end[1:], 0), cells.seq_end[cell]))
    s_part = (node[owner], np.full(len(to), SEQUENCE), cells.item[to], to, run[owner] + cells.u[to])
    return tuple(np.concatenate(x) for x in zip(i_part, s_part, strict=True))


def _child_name(parent: str, kind: int, label: str) -> str:
    return f"{parent}{{{label}}}" if kind == SEQUENCE else f"{parent[:-1]},{label}}}"


def _grouped(cells: Cells, grown: tuple) -> tuple:
    """Sort extensions by (node, kind, item, cell); segment starts per child and per (child, sequence)."""
    node, kind, item, cell, best = grown
    width = len(cells.labels)
    child = (node * 2 + kind) * width + item
    n = len(cells)
    fits = len(child) and int(child.max()) < (1 << 62) // max(n, 1)
    order = np.argsort(child * n + cell) if fits else np.lexsort((cell, child))
    child, cell, best = child[order], cell[order], best[order]
    child_new = np.r_[True, child[1:] != child[:-1]]
    seq_new = child_new | np.r_[True, cells.seq[cell[1:]] != cells.seq[cell[:-1]]]
    return child, cell, best, child_new, seq_new


def _measure(cells: Cells, cell, best, child_new, seq_new):
    """Per child: utility, weighted bound (sum of sequence utilities), prefix-extension bound."""
    at = np.flatnonzero(seq_new)
    per_seq = np.maximum.reduceat(best, at)
    after = cells.ru[cell]
    more = np.maximum.reduceat(np.where(after > 0, best + after, 0), at)
    child_at = np.flatnonzero(child_new[at])
    return (np.add.reduceat(x, child_at) for x in (per_seq, cells.su[cells.seq[cell[at]]], more))


def item_weights(cells: Cells) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Per item: its own utility, the utility of the sequences that hold it, the largest of these."""
    k, n = len(cells.labels), len(cells.su) or 1
    held = cells.item * np.int64(n) + cells.seq
    held.sort()
    held = held[np.concatenate((np.ones(min(len(held), 1), bool), held[1:] != held[:-1]))]
    item, su = held // n, cells.su[held % n]
    own, sums, most = np.zeros(k, np.int64), np.zeros(k, np.int64), np.zeros(k, np.int64)
    np.add.at(own, cells.item, cells.u)
    np.add.at(sums, item, su)
    np.maximum.at(most, item, su)
    return own, sums, most


def promising(cells: Cells, min_util: int) -> Cells:
    """Cells of items whose weighted utility reaches ``min_util``, judged again on what is left until no item falls.

    No pattern of that utility holds another item, and sequences and remainders that shrink make every bound tighter.
    """
    while len(cells):
        good = item_weights(cells)[1] >= min_util
        keep = good[cells.item]
        if keep.all():
            break
        cells = _indexed(cells.labels, cells.seq[keep], cells.elem_start[keep], cells.item[keep], cells.u[keep])
    return cells


def _reaching(cells: Cells, grown: tuple, min_util: int) -> tuple:
    """``grown`` without rows of children that cannot reach ``min_util``, told before anything is sorted.

    Rows add what they and all their extensions can be worth into hashed bins; a child's bound is at most its bin's sum.
    """
    node, kind, item, cell, best = grown
    child = ((node * 2 + kind) * len(cells.labels) + item).view(np.uint64)
    bits = max(12, len(child).bit_length())
    place = ((child * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - bits)).view(np.int64)
    worth = np.bincount(place, weights=best + cells.ru[cell], minlength=1 << bits)
    keep = (worth >= min_util * (1 - 1e-9))[place]
    return tuple(x[keep] for x in grown)


def _counted(cells: Cells, grown: tuple, nodes: int, min_util: int, depth: bool) -> tuple[int | None, tuple]:
    """How many children ``grown`` holds, and ``grown`` without rows of those that cannot reach ``min_util``, told by a sum
    per child before anything is sorted. (None, ``grown``) where there are far more possible children than rows.

    Rows count with what they and all their extensions can be worth, or without ``depth`` with their sequence's utility: at
    least the child's utility and its bound, as a sequence counts once there with its best row.
    """
    node, kind, item, cell, best = grown
    child, most = (node * 2 + kind) * len(cells.labels) + item, nodes * 2 * len(cells.labels)
    if most > 4 * len(child) + 1024:
        return None, grown
    met = np.zeros(most, bool)
    met[child] = True
    worth = np.bincount(child, weights=best + cells.ru[cell] if depth else cells.su[cells.seq[cell]], minlength=most)
    keep = np.flatnonzero((worth >= min_util * (1 - 1e-9))[child])
    return int(np.count_nonzero(met)), tuple(x[keep] for x in grown)


def mine(cells: Cells, min_util: int, **options) -> Found:
    """All patterns of utility >= ``min_util`` in these sequences, exactly: what ``blocks`` finds, at once."""
    out = Found()
    for part in blocks(cells, min_util, **options):
        out.patterns += part.patterns
        out.su += part.su
        out.nodes += part.nodes
    return out


#: Patterns that a search or a completion holds before it hands them on.
BLOCK = 50_000


def blocks(cells: Cells, min_util: int, *, max_len=None, max_size=None, width=True, depth=True, early=False, named=True, chunk_rows=400_000, block=BLOCK) -> Iterator[Found]:
    """All patterns of utility >= ``min_util`` in these sequences, exactly, about ``block`` at a time; the nodes of a part are
    those visited since the last.

    ``width`` skips extensions whose weighted bound misses the threshold; ``depth`` stops below a node whose
    prefix-extension bound misses it; ``early`` drops items whose own weighted bound misses it before the search, and
    extensions that a hashed sum of the depth bound rules out before they are counted as nodes. All are over-estimates, so none changes the answer. Without
    ``named`` the same nodes are only counted: no pattern is spelt or kept, however many there are. Work is kept in a stack of chunks that grow to
    about ``chunk_rows`` rows, deepest first, which bounds memory without recursion.
    """
    out = Found()
    if early:
        cells = promising(cells, min_util)
    share = _firsts(cells, chunk_rows)
    stack: list[Chunk | int] = np.unique(share).tolist()[::-1] if len(cells) else []
    while stack:
        if len(out.patterns) >= block:
            yield out
            out = Found()
        chunk = stack.pop()
        if isinstance(chunk, int):
            grown, chunk = _root(cells, np.flatnonzero((share == chunk)[cells.item])), None
        else:
            grown = _extend(cells, chunk, max_len, max_size)
        counted = None
        if early and len(grown[0]):
            grown = _reaching(cells, grown, min_util)
        elif (width or depth) and len(grown[0]):
            counted, grown = _counted(cells, grown, 1 if chunk is None else len(chunk.patterns), min_util, depth)
            out.nodes += counted or 0
        if not len(grown[0]):
            continue
        child, cell, best, child_new, seq_new = _grouped(cells, grown)
        utility, weighted, more = _measure(cells, cell, best, child_new, seq_new)
        ids = child[child_new]
        parent, kind, item = ids // len(cells.labels) // 2, ids // len(cells.labels) % 2, ids % len(cells.labels)
        out.nodes += len(ids) if counted is None else 0
        down = np.ones(len(ids), bool)
        if width:
            down &= weighted >= min_util
        if depth:
            down &= more >= min_util
        down &= more > 0
        length = np.ones(len(ids), np.int64) if chunk is None else chunk.length[parent] + 1
        size = np.ones(len(ids), np.int64) if chunk is None else chunk.size[parent] + kind
        if max_len is not None:
            down &= length < max_len
        names: dict[int, str] | None = None
        if named:
            hit = utility >= min_util
            at = np.flatnonzero(hit | down)
            each = zip(at.tolist(), parent[at].tolist(), kind[at].tolist(), item[at].tolist(), strict=True)
            names = {k: _child_name("" if chunk is None else chunk.patterns[p], step, cells.labels[i]) for k, p, step, i in each}
            at = np.flatnonzero(hit)
            out.patterns += [names[k] for k in at.tolist()]
            out.su += utility[at].tolist()
        stack.extend(_split(cells, names, down, length, size, child_new, cell, best, chunk_rows))
    yield out


def _growth(cells: Cells, number, cell) -> np.ndarray:
    """Rows that each projected row can grow into: the rest of its element, and of its sequence for the first end there."""
    first = np.concatenate(([True], (number[1:] != number[:-1]) | (cells.seq[cell[1:]] != cells.seq[cell[:-1]])))
    return np.where(first, cells.seq_end[cell], cells.elem_end[cell]) - cell


def _split(cells, names, down, length, size, child_new, cell, best, chunk_rows):
    """Cut surviving children into chunks that grow into about ``chunk_rows`` rows; one child is never cut. ``names``: by
    child (or its place among given patterns), None where nodes are only counted. A row at the end of its sequence goes:
    nothing grows from it."""
    number = np.cumsum(child_new) - 1
    keep = np.flatnonzero(down[number] & (cell + 1 < cells.seq_end[cell]))
    number, cell, best = number[keep], cell[keep], best[keep]
    if not len(number):
        return
    start = np.flatnonzero(np.r_[True, number[1:] != number[:-1]])
    block = (np.cumsum(_growth(cells, number, cell)) // chunk_rows)[start]
    edges = np.append(start[np.flatnonzero(np.r_[True, block[1:] != block[:-1]])], len(number))
    for lo, hi in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True):
        ids, node = np.unique(number[lo:hi], return_inverse=True)
        yield Chunk([""] * len(ids) if names is None else [names[k] for k in ids], length[ids], size[ids], node, cell[lo:hi], best[lo:hi])


def brute(cells: Cells, *, max_len=None, max_size=None) -> Found:
    """Every pattern that occurs, unpruned: the reference the pruned search is tested against."""
    return mine(cells, 1, max_len=max_len, max_size=max_size, width=False, depth=False)


def steps(pattern: str) -> list[tuple[int, str]]:
    """Growth path of a pattern: first item of each itemset is a sequence step, the others itemset steps."""
    return [(SEQUENCE if k == 0 else ITEMSET, x) for body in _BRACES.findall(pattern) for k, x in enumerate(body.split(","))]


def _paths(cells: Cells, patterns: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Growth paths of patterns whose items all occur, one a row: a step is kind x items + code, -1 past the end; and each
    row's place in ``patterns``. Rows are sorted and differ."""
    bodies = pc.utf8_slice_codeunits(patterns, 1, -1)
    split = pc.split_pattern(pc.replace_substring(bodies, "}{", ",{"), ",")
    size, tokens = pc.list_value_length(split).to_numpy(), pc.list_flatten(split).dictionary_encode()
    code = {x: k for k, x in enumerate(cells.labels)}
    width = len(cells.labels)
    # the braces that are left begin an itemset, as does every row
    known = [(code.get(x.removeprefix("{"), -1), x.startswith("{")) for x in tokens.dictionary.to_pylist()]
    item, kind = (np.array([x[k] for x in known], np.int64)[tokens.indices.to_numpy()] for k in (0, 1))
    start = np.cumsum(size) - size
    kind[start] = SEQUENCE
    owner = np.repeat(np.arange(len(size)), size)
    at = np.full((len(size), int(size.max())), -1, np.int64)
    at[owner, np.arange(len(owner)) - start[owner]] = np.where(item < 0, -1, kind * width + item)
    rows = np.flatnonzero(np.bincount(owner, weights=item < 0) == 0)
    rows = rows[np.lexsort(at[rows].T[::-1])]
    at = at[rows]
    new = np.concatenate((np.ones(min(len(rows), 1), bool), (at[1:] != at[:-1]).any(axis=1)))
    return at[new], rows[new]


def fill(cells: Cells, patterns: list[str], *, shared=True, chunk_rows=400_000) -> dict[str, int]:
    """Utility of given patterns in these sequences; patterns that do not occur are left out. All at once: see ``filled``."""
    return {k: v for names, su in filled(cells, pa.array(patterns, pa.string()), shared=shared, chunk_rows=chunk_rows) for k, v in zip(names.to_pylist(), su.tolist(), strict=True)}


def filled(cells: Cells, patterns: pa.Array, *, shared=True, chunk_rows=400_000, block=BLOCK) -> Iterator[tuple[pa.Array, np.ndarray]]:
    """Patterns, about ``block`` at a time, and their utility in these sequences; those that do not occur are left out.

    ``shared`` walks a block as one prefix tree, so a common prefix is projected once; otherwise each pattern's
    single path is walked on its own. Only cells of items asked for below a chunk are ever met, and chunks are bounded
    as in ``blocks``. Blocks follow the order of the patterns' text, which keeps prefixes together.
    """
    order = pc.array_sort_indices(patterns) if shared and len(patterns) > block else None
    step = block if shared else 1
    for lo in range(0, len(patterns) if len(cells) else 0, step):
        some = patterns[lo : lo + step] if order is None else patterns.take(order[lo : lo + step])
        paths, place = _paths(cells, some)
        if len(paths):
            su = _walked(cells, paths, chunk_rows)
            yield some.take(pa.array(place[su > 0])), su[su > 0]


def _walked(cells: Cells, paths: np.ndarray, chunk_rows: int) -> np.ndarray:
    """Utility of each of ``paths`` (0 where it does not occur), which are walked as one prefix tree.

    A node of the tree is the first row that holds it, and its level; the rows below it are those up to the next.
    """
    n, deepest = paths.shape
    width = len(cells.labels)
    out = np.zeros(n, np.int64)
    new = np.logical_or.accumulate(np.concatenate((np.ones((1, deepest), bool), paths[1:] != paths[:-1])), axis=1)
    # by level: first rows of its nodes, and in how many rows of the parent's they come
    first = [np.flatnonzero(new[:, d] & (paths[:, d] >= 0)) for d in range(deepest)] + [np.zeros(0, np.int64)]
    until = [np.append(np.flatnonzero(new[:, d]), n) for d in range(deepest)]
    stack: list[tuple] = [(None, 0)]
    while stack:
        chunk, d = stack.pop()
        level = first[d]
        if chunk is None:
            below, owner = np.arange(len(level)), np.zeros(len(level), np.int64)
        else:
            top = np.asarray(chunk.patterns, np.int64)
            end = until[d - 1][np.searchsorted(until[d - 1], top, "right")]
            below, owner = _ranges(np.searchsorted(level, top), np.searchsorted(level, end))
        rows = level[below]
        step = paths[rows, d]
        keys = owner * 2 * width + step
        asked = np.zeros(width, bool)
        asked[step % width] = True
        targets = Targets.of(cells, asked)
        if chunk is None:
            grown = _root(cells, targets.at)
        else:
            grown = _extend(cells, chunk, None, None, targets)
        child = (grown[0] * 2 + grown[1]) * width + grown[2]
        keep = keys[np.minimum(np.searchsorted(keys, child), len(keys) - 1)] == child
        if not keep.any():
            continue
        child, cell, best, child_new, seq_new = _grouped(cells, tuple(x[keep] for x in grown))
        utility, _, _ = _measure(cells, cell, best, child_new, seq_new)
        met = rows[np.searchsorted(keys, child[child_new])]
        ends = paths[met, d + 1] < 0 if d + 1 < deepest else np.ones(len(met), bool)
        out[met[ends]] = utility[ends]
        if d + 1 == deepest:
            continue
        end = until[d][np.searchsorted(until[d], met, "right")]
        down = np.searchsorted(first[d + 1], met) < np.searchsorted(first[d + 1], end)
        none = np.zeros(len(met), np.int64)
        stack.extend((c, d + 1) for c in _split(cells, met.tolist(), down, none, none, child_new, cell, best, chunk_rows))
    return out
