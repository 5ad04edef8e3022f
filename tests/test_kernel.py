"""Kernel against the worked example and against brute force over all occurrences; no Spark."""

import itertools
import random

import pytest

from utilseq.operators import kernel as K
from utilseq.sources import toy


def toy_cells(pids=(1, 2, 3)):
    return K.pack(*zip(*[(s, e, i, u) for s, p, e, i, u in toy.rows() if p in pids], strict=True))


def found(f):
    return dict(zip(f.patterns, f.su, strict=True))


EXPECTED = {
    95: {},
    81: {"{a,b,c}": 84},
    68: {"{a,b,c}": 84, "{a,b}": 78, "{b}{a,b,c}": 69},
    54: {"{a,b,c}": 84, "{a,b}": 78, "{b}{a,b,c}": 69, "{b}{a,b}": 67, "{b}{b,c}": 66, "{b}{b}": 63, "{b,c}": 60, "{b}": 54},
}


@pytest.mark.parametrize("limit", EXPECTED)
def test_worked_example(limit):
    assert found(K.mine(toy_cells(), limit)) == EXPECTED[limit]


def test_counts_of_all_patterns():
    assert len(K.brute(toy_cells()).patterns) == 307
    assert [len(K.brute(toy_cells((p,))).patterns) for p in (1, 2, 3)] == [223, 111, 7]
    assert len(K.mine(toy_cells(), 41).patterns) == 17


def test_printed_utilities():
    third = K.pack(*zip(*[(s, e, i, u) for s, p, e, i, u in toy.rows() if s == 3], strict=True))
    assert K.fill(third, ["{a,b}", "{a,b}{c}", "{b}{a}", "{b}{a,c}", "{c}{b}{b}"]) == {"{a,b}": 23, "{a,b}{c}": 26, "{b}{a}": 19, "{b}{a,c}": 22}


def test_remaining_utility_of_third_sequence():
    c = K.pack(*zip(*[(s, e, i, u) for s, p, e, i, u in toy.rows() if s == 3], strict=True))
    assert [(c.labels[i], int(u), int(r)) for i, u, r in zip(c.item, c.u, c.ru, strict=True)] == [("b", 9, 35), ("d", 4, 31), ("a", 8, 23), ("b", 15, 8), ("c", 1, 7), ("a", 4, 3), ("c", 3, 0)]


def test_depth_bound_keeps_late_best():
    c = K.pack([1] * 5, [1, 2, 2, 3, 4], list("xxyyz"), [1, 100, 1, 1, 1])
    assert found(K.mine(c, 102))["{x}{y}{z}"] == 102


def naive(rows):
    """All patterns by explicit occurrences."""
    out = {}
    by = {}
    for s, e, i, u in rows:
        by.setdefault(s, {}).setdefault(e, {}).setdefault(i, 0)
        by[s][e][i] += u
    for elems in by.values():
        best, order = {}, sorted(elems)
        for n in range(1, len(order) + 1):
            for chosen in itertools.combinations(order, n):
                sets = [[c for k in range(1, len(elems[e]) + 1) for c in itertools.combinations(sorted(elems[e]), k)] for e in chosen]
                for combo in itertools.product(*sets):
                    name = "".join("{" + ",".join(x) + "}" for x in combo)
                    util = sum(elems[e][i] for e, x in zip(chosen, combo, strict=True) for i in x)
                    best[name] = max(best.get(name, 0), util)
        for k, v in best.items():
            out[k] = out.get(k, 0) + v
    return out


@pytest.mark.parametrize("seed", range(40))
def test_random_databases(seed):
    r = random.Random(seed)
    rows = [(s, e, r.choice("abcde"), r.randint(1, 20)) for s in range(r.randint(1, 6)) for e in range(r.randint(1, 4)) for _ in range(r.randint(1, 4))]
    cells, truth = K.pack(*zip(*rows, strict=True)), naive(rows)
    assert found(K.brute(cells)) == truth
    total = sum(x[3] for x in rows)
    for share in (5, 10, 20, 40, 100):
        limit = -(-total * share // 100)
        want = {k: v for k, v in truth.items() if v >= limit}
        assert found(K.mine(cells, limit)) == want
        assert found(K.mine(cells, limit, chunk_rows=3)) == want
        assert found(K.mine(cells, limit, width=False, depth=False)) == want
        assert found(K.mine(cells, limit, early=True)) == found(K.mine(cells, limit, early=True, chunk_rows=2)) == want
    some = r.sample(sorted(truth), min(10, len(truth))) + ["{z}", "{a}{z}"]
    assert K.fill(cells, some) == K.fill(cells, some, shared=False) == K.fill(cells, some, chunk_rows=2) == {k: truth[k] for k in some if k in truth}
    short = {k: v for k, v in truth.items() if k.count("{") + k.count(",") <= 2}
    assert found(K.brute(cells, max_len=2)) == short
    assert found(K.brute(cells, max_size=1)) == {k: v for k, v in truth.items() if k.count("{") == 1}


def test_edges():
    empty = K.pack([], [], [], [])
    assert found(K.mine(empty, 1)) == {} and K.fill(empty, ["{a}"]) == {}
    one = K.pack([7], [3], ["a"], [5])
    assert found(K.mine(one, 5)) == {"{a}": 5} and found(K.mine(one, 6)) == {}
    twice = K.pack([1, 1, 1], [1, 1, 2], ["b", "b", "b"], [1, 2, 4])
    assert found(K.mine(twice, 1)) == {"{b}": 4, "{b}{b}": 7}


@pytest.mark.parametrize("limit", [95, 54, 1])
def test_nodes_are_counted_without_keeping_patterns(limit):
    for options in ({}, {"early": True}, {"width": False}, {"chunk_rows": 2}):
        named, counted = K.mine(toy_cells(), limit, **options), K.mine(toy_cells(), limit, named=False, **options)
        assert counted.nodes == named.nodes > 0 and counted.patterns == counted.su == []


def test_patterns_are_handed_on_in_blocks():
    """a search and a completion hold a block of patterns, not all of them."""
    import pyarrow as pa

    cells = toy_cells()
    parts, want = list(K.blocks(cells, 20, block=5, chunk_rows=10)), K.mine(cells, 20, chunk_rows=10)
    assert len(parts) > 5 and max(len(p.patterns) for p in parts) < 30 < len(want.patterns)
    assert found(want) == {k: v for p in parts for k, v in found(p).items()} and sum(p.nodes for p in parts) == want.nodes
    names = [*want.patterns, "{z}", "{a}{z}", "{a}{a}{a}{a}{a}{a}", want.patterns[0]]
    shares = list(K.filled(cells, pa.array(names), block=7))
    assert max(len(some) for some, _ in shares) <= 7 and found(want) == {k: v for some, su in shares for k, v in zip(some.to_pylist(), su.tolist(), strict=True)}
    odd = K.pack([1, 1, 1], [1, 1, 2], ["", "a b", "%7B"], [1, 2, 4])
    assert K.fill(odd, ["{,a b}", "{}{%7B}", "{a b}{%7B}", "{%7B}{}"]) == {"{,a b}": 3, "{}{%7B}": 5, "{a b}{%7B}": 6}


def test_rows_of_a_pid_are_let_go_once_they_are_cells():
    """nothing holds a partition's rows beside its cells while it is mined."""
    import pyarrow as pa

    from utilseq.operators import localmine as L

    columns = [pa.array(x, t) for x, t in zip(zip(*[(1, s, e, i, u) for s, _, e, i, u in toy.rows()], strict=True), (pa.int32(), pa.int64(), pa.int32(), pa.string(), pa.int64()), strict=True)]
    whole = L.by_pid(iter([pa.RecordBatch.from_arrays(columns, list(L.CELL))]))
    del columns
    before = pa.total_allocated_bytes()
    pid, rows = next(whole)
    cells = L._to_cells(rows)
    assert pid == 1 and rows == [] and len(cells) == len(toy_cells()) and pa.total_allocated_bytes() < before


@pytest.mark.parametrize("limit", [95, 54])
def test_children_out_of_reach_are_counted_but_never_sorted(monkeypatch, limit):
    """the same nodes and patterns, fewer rows sorted, and the search starts with a share of the items at a time."""
    rows, grouped, counted = [], K._grouped, K._counted
    monkeypatch.setattr(K, "_grouped", lambda cells, grown: rows.append(len(grown[0])) or grouped(cells, grown))
    for options in ({}, {"depth": False}, {"chunk_rows": 8}, {"width": False, "max_len": 3}):
        monkeypatch.setattr(K, "_counted", lambda cells, grown, *a: (None, grown))
        want, most = K.mine(toy_cells(), limit, **options), sum(rows)
        monkeypatch.setattr(K, "_counted", counted)
        rows.clear()
        got = K.mine(toy_cells(), limit, **options)
        assert found(got) == found(want) and got.nodes == want.nodes and sum(rows) < most
        rows.clear()
    share = K._firsts(toy_cells(), 8)
    assert len(set(share.tolist())) > 1 and all(x.dtype == "int32" for x in (toy_cells().seq, toy_cells().elem_end, toy_cells().item))


def test_cells_in_order_are_not_sorted_again(monkeypatch):
    """runs that share a layout do not each sort it."""
    rows = sorted((s, e, i, u) for s, _, e, i, u in toy.rows())
    want = K.pack(*zip(*rows[::-1], strict=True))
    monkeypatch.setattr(K.np, "lexsort", None)
    got = K.pack(*zip(*rows, strict=True))
    for name in ("item", "u", "ru", "seq", "elem_start", "elem_end", "seq_end", "su"):
        assert getattr(got, name).tolist() == getattr(want, name).tolist()
    with pytest.raises(TypeError):
        K.pack(*zip(*[*rows, rows[-1]], strict=True))  # equal rows are summed, as ever
