"""Kernels without Spark, against brute force."""

from fractions import Fraction
from itertools import combinations

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from twoscan.functions import tids
from twoscan.functions.exact import least_count, percent, ratio
from twoscan.operators import local_kernel, measures, phase1
from twoscan.operators.chunking import size_chunks
from twoscan.operators.phase1 import occurrences
from twoscan.operators.recount import PoolTree

databases = st.lists(st.lists(st.integers(0, 7), max_size=6), min_size=1, max_size=14)


def brute(db, least):
    out = {}
    for t in db:
        s = sorted(set(t))
        for k in range(1, len(s) + 1):
            for c in combinations(s, k):
                out[c] = out.get(c, 0) + 1
    return {c: n for c, n in out.items() if n >= least}


def mined(db, least, **options):
    rows, codes, names, n = occurrences(pa.array([list(map(str, t)) for t in db], pa.list_(pa.string())))
    got = local_kernel.mine(rows, codes, len(names), n, least, **options)
    names = names.to_pylist()
    return {tuple(int(names[c]) for c in s): int(c) for v in got.levels for s, c in zip(v.sets.tolist(), v.counts)}


@settings(max_examples=150, deadline=None)
@given(databases, st.integers(1, 4), st.sampled_from(["array", "bits", "auto"]), st.booleans(), st.sampled_from([None, True, False]))
def test_chunk_mining_is_exact(db, least, kind, prune, inside):
    assert mined(db, least, kind=kind, prune=prune, count_pairs=inside) == brute(db, least)


def test_both_ways_to_length_two_report_the_same_work():
    rows, codes, names, n = occurrences(pa.array([["a", "b", "c"], ["a", "b"], ["b", "c"], ["a"]]))
    a, b = (local_kernel.mine(rows, codes, len(names), n, 1, count_pairs=x).profile for x in (True, False))
    assert a == b


@settings(max_examples=60, deadline=None)
@given(databases, st.integers(1, 3))
def test_rebuilding_lists_gives_the_same(db, least):
    assert mined(db, least, kind="bits", level_bytes=0) == brute(db, least)


def test_hashed_fields_never_count_too_much():
    r = np.random.default_rng(0)
    rows, codes = np.divmod(np.unique(r.integers(0, 500 * 6, 900)), 6)
    exact = tids.BitLists.build(rows, codes, 6, 500)
    hashed = tids.BitLists.build(rows, codes, 6, 500, width=64)
    assert (hashed.counts() <= exact.counts()).all()


def test_subset_pruning_example():
    sets = np.array([[1, 2, 3], [1, 2, 4], [1, 3, 4], [1, 3, 5], [2, 3, 4]])
    n = 6

    def level(k, before):
        s = np.unique(np.vstack([sets[:, list(c)] for c in combinations(range(3), k)]), axis=0)
        at = local_kernel.find(before, n, s[:, :-1]) if before else np.zeros(len(s), np.int64)
        keys = s[:, -1].astype(np.int64) if k == 1 else at * n + s[:, -1]
        return local_kernel.Level(s.astype(np.int32), np.ones(len(s), np.int64), keys)

    levels = []
    for k in (1, 2, 3):
        levels.append(level(k, levels))
    a, b = local_kernel.extend_by_one(levels[2])
    grown = np.hstack((levels[2].sets[a], levels[2].sets[b, -1:]))
    assert grown.tolist() == [[1, 2, 3, 4], [1, 3, 4, 5]]
    assert local_kernel.prune_by_subsets(levels, n, grown).tolist() == [True, False]


def test_prefix_tree_counts_like_flat_and_makes_fewer_intersections():
    sets = [["1"], ["1", "2"], ["1", "2", "3"], ["1", "2", "3", "4"], ["2", "4"]]
    tree = PoolTree(sets)
    r = np.random.default_rng(1)
    rows, codes = np.divmod(np.unique(r.integers(0, 300 * 4, 700)), 4)
    lists = tids.BitLists.build(rows, codes, 4, 300)
    a, made = tree.count(lists, flat=False)
    b, flat = tree.count(lists, flat=True)
    assert a.tolist() == b.tolist() and made < flat
    held = [{int(c) for c in codes[rows == t]} for t in range(300)]
    for i, n in enumerate(a):
        want = {tree.names.index(x) for x in tree.itemset(i)}
        assert n == sum(want <= h for h in held)


def test_thresholds_are_exact():
    assert least_count(percent("7"), 100) == 7
    assert least_count(ratio("1/3"), 3) == 1
    with pytest.raises(TypeError):
        ratio(0.07)
    with pytest.raises(ValueError):
        ratio("0")


def test_too_many_sets_fails_loudly():
    with pytest.raises(local_kernel.TooManySets):
        mined([list(range(8))] * 3, 1, most_sets=50)


def test_cost_illustrations():
    assert measures.page_reads(10**9, 1, 8000) == 125_000
    assert measures.io_seconds(1_250_000) == 15_000
    assert size_chunks(10_000_000, 20, 1000, 10**6) == {"chunk_rows": 125_000, "mean_list": 2_500, "chunks": 8}
    assert measures.estimate_level_wise(1000, 10**6, Fraction(99, 100), 1000) == 320_000_000
    assert measures.estimate_two_scan(1000, 10_000) == 10_000_000
    assert measures.estimate_two_scan(2000, 1000, chunks=10) == 20_000_000
    assert measures.estimate_two_scan(0, 1000, chunks=10, pool=2500, joins=3) == 75_000_000
    assert measures.improvement(97, 707)["factor"] > 7


@settings(max_examples=200, deadline=None)
@given(databases, st.integers(1, 4), st.fractions(Fraction(1, 10), Fraction(9, 10), max_denominator=20))
def test_merge_bounds(db, n, share):
    """The exact bound loses nothing, and an extension's bound is never above its subset's."""
    chunks = [c for c in (db[len(db) * i // n : len(db) * (i + 1) // n] for i in range(n)) if c]
    mins = [max(1, least_count(share, len(c))) for c in chunks]
    local = [brute(c, m) for c, m in zip(chunks, mins)]
    need = max(1, least_count(share, len(db)))
    truth = brute(db, need)
    pool = {s for x in local for s in x}
    assert set(truth) <= pool
    high = {s: sum(x.get(s, m - 1) for x, m in zip(local, mins)) for s in pool}
    for s, c in truth.items():
        assert high[s] >= c >= need
    for s in pool:
        for t in pool:
            if set(s) < set(t):
                assert high[t] <= high[s]
    assert len(pool) <= len(chunks) * max((len(x) for x in local), default=0) or not pool


@settings(max_examples=60, deadline=None)
@given(databases, st.integers(1, 3))
def test_merges_advance_as_a_plain_merge_does(db, least):
    """Steps of all merges at length 2 against two pointers that stop when one list ends."""
    rows, codes, names, n = occurrences(pa.array([list(map(str, t)) for t in db], pa.list_(pa.string())))
    got = local_kernel.mine(rows, codes, len(names), n, least, kind="array", count_pairs=False, max_len=2)
    lists = [rows[codes == c].tolist() for c in range(len(names)) if (codes == c).sum() >= least]
    want = 0
    for a, b in combinations(lists, 2):
        i = j = 0
        while i < len(a) and j < len(b):
            want += 1
            i, j = i + (a[i] <= b[j]), j + (b[j] <= a[i])
    assert sum(p.compares for p in got.profile if p.k == 2) == want


@settings(max_examples=60, deadline=None)
@given(databases, st.lists(st.lists(st.integers(0, 7), min_size=1, max_size=4, unique=True), min_size=1, max_size=12))
def test_pool_counts_by_arrays_and_bits(db, sets):
    sets = [list(map(str, s)) for s in {tuple(sorted(s)) for s in sets}]
    tree = PoolTree([sorted(s) for s in sets])
    code = {x: i for i, x in enumerate(tree.names)}
    pairs = sorted({(i, code[str(x)]) for i, t in enumerate(db) for x in t if str(x) in code})
    rows, codes = (np.array([p[k] for p in pairs], np.int64) for k in (0, 1))
    for flat in (False, True):
        for kind in (tids.BitLists, tids.ArrayLists):
            counts, _ = tree.count(kind.build(rows, codes, len(code), len(db)), flat)
            for i, c in enumerate(counts):
                assert c == sum(set(tree.itemset(i)) <= set(map(str, t)) for t in db)


def test_chunk_of_many_rare_items_needs_little_memory():
    """20,000 baskets and 200,000 items, of which nearly none is frequent: memory follows the occurrences."""
    import tracemalloc

    r = np.random.default_rng(1)
    both = np.unique(np.concatenate((np.repeat(np.arange(20_000), 10) * 200_000 + r.integers(10, 200_000, 200_000), np.arange(20_000) * 200_000 + r.integers(0, 3, 20_000))))
    tracemalloc.start()
    got = local_kernel.mine(both // 200_000, both % 200_000, 200_000, 20_000, 2000)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert [len(v.sets) for v in got.levels] == [3] and peak < 150 << 20


@settings(max_examples=60, deadline=None)
@given(databases, st.integers(1, 4), st.sampled_from([{}, {"kind": "array"}, {"kind": "hashbits", "width": 16}, {"count_pairs": True}, {"kind": "bits", "count_pairs": False}]))
def test_written_chunks_give_the_answer_of_held_ones(db, quarter, options):
    items = pa.array([list(map(str, t)) for t in db], pa.list_(pa.string()))
    answers = []
    for chunk in (phase1.Chunk(), phase1.Chunk(3)):
        for at in range(0, len(items), 2):
            chunk.add(items.slice(at, 2))
        answers.append(phase1._answer_table(chunk, 0, Fraction(quarter, 8), options).to_pylist())
    assert answers[0] == answers[1]


def test_one_chunk_of_many_baskets_needs_the_memory_of_a_block():
    """5,000,000 occurrences of 300,000 items come in batches; coding them at once takes 181 MB of arrays beside the items."""
    import tracemalloc

    r, vocabulary = np.random.default_rng(0), pa.array([f"item {i}" for i in range(300_000)])
    offsets = pa.array(np.arange(0, 50_001, 50, dtype=np.int32))
    tracemalloc.start()
    arrow, chunk, most = pa.total_allocated_bytes(), phase1.Chunk(), 0
    for _ in range(100):
        codes = np.where(r.random(50_000) < 0.5, r.integers(0, 10, 50_000), r.integers(0, 300_000, 50_000))
        chunk.add(pa.ListArray.from_arrays(offsets, vocabulary.take(pa.array(codes))))
        most = max(most, pa.total_allocated_bytes() - arrow)
    occurring, names = chunk.finish(20_000)
    got = local_kernel.mine_blocks(occurring, chunk.n, 20_000, max_len=1)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert chunk.n == 100_000 and occurring.n_items > 200_000 and len(got.levels[0].sets) == len(names) > 0
    assert peak + most < 200 << 20, (peak, most)


def test_counting_scans_hold_a_block_of_occurrences():
    """Long baskets come in one batch: what is coded at once follows their items and not their number; nothing is left out."""
    from twoscan.operators.recount import _batches

    r = np.random.default_rng(1)
    baskets = [list(map(str, sorted(r.choice(40, r.integers(0, 30), replace=False)))) for _ in range(300)] + [None, ["7", None, "7"]]
    items = pa.array(baskets, pa.list_(pa.string()))
    batch = pa.RecordBatch.from_arrays([items], ["items"])
    parts = list(_batches(iter([batch, batch.slice(0, 0), batch.slice(5, 200)]), 1000, 100))
    assert max(len(x.flatten()) for x in parts) <= 100
    assert [b for x in parts for b in x.to_pylist()] == baskets + baskets[5:205]
    assert {len(x) for x in list(_batches(iter([batch]), 10))[:-1]} == {10}
    known = pa.array(["3", "11", "7"])
    found = [(tuple(y), n + i) for n, x in _numbered(phase1.cut(items, 100)) for i, y in _by_row(*phase1.occurrences_of(x, known))]
    want = [(tuple(j for j, w in enumerate(known.to_pylist()) if w in (b or ())), i) for i, b in enumerate(baskets)]
    assert found == [x for x in want if x[0]]


def _numbered(parts):
    n = 0
    for x in parts:
        yield n, x
        n += len(x)


def _by_row(rows, codes):
    return [(int(i), codes[rows == i].tolist()) for i in np.unique(rows)]
