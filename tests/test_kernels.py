"""The three kernels against brute force, for every pattern and random pattern sets."""

import itertools
import random

import pytest

from itemset_engine.operators import kernels as k
from itemset_engine.plans import patterns


def brute(rows, weights, s, room):
    items = sorted({x for r in rows for x in r})
    out = {}
    for n in range(1, min(room, len(items)) + 1):
        for c in itertools.combinations(items, n):
            t = sum(w for r, w in zip(rows, weights) if set(c) <= set(r))
            if t >= s:
                out[c] = t
    return out


def found(algo, rows, weights, s, opts, room=10**9, work=None):
    out = {}
    for items, support in k.KERNELS[algo](k.Rows.of(rows, weights), s, opts, room, work or k.Work()):
        key = tuple(sorted(items))
        assert key not in out
        out[key] = support
    return out


@pytest.mark.parametrize("algo", patterns.TUNED)
def test_master_invariant(algo):
    rng = random.Random(5)
    names = sorted(patterns.applicable(algo))
    for trial in range(25):
        m = rng.randint(1, 8)
        step = 300 if trial % 5 == 0 else 1  # rank gaps beyond one byte
        rows = [sorted(x * step for x in rng.sample(range(m), rng.randint(0, m))) for _ in range(rng.randint(0, 25))]
        weights = [rng.choice([1, 2, 2**40]) if trial % 2 else 1 for _ in rows]
        s, room = rng.choice([1, 2, 4, 2**40]), rng.choice([1, 2, 3, 10])
        expected = brute(rows, weights, s, room)
        for on in [(), *((p,) for p in names), tuple(names), tuple(rng.sample(names, min(2, len(names))))]:
            assert found(algo, rows, weights, s, k.options_for(algo, frozenset(on)), room) == expected, on


@pytest.mark.parametrize("more", [{"tight_ranges": True}, {"vector": "tidlist"}, {"early_stop": True}, {"popcount": "arith"}, {"popcount": "native"}])
def test_bitmap_variants(more):
    rng = random.Random(9)
    rows = [sorted(rng.sample(range(7), rng.randint(1, 7))) for _ in range(150)]
    weights = [1] * len(rows)
    for on in ((), ("lex",), ("lex", "wide")):
        assert found("bitmap", rows, weights, 10, k.options_for("bitmap", frozenset(on), **more)) == brute(rows, weights, 10, 7)


@pytest.mark.parametrize("method", ["hash", "sort", "bucket", "bucket_aggregated"])
def test_merge_equal(method):
    rows = [[0, 1], [0], [0, 1], [2], [0, 1, 2], [0], []]
    out = k.merge_equal(k.Rows.of(rows, [1, 2, 4, 8, 16, 32, 64]), method, block=2)
    assert dict(zip(out.lists(), out.weight.tolist())) == {(0, 1): 5, (0,): 34, (2,): 8, (0, 1, 2): 16, (): 64}


def test_zero_escaping_saves_words_and_changes_nothing():
    rng = random.Random(2)
    rows = sorted(sorted(rng.sample(range(12), 3)) for _ in range(2000))
    plain, tuned = k.Work(), k.Work()
    a = found("bitmap", rows, None, 5, k.options_for("bitmap", frozenset()), work=plain)
    b = found("bitmap", rows, None, 5, k.options_for("bitmap", frozenset(["lex"])), work=tuned)
    assert a == b
    assert tuned.counts["words"] < plain.counts["words"]


def test_tree_forms_agree():
    rng = random.Random(4)
    db = k.Rows.of([sorted(rng.sample(range(9), rng.randint(1, 6))) for _ in range(80)])

    def nodes(t):
        paths = [()]
        for n in range(1, len(t.rank)):
            paths.append((*paths[t.parent[n]], t.rank[n]))
        return dict(zip(paths[1:], t.count[1:]))

    assert nodes(k.Tree.inserted(db)) == nodes(k.Tree.sorted(db.take(db.order())))


def test_weights_beyond_doubles_are_exact():
    db = k.Rows.of([[0], [0]], [2**60 + 1, 2**60])
    assert db.counts(1).tolist() == [2**61 + 1]


def test_closed_kernel():
    rng = random.Random(11)
    for _ in range(60):
        m = rng.randint(1, 8)
        rows = [sorted(rng.sample(range(m), rng.randint(1, m))) for _ in range(rng.randint(1, 25))]
        weights = [rng.choice([1, 3]) for _ in rows]
        s, room = rng.choice([1, 2, 4]), rng.choice([2, 3, 10])
        every = brute(rows, weights, s, 99)
        closed = {c: t for c, t in every.items() if not any(set(c) < set(d) and t == u for d, u in every.items())}
        got = {}
        for i in range(m):
            own = [(r, w) for r, w in zip(rows, weights) if i in r]
            for c, t in k.mine_closed(k.Rows.of([r for r, _ in own], [w for _, w in own]), i, s, room, k.Work()):
                assert c not in got
                got[c] = t
        assert got == {c: t for c, t in closed.items() if len(c) <= room}


def test_closed_sets_are_met_without_the_others():
    """One row of sixty items: 2**60 itemsets, one of them closed."""
    db = k.Rows.of([list(range(60))] * 3)
    work = k.Work()
    assert list(k.mine_closed(db, 59, 2, 10**9, work)) == [(tuple(range(60)), 3)]
    assert work.counts["closures"] == 1


@pytest.mark.parametrize("width", [40, 2500])
def test_pairs_counted_together(width):
    rng = random.Random(3)
    rows = [sorted(rng.sample(range(width), rng.randint(1, 12))) for _ in range(300)]
    weights = [rng.choice([1, 2**41]) for _ in rows]
    pairs = k.pair_rows(k.Rows.of(rows, weights), width, k.Options(tile_rows=37))
    expected = {}
    for r, w in zip(rows, weights):
        for a, b in itertools.combinations(r, 2):
            expected[b, a] = expected.get((b, a), 0) + w
    got = {(i, int(j)): int(c) for i in range(width) for j, c in zip(*pairs(i)) if c}
    assert got == expected


def test_every_pattern_does_its_own_step_among_all():
    rng = random.Random(6)
    rows = sorted(sorted(rng.sample(range(14), rng.randint(6, 13))) for _ in range(400))
    weights = [rng.choice([1, 2, 3]) for _ in rows]
    counts = {}
    for algo in patterns.TUNED:
        work = k.Work()
        found(algo, rows, weights, 40, k.options_for(algo, patterns.applicable(algo)), work=work)
        counts[algo] = work.counts
    assert counts["occurrence"]["tiled_rows"] and counts["occurrence"]["counts_handed_down"] and counts["occurrence"]["fetched_together"]
    assert counts["bitmap"]["batches"] and counts["bitmap"]["words_avoided"] > 0  # whole classes at once, inside their ranges
    tree = counts["prefix_tree"]
    assert tree["block_lookups"] and tree["deltas_read"] and tree["jumps"] and tree["waves"] and not tree["nodes_visited"]


def test_untuned_miners_take_none_of_these_steps():
    rows = [sorted(random.Random(i).sample(range(9), 6)) for i in range(100)]
    for algo in patterns.TUNED:
        work = k.Work()
        found(algo, rows, None, 10, k.options_for(algo, frozenset()), work=work)
        assert not {"tiled_rows", "fetched_together", "batches", "block_lookups", "deltas_read", "jumps", "waves"} & {c for c, n in work.counts.items() if n}


def test_tiling_counts_once():
    """Children are handed their counts: only the root's rows are scanned for frequencies."""
    rng = random.Random(9)
    rows = [sorted(rng.sample(range(10), 5)) for _ in range(300)]
    plain, tiled = k.Work(), k.Work()
    a = found("occurrence", rows, None, 20, k.options_for("occurrence", frozenset()), work=plain)
    b = found("occurrence", rows, None, 20, k.options_for("occurrence", frozenset(["tile"])), work=tiled)
    assert a == b and tiled.counts["rows_scanned"] == len(rows) < plain.counts["rows_scanned"]
