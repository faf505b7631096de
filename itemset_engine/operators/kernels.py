"""Miners inside one group: three representations of a small weighted database, the same answers.

``mine_occurrence`` keeps rows as arrays with an occurrence array per item, ``mine_bitmap`` a bit vector
per item, ``mine_tree`` a prefix tree.  Each gets rows of ascending ranks with weights and yields
(ranks descending from the last item added, support).  ``Work`` counts what a run did, so that effects of
tuning patterns can be told without a clock.
"""

from __future__ import annotations

import time
from collections import Counter
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np

from itemset_engine.functions import codec, wordops

Found = tuple[tuple[int, ...], int]


@dataclass(frozen=True)
class Options:
    """What the tuning patterns switch inside a kernel."""

    lex: bool = False
    dedup: str = "hash"
    counters: str = "interleaved"
    tile_bytes: int = 0
    tile_rows: int = 0
    lookahead: int = 0
    popcount: str = "table"
    wide: bool = False
    zero_escape: bool = False
    tight_ranges: bool = False
    early_stop: bool = False
    adapt: bool = False
    superlevel: int = 0
    hops: tuple[int, ...] = ()
    vector: str = "bits"
    block: int = 16


@dataclass
class Work:
    counts: Counter = field(default_factory=Counter)

    def add(self, name: str, n: int) -> None:
        self.counts[name] += int(n)

    def timed(self, step: str, run: Callable, *args):
        """``run(*args)``, its nanoseconds added to the step's."""
        start = time.perf_counter_ns()
        out = run(*args)
        self.counts[f"ns_{step}"] += time.perf_counter_ns() - start
        return out


class Rows:
    """Weighted rows of ascending ranks, end to end in one array."""

    def __init__(self, flat: np.ndarray, off: np.ndarray, weight: np.ndarray):
        self.flat, self.off, self.weight = flat, off, weight

    @classmethod
    def of(cls, rows: list, weights: list | None = None) -> Rows:
        off = np.concatenate(([0], np.cumsum([len(r) for r in rows]))).astype(np.int64)
        flat = np.array([x for r in rows for x in r], np.int64)
        return cls(flat, off, np.ones(len(rows), np.int64) if weights is None else np.array(weights, np.int64))

    def __len__(self) -> int:
        return len(self.weight)

    @property
    def lengths(self) -> np.ndarray:
        return np.diff(self.off)

    def row_of(self) -> np.ndarray:
        return np.repeat(np.arange(len(self)), self.lengths)

    def lists(self) -> list[tuple[int, ...]]:
        flat = self.flat.tolist()
        return [tuple(flat[a:b]) for a, b in zip(self.off[:-1].tolist(), self.off[1:].tolist())]

    def counts(self, width: int, how: str = "compact") -> np.ndarray:
        """Summed weight per item, exact for any weights: a contiguous vector, or counters beside other fields."""
        w = self.weight[self.row_of()]
        if how == "interleaved":
            table = np.zeros(width, [("count", np.int64), ("start", np.int64), ("item", np.int64)])
            np.add.at(table["count"], self.flat, w)
            return table["count"].copy()
        if not len(w) or w.max() == 1:
            return np.bincount(self.flat, minlength=width).astype(np.int64)
        low, high = w & ((1 << 26) - 1), w >> 26  # each part's sum is exact in a double
        parts = [np.bincount(self.flat, x, width).astype(np.int64) for x in (low, high)]
        return parts[0] + (parts[1] << 26)

    def keep(self, good: np.ndarray) -> Rows:
        """Only items with ``good``; rows left empty go."""
        hit = good[self.flat]
        size = np.bincount(self.row_of()[hit], minlength=len(self)) if len(self) else np.zeros(0, np.int64)
        some = size > 0
        return Rows(self.flat[hit], np.concatenate(([0], np.cumsum(size[some]))).astype(np.int64), self.weight[some])

    def gather(self, start: np.ndarray, size: np.ndarray, weight: np.ndarray) -> Rows:
        """Rows cut out of this one's array."""
        some = size > 0
        start, size, weight = start[some], size[some], weight[some]
        off = np.concatenate(([0], np.cumsum(size))).astype(np.int64)
        at = np.arange(off[-1]) - np.repeat(off[:-1], size) + np.repeat(start, size)
        return Rows(self.flat[at], off, weight)

    def order(self) -> list[int]:
        """Row numbers in lexicographic order; a word precedes its extensions."""
        lists = self.lists()
        return sorted(range(len(lists)), key=lists.__getitem__)

    def take(self, rows) -> Rows:
        rows = np.asarray(rows, np.int64)
        size = self.lengths[rows]
        off = np.concatenate(([0], np.cumsum(size))).astype(np.int64)
        at = np.arange(off[-1]) - np.repeat(off[:-1], size) + np.repeat(self.off[:-1][rows], size)
        return Rows(self.flat[at], off, self.weight[rows])


def merge_equal(db: Rows, method: str = "hash", block: int = 16) -> Rows:
    """Identical rows merged, weights added; four ways to find them."""
    if len(db) < 2:
        return db
    lists = db.lists()
    if method == "hash":
        first: dict[tuple, int] = {}
        group = [first.setdefault(row, i) for i, row in enumerate(lists)]
    elif method == "sort":
        order, group = sorted(range(len(lists)), key=lists.__getitem__), [0] * len(lists)
        head = order[0]
        for i in order:
            if lists[i] != lists[head]:
                head = i
            group[i] = head
    elif method in ("bucket", "bucket_aggregated"):
        group = _bucket_groups(lists, block if method == "bucket_aggregated" else 0)
    else:
        raise ValueError(f"dedup method {method!r}")
    heads, back = np.unique(group, return_inverse=True)
    total = np.zeros(len(heads), np.int64)
    np.add.at(total, back, db.weight)
    out = db.take(heads)
    out.weight = total
    return out


def _bucket_groups(lists: list[tuple], block: int) -> list[int]:
    """Radix buckets by one position after the other; a bucket is a linked list, or blocks of rows if ``block``."""
    group = list(range(len(lists)))
    todo = [(0, list(range(len(lists))))]
    while todo:
        depth, members = todo.pop()
        heads: dict[int, int] = {}
        if block:
            blocks: dict[int, list[list[int]]] = {}
            for i in members:
                key = lists[i][depth] if depth < len(lists[i]) else -1
                chain = blocks.setdefault(key, [[]])
                if len(chain[-1]) == block:
                    chain.append([])
                chain[-1].append(i)
            buckets = {k: [i for b in chain for i in b] for k, chain in blocks.items()}
        else:
            after = dict.fromkeys(members, -1)
            for i in reversed(members):
                key = lists[i][depth] if depth < len(lists[i]) else -1
                after[i] = heads.get(key, -1)
                heads[key] = i
            buckets = {}
            for key, i in heads.items():
                chain = buckets[key] = []
                while i >= 0:
                    chain.append(i)
                    i = after[i]
        for key, same in buckets.items():
            if key < 0:
                for i in same:
                    group[i] = same[0]
            elif len(same) > 1:
                todo.append((depth + 1, same))
    return group


def tile_rows_for(bytes_budget: int, avg_len: float) -> int:
    """Rows of a tile that fits a memory of ``bytes_budget`` bytes at eight bytes an item."""
    return max(1, int(bytes_budget / (8 * max(1.0, avg_len) + 8)))


#: 2048 x 2048 counters are 32 MB; pairs of more items are counted as sorted keys.
MAX_WIDTH = 2048


def _pair_counts(db: Rows, width: int, tile_rows: int) -> np.ndarray:
    """Summed weights of item pairs, tile of rows by tile, into one width x width counter."""
    out = np.zeros((width, width), np.int64)
    exact = int(db.weight.sum()) < 1 << 53
    for a in range(0, len(db), tile_rows):
        b = min(len(db), a + tile_rows)
        dense = np.zeros((b - a, width), np.float64 if exact else np.int64)
        lo, hi = db.off[a], db.off[b]
        dense[np.repeat(np.arange(b - a), db.lengths[a:b]), db.flat[lo:hi]] = 1
        out += (dense.T @ (dense * db.weight[a:b, None])).astype(np.int64)
    return out


def _pair_keys(db: Rows, width: int, tile_rows: int) -> tuple[np.ndarray, np.ndarray]:
    """The same as sorted keys item * width + smaller item, and their summed weights; each tile's sums are added to those before."""
    keys, sums = np.empty(0, np.int64), np.empty(0, np.int64)
    for a in range(0, len(db), tile_rows):
        tile = db.take(np.arange(a, min(len(db), a + tile_rows)))
        place = np.arange(len(tile.flat)) - np.repeat(tile.off[:-1], tile.lengths)  # how many smaller items a row has before this one
        later = np.repeat(np.arange(len(tile.flat)), place)
        earlier = np.arange(len(later)) - np.repeat(np.cumsum(place) - place, place) + np.repeat(tile.off[:-1], tile.lengths)[later]
        own = tile.flat[later] * width + tile.flat[earlier]
        weight = tile.weight[tile.row_of()[later]]
        keys, back = np.unique(np.concatenate((keys, own)), return_inverse=True)
        total = np.zeros(len(keys), np.int64)
        np.add.at(total, back, np.concatenate((sums, weight)))
        sums = total
    return keys, sums


def pair_rows(db: Rows, width: int, opts: Options) -> Callable[[int], tuple[np.ndarray, np.ndarray]]:
    """For each item, the smaller items it stands with and the weights: all counted together, a tile of rows for every item before the next."""
    tile = opts.tile_rows or tile_rows_for(opts.tile_bytes, min(width, MAX_WIDTH))
    if width <= MAX_WIDTH:
        table = _pair_counts(db, width, tile)
        return lambda i: (np.arange(i), table[i, :i])
    keys, sums = _pair_keys(db, width, tile)
    cut = np.searchsorted(keys, np.arange(width + 1) * width)
    return lambda i: (keys[cut[i] : cut[i + 1]] - i * width, sums[cut[i] : cut[i + 1]])


def mine_occurrence(db: Rows, s: int, opts: Options, room: int, work: Work) -> Iterator[Found]:
    """Depth first over arrays: follow an item's occurrences, count what stands before it, go on there.

    With tiling all items of a node are counted together, tile by tile, and each child is handed its counts.
    """

    def visit(db: Rows, suffix: tuple[int, ...], room: int, known: np.ndarray | None = None) -> Iterator[Found]:
        width = int(db.flat.max()) + 1 if len(db.flat) else 0
        if known is None:
            counts = work.timed("frequency", db.counts, width, opts.counters)
            work.add("rows_scanned", len(db))
        else:
            counts = known[:width]
        good = counts >= s
        items = np.flatnonzero(good)
        for i in items.tolist():
            yield (*suffix, i), int(counts[i])
        if room <= 1 or len(items) < 2:
            return
        label = np.full(width, -1, np.int64)
        label[items] = np.arange(len(items))
        db = db.keep(good)
        db = work.timed("merge", merge_equal, Rows(label[db.flat], db.off, db.weight), opts.dedup, opts.block)
        pairs = None
        if opts.tile_rows or opts.tile_bytes:
            pairs = work.timed("frequency", pair_rows, db, len(items), opts)
            work.add("tiled_rows", len(db))
        # The occurrence array: where each item stands, item by item.
        at = np.argsort(db.flat, kind="stable")
        starts = np.searchsorted(db.flat[at], np.arange(len(items) + 1))
        row = db.row_of()
        step = opts.lookahead + 1
        for block in range(0, len(items), step):
            # With a lookahead, the rows of several items' lists are fetched at once.
            many = range(block, min(len(items), block + step))
            where = at[starts[block] : starts[many[-1] + 1]]
            rows = row[where]
            before = where - db.off[rows]
            if opts.lookahead:
                work.add("fetched_together", len(where))
            for i in many:
                counted = None
                if pairs is not None:
                    others, sums = pairs(i)
                    if not (sums >= s).any():
                        work.add("projections_avoided", 1)
                        continue
                    counted = np.zeros(int(items[i]) + 1, np.int64)
                    counted[items[others]] = sums
                    work.add("counts_handed_down", 1)
                part = slice(starts[i] - starts[block], starts[i + 1] - starts[block])
                below = work.timed("project", db.gather, db.off[rows[part]], before[part], db.weight[rows[part]])
                if len(below):
                    back = Rows(items[below.flat], below.off, below.weight)
                    yield from visit(back, (*suffix, int(items[i])), room - 1, counted)

    yield from visit(db.take(db.order()) if opts.lex else db, (), room)


def mine_closed(db: Rows, suffix: int, s: int, room: int, work: Work) -> Iterator[Found]:
    """Closed itemsets whose greatest rank is ``suffix``, from whole rows that hold it, each met once and nothing else stored.

    A closed set is extended by a smaller item j and closed again; the result counts only if the closure
    adds nothing beyond j, for else it is reached from there.
    """

    def closure(db: Rows, total: int) -> tuple[np.ndarray, np.ndarray]:
        counts = db.counts(int(db.flat.max()) + 1)
        work.add("closures", 1)
        return counts, np.flatnonzero(counts == total)

    def visit(db: Rows, counts: np.ndarray, closed: np.ndarray, core: int, total: int) -> Iterator[Found]:
        yield tuple(closed.tolist()), total
        inside = set(closed.tolist())
        row = db.row_of()
        for j in np.flatnonzero(counts[:core] >= s).tolist():
            if j in inside:
                continue
            below = db.take(row[db.flat == j])
            own, more = closure(below, int(counts[j]))
            if len(more) <= room and all(x in inside for x in more[more > j].tolist()):
                yield from visit(below, own, more, j, int(counts[j]))

    total = int(db.weight.sum())
    if len(db.flat) and total >= s:
        counts, closed = closure(db, total)
        if closed[-1] == suffix and len(closed) <= room:
            yield from visit(db, counts, closed, suffix, total)


def _planes(weight: np.ndarray) -> list[tuple[int, np.ndarray]]:
    """Weights as bit planes: (value of the bit, packed rows that have it)."""
    out, k = [], 0
    while len(weight) and int(weight.max()) >> k:
        bits = ((weight >> k) & 1).astype(np.uint8)
        if bits.any():
            out.append((1 << k, wordops.pad_words(bits)))
        k += 1
    return out


def mine_bitmap(db: Rows, s: int, opts: Options, room: int, work: Work) -> Iterator[Found]:
    """Depth first over prefix classes of bit vectors; a row is a bit, its weight spread over bit planes."""
    if opts.lex:
        db = db.take(db.order())
    width = int(db.flat.max()) + 1 if len(db.flat) else 0
    counts = db.counts(width)
    items = np.flatnonzero(counts >= s)
    for i in items.tolist():
        yield (i,), int(counts[i])
    if room <= 1 or len(items) < 2:
        return
    planes = _planes(db.weight)
    unit = len(planes) == 1 and planes[0][0] == 1
    row = db.row_of()
    if opts.vector == "tidlist":
        yield from _mine_tidlists(db, s, items, row, room, work)
        return
    bits = np.zeros((len(items), len(db)), np.uint8)
    label = np.full(width, -1, np.int64)
    label[items] = np.arange(len(items))
    hit = label[db.flat] >= 0
    bits[label[db.flat[hit]], row[hit]] = 1
    words = wordops.pad_words(bits)
    del bits

    def span(v: np.ndarray) -> tuple[int, int]:
        some = np.flatnonzero(v)
        return (int(some[0]), int(some[-1]) + 1) if len(some) else (0, 0)

    full = (0, words.shape[1])
    ranges = [span(v) if opts.zero_escape else full for v in words]

    def support(v: np.ndarray, lo: int) -> int:
        if unit:
            return int(wordops.popcount_np(v, opts.popcount).sum())
        hi = lo + v.shape[-1]
        return sum(value * int(wordops.popcount_np(v & plane[lo:hi], opts.popcount).sum()) for value, plane in planes)

    def visit(members: list[tuple[int, np.ndarray, tuple[int, int]]], suffix: tuple[int, ...], room: int) -> Iterator[Found]:
        for k in range(1, len(members)):
            item, vec, (lo, hi) = members[k]
            name, below = (*suffix, item), []
            for other, v2, (lo2, hi2) in members[:k]:
                a, b = max(lo, lo2), min(hi, hi2)
                if a >= b:
                    work.add("pairs_skipped", 1)
                    continue
                work.add("words", b - a)
                work.add("words_avoided", words.shape[1] - (b - a))
                if opts.early_stop and unit and 64 * (b - a) < s:
                    continue
                v = work.timed("and_count", np.bitwise_and, v2[a - lo2 : b - lo2], vec[a - lo : b - lo])
                c = work.timed("and_count", support, v, a)
                if c >= s:
                    r = (a, b)
                    if opts.tight_ranges:
                        x, y = span(v)
                        v, r = v[x:y], (a + x, a + y)
                    yield (*name, other), c
                    below.append((other, v, r))
            if room > 2 and len(below) > 1:
                yield from visit(below, name, room - 1)

    def supports(both: np.ndarray, lo: int) -> np.ndarray:
        if unit:
            return wordops.popcount_np(both, opts.popcount).sum(1)
        hi = lo + both.shape[1]
        return sum(value * wordops.popcount_np(both & plane[lo:hi], opts.popcount).sum(1).astype(np.int64) for value, plane in planes)

    def visit_wide(names: np.ndarray, table: np.ndarray, at: int, lows: np.ndarray, highs: np.ndarray, suffix: tuple[int, ...], room: int) -> Iterator[Found]:
        """The same for a whole class: its vectors are rows of one table from word ``at`` on, and a member meets all before it at once."""
        for k in range(1, len(names)):
            lo, hi = int(lows[k]), int(highs[k])
            a, b = np.maximum(lows[:k], lo), np.minimum(highs[:k], hi)
            meet = np.flatnonzero(b > a)
            work.add("pairs_skipped", k - len(meet))
            if opts.early_stop and unit:
                meet = meet[64 * (b[meet] - a[meet]) >= s]
            if not len(meet):
                continue
            lo, hi = int(a[meet].min()), int(b[meet].max())
            part = slice(lo - at, hi - at)
            both = work.timed("and_count", np.bitwise_and, table[:, part] if len(meet) == len(table) else table[meet, part], table[k, part])
            work.add("words", both.size)
            work.add("words_avoided", len(meet) * words.shape[1] - both.size)
            work.add("batches", 1)
            counts = work.timed("and_count", supports, both, lo)
            good = np.flatnonzero(counts >= s)
            name = (*suffix, int(names[k]))
            for i in good.tolist():
                yield (*name, int(names[meet[i]])), int(counts[i])
            if room > 2 and len(good) > 1:
                chosen, a, b = both[good], a[meet[good]], b[meet[good]]
                if opts.tight_ranges:
                    some = chosen != 0
                    a, b = lo + some.argmax(1), hi - some[:, ::-1].argmax(1)
                yield from visit_wide(names[meet[good]], chosen, lo, a, b, name, room - 1)

    if opts.wide:
        lows, highs = (np.array([r[j] for r in ranges], np.int64) for j in (0, 1))
        yield from visit_wide(items, words, 0, lows, highs, (), room)
    else:
        yield from visit([(int(i), words[k][ranges[k][0] : ranges[k][1]], ranges[k]) for k, i in enumerate(items)], (), room)


def _mine_tidlists(db: Rows, s: int, items: np.ndarray, row: np.ndarray, room: int, work: Work) -> Iterator[Found]:
    at = np.argsort(db.flat, kind="stable")
    starts = np.searchsorted(db.flat[at], np.arange(int(db.flat.max()) + 2))
    lists = [(int(i), np.sort(row[at[starts[i] : starts[i + 1]]])) for i in items]

    def visit(members: list[tuple[int, np.ndarray]], suffix: tuple[int, ...], room: int) -> Iterator[Found]:
        for k in range(1, len(members)):
            item, tids = members[k]
            below = []
            for other, more in members[:k]:
                both = np.intersect1d(tids, more, assume_unique=True)
                work.add("tids", len(tids) + len(more))
                c = int(db.weight[both].sum())
                if c >= s:
                    yield (*suffix, item, other), c
                    below.append((other, both))
            if room > 2 and len(below) > 1:
                yield from visit(below, (*suffix, item), room - 1)

    yield from visit(lists, (), room)


class Tree:
    """A prefix tree in arrays: node 0 is the root with rank -1; parents come before their children."""

    def __init__(self):
        self.rank, self.parent, self.count, self.depth = [-1], [-1], [0], [0]

    def add(self, parent: int, rank: int) -> int:
        self.rank.append(rank)
        self.parent.append(parent)
        self.count.append(0)
        self.depth.append(self.depth[parent] + 1)
        return len(self.rank) - 1

    @classmethod
    def inserted(cls, db: Rows, work: Work | None = None) -> Tree:
        """One row after the other, each walking down from the root."""
        t, child = cls(), [{}]
        looked = 0
        for row, w in zip(db.lists(), db.weight.tolist()):
            node = 0
            for r in row:
                looked += 1
                nxt = child[node].get(r)
                if nxt is None:
                    nxt = child[node][r] = t.add(node, r)
                    child.append({})
                node = nxt
                t.count[node] += w
        if work:
            work.add("lookups", looked)
        return t

    @classmethod
    def sorted(cls, db: Rows) -> Tree:
        """From lexicographically ordered rows: each shares a prefix with the one before, the rest is new; no lookups."""
        t, path, last = cls(), [0], ()
        for row, w in zip(db.lists(), db.weight.tolist()):
            same = 0
            while same < len(row) and same < len(last) and row[same] == last[same]:
                same += 1
            del path[same + 1 :]
            for r in row[same:]:
                path.append(t.add(path[-1], r))
            for node in path[1:]:
                t.count[node] += w
            last = row
        return t

    def freeze(self, adapt: bool) -> None:
        """Arrays for reading; with ``adapt`` an item is its distance from the parent's, one byte with escapes."""
        self.ranks, self.parents, self.counts, self.depths = (np.array(x, np.int64) for x in (self.rank, self.parent, self.count, self.depth))
        self.delta = None
        if adapt:
            distance = self.ranks - self.ranks[np.maximum(self.parents, 0)]
            distance[0] = 0
            self.delta = np.where(distance < codec.ESCAPE, distance, codec.ESCAPE).astype(np.uint8)
            self.escaped = {int(i): int(distance[i]) for i in np.flatnonzero(distance >= codec.ESCAPE)}

    def bases(self, rank: int, nodes: np.ndarray, opts: Options, work: Work) -> Rows:
        """Conditional pattern base of an item: the path above each of its nodes, with the node's count."""
        deep = self.depths[nodes] - 1
        most = int(deep.max()) if len(deep) else 0
        out = np.full((len(nodes), most), -1, np.int64)
        if opts.superlevel > 1 or opts.hops or opts.lookahead:
            # All nodes climb together, a block of ``levels`` ancestors at a time: in wave k each fetches its k-th block.
            levels = max(1, opts.superlevel)
            live, at = np.arange(len(nodes)), nodes
            wave = 0
            while True:
                stay = deep[live] > wave * levels
                live, at = live[stay], at[stay]
                if not len(live):
                    break
                if opts.hops and wave:  # where a block starts is some jumps from the node itself: no fetch waits for the block below
                    at = self.jumped(nodes[live], wave * levels, work)
                if self.delta is None:
                    above = self.blocks[at]
                else:  # a block holds distances; its ranks follow from that of the node it starts from
                    above = self.ranks[at][:, None] - np.cumsum(self.blocks[at], axis=1)
                    for i in np.flatnonzero(self.wide_blocks[at]):
                        above[i] = self.ranks[at[i]] - np.cumsum(self.escaped_blocks[int(at[i])])
                    work.add("deltas_read", above.size)
                work.add("block_lookups" if levels > 1 else "gathers", len(live) if levels > 1 else 1)
                work.add("waves", int(opts.lookahead > 0))
                for k in range(levels):
                    place = deep[live] - 1 - wave * levels - k
                    ok = place >= 0
                    out[live[ok], place[ok]] = above[ok, k]
                if not opts.hops:
                    at = self.block_up[at]
                wave += 1
        else:
            parent, count = self.parents, 0
            for k, node in enumerate(nodes.tolist()):
                place, r = int(deep[k]) - 1, rank
                while place >= 0:
                    if self.delta is None:
                        node = int(parent[node])
                        r = int(self.ranks[node])
                    else:
                        d = int(self.delta[node])
                        r -= self.escaped[node] if d == codec.ESCAPE else d
                        node = int(parent[node])
                    out[k, place] = r
                    place -= 1
                    count += 1
            work.add("nodes_visited", count)
        some = deep > 0
        flat = out[some]
        return Rows(flat[flat >= 0], np.concatenate(([0], np.cumsum(deep[some]))).astype(np.int64), self.counts[nodes][some])

    def point_ahead(self, hops: tuple[int, ...]) -> None:
        """Jump pointers: each node's ancestor at every distance of ``hops`` (powers of two from 1); the root ends all."""
        self.jumps = {1: np.maximum(self.parents, 0)}
        for hop in sorted(hops)[1:]:
            half = self.jumps[hop // 2]
            self.jumps[hop] = half[half]

    def jumped(self, nodes: np.ndarray, distance: int, work: Work) -> np.ndarray:
        """The ancestors of ``nodes`` at ``distance``, by the longest jumps that fit."""
        for hop in sorted(self.jumps, reverse=True):
            for _ in range(distance // hop):
                nodes = self.jumps[hop][nodes]
                work.add("jumps", 1)
            distance %= hop
        return nodes

    def pack_levels(self, levels: int) -> None:
        """Blocks of the ranks of up to ``levels`` nearest ancestors per node, and the node where the next block starts.

        With differences a block holds each level's distance to the next in a byte; blocks with a longer distance stand apart.
        """
        n = len(self.ranks)
        ranks = np.full((n, levels), -1, np.int64)
        at = np.arange(n)
        for k in range(levels):
            at = np.where(at > 0, self.parents[at], 0)
            ranks[:, k] = np.where(at > 0, self.ranks[at], -1)
        self.block_up = at
        self.blocks = ranks
        if self.delta is not None:
            steps = np.concatenate((self.ranks[:, None], ranks[:, :-1]), axis=1) - ranks
            self.wide_blocks = (steps >= codec.ESCAPE).any(1)
            self.escaped_blocks = {int(i): steps[i] for i in np.flatnonzero(self.wide_blocks)}
            self.blocks = np.where(steps < codec.ESCAPE, steps, codec.ESCAPE).astype(np.uint8)


def mine_tree(db: Rows, s: int, opts: Options, room: int, work: Work) -> Iterator[Found]:
    """Recursive conditional prefix trees."""

    def visit(db: Rows, suffix: tuple[int, ...], room: int) -> Iterator[Found]:
        width = int(db.flat.max()) + 1 if len(db.flat) else 0
        counts = db.counts(width)
        items = np.flatnonzero(counts >= s)
        for i in items.tolist():
            yield (*suffix, i), int(counts[i])
        if room <= 1 or len(items) < 2:
            return
        db = work.timed("merge", merge_equal, db.keep(counts >= s), opts.dedup, opts.block)
        if len(db) == 1:  # a single path: every choice of its items is frequent
            yield from _choices(db.lists()[0], int(db.weight[0]), suffix, room)
            return
        tree = work.timed("build", lambda: Tree.sorted(db.take(db.order())) if opts.lex else Tree.inserted(db, work))
        tree.freeze(opts.adapt)
        work.add("tree_nodes", len(tree.rank) - 1)
        if opts.superlevel > 1 or opts.hops or opts.lookahead:
            tree.pack_levels(max(1, opts.superlevel))
        if opts.hops:
            tree.point_ahead(opts.hops)
        order = np.argsort(tree.ranks, kind="stable")
        starts = np.searchsorted(tree.ranks[order], np.append(items, items[-1] + 1))
        for k, i in enumerate(items.tolist()):
            nodes = order[starts[k] : np.searchsorted(tree.ranks[order], i + 1)]
            base = work.timed("climb", tree.bases, i, nodes, opts, work)
            if len(base):
                yield from visit(base, (*suffix, i), room - 1)

    yield from visit(db.take(db.order()) if opts.lex else db, (), room)


def _choices(path: tuple[int, ...], weight: int, suffix: tuple[int, ...], room: int) -> Iterator[Found]:
    """All subsets of two or more items of a path (single items are known already)."""

    def more(end: int, chosen: tuple[int, ...]) -> Iterator[Found]:
        for k in range(end - 1, -1, -1):
            now = (*chosen, path[k])
            if len(now) > 1:
                yield (*suffix, *now), weight
            if len(now) < room:
                yield from more(k, now)

    yield from more(len(path), ())


KERNELS: dict[str, Callable[..., Iterator[Found]]] = {"occurrence": mine_occurrence, "bitmap": mine_bitmap, "prefix_tree": mine_tree}


#: What a tile of dense rows may take: a second-level cache.
TILE_BYTES = 1 << 20


def options_for(algo: str, patterns: frozenset[str], **more) -> Options:
    """What a set of patterns means inside a miner's kernel; the empty set is the untuned miner."""
    on = patterns.__contains__
    base: dict = {"lex": on("lex"), "dedup": "bucket_aggregated" if on("aggregate") else "bucket"}
    if algo == "occurrence":
        base |= {"counters": "compact" if on("compact") else "interleaved", "tile_bytes": TILE_BYTES if on("tile") else 0, "lookahead": 2 if on("prefetch") else 0}
    elif algo == "bitmap":
        base |= {"wide": on("wide"), "popcount": "native" if on("wide") else "table", "zero_escape": on("lex")}
    else:
        base |= {
            "adapt": on("adapt"), "superlevel": 4 if on("aggregate") else 0, "lookahead": 1 if on("prefetch") else 0,
            "hops": (1, 2, 4, 8) if on("pointers") else (), "dedup": "hash" if on("compact") else base["dedup"],
        }
    return Options(**(base | more))
