"""Choice of miner and patterns from measured characteristics of the data."""

from __future__ import annotations

import os
from dataclasses import dataclass

from pyspark.sql import DataFrame

from itemset_engine.plans import measures, patterns

#: Clustering from which on transactions count as ordered already, and density from which rows count as dense.
CLUSTERED, DENSE = 0.8, 0.2
#: Entries per item and tile from which on a tile is worth its loop.
REUSED = 2.0
#: Transactions from which on a global sort dominates a run over sparse short rows.
HUGE = 500_000_000
#: Rows that tell how clustered the data is, and rows of a tile there.
SAMPLE_ROWS, TILE_ROWS = 5_000, 256


@dataclass(frozen=True)
class Platform:
    """What the planner knows of the machines."""

    cores: int
    shuffle_partitions: int
    executor_memory: str
    arrow_batch: int
    #: Bytes of second-level cache per core; no setting of Spark tells.
    cache_bytes: int = 1 << 20

    @classmethod
    def of(cls, spark) -> Platform:
        get = lambda k, d: spark.conf.get(k, d)
        return cls(spark.sparkContext.defaultParallelism or os.cpu_count() or 1, int(get("spark.sql.shuffle.partitions", "200")), get("spark.executor.memory", "1g"), int(get("spark.sql.execution.arrow.maxRecordsPerBatch", "10000")))

    def holds(self, profile: dict) -> bool:
        """Whether the caches hold the whole database at eight bytes an entry: then computation is the bound, not memory."""
        return 8 * profile["nnz"] <= self.cores * self.cache_bytes


def facts(db: DataFrame, rows: int = SAMPLE_ROWS, tile_rows: int = TILE_ROWS) -> dict:
    """Clustering and tile reuse of the first ``rows`` transactions in the order they come in."""
    last: dict[str, int] = {}
    entries = runs = pairs = 0
    tiles: dict[str, int] = {}
    for pos, row in enumerate(db.select("items").limit(rows).toLocalIterator()):
        for item in row["items"] or ():
            entries += 1
            runs += last.get(item) != pos - 1
            last[item] = pos
            pairs += tiles.get(item) != pos // tile_rows
            tiles[item] = pos // tile_rows
    joints = entries - len(last)
    return {"clustering": 1 - (runs - len(last)) / joints if joints else None, "reuse": entries / pairs if pairs else None}


@dataclass(frozen=True)
class Choice:
    algo: str
    patterns: frozenset[str]
    reasons: tuple[str, ...]


def choose_algo(profile: dict) -> str:
    """No miner is best everywhere: bit vectors for dense rows over few items, a tree where prefixes are shared and rows long, else arrays."""
    if profile["density"] >= DENSE and profile["m"] <= 4096:
        return "bitmap"
    if profile["avg_len"] >= 20 and profile["density"] >= 0.02:
        return "prefix_tree"
    return "occurrence"


def choose_patterns(profile: dict, algo: str, clustering: float | None = None, reuse: float | None = None, platform: Platform | None = None) -> tuple[frozenset[str], tuple[str, ...]]:
    """The patterns that the measured facts speak for, and why others are off; facts that are not given decide nothing."""
    on, why = set(patterns.applicable(algo)), []

    def off(names: tuple[str, ...], reason: str) -> None:
        for name in names:
            if name in on:
                on.discard(name)
                why.append(f"no {name}: {reason}")

    if clustering is not None and clustering >= CLUSTERED:
        off(("lex",), "rows come clustered already")
    if profile["n"] >= HUGE and profile["density"] < 0.01:
        off(("lex",), "the sort of very many sparse rows costs more than it brings")
    if "lex" in on:
        why.append("lex: rows come in no useful order" + (", and short rows gain most" if profile["avg_len"] < 10 else ""))
    if reuse is not None and reuse < REUSED or reuse is None and profile["density"] < 0.01:
        off(("tile",), "an item is met too rarely within a tile")
    if platform is not None and platform.holds(profile):
        off(("tile", "prefetch", "pointers"), "the caches hold the whole database, so computation is the bound")
    if profile["avg_len"] < 5:
        off(("prefetch", "pointers", "aggregate"), "lists and paths are too short")
    if algo == "bitmap":
        why.append("wide: counting ones is bound by computation")
    return frozenset(on), tuple(why)


def select(db: DataFrame, algo: str | None = None, platform: Platform | None = None) -> Choice:
    """Miner (unless given) and patterns for a database, from its profile, a sample's clustering and tile reuse, and the platform."""
    row = measures.profile(db).first().asDict()
    chosen = algo or choose_algo(row)
    if chosen not in patterns.TUNED:
        return Choice(chosen, frozenset(), ("this algorithm has no patterns",))
    on, why = choose_patterns(row, chosen, **facts(db), platform=platform or Platform.of(db.sparkSession))
    return Choice(chosen, on, why)


def compaction_pays(raw: int, kept: int, moves: int = 2) -> bool:
    """Whether scattered data should be copied together first: ``kept`` of ``raw`` rows are left, which then move ``moves`` times instead of all once."""
    return kept * moves < raw


def representation(profile: dict) -> str:
    """The form with the fewest bytes: dense rows, sparse rows, bit vectors or id lists."""
    n, m, nnz = profile["n"], profile["m"], profile["nnz"]
    cost = {"sparse_rows": 4 * nnz + 8 * n, "dense_rows": n * 8 * -(-m // 64), "bit_vectors": m * 8 * -(-n // 64), "id_lists": 8 * nnz + 8 * m}
    return min(cost, key=lambda k: (cost[k], k))
