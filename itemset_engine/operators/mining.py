"""The front of the engine: ``mine`` and its options."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemset_engine.operators import filters, kernels, layout, model, relational, sharded
from itemset_engine.plans import patterns as catalogue
from itemset_engine.plans import storage

ALGORITHMS = ("occurrence", "bitmap", "prefix_tree", "levelwise", "bitmap_levelwise", "builtin", "partitioned", "brute", "auto")
MODES = ("all", "closed", "maximal")


@dataclass(frozen=True)
class MiningSpec:
    """What is asked for, after checks: the engine's own small plan node."""

    support: int
    algo: str
    patterns: frozenset[str]
    mode: str = "all"
    max_len: int | None = None
    min_len: int = 1
    include: tuple[str, ...] = ()
    exclude: tuple[str, ...] = ()
    kernel: dict = field(default_factory=dict)

    def explain(self) -> str:
        on = ",".join(sorted(self.patterns)) or "none"
        limits = f"len {self.min_len}..{self.max_len or 'any'}"
        return f"mine[{self.algo}; patterns {on}; support {self.support}; {self.mode}; {limits}; include {list(self.include)}; exclude {list(self.exclude)}; {self.kernel}]"


def resolve(db: DataFrame, support: float, algo: str = "auto", patterns: str | Iterable[str] = "auto", relative: bool = False, mode: str = "all", max_len: int | None = None, min_len: int = 1, include: Iterable[str] = (), exclude: Iterable[str] = (), **kernel) -> MiningSpec:
    if algo not in ALGORITHMS:
        raise ValueError(f"algo is one of {ALGORITHMS}")
    if mode not in MODES:
        raise ValueError(f"mode is one of {MODES}")
    s = model.resolve_support(db, support, relative)
    if algo == "auto" and mode == "closed":
        algo = "occurrence"  # the miner that meets closed itemsets alone
    if algo == "auto" or patterns == "auto":
        from itemset_engine.plans import tuner

        chosen = tuner.select(db, None if algo == "auto" else algo)
        algo = chosen.algo
        patterns = chosen.patterns if patterns == "auto" else patterns
    return MiningSpec(s, algo, catalogue.validate(algo, patterns) if algo in catalogue.TUNED else frozenset(), mode, max_len, min_len, tuple(include), tuple(exclude), kernel)


def run(db: DataFrame, spec: MiningSpec, groups: int | None = None, budget: int = sharded.GROUP_CELLS, profile: bool = False) -> tuple[DataFrame, DataFrame | None]:
    """Itemsets (items, len, support), and the kernels' counts (metric, value) if the miner has a kernel."""
    if spec.exclude:
        gone = F.lit(list(spec.exclude))
        db = db.withColumn("items", F.array_except("items", gone))
    for item in spec.include:
        db = db.where(F.array_contains("items", item))
    cap = spec.max_len + 1 if spec.max_len is not None and spec.mode != "all" else spec.max_len
    dictionary = model.build_dictionary(db, spec.support)
    encoded = model.encode(db, dictionary)
    work = closed = None
    if spec.algo == "occurrence" and spec.mode == "closed":
        closed = sharded.mine_closed_groups(storage.stage(model.merged(encoded), "rows"), spec.support, spec.max_len, groups, budget)
    if closed is not None:
        mined = storage.stage(closed, "mined")
        found = mined.where("metric is null").select("ranks", "support")
        work = mined.where("metric is not null").groupBy("metric").agg(F.sum("value").alias("value"))
    elif spec.algo in kernels.KERNELS:
        rows = storage.stage(model.merged(encoded), "rows")
        if "lex" in spec.patterns:  # the initial order, which projections inherit
            n = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
            rows = rows.repartitionByRange(n, F.slice("ranks", 1, 3)).sortWithinPartitions("ranks")
        opts = kernels.options_for(spec.algo, spec.patterns, **spec.kernel)
        mined = storage.stage(sharded.mine_groups(rows, spec.support, spec.algo, opts, cap, groups, budget, profile), "mined")
        singles = dictionary.table.select(F.array("rank").alias("ranks"), F.col("freq").alias("support"))
        found = singles.unionByName(mined.where("metric is null").select("ranks", "support")) if cap != 1 else singles
        work = mined.where("metric is not null").groupBy("metric").agg(F.sum("value").alias("value"))
    elif spec.algo == "levelwise":
        found = relational.levelwise(model.merged(encoded), spec.support, cap)
    elif spec.algo == "bitmap_levelwise":
        each = encoded.withColumn("tid", F.monotonically_increasing_id())
        each = each.select("ranks", F.explode(F.sequence(F.lit(1).cast("long"), "weight")).alias("k"), "tid").select(F.struct("tid", "k").alias("tid"), "ranks", F.lit(1).cast("long").alias("weight"))
        found = relational.bitmap_levelwise(layout.lexicographic(each), spec.support, cap)
    elif spec.algo == "builtin":
        n = encoded.agg(F.sum("weight").alias("n")).first()["n"] or 0
        found = relational.builtin(encoded, spec.support, n)
    elif spec.algo == "partitioned":
        found = relational.partitioned(storage.stage(model.merged(encoded), "rows"), spec.support, cap)
    else:
        found = relational.brute(encoded, spec.support)
    out = model.decode(found, dictionary)
    if cap is not None:
        out = out.where(F.col("len") <= cap)
    if spec.mode != "all" and closed is None:
        out = filters.closed(out) if spec.mode == "closed" else filters.maximal(out)
    if spec.max_len is not None:
        out = out.where(F.col("len") <= spec.max_len)
    if spec.min_len > 1:
        out = out.where(F.col("len") >= spec.min_len)
    return filters.containing(out, list(spec.include)), work


def mine(db: DataFrame, support: float, algo: str = "auto", patterns: str | Iterable[str] = "auto", **options) -> DataFrame:
    """Frequent itemsets of a database: (items sorted by text, len, support).

    Every algorithm and pattern set gives the same rows.  ``support`` is absolute, or a fraction of the
    summed weights with relative=True.  Closed and maximal itemsets under max_len are those of
    the whole lattice, cut afterwards: mining goes one item further to tell.
    """
    groups, budget = options.pop("groups", None), options.pop("group_budget", sharded.GROUP_CELLS)
    db = storage.stage(db, "database")  # profile, alphabet and encoding each read it
    return run(db, resolve(db, support, algo, patterns, **options), groups, budget)[0]


def support_of(db: DataFrame, items: list[str]) -> DataFrame:
    """Support of one itemset: a filter and a sum."""
    rows = db
    for item in items:
        rows = rows.where(F.array_contains("items", item))
    weight = F.sum("weight") if "weight" in db.columns else F.count("*")
    return rows.agg(F.coalesce(weight, F.lit(0)).cast("long").alias("support"))


def without(spec: MiningSpec, *names: str) -> MiningSpec:
    return replace(spec, patterns=spec.patterns - set(names))
