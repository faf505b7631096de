"""The ablation: each pattern alone, all that apply, and the best subset, for miners, workloads and platforms."""

from __future__ import annotations

import itertools
import statistics
import time
from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from itemset_engine.operators import kernels, mining, model
from itemset_engine.plans import measures, patterns, storage

RUNS = "workload string, sf string, algo string, bar string, patterns string, platform string, seconds double, n_itemsets long"


def bars(algo: str) -> dict[str, frozenset[str]]:
    named = {bar: frozenset(p) for bar, p in patterns.BARS[algo].items()}
    return named | {"all": frozenset().union(*named.values())}


def label(on: Iterable[str]) -> str:
    return "+".join(sorted(on)) or "none"


def one(db: Callable[[], DataFrame], support: int, algo: str, on: frozenset[str], repeats: int = 3, **options) -> tuple[float, int]:
    """Median seconds of warm runs, ordering and encoding included, and the number of itemsets."""
    seconds, count = [], 0
    for k in range(repeats + 1):
        seconds.append(measures.timed(lambda: mining.mine(db(), support, algo, on, **options)))
        if k == 0:
            seconds.clear()
            count = mining.mine(db(), support, algo, on, **options).count()
    return statistics.median(seconds), count


def preparation(db: Callable[[], DataFrame], support: int, lex: bool) -> float:
    """Seconds that counting, encoding, merging and (with ``lex``) ordering take before any mining: the cost a pattern must win back."""

    def run() -> DataFrame:
        base = db()
        rows = model.merged(model.encode(base, model.build_dictionary(base, support)))
        if not lex:
            return rows
        n = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        return rows.repartitionByRange(n, F.slice("ranks", 1, 3)).sortWithinPartitions("ranks")

    return measures.timed(run)


def grid(spark: SparkSession, workloads: dict[str, tuple[Callable[[], DataFrame], int, int | None]], algos: Iterable[str] = patterns.TUNED, sf: str = "", platform: str = "", repeats: int = 3) -> DataFrame:
    """One row per workload, miner and bar."""
    rows = []
    for (name, (db, support, max_len)), algo in itertools.product(workloads.items(), algos):
        for bar, on in bars(algo).items():
            seconds, n = one(db, support, algo, on, repeats, max_len=max_len)
            rows.append((name, sf, algo, bar, label(on), platform, seconds, n))
    return spark.createDataFrame(rows, RUNS)


def kernel_runs(rows: kernels.Rows, s: int, algo: str, repeats: int = 3, **more) -> list[tuple[str, float, int]]:
    """(bar, median seconds, itemsets) of a miner's kernel alone in this process: what a pattern does without Spark's start-up around it.

    Ordering belongs to the run; ``more`` are kernel options such as tile_bytes, which stand for a platform.
    """
    out = []
    for bar, on in bars(algo).items():
        chosen = {k: v for k, v in more.items() if k != "tile_bytes" or "tile" in on}
        opts, seconds, n = kernels.options_for(algo, on, **chosen), [], 0
        for _ in range(repeats):
            start = time.perf_counter()
            n = sum(1 for _ in kernels.KERNELS[algo](rows, s, opts, 10**9, kernels.Work()))
            seconds.append(time.perf_counter() - start)
        out.append((bar, statistics.median(seconds), n))
    return out


def best(db: Callable[[], DataFrame], support: int, algo: str, repeats: int = 1, **options) -> tuple[frozenset[str], float]:
    """The fastest subset of patterns: all subsets of those that alone are not slower than the untuned miner."""
    base, _ = one(db, support, algo, frozenset(), repeats, **options)
    alone = {p: one(db, support, algo, frozenset([p]), repeats, **options)[0] for p in sorted(patterns.applicable(algo))}
    useful = [p for p, t in alone.items() if t <= base * 1.02]
    found: dict[frozenset[str], float] = {frozenset(): base} | {frozenset([p]): t for p, t in alone.items()}
    for size in range(2, len(useful) + 1):
        for c in itertools.combinations(useful, size):
            found[frozenset(c)] = one(db, support, algo, frozenset(c), repeats, **options)[0]
    fastest = min(found, key=lambda k: found[k])
    return fastest, found[fastest]


def speedup(runs: DataFrame) -> DataFrame:
    """Runs with ``speedup`` over the untuned run of the same workload, miner and platform."""
    key = ["workload", "sf", "algo", "platform"]
    base = runs.where("bar = 'baseline'").groupBy(*key).agg(F.min("seconds").alias("base_seconds"))
    return runs.join(base, key).withColumn("speedup", F.col("base_seconds") / F.col("seconds"))


def summary(runs: DataFrame) -> DataFrame:
    """Per workload, miner and platform: speedup of the best single bar, of all patterns, of the best bar, and its label."""
    fast = speedup(runs)
    single = F.when(~F.col("bar").isin("baseline", "all", "best"), F.col("speedup"))
    return fast.groupBy("workload", "sf", "algo", "platform").agg(
        F.max(single).alias("single"), F.max(F.when(F.col("bar") == "all", F.col("speedup"))).alias("all"), F.max("speedup").alias("best"), F.max_by("patterns", "speedup").alias("best_patterns"), F.max_by("bar", "speedup").alias("best_bar")
    )


def interaction(runs: DataFrame) -> DataFrame:
    """Joint speedup of all patterns over the product of the single ones: 1 if they don't interact."""
    fast = speedup(runs)
    product = F.exp(F.sum(F.when(~F.col("bar").isin("baseline", "all", "best"), F.log("speedup"))))
    joint = F.max(F.when(F.col("bar") == "all", F.col("speedup")))
    return fast.groupBy("workload", "sf", "algo", "platform").agg(joint.alias("joint"), product.alias("product")).withColumn("interaction", F.col("joint") / F.col("product"))


def table(runs: DataFrame) -> DataFrame:
    """Speedups of all patterns, miners by workloads."""
    return speedup(runs).where("bar = 'all'").groupBy("algo").pivot("workload").agg(F.max("speedup"))


def fastest_untuned(runs: DataFrame) -> DataFrame:
    w = Window.partitionBy("workload", "sf", "platform").orderBy("seconds")
    return runs.where("bar = 'baseline'").withColumn("n", F.row_number().over(w)).where("n = 1").drop("n")


def keep_runs(runs: DataFrame) -> DataFrame:
    return storage.stage(runs, "runs")
