"""The catalogue of tuning patterns, what each is good for, and which miner takes which."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession

# Pattern, helps spatial locality, temporal locality, latency, computation.
CATALOGUE = [
    ("lex", True, True, False, True),
    ("adapt", True, False, False, False),
    ("aggregate", True, False, True, False),
    ("compact", True, True, False, False),
    ("prefetch", False, False, True, False),
    ("tile", False, True, False, False),
    ("wide", False, False, False, True),
]
# Y applied here, o known elsewhere, - not applicable; by miner.
APPLICABILITY = {
    "lex": {"occurrence": "y", "bitmap": "y", "prefix_tree": "y"},
    "adapt": {"occurrence": "-", "bitmap": "o", "prefix_tree": "y"},
    "aggregate": {"occurrence": "y", "bitmap": "-", "prefix_tree": "y"},
    "compact": {"occurrence": "y", "bitmap": "-", "prefix_tree": "y"},
    "pointers": {"occurrence": "-", "bitmap": "-", "prefix_tree": "y"},
    "tile": {"occurrence": "y", "bitmap": "-", "prefix_tree": "o"},
    "prefetch": {"occurrence": "y", "bitmap": "-", "prefix_tree": "y"},
    "wide": {"occurrence": "-", "bitmap": "y", "prefix_tree": "-"},
}
TUNED = ("occurrence", "bitmap", "prefix_tree")


def applicable(algo: str) -> frozenset[str]:
    """The patterns evaluated for a miner; other algorithms have none."""
    return frozenset(p for p, row in APPLICABILITY.items() if row.get(algo) == "y")


def validate(algo: str, patterns: str | Iterable[str]) -> frozenset[str]:
    """The set meant by ``patterns`` ('none', 'all' or names); ValueError for one the miner doesn't take."""
    if patterns == "none":
        return frozenset()
    if patterns == "all":
        return applicable(algo)
    chosen = frozenset([patterns] if isinstance(patterns, str) else patterns)
    if wrong := chosen - APPLICABILITY.keys():
        raise ValueError(f"unknown patterns: {sorted(wrong)}")
    if wrong := chosen - applicable(algo):
        raise ValueError(f"{algo} doesn't take {sorted(wrong)}")
    return chosen


def applicability(spark: SparkSession) -> DataFrame:
    rows = [(p, m, v) for p, row in APPLICABILITY.items() for m, v in row.items()]
    return spark.createDataFrame(rows, "pattern string, miner string, status string")


#: Bars of the ablation for each miner.
BARS = {
    "occurrence": {"baseline": (), "lex": ("lex",), "reorganised": ("aggregate", "compact"), "prefetch": ("prefetch",), "tile": ("tile",)},
    "bitmap": {"baseline": (), "lex": ("lex",), "wide": ("wide",)},
    "prefix_tree": {"baseline": (), "lex": ("lex",), "reorganised": ("adapt", "aggregate", "compact"), "prefetch": ("pointers", "prefetch")},
}
