"""Exact frequent-itemset mining on Spark with tunable physical layouts."""

__version__ = "0.1.0"
