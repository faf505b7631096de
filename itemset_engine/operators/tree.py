"""Prefix trees as tables: (node_id, parent_id, rank, depth, count, path).

A node's id is a hash of its path; the path itself is kept, and ``build`` fails on two paths with
one id.  Children of the root have parent 0.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from itemset_engine.operators import kernels
from itemset_engine.plans import storage

ROOT = 0


def _id(path: Column) -> Column:
    return F.when(F.size(path) == 0, F.lit(ROOT).cast("long")).otherwise(F.xxhash64(path))


def _with_ids(nodes: DataFrame) -> DataFrame:
    parent = F.slice("path", F.lit(1), F.size("path") - 1)
    return nodes.select(_id(F.col("path")).alias("node_id"), _id(parent).alias("parent_id"), F.element_at("path", -1).alias("rank"), F.size("path").alias("depth"), "count", "path")


def build(rows: DataFrame, method: str = "relational", checked: bool = False) -> DataFrame:
    """The tree of (ranks, weight).

    'relational' groups every prefix of every row; 'insert' and 'sorted' build partial trees in each
    task, row by row or from sorted rows with one stack, and merge equal nodes.
    """
    if method == "relational":
        prefixes = rows.select("weight", F.explode(F.transform(F.sequence(F.lit(1), F.size("ranks")), lambda j: F.slice("ranks", F.lit(1), j))).alias("path"))
        nodes = prefixes.groupBy("path").agg(F.sum("weight").alias("count"))
    elif method in ("insert", "sorted"):
        nodes = _partial_trees(rows, method).groupBy("path").agg(F.sum("count").alias("count"))
    else:
        raise ValueError(f"tree method {method!r}")
    tree = _with_ids(nodes)
    if checked:
        clash = tree.groupBy("node_id").agg(F.count("*").alias("c")).where("c > 1 or node_id = 0")
        if not clash.isEmpty():
            raise ValueError("two paths share a node id; key nodes by path")
    return tree


def _partial_trees(rows: DataFrame, method: str) -> DataFrame:
    storage.ship_package(rows.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column(0)
            off = lists.offsets.to_numpy().astype(np.int64)
            flat = lists.values.to_numpy(zero_copy_only=False)[off[0] : off[-1]].astype(np.int64)
            db = kernels.Rows(flat, off - off[0], batch.column(1).to_numpy(zero_copy_only=False).astype(np.int64))
            t = kernels.Tree.sorted(db.take(db.order())) if method == "sorted" else kernels.Tree.inserted(db)
            paths: list[list[int]] = [[]]
            for node in range(1, len(t.rank)):
                paths.append([*paths[t.parent[node]], t.rank[node]])
            yield pa.RecordBatch.from_arrays([pa.array(paths[1:], pa.list_(pa.int32())), pa.array(t.count[1:], pa.int64())], names=["path", "count"])

    return rows.where(F.size("ranks") > 0).select("ranks", "weight").mapInArrow(run, "path array<int>, count long")


def depth_first_renumber(tree: DataFrame) -> DataFrame:
    """Nodes with ``visit``, their place in a depth-first walk: storage order for later traversals."""
    from itemset_engine.operators import filters

    return filters.dfs_order(tree.withColumnRenamed("path", "ranks")).withColumnRenamed("ranks", "path")


def node_links(tree: DataFrame, rank: int) -> DataFrame:
    """All nodes of one item."""
    return tree.where(F.col("rank") == rank)


def conditional_base(tree: DataFrame, rank: int) -> DataFrame:
    """(ranks, weight): the paths above an item's nodes with their counts."""
    return node_links(tree, rank).where("depth > 1").select(F.slice("path", F.lit(1), F.col("depth") - 1).alias("ranks"), F.col("count").alias("weight"))


def conditional_base_by_pointers(tree: DataFrame, pointers: DataFrame, rank: int) -> DataFrame:
    """The same without the path column: nodes climb along jump pointers, doubling what they know each round.

    A node of depth d needs about log2(d) joins instead of d.
    """
    at = node_links(tree, rank).select(F.col("node_id").alias("start"), F.col("count").alias("weight"), (F.col("depth") - 1).alias("togo"), F.col("node_id").alias("at"))
    labels = tree.select(F.col("node_id").alias("n"), F.col("rank").alias("label"))
    walk = at.where("togo > 0").select("start", "weight", F.explode(F.sequence(F.lit(1), "togo")).alias("left"), "at")
    hops = sorted((r["hop"] for r in pointers.select("hop").distinct().collect()), reverse=True)  # a handful of hop lengths
    for hop in hops:
        step = pointers.where(F.col("hop") == hop).select(F.col("node_id").alias("from"), "target_id")
        times = 1 if hop != hops[0] else None
        if times is None:  # the longest hop may be needed more than once
            while not walk.where(F.col("left") >= hop).isEmpty():
                walk = storage.stage(_advance(walk, step, hop), "climb")
        else:
            walk = _advance(walk, step, hop)
    named = walk.join(labels, F.col("at") == F.col("n")).select("start", "weight", "label")
    return named.groupBy("start").agg(F.array_sort(F.collect_list("label")).alias("ranks"), F.first("weight").alias("weight")).select("ranks", "weight")


def _advance(walk: DataFrame, step: DataFrame, hop: int) -> DataFrame:
    goes = F.col("left") >= hop
    joined = walk.join(step, (F.col("at") == F.col("from")) & goes, "left")
    return joined.select("start", "weight", F.when(goes, F.col("left") - hop).otherwise(F.col("left")).alias("left"), F.when(goes, F.col("target_id")).otherwise(F.col("at")).alias("at"))


def superlevels(tree: DataFrame, levels: int = 4) -> DataFrame:
    """(super_id, parent_super_id, block, above, paths): each block of ``levels`` levels below one node is a supernode.

    A supernode holds the longest paths within its block as (ranks, counts): what ends at the block's
    border or has no child.  Nodes that several paths share are stored in each; counts go node by
    node, so a transaction that ends midway stays visible.
    """
    block = F.expr(f"cast((depth - 1) div {levels} as int)")
    start = F.expr(f"cast(((depth - 1) div {levels}) * {levels} as int)")
    children = tree.where("depth > 1").select(F.col("parent_id").alias("p")).distinct()
    leaves = tree.join(children, F.col("node_id") == F.col("p"), "left_anti").where(F.col("depth") % levels != 0)
    ends = leaves.select("path", "depth").unionByName(tree.where(F.col("depth") % levels == 0).select("path", "depth"))
    each = ends.select("path", block.alias("block"), F.posexplode(F.transform(F.sequence(start + 1, "depth"), lambda k: _id(F.slice("path", F.lit(1), k)))).alias("k", "id"))
    counted = each.join(tree.select(F.col("node_id").alias("id"), "count"), "id")
    paths = counted.groupBy("path", "block").agg(F.transform(F.array_sort(F.collect_list(F.struct("k", "count"))), lambda c: c["count"]).alias("counts"))
    above = F.slice("path", F.lit(1), F.col("block") * levels)
    inside = F.slice("path", F.col("block") * levels + 1, F.lit(levels))
    grouped = paths.select(above.alias("above"), "block", F.struct(inside.alias("ranks"), "counts").alias("p")).groupBy("above", "block").agg(F.array_sort(F.collect_list("p")).alias("paths"))
    parent = F.slice("above", F.lit(1), F.greatest(F.lit(0), (F.col("block") - 1) * levels))
    return grouped.select(_id(F.col("above")).alias("super_id"), F.when(F.col("block") > 0, _id(parent)).alias("parent_super_id"), "block", "above", "paths")


def expand_superlevels(packed: DataFrame) -> DataFrame:
    """The tree's (path, count) back from supernodes, each once."""
    each = packed.select("above", F.explode("paths").alias("p")).select("above", F.col("p.ranks").alias("r"), F.col("p.counts").alias("c"))
    nodes = F.transform(F.sequence(F.lit(1), F.size("r")), lambda k: F.struct(F.concat("above", F.slice("r", F.lit(1), k)).alias("path"), F.get("c", k - 1).alias("count")))
    return each.select(F.inline(nodes)).distinct()


def jump_pointers(tree: DataFrame, hops: tuple[int, ...] = (1, 2, 4, 8)) -> DataFrame:
    """(node_id, hop, target_id): ancestors at distances of powers of two, by doubling joins; the root ends all."""
    now = tree.where("depth > 1").select("node_id", F.col("parent_id").alias("target_id"))
    out, hop = None, 1
    for wanted in hops:
        while hop < wanted:
            far = now.select(F.col("node_id").alias("mid"), F.col("target_id").alias("end"))
            now = now.join(far, F.col("target_id") == F.col("mid")).select("node_id", F.col("end").alias("target_id"))
            hop *= 2
        if hop != wanted:
            raise ValueError("hops are powers of two, ascending")
        rows = now.select("node_id", F.lit(hop).alias("hop"), "target_id")
        out = rows if out is None else out.unionByName(rows)
    return out


def tree_tiles(tree: DataFrame, tile_nodes: int) -> DataFrame:
    """Nodes with ``tile``: depth-first storage cut into blocks of nodes."""
    return depth_first_renumber(tree).withColumn("tile", F.expr(f"visit div {tile_nodes}"))
