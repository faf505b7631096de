"""Registered queries of the engine and the SQL that states each result.

Results hold scalars only: itemsets as text, counts as BIGINT, ratios rounded to six digits.
"""

from __future__ import annotations

import functools
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from itemset_engine import sql_oracles as q
from itemset_engine.functions import codec
from itemset_engine.operators import filters, layout, lists, mining, model, project, relational, tiling, tree, vertical
from itemset_engine.plans import ablation, measures, patterns, storage, tuner
from itemset_engine.sources import readers, synthetic, workloads
from itemset_engine.streaming import windows

Query = Callable[[SparkSession, str], DataFrame]
FLAGSHIP = "itemsets_order_brand_levelwise"
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

#: Thresholds below 1 are relative.
SUPPORT = {w: f for w, (f, _) in workloads.THRESHOLDS.items()} | {"order_part": 2, "table1": 2}
#: Length bound of a query, and the longest itemset that the SQL looks for.
BOUND = {w: b for w, (_, b) in workloads.THRESHOLDS.items()} | {"order_part": None, "table1": None}
LONGEST = {"order_brand": 5, "order_part": 5, "line_attr": 6, "embed_bits": 5, "session_event": 5, "doc_labels": 5, "benchmark_words": 4, "geo_profile": 8, "supplier_profile": 3, "table1": 6}
#: Thresholds for layout measures.
LAYOUT = {"order_brand": 0.005, "customer_brand": 0.005, "doc_words": 0.30, "line_attr": 0.005, "user_event": 0.05}


def add(name: str, run: Query, oracle: str | None = None) -> None:
    QUERIES[name] = run
    if oracle:
        ORACLES[name] = oracle


def db_of(w: str, spark: SparkSession, d: str) -> DataFrame:
    return workloads.WORKLOADS[w](spark, d)


def threshold(db: DataFrame, support: float) -> int:
    return model.resolve_support(db, support, relative=support < 1)


def encoded(w: str, spark: SparkSession, d: str, support: float) -> tuple[DataFrame, model.Dictionary]:
    db = db_of(w, spark, d)
    dictionary = model.build_dictionary(db, threshold(db, support))
    return model.encode(db, dictionary), dictionary


def with_width(w: str, spark: SparkSession, d: str, support: float, run: Callable[[DataFrame, int], DataFrame]) -> DataFrame:
    """``run`` on the encoded database and the size of its alphabet."""
    rows, dictionary = encoded(w, spark, d, support)
    return run(rows, dictionary.size)


def rows_of(w: str, spark: SparkSession, d: str, support: float) -> DataFrame:
    return encoded(w, spark, d, support)[0]


def spread(rows: DataFrame) -> DataFrame:
    """Weighted transactions as that many rows: positions count transactions."""
    each = rows.select("tid", "ranks", F.explode(F.sequence(F.lit(1).cast("long"), "weight")).alias("k"))
    return each.select(F.concat_ws("#", F.col("tid").cast("string"), F.lpad(F.col("k").cast("string"), 12, "0")).alias("tid"), "ranks", F.lit(1).cast("long").alias("weight"))


def lex_of(w: str, spark: SparkSession, d: str, support: float) -> DataFrame:
    rows = rows_of(w, spark, d, support)
    return layout.lexicographic(spread(rows) if w == "line_attr" else rows)


def natural_of(w: str, spark: SparkSession, d: str, support: float) -> DataFrame:
    return layout.natural(rows_of(w, spark, d, support))


def text(col: str) -> Column:
    return F.array_join(F.transform(col, lambda x: x.cast("string")), ",")


def sixth(col: str) -> Column:
    return F.round(col, 6).alias(col)


# --- items and order -----------------------------------------------------------------------------
for _w in LAYOUT:
    add(f"item_frequency_{_w}", lambda s, d, w=_w: model.item_frequency(db_of(w, s, d)), f"with b as ({q.BASKETS[_w][0]}) select item, count(*) as freq from b group by item")
    add(f"item_rank_{_w}", lambda s, d, w=_w: encoded(w, s, d, LAYOUT[w])[1].table, q.base(_w, LAYOUT[_w]) + " select item, freq, cast(rank as int) as rank from d")
    if _w != "line_attr":
        for _kind, _of in (("natural", natural_of), ("lex", lex_of)):
            add(
                f"discontinuity_{_kind}_{_w}", lambda s, d, w=_w, of=_of: measures.discontinuities(of(w, s, d, LAYOUT[w])),
                q.ordered(_w, LAYOUT[_w], _kind == "lex") + ", i as (select rank, pos - row_number() over (partition by rank order by pos) as g from c) select cast(rank as int) as rank, count(*) as freq, count(distinct g) as runs, count(distinct g) - 1 as discontinuities from i group by rank",
            )
            add(
                f"clustering_{_kind}_{_w}", lambda s, d, w=_w, of=_of: measures.clustering(of(w, s, d, LAYOUT[w])).select("nnz", "runs", sixth("clustering")),
                q.ordered(_w, LAYOUT[_w], _kind == "lex") + ", i as (select rank, pos - row_number() over (partition by rank order by pos) as g from c), r as (select rank, count(*) as freq, count(distinct g) as runs from i group by rank) select cast(sum(freq) as bigint) as nnz, cast(sum(runs) as bigint) as runs, round(1 - cast(sum(runs - 1) as double) / sum(freq - 1), 6) as clustering from r",
            )
            add(
                f"range_fill_{_kind}_{_w}", lambda s, d, w=_w, of=_of: measures.range_fill(of(w, s, d, LAYOUT[w])).select("rank", "lo", "hi", "ones", sixth("fill")),
                q.ordered(_w, LAYOUT[_w], _kind == "lex") + " select cast(rank as int) as rank, min(pos) as lo, max(pos) as hi, count(*) as ones, round((max(pos) - min(pos) + 1) / cast((select count(*) from o) as double), 6) as fill from c group by rank",
            )
for _w, _f in (("order_brand", 0.005), ("table1", 2)):
    add(f"lex_order_{_w}", lambda s, d, w=_w, f=_f: lex_of(w, s, d, f).select("pos", "tid", text("ranks").alias("ranks")), q.ordered(_w, _f, True) + " select pos, cast(tid as bigint) as tid, array_to_string(ranks, ',') as ranks from o")
add("adjacent_overlap_order_brand", lambda s, d: measures.adjacent_overlap(lex_of("order_brand", s, d, 0.005)).select(sixth("overlap")), q.ordered("order_brand", 0.005, True) + ", l as (select ranks, lag(ranks) over (order by pos) as b from o) select round(avg(len(list_intersect(ranks, b))), 6) as overlap from l where b is not null")

# --- mining --------------------------------------------------------------------------------------


def mined(w: str, algo: str = "auto", on: object = "auto", support: float | None = None, **options) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        f = SUPPORT[w] if support is None else support
        return model.as_text(mining.mine(db_of(w, spark, d), f, algo, on, relative=f < 1, max_len=options.get("max_len", BOUND[w]), **{k: v for k, v in options.items() if k != "max_len"}))

    return run


def sql_of(w: str) -> str:
    return q.itemsets(w, SUPPORT[w], BOUND[w] or LONGEST[w])


for _algo in ("occurrence", "bitmap", "prefix_tree", "levelwise", "bitmap_levelwise", "builtin", "partitioned", "auto"):
    add(f"itemsets_order_brand_{_algo}", mined("order_brand", _algo), sql_of("order_brand"))
add("itemsets_table1_brute", mined("table1", "brute"), sql_of("table1"))
for _w in ("order_part", "line_attr", "embed_bits", "session_event", "doc_labels", "benchmark_words", "geo_profile", "supplier_profile", "table1"):
    add(f"itemsets_{_w}", mined(_w), sql_of(_w))
for _w in ("customer_brand", "doc_words", "page_words", "user_event", "conv_words"):
    add(f"itemsets_{_w}_len{BOUND[_w]}", mined(_w), sql_of(_w))
# Turns of one conversation share its id, and the alphabet is beyond 256 items: each row is a transaction still.


def _turns(spark: SparkSession, d: str) -> DataFrame:
    turns = spark.read.parquet(f"{d}/conversations.parquet")
    return model.from_arrays(turns.select(F.col("conv_id").alias("tid"), readers.token_items(F.col("text")).alias("items")))


add("itemsets_turn_words_len2", lambda s, d: model.as_text(mining.mine(_turns(s, d), 8, "occurrence", "all", max_len=2)), q.itemsets("turn_words", 8, 2))
# Without a bound on the length; self-joins are too slow for these, so there is no SQL.
for _w in ("customer_brand", "doc_words", "conv_words"):
    add(f"itemsets_{_w}", mined(_w, max_len=None))
for _algo in patterns.TUNED:
    add(f"itemsets_unbounded_customer_brand_{_algo}", mined("customer_brand", _algo, "all", max_len=None))
add("itemsets_page_words_len3", mined("page_words", max_len=3))
for _algo in patterns.TUNED:
    for _p in sorted(patterns.applicable(_algo)):
        add(f"itemsets_{_p}_{_algo}", mined("order_brand", _algo, (_p,)), sql_of("order_brand"))
    for _p in ("none", "all"):
        add(f"itemsets_{_p}_{_algo}", mined("order_brand", _algo, _p), sql_of("order_brand"))
add("itemsets_tidlist_bitmap", mined("order_brand", "bitmap", "none", vector="tidlist"), sql_of("order_brand"))
add("itemsets_tight_ranges_bitmap", mined("order_brand", "bitmap", "all", tight_ranges=True), sql_of("order_brand"))
add("itemsets_early_stop_bitmap", mined("order_brand", "bitmap", "all", early_stop=True), sql_of("order_brand"))
add("itemsets_arith_popcount_bitmap", mined("order_brand", "bitmap", "none", popcount="arith"), sql_of("order_brand"))
for _w in ("line_attr", "customer_brand"):
    for _algo in patterns.TUNED:
        add(f"itemsets_{_w}_{_algo}", mined(_w, _algo, "all"), sql_of(_w))
add("itemsets_resharded_order_brand", mined("order_brand", "occurrence", "all", group_budget=2_000), sql_of("order_brand"))
for _w in ("order_brand", "line_attr", "table1"):
    for _mode in ("closed", "maximal"):
        add(f"{_mode}_{_w}", mined(_w, mode=_mode), q.closed(_w, SUPPORT[_w], LONGEST[_w], _mode == "maximal"))
add("itemsets_include_order_brand", mined("order_brand", include=("Brand#11",)), f"select * from ({sql_of('order_brand')}) where list_contains(string_split(itemset, '|'), 'Brand#11')")
add("itemsets_exclude_order_brand", mined("order_brand", exclude=("Brand#11",)), f"select * from ({sql_of('order_brand')}) where not list_contains(string_split(itemset, '|'), 'Brand#11')")


def all_of(w: str, spark: SparkSession, d: str) -> DataFrame:
    return storage.stage(mining.mine(db_of(w, spark, d), SUPPORT[w], relative=SUPPORT[w] < 1, max_len=BOUND[w]), "itemsets")


add("top_k_order_brand", lambda s, d: model.as_text(filters.top_k(all_of("order_brand", s, d), 50, 2)), f"select * from ({sql_of('order_brand')}) where len >= 2 order by support desc, len, string_split(itemset, '|') limit 50")
add("top_k_by_length_order_brand", lambda s, d: model.as_text(filters.top_k_by_length(all_of("order_brand", s, d), 10)), f"select itemset, len, support from (select *, row_number() over (partition by len order by support desc, string_split(itemset, '|')) as n from ({sql_of('order_brand')})) where n <= 10")
add("output_profile_order_brand", lambda s, d: measures.output_profile(all_of("order_brand", s, d)), f"select len, count(*) as itemsets, min(support) as least, max(support) as most from ({sql_of('order_brand')}) group by len")
for _w, _c in (("order_brand", 0.1), ("geo_profile", 0.5)):

    def _rules(s, d, w=_w, c=_c):
        db = db_of(w, s, d)
        n = db.count()
        half_up = lambda c: (F.floor(F.col(c) * 1e6 + 0.5) / 1e6).alias(c)  # noqa: E731  round() settles ties differently in the two engines
        return filters.rules(all_of(w, s, d), n, c).select("antecedent", "consequent", "support", half_up("confidence"), half_up("lift"), half_up("leverage"))

    add(f"rules_{_w}", _rules, q.rules(_w, SUPPORT[_w], LONGEST[_w], _c))
add("lattice_edges_order_brand", lambda s, d: filters.lattice_edges(all_of("order_brand", s, d)), f"{q.base('order_brand', 0.005)}, {q.levels(5)}, {q._SPLIT} select child, itemset as parent from up")


def _dfs(s, d):
    rows, dictionary = encoded("table1", s, d, 2)
    found = mining.mine(db_of("table1", s, d), 2)
    coded = found.select("items", F.explode("items").alias("item")).join(dictionary.table, "item").groupBy("items").agg(F.array_sort(F.collect_list("rank")).alias("ranks"))
    return filters.dfs_order(coded).select(F.array_join("items", "|").alias("itemset"), F.col("visit").cast("long").alias("visit"))


add("dfs_order_table1", _dfs, f"{q.base('table1', 2)}, {q.levels(6)}, r as (select itemset, list(d.rank order by d.rank) as ranks from (select itemset, unnest(string_split(itemset, '|')) as item from f) join d using (item) group by itemset) select itemset, row_number() over (order by ranks) - 1 as visit from r")
add("support_of_order_brand", lambda s, d: mining.support_of(db_of("order_brand", s, d), ["Brand#11", "Brand#12"]), f"with b as ({q.BASKETS['order_brand'][0]}) select count(*) as support from (select tid from b where item in ('Brand#11', 'Brand#12') group by tid having count(*) = 2)")


def _batch(s, d):
    rows, dictionary = encoded("order_brand", s, d, 0.005)
    # All pairs of the alphabet, made inside one row: at most 256 ranks, which is what literal alphabets are bounded by.
    every = dictionary.table.where("rank < 256").agg(F.array_sort(F.collect_list("rank")).alias("r"))
    pairs = F.flatten(F.transform("r", lambda x: F.transform(F.filter("r", lambda y: y > x), lambda y: F.array(x, y))))
    wanted = every.select(F.explode(pairs).alias("ranks"))
    return model.as_text(model.decode(relational.support_batch(rows.select("ranks", "weight"), wanted), dictionary))


add("support_batch_order_brand", _batch, q.base("order_brand", 0.005) + ", y as (select a.item || '|' || b.item as itemset, count(*) as support from x a join x b on a.tid = b.tid and a.item < b.item group by 1), z as (select a.item || '|' || b.item as itemset from d a join d b on a.item < b.item) select itemset, 2 as len, coalesce(support, 0) as support from z left join y using (itemset)")

# --- counting ------------------------------------------------------------------------------------
_PAIRS = " select cast(a.rank as int) as rank_a, cast(b.rank as int) as rank_b, count(*) as support from x a join x b on a.tid = b.tid and a.rank < b.rank group by 1, 2"
for _w in ("order_brand", "customer_brand"):
    _sql = q.base(_w, 0.005) + _PAIRS
    add(f"cofreq_{_w}", lambda s, d, w=_w: tiling.pair_counts(rows_of(w, s, d, 0.005)), _sql)
    for _t in (64, 4096):
        add(f"cofreq_tiled_{_t}_{_w}", lambda s, d, w=_w, t=_t: with_width(w, s, d, 0.005, lambda rows, n: tiling.tiled_counts(rows, n, t)), _sql)
    add(f"per_item_counts_{_w}", lambda s, d, w=_w: with_width(w, s, d, 0.005, lambda rows, n: tiling.per_item_counts(storage.stage(rows, "rows"), list(range(n)))), _sql)
    for _m in ("table", "arith", "native"):
        add(f"bitmap_and_pairs_{_m}_{_w}", lambda s, d, w=_w, m=_m: vertical.pair_supports(storage.stage(vertical.bitmaps(lex_of(w, s, d, 0.005), 4096), "vectors"), m), _sql)
    add(f"cooccurrence_dense_{_w}", lambda s, d, w=_w: tiling.cooccurrence_dense(storage.stage(vertical.bitmaps(natural_of(w, s, d, 0.005), 4096), "vectors")), _sql)
add("calc_freq_order_brand", lambda s, d: tiling.calc_freq(rows_of("order_brand", s, d, 0.005), 3), q.base("order_brand", 0.005) + " select cast(b.rank as int) as rank, count(*) as support from x a join x b on a.tid = b.tid and b.rank <> 3 where a.rank = 3 group by 1")
add("counter_vector_order_brand", lambda s, d: with_width("order_brand", s, d, 0.005, lists.counter_vector).select(F.posexplode("counters").alias("rank", "freq")), q.base("order_brand", 0.005) + " select cast(rank as int) as rank, freq from d")
for _m in ("hash", "sort", "bucket", "bucket_aggregated"):
    for _w, _f in (("line_attr", 0.005), ("order_brand", 0.005)):
        add(
            f"dedup_{_w}_{_m}", lambda s, d, w=_w, f=_f, m=_m: tiling.dedup_transactions(rows_of(w, s, d, f).select("ranks", "weight"), m).select(text("ranks").alias("ranks"), "weight"),
            q.ordered(_w, _f, True) + " select array_to_string(ranks, ',') as ranks, count(*) as weight from t group by ranks",
        )
add("project_order_brand", lambda s, d: project.project(rows_of("order_brand", s, d, 0.005), [7, 4]).groupBy("ranks").agg(F.sum("weight").alias("weight")).select(text("ranks").alias("ranks"), "weight"), q.ordered("order_brand", 0.005, True) + " select coalesce(array_to_string(list_filter(ranks, lambda r: r < 4), ','), '') as ranks, count(*) as weight from t where list_contains(ranks, 4) and list_contains(ranks, 7) group by 1")
add("project_all_order_brand", lambda s, d: project.compacted(project.project_all(model.merged(rows_of("order_brand", s, d, 0.005)))).select(F.get("suffix", F.lit(0)).alias("suffix"), text("ranks").alias("ranks"), "weight"), q.ordered("order_brand", 0.005, True) + ", e as (select ranks, unnest(range(2, len(ranks) + 1)) as k from t) select cast(ranks[k] as int) as suffix, array_to_string(ranks[1:k - 1], ',') as ranks, count(*) as weight from e group by 1, 2")

# --- vertical forms ------------------------------------------------------------------------------
for _m in ("table", "arith", "native"):
    add(f"vertical_popcount_{_m}", lambda s, d, m=_m: vertical.ones_count(vertical.bitmaps(natural_of("order_brand", s, d, 0.005)), m), q.base("order_brand", 0.005) + " select cast(rank as int) as rank, freq as ones from d")
add("vertical_popcount_builtin", lambda s, d: vertical.builtin_ones(vertical.builtin_bitmaps(natural_of("order_brand", s, d, 0.005))), q.base("order_brand", 0.005) + " select cast(rank as int) as rank, freq as ones from d")
for _w in ("order_brand", "customer_brand"):
    add(f"ranges_{_w}", lambda s, d, w=_w: vertical.ranges(lex_of(w, s, d, 0.005)), q.ordered(_w, 0.005, True) + " select cast(rank as int) as rank, min(pos) as lo, max(pos) as hi, count(*) as ones from c group by rank")
    for _kind, _of in (("natural", natural_of), ("lex", lex_of)):
        add(
            f"words_skipped_{_kind}_{_w}", lambda s, d, w=_w, of=_of: vertical.words_processed(storage.stage(vertical.bitmaps(of(w, s, d, 0.005), 4096), "vectors")),
            q.ordered(_w, 0.005, _kind == "lex") + ", v as (select rank, pos // 4096 as chunk, min(pos) // 64 as lo, max(pos) // 64 as hi from c group by 1, 2) select cast(count(*) * 64 as bigint) as shared_chunk_words, cast(sum(greatest(0, least(a.hi, b.hi) - greatest(a.lo, b.lo) + 1)) as bigint) as range_words from v a join v b on a.chunk = b.chunk and a.rank < b.rank",
        )
add("tidlists_table1", lambda s, d: vertical.tidlists(lex_of("table1", s, d, 2)).select("rank", text("tids").alias("tids")), q.ordered("table1", 2, True) + " select cast(rank as int) as rank, string_agg(cast(pos as varchar), ',' order by pos) as tids from c group by rank")
add("occurrence_array_order_brand", lambda s, d: tiling.occurrence_array(natural_of("order_brand", s, d, 0.005), 1000).select("rank", "chunk", F.size("tids").cast("long").alias("n"), F.element_at("tids", 1).alias("first")), q.ordered("order_brand", 0.005, False) + " select cast(rank as int) as rank, cast(pos // 1000 as int) as chunk, count(*) as n, min(pos) as first from c group by 1, 2")


def _diffsets(s, d):
    rows, dictionary = encoded("customer_brand", s, d, 0.005)
    tids = storage.stage(vertical.tidlists(layout.natural(rows)), "tids")
    pairs = dictionary.table.where("rank > 0").select(F.lit(0).alias("rank_a"), F.col("rank").alias("rank_b"))
    return vertical.diffsets(tids, pairs).groupBy("rank_a", "rank_b").agg(F.sum(F.size("diff")).cast("long").alias("n"))


add("diffsets_customer_brand", _diffsets, q.base("customer_brand", 0.005) + ", p as (select rank as b from d where rank > 0) select 0 as rank_a, cast(b as int) as rank_b, count(*) as n from x cross join p where rank = 0 and not exists (select 1 from x y where y.tid = x.tid and y.rank = p.b) group by b")
add("dense_rows_order_brand", lambda s, d: with_width("order_brand", s, d, 0.005, vertical.dense_rows).select("tid", F.get("bits", F.lit(0)).alias("bits")), q.base("order_brand", 0.005) + " select tid, cast(sum(cast(1 as bigint) << cast(rank as int)) as bigint) as bits from x group by tid")
add("horizontal_again_order_brand", lambda s, d: vertical.to_horizontal(vertical.tidlists(natural_of("order_brand", s, d, 0.005))).select("pos", text("ranks").alias("ranks")), q.ordered("order_brand", 0.005, False) + " select pos, array_to_string(ranks, ',') as ranks from o")

# --- trees ---------------------------------------------------------------------------------------


def tree_of(w: str, s: SparkSession, d: str, f: float, method: str = "relational") -> DataFrame:
    return tree.build(model.merged(rows_of(w, s, d, f)), method)


for _w, _f in (("order_brand", 0.005), ("geo_profile", 0.05), ("line_attr", 0.005)):
    for _m in ("relational", "insert", "sorted"):
        add(f"tree_nodes_{_m}_{_w}", lambda s, d, w=_w, f=_f, m=_m: tree_of(w, s, d, f, m).select(text("path").alias("path"), "rank", "depth", "count"), q.tree(_w, _f) + " select array_to_string(path, ',') as path, cast(rank as int) as rank, cast(depth as int) as depth, count from nodes")
_BASE5 = q.tree("order_brand", 0.005) + " select coalesce(array_to_string(path[1:depth - 1], ','), '') as ranks, count as weight from nodes where rank = 5 and depth > 1"
add("conditional_base_order_brand", lambda s, d: tree.conditional_base(tree_of("order_brand", s, d, 0.005), 5).select(text("ranks").alias("ranks"), "weight"), _BASE5)


def _by_pointers(s, d):
    t = storage.stage(tree_of("order_brand", s, d, 0.005), "tree")
    hops = storage.stage(tree.jump_pointers(t, (1, 2, 4)), "pointers")
    return tree.conditional_base_by_pointers(t, hops, 5).select(text("ranks").alias("ranks"), "weight")


add("conditional_base_pointers_order_brand", _by_pointers, _BASE5)
add("jump_pointers_order_brand", lambda s, d: tree.jump_pointers(storage.stage(tree_of("order_brand", s, d, 0.005), "tree"), (1, 2, 4)).groupBy("hop").agg(F.count("*").alias("n")), q.tree("order_brand", 0.005) + " select cast(h as int) as hop, count(*) as n from nodes, (values (1), (2), (4)) as v(h) where depth > h group by h")
add("node_links_order_brand", lambda s, d: tree_of("order_brand", s, d, 0.005).groupBy("rank").agg(F.count("*").alias("nodes"), F.sum("count").alias("support")), q.tree("order_brand", 0.005) + " select cast(rank as int) as rank, count(*) as nodes, cast(sum(count) as bigint) as support from nodes group by rank")
add("depth_first_table1", lambda s, d: tree.depth_first_renumber(tree_of("table1", s, d, 2)).select(text("path").alias("path"), "visit"), q.tree("table1", 2) + " select array_to_string(path, ',') as path, row_number() over (order by path) - 1 as visit from nodes")
add("tree_tiles_order_brand", lambda s, d: tree.tree_tiles(tree_of("order_brand", s, d, 0.005), 256).groupBy("tile").agg(F.count("*").alias("nodes"), F.sum("count").alias("weight")), q.tree("order_brand", 0.005) + ", v as (select count, row_number() over (order by path) - 1 as visit from nodes) select visit // 256 as tile, count(*) as nodes, cast(sum(count) as bigint) as weight from v group by 1")
_STEP = "rank - coalesce(path[depth - 1], -1)"
for _w, _f in (("order_brand", 0.005), ("order_part", 2)):
    add(f"delta_codec_stats_{_w}", lambda s, d, w=_w, f=_f: measures.tree_size(tree_of(w, s, d, f)), q.tree(_w, _f) + f", z as (select {_STEP.replace('path[depth - 1]', 'case when depth > 1 then path[depth - 1] end')} as step from nodes) select count(*) as nodes, 4 * count(*) as plain_bytes, cast(sum(case when step < 255 then 1 else 5 end) as bigint) as coded_bytes, cast(sum(case when step >= 255 then 1 else 0 end) as bigint) as escapes from z")


def _codec(s, d):
    coded = tree_of("order_part", s, d, 2).select("path", codec.encode_path("path").alias("code"))
    read = coded.select("path", "code", codec.decode_path("code").alias("back"), codec.coded_bytes("path").alias("counted"))
    return read.select(text("path").alias("nodes"), F.length("code").alias("bytes"), (F.col("back") == F.col("path")).alias("same"), (F.col("counted") == F.length("code")).alias("as_counted"))


add("delta_codec_round_trip_order_part", _codec, q.tree("order_part", 2) + " select array_to_string(path, ',') as nodes, cast(list_sum([case when path[k] - (case when k > 1 then path[k - 1] else -1 end) < 255 then 1 else 5 end for k in range(1, depth + 1)]) as int) as bytes, true as same, true as as_counted from nodes")
_SUPER = ", k as (select distinct path[1:depth - 1] as path from nodes where depth > 1), e as (select n.path, depth from nodes n where depth % 4 = 0 or not exists (select 1 from k where k.path = n.path))"
for _w, _f in (("order_brand", 0.005), ("geo_profile", 0.05), ("line_attr", 0.005)):
    add(f"superlevels_stats_{_w}", lambda s, d, w=_w, f=_f: measures.replication(tree.superlevels(tree_of(w, s, d, f))).select(F.col("stored_ranks").cast("long").alias("stored_ranks"), "supernodes"), q.tree(_w, _f) + _SUPER + " select cast(sum((depth - 1) % 4 + 1) as bigint) as stored_ranks, count(distinct path[1:((depth - 1) // 4) * 4]) as supernodes from e")
add("superlevels_expanded_line_attr", lambda s, d: tree.expand_superlevels(tree.superlevels(tree_of("line_attr", s, d, 0.005))).select(text("path").alias("path"), "count"), q.tree("line_attr", 0.005) + " select array_to_string(path, ',') as path, count from nodes")

# --- lists, profiles, catalogue ------------------------------------------------------------------
_LENGTHS = "select conv_id as list_id, count(*) as length from conversations group by conv_id"
for _look in (0, 2):
    add(f"wavefront_schedule_{_look}", lambda s, d, k=_look: lists.wavefront_schedule(s.read.parquet(f"{d}/conversations.parquet").groupBy(F.col("conv_id").alias("list_id")).agg(F.count("*").alias("length")), k), f"with l as ({_LENGTHS}), p as (select list_id, unnest(range(0, length)) as pos from l) select cast(list_id + pos - {_look} as bigint) as wave, list_id, cast(pos as int) as pos, pos > {_look} as late from p")
add("chunk_list_conversations", lambda s, d: lists.chunk_list(s.read.parquet(f"{d}/conversations.parquet"), "conv_id", "turn", "role", 4).select("list_id", "block", F.array_join("items", ",").alias("items")), "select conv_id as list_id, turn // 4 as block, string_agg(role, ',' order by turn, role) as items from conversations group by 1, 2")
for _w in LAYOUT:
    if _w != "line_attr":
        add(f"profile_{_w}", lambda s, d, w=_w: measures.profile(db_of(w, s, d)).select("n", "m", "nnz", sixth("avg_len"), F.col("max_len").cast("long").alias("max_len"), sixth("density")), f"with b as materialized ({q.BASKETS[_w][0]}), n as (select cast(({q.BASKETS[_w][1]}) as bigint) as n), l as (select tid, count(*) as l from b group by tid) select n, (select count(distinct item) from b) as m, (select count(*) from b) as nnz, round((select count(*) from b) / cast(n as double), 6) as avg_len, (select max(l) from l) as max_len, round((select count(*) from b) / cast(n as double) / (select count(distinct item) from b), 6) as density from n")
        add(f"tile_reuse_{_w}", lambda s, d, w=_w: measures.tile_reuse(natural_of(w, s, d, LAYOUT[w]), 256).select("pairs", "nnz", sixth("reuse")), q.ordered(_w, LAYOUT[_w], False) + ", u as (select rank, pos // 256 as tile, count(*) as c from c group by 1, 2) select count(*) as pairs, cast(sum(c) as bigint) as nnz, round(cast(sum(c) as double) / count(*), 6) as reuse from u")


def _advisor(s, d):
    rows = [(w, tuner.representation(p := measures.profile(db_of(w, s, d)).first().asDict()), tuner.choose_algo(p)) for w in ("order_brand", "customer_brand", "user_event")]
    return s.createDataFrame(rows, "workload string, representation string, algo string")


_ADVICE = []
for _w in ("order_brand", "customer_brand", "user_event"):
    _ADVICE.append(f"(with b as materialized ({q.BASKETS[_w][0]}), p as (select cast(({q.BASKETS[_w][1]}) as bigint) as n, count(distinct item) as m, count(*) as z from b), k as (select *, cast(z as double) / n as l, cast(z as double) / n / m as dens, 4 * z + 8 * n as c1, n * 8 * ((m + 63) // 64) as c2, m * 8 * ((n + 63) // 64) as c3, 8 * z + 8 * m as c4 from p) select '{_w}' as workload, case least(c1, c2, c3, c4) when c3 then 'bit_vectors' when c2 then 'dense_rows' when c4 then 'id_lists' else 'sparse_rows' end as representation, case when dens >= 0.2 and m <= 4096 then 'bitmap' when l >= 20 and dens >= 0.02 then 'prefix_tree' else 'occurrence' end as algo from k)")
add("advisor", _advisor, " union all ".join(_ADVICE))


def _applicability(s, d):
    """Each pattern and miner; where the miner takes the pattern, it mines suppliers with that pattern alone."""
    db = storage.stage(db_of("supplier_profile", s, d), "applicability")
    mined_ = lambda p, m: mining.mine(db, SUPPORT["supplier_profile"], m, p, relative=True).agg(F.count("*").alias("n_itemsets"))
    found = [mined_(p, m).select(F.lit(p).alias("pattern"), F.lit(m).alias("miner"), "n_itemsets") for m in patterns.TUNED for p in sorted(patterns.applicable(m))]
    return patterns.applicability(s).join(functools.reduce(DataFrame.unionByName, found), ["pattern", "miner"], "left")


_STATUS = ", ".join(str((p, m, v)) for p, row in patterns.APPLICABILITY.items() for m, v in row.items())
add("pattern_applicability", _applicability, f"select pattern, miner, status, case when status = 'y' then n end as n_itemsets from (values {_STATUS}) as v(pattern, miner, status), (select count(*) as n from ({sql_of('supplier_profile')}))")


def _cube(s, d):
    rows = s.read.parquet(f"{d}/lineitem.parquet").select("l_returnflag", "l_linestatus", F.floor(F.col("l_quantity") / 10).alias("q"))
    return rows.cube("l_returnflag", "l_linestatus", "q").agg(F.count("*").alias("support"), F.grouping_id().alias("level"))


add("cube_line_attr", _cube, "select l_returnflag, l_linestatus, cast(floor(l_quantity / 10) as bigint) as q, count(*) as support, cast(grouping_id(l_returnflag, l_linestatus, cast(floor(l_quantity / 10) as bigint)) as bigint) as level from lineitem group by cube (l_returnflag, l_linestatus, cast(floor(l_quantity / 10) as bigint))")
add("result_diff_order_brand", lambda s, d: measures.result_diff(mined("order_brand", "occurrence", "all")(s, d), mined("order_brand", "prefix_tree", "none")(s, d)), "select * from (values ('first', cast(0 as bigint)), ('second', cast(0 as bigint))) as v(side, rows)")


def _work(algo: str, on: str) -> Query:
    def run(s, d):
        db = db_of("customer_brand", s, d)
        return mining.run(db, mining.resolve(db, 0.4, algo, on, relative=True))[1].where("metric not like 'ns_%'")

    return run


# The bars of the ablation, each mined and counted; that all give the same itemsets is the point.
def _bars(w: str, algo: str) -> Query:
    def run(s, d):
        db = storage.stage(db_of(w, s, d), "ablation")
        found = [mining.mine(db, SUPPORT[w], algo, on, relative=True, max_len=BOUND[w]).agg(F.count("*").alias("n_itemsets")).select(F.lit(bar).alias("bar"), "n_itemsets") for bar, on in ablation.bars(algo).items()]
        return functools.reduce(DataFrame.unionByName, found)

    return run


for _w in ("customer_brand", "user_event", "doc_words", "page_words"):
    for _algo in patterns.TUNED:
        _names = ", ".join(f"('{b}')" for b in ablation.bars(_algo))
        add(f"ablation_{_algo}_{_w}", _bars(_w, _algo), f"select bar, n_itemsets from (values {_names}) as v(bar), (select count(*) as n_itemsets from ({sql_of(_w)}))")
for _algo in patterns.TUNED:  # deterministic counts of what the kernels did: rows only, they have no SQL
    for _on in ("none", "all"):
        add(f"kernel_work_{_algo}_{_on}", _work(_algo, _on))
add("itemsets_synthetic", lambda s, d: model.as_text(mining.mine(synthetic.synthetic(s, 2_000, 10, 4, 200, 50), 0.02, relative=True)))

# --- batch twins of the streams ------------------------------------------------------------------


def _events(s, d):
    return windows.events_with_time(s.read.parquet(f"{d}/events.parquet"))


_DAY = "with e as (select distinct event_id, ts, user_id, event_type from events)"
add("window_frequency_events", lambda s, d: windows.item_frequency(_events(s, d)).select(F.date_format("start", "yyyy-MM-dd").alias("day"), "item", "freq"), _DAY + " select strftime(ts, '%Y-%m-%d') as day, event_type as item, count(*) as freq from e group by 1, 2")
add("session_baskets_events", lambda s, d: windows.session_baskets(_events(s, d)).select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), F.array_join("items", "|").alias("items")), _DAY + ", g as (select *, case when ts - lag(ts) over (partition by user_id order by ts) < interval 6 hour then 0 else 1 end as fresh from e), n as (select *, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as k from g) select user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') as start, string_agg(distinct event_type, '|' order by event_type) as items from n group by user_id, k")
add("window_pairs_events", lambda s, d: windows.pair_supports(_events(s, d)).select(F.date_format(F.col("end") - F.expr("interval 1 day"), "yyyy-MM-dd").alias("day"), "item_a", "item_b", "support"), _DAY + ", b as (select distinct strftime(ts, '%Y-%m-%d') as day, user_id, event_type as item from e) select a.day, a.item as item_a, c.item as item_b, count(*) as support from b a join b c on a.day = c.day and a.user_id = c.user_id and a.item < c.item group by 1, 2, 3")
