"""The registered results stated in SQL, written apart from the plans: joins and lists instead of kernels."""

from __future__ import annotations

_WORDS = "regexp_extract_all(lower({}), '([a-zà-ÿ]+)', 1)"
TABLE1 = "(values (0,'a'),(0,'c'),(0,'f'),(1,'b'),(1,'c'),(1,'f'),(2,'a'),(2,'c'),(2,'f'),(3,'d'),(3,'e'),(4,'a'),(4,'b'),(4,'c'),(4,'d'),(4,'e'),(4,'f')) as v(tid, item)"

#: Long form (tid, item) of each workload, and its number of transactions.
BASKETS: dict[str, tuple[str, str]] = {
    "order_brand": ("select distinct l_orderkey as tid, p_brand as item from lineitem join part on l_partkey = p_partkey", "select count(distinct tid) from b"),
    "order_part": ("select distinct l_orderkey as tid, cast(l_partkey as varchar) as item from lineitem", "select count(distinct tid) from b"),
    "customer_brand": ("select distinct o_custkey as tid, p_brand as item from lineitem join part on l_partkey = p_partkey join orders on l_orderkey = o_orderkey", "select count(distinct tid) from b"),
    "user_event": ("select distinct user_id as tid, event_type || ':' || regexp_extract(props, '\"k\": *(-?[0-9]+)', 1) as item from events", "select count(distinct tid) from b"),
    "doc_words": (f"select distinct doc_id as tid, unnest({_WORDS.format('text')}) as item from documents", "select count(*) from documents"),
    "page_words": ("select distinct page_id as tid, unnest(" + _WORDS.format("regexp_replace(html, '<[^>]*>', ' ', 'g')") + ") as item from pages", "select count(*) from pages"),
    "conv_words": (f"select distinct conv_id as tid, unnest({_WORDS.format('text')}) as item from conversations", "select count(distinct tid) from b"),
    "turn_words": ("select tid, item from (select tid, unnest(list_distinct(ws)) as item from (select row_number() over () as tid, " + _WORDS.format("text") + " as ws from conversations))", "select count(*) from conversations"),
    "benchmark_words": (f"select distinct item_id as tid, unnest({_WORDS.format('text')}) as item from benchmark", "select count(*) from benchmark"),
    "line_attr": (
        "select tid, unnest(['rf=' || l_returnflag, 'ls=' || l_linestatus, 'q=' || cast(cast(floor(l_quantity / 10) as bigint) as varchar), 'd=' || cast(cast(round(l_discount * 100) as int) as varchar), "
        "'t=' || cast(cast(round(l_tax * 100) as int) as varchar), 'y=' || cast(year(l_shipdate) as varchar)]) as item from (select row_number() over () as tid, * from lineitem)",
        "select count(*) from lineitem",
    ),
    "embed_bits": (
        "select vec_id as tid, 'd' || cast(i - 1 as varchar) as item from (select vec_id, embedding as e, unnest(range(1, len(embedding) + 1)) as i from embeddings) where cast(e[i] as double) > cast(0.1 as double)",
        "select count(*) from embeddings",
    ),
    "session_event": ("select distinct cast(user_id as varchar) || '@' || strftime(ts, '%Y-%m-%d') as tid, event_type as item from events", "select count(distinct tid) from b"),
    "doc_labels": (
        "select doc_id as tid, unnest(['lang=' || lang, 'source=' || source, 'quality=' || cast(quality as varchar), 'toxic=' || cast(toxic as varchar), 'decade=' || cast(length(cast(n_chars as varchar)) as varchar)]) as item "
        "from documents join labels using (doc_id)",
        "select count(distinct tid) from b",
    ),
    "geo_profile": (
        "select c_custkey as tid, unnest(['nation=' || n_name, 'region=' || r_name, 'segment=' || c_mktsegment, 'balance=' || cast(cast(floor(c_acctbal / 2000) as bigint) as varchar)]) as item "
        "from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey union select o_custkey, 'priority=' || o_orderpriority from orders join customer on o_custkey = c_custkey",
        "select count(distinct tid) from b",
    ),
    "supplier_profile": (
        "select s_suppkey as tid, unnest(['nation=' || n_name, 'region=' || r_name, 'balance=' || cast(cast(floor(s_acctbal / 2000) as bigint) as varchar)]) as item "
        "from supplier join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey",
        "select count(*) from supplier",
    ),
    "table1": (f"select * from {TABLE1}", "select 5"),
}


def base(w: str, support: float) -> str:
    """CTEs b (long form), s (threshold), d (item, freq, rank) and x (frequent cells with ranks)."""
    long, n = BASKETS[w]
    s = f"select cast({support} as bigint) as s" if support >= 1 else f"select cast(greatest(1, ceil(round({support!r} * ({n}), 9))) as bigint) as s"
    return (
        f"with b as materialized ({long}), s as ({s}), "
        "d as (select item, count(*) as freq, row_number() over (order by count(*) desc, item) - 1 as rank from b group by item having count(*) >= (select s from s)), "
        "x as (select tid, item, rank from b join d using (item))"
    )


def ordered(w: str, support: float, lex: bool) -> str:
    """base and t (tid, ranks), o (pos, tid, ranks) and c (rank, pos)."""
    by = "ranks, tid" if lex else "tid"
    return base(w, support) + (
        ", t as (select tid, list(rank order by rank) as ranks from x group by tid), "
        f"o as (select row_number() over (order by {by}) - 1 as pos, tid, ranks from t), c as (select pos, unnest(ranks) as rank from o)"
    )


def levels(longest: int) -> str:
    """f (itemset, len, support) from self-joins of x, one level after the other."""
    parts = []
    for k in range(1, longest + 1):
        names = [f"a{i}" for i in range(k)]
        joins = "x a0 " + " ".join(f"join x a{i} on a{i}.tid = a0.tid and a{i}.item > a{i - 1}.item" for i in range(1, k))
        items = " || '|' || ".join(f"{n}.item" for n in names)
        parts.append(f"select {items} as itemset, {k} as len, count(*) as support from {joins} group by 1 having count(*) >= (select s from s)")
    return "f as (" + " union all ".join(parts) + ")"


#: Workloads whose transactions have at most one item of each kind: kinds in text order, by the start of their items.
KINDS = {
    "line_attr": ["d=", "ls=", "q=", "rf=", "t=", "y="],
    "geo_profile": ["balance=", "nation=", *(f"priority={k}" for k in range(1, 6)), "region=", "segment="],
}


def frequent(w: str, longest: int) -> str:
    """f (itemset, len, support): by grouping sets over the kinds of items where there are kinds, else by self-joins."""
    if w not in KINDS:
        return levels(longest)
    names = [f"k{i}" for i in range(len(KINDS[w]))]
    cells = ", ".join(f"max(item) filter (starts_with(item, '{k}')) as {n}" for k, n in zip(KINDS[w], names))
    chosen = " and ".join(f"(grouping({n}) = 1 or {n} is not null)" for n in names)
    size = " + ".join(f"(1 - grouping({n}))" for n in names)
    return (
        f"wide as (select tid, {cells} from x group by tid), "
        f"f as (select concat_ws('|', {', '.join(names)}) as itemset, cast({size} as int) as len, count(*) as support from wide group by cube({', '.join(names)}) "
        f"having count(*) >= (select s from s) and {chosen} and {size} > 0)"
    )


def itemsets(w: str, support: float, longest: int) -> str:
    return f"{base(w, support)}, {frequent(w, longest)} select itemset, len, support from f"


_SPLIT = "g as (select itemset, len, support, string_split(itemset, '|') as items from f), up as (select array_to_string(list_filter(items, lambda y: y <> i), '|') as child, i as dropped, itemset, len, support from (select *, unnest(items) as i from g) where len > 1)"


def closed(w: str, support: float, longest: int, maximal: bool = False) -> str:
    same = "" if maximal else " and up.support = f.support"
    return f"{base(w, support)}, {frequent(w, longest)}, {_SPLIT} select itemset, len, support from f where not exists (select 1 from up where up.child = f.itemset{same})"


def rules(w: str, support: float, longest: int, confidence: float) -> str:
    n = BASKETS[w][1]
    return (
        f"{base(w, support)}, {frequent(w, longest)}, {_SPLIT}, n as (select cast(({n}) as double) as n), "
        "r as (select up.child as antecedent, up.dropped as consequent, up.support as support, up.support / l.support as confidence, l.support as ls, rr.support as rs from up join f l on l.itemset = up.child join f rr on rr.itemset = up.dropped and rr.len = 1) "
        "select antecedent, consequent, support, floor(confidence * 1e6 + 0.5) / 1e6 as confidence, floor(confidence / (rs / n) * 1e6 + 0.5) / 1e6 as lift, floor((support / n - ls / n * (rs / n)) * 1e6 + 0.5) / 1e6 as leverage from r, n "
        f"where confidence >= {confidence}"
    )


_TREE = ", p as (select ranks[1:j] as path from (select ranks, unnest(range(1, len(ranks) + 1)) as j from t)), nodes as (select path, path[-1] as rank, len(path) as depth, count(*) as count from p group by path)"


def tree(w: str, support: float) -> str:
    return ordered(w, support, True) + _TREE
