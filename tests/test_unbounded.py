"""Itemset queries without a bound on the length against a depth-first search over sets of places."""

import math

import pytest

import __spark_entry__ as entry
from itemset_engine import registry


def mine(baskets, least, longest):
    places = {}
    for k, items in enumerate(baskets):
        for i in set(items):
            places.setdefault(i, set()).add(k)
    out = {}

    def grow(prefix, options):
        for n, (item, at) in enumerate(options):
            now = prefix + (item,)
            out["|".join(now)] = (len(now), len(at))
            if longest is None or len(now) < longest:
                grow(now, [(j, both) for j, b in options[n + 1 :] if len(both := at & b) >= least])

    grow((), sorted((i, at) for i, at in places.items() if len(at) >= least))
    return out


CASES = [(f"itemsets_{w}", w, None) for w in ("customer_brand", "doc_words", "conv_words")]
CASES += [(f"itemsets_unbounded_customer_brand_{a}", "customer_brand", None) for a in ("occurrence", "bitmap", "prefix_tree")]
CASES += [("itemsets_page_words_len3", "page_words", 3)]


@pytest.mark.parametrize("name, w, longest", CASES)
def test_same_as_search(spark, small, name, w, longest):
    baskets = [r["items"] for r in registry.db_of(w, spark, small).collect()]
    expected = mine(baskets, math.ceil(registry.SUPPORT[w] * len(baskets) - 1e-9), longest)
    got = entry.queries()[name](spark, small).collect()
    assert len(got) == len(expected)
    assert {r["itemset"]: (r["len"], r["support"]) for r in got} == expected
    assert max(n for n, _ in expected.values()) > registry.BOUND[w]  # longer sets than the bounded query gives
