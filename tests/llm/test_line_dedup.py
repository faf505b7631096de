import random
import re

import duckdb

from itemset_engine.llm import line_dedup


def brute(docs, window, alone=None):
    """Documents (id, text) in order: lines of repeated windows, and repeated lines of ``alone`` words, save the first occurrence of each, go."""
    seen, out = set(), {}
    for i, text in sorted(docs):
        lines, gone = text.split("\n"), set()
        for s in range(len(lines) - window + 1):
            w = tuple(lines[s : s + window])
            if not any(x.strip(" \t\n\x0b\f\r") for x in w):
                continue
            if w in seen:
                gone |= set(range(s, s + window))
            seen.add(w)
        for s, x in enumerate(lines):
            if alone and len(re.findall(r"[^\x20\x09-\x0D]+", x)) >= alone:
                if x in seen:
                    gone.add(s)
                seen.add(x)
        out[i] = "\n".join(x for k, x in enumerate(lines) if k not in gone)
    return out


def test_against_brute_force(spark):
    rng = random.Random(6)
    docs = [(i, "\n".join(rng.choice(["a", "b", "c", "", " ", "long line of words"]) for _ in range(rng.randint(0, 12)))) for i in range(60)]
    df = spark.createDataFrame([(i, t, "s", len(t)) for i, t in docs], "doc_id long, text string, source string, n_chars long")
    for window, alone in ((1, None), (2, None), (2, 4), (3, 2), (4, None)):
        got = line_dedup.dedup_lines(df, window, alone).collect()
        assert {r["doc_id"]: r["text"] for r in got} == brute(docs, window, alone)
        assert all(r["n_chars"] == len(r["text"]) for r in got)


def test_query_against_sql(spark, small, docs):
    db = duckdb.connect()
    db.execute(f"create view documents as select * from '{small}/documents.parquet'")
    expected = sorted(db.execute(line_dedup.ORACLE_SQL).fetchall())
    assert sorted(tuple(r) for r in line_dedup.line_report(docs).collect()) == expected


def test_any_shared_run_has_a_common_fingerprint():
    rng = random.Random(7)
    run = [f"r{k}" for k in range(5)]
    for _ in range(50):
        a, b = ([f"x{rng.random()}" for _ in range(rng.randint(0, 6))] for _ in range(2))
        p, q = ({f[1] for f in line_dedup.fingerprints("\n".join([*x, *run]), 4)} for x in (a, b))
        assert p & q


def test_only_window_minima_are_selected():
    rng = random.Random(1)
    lines = [f"line {rng.random()}" for _ in range(3000)]
    for window in (2, 5, 9):
        found = line_dedup.fingerprints("\n".join(lines), window)
        assert abs(len(found) / len(lines) - 2 / (window + 1)) < 0.05  # the density that winnowing promises
        assert sorted(s for _, _, runs in found for s, _, _ in runs) == list(range(len(lines) - window + 1))
        assert all(s <= i < s + window for i, _, runs in found for s, _, _ in runs)


def test_clashing_names(spark):
    data = [(1, "a b\nc d\ne", "s", 9, "x", 1, 2), (2, "q\na b\nc d", "s", 8, "y", 3, 4)]
    df = spark.createDataFrame(data, "doc_id long, text string, source string, n_chars long, __text string, LD_K1 int, ld_gone int")
    out = line_dedup.dedup_lines(df)
    assert out.columns == df.columns
    assert sorted(map(tuple, out.collect())) == [data[0], (2, "q", "s", 1, "y", 3, 4)]


def test_odd_tables(odd, empty):
    out = line_dedup.dedup_lines(odd)
    assert out.columns == odd.columns
    got = {r["at"]: r["text"] for r in out.collect()}
    assert len(got) == odd.count() and got[4] is None and got[3] == ""
    assert got[0] == got[1] == "One two three four five.\nSix seven."  # equal rows are one document
    assert got[6] == "No id at all."
    assert line_dedup.dedup_lines(empty).count() == 0 and line_dedup.line_report(empty).count() == 0
