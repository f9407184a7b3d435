import hashlib
import re

from progagg.llm import decontaminate as dc

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def words(text):
    return WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))


def brute(docs, items):
    windows = []
    for i, t in items:  # an item without an id hits and counts, but has no name
        w = words(t)
        windows += [(i, w[k : k + 10]) for k in range(len(w) - 9)] if len(w) >= 10 else [(i, w)] if w else []
    out = []
    for d, t in docs:
        w, hit, own = words(t), set(), set()
        for i, x in windows:
            for k in range(len(w) - len(x) + 1):
                if w[k : k + len(x)] == x:
                    hit |= set(range(k, k + len(x)))
                    own.add(i)
        out.append((d, len(w), len(hit), len(own), hashlib.sha256(",".join(sorted(str(i) for i in own if i is not None)).encode()).hexdigest(), bool(hit)))
    return sorted(out, key=str)


ITEMS = [(1, "The quick, brown fox jumps over the lazy dog today and tomorrow"), (2, "one TWO"), (10, "one two"), (3, None), (4, "..."), (None, "no id here"), (5, "日本語 ß"), (6, "the quick brown fox jumps over the lazy dog today")]


def test_odd_documents(spark, odd_docs, no_docs, odd_rows):
    items = spark.createDataFrame(ITEMS, "item_id long, text string")
    expected = brute([(r[0], r[1]) for r in odd_rows], ITEMS)
    for bound in (dc.SET_BYTES, 0):  # hash sets, and the join for large test sets
        got = [tuple(r) for r in dc.contamination(odd_docs, items, set_bytes=bound).collect()]
        assert sorted(got, key=str) == expected
        kept = dc.remove_documents(odd_docs, items, set_bytes=bound)
        assert kept.columns == odd_docs.columns and kept.count() == sum(not r[-1] for r in expected)
    assert dc.contamination(no_docs, items).count() == 0
    none = spark.createDataFrame([], "item_id long, text string")
    assert dc.contamination(odd_docs, none).where("contaminated").count() == 0


def test_spans_are_cut(spark):
    docs = spark.createDataFrame([(1, "Well, one TWO! three", "x"), (2, "nothing here", "x"), (3, "one two", "x"), (4, None, "x"), (3, "one two", "x")], "doc_id long, text string, w string")
    items = spark.createDataFrame([(2, "one two")], "item_id long, text string")
    for bound in (dc.SET_BYTES, 0):
        out = sorted((r.doc_id, r.text, r.w) for r in dc.remove_spans(docs, items, set_bytes=bound).collect() if r.text is not None)
        assert out == [(1, "Well, ! three", "x"), (2, "nothing here", "x"), (3, "", "x"), (3, "", "x")]


def test_columns_of_any_name_stay(spark):
    names = ["_words", "_nth", "_hit", "_seps", "_plain", "_new", "words", "hits", "mark", "w", "nth"]
    docs = spark.createDataFrame([(k, f"one two {k}" if k % 2 else f"free {k}", *[f"{n}{k}" for n in names]) for k in range(6)], "doc_id long, text string, " + ", ".join(f"`{n}` string" for n in names))
    items = spark.createDataFrame([(2, "one two")], "item_id long, text string")
    for bound in (dc.SET_BYTES, 0):
        kept = dc.remove_documents(docs, items, set_bytes=bound)
        assert kept.columns == docs.columns and sorted(map(tuple, kept.collect())) == sorted(tuple(r) for r in docs.collect() if r.doc_id % 2 == 0)
        cut = dc.remove_spans(docs, items, set_bytes=bound)
        assert cut.columns == docs.columns and {tuple(r)[2:] for r in cut.collect()} == {tuple(r)[2:] for r in docs.collect()}


def test_joined_windows_equal_hash_sets_on_the_given_tables(spark, sf):
    docs, items = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "benchmark"))
    a, b = (sorted(map(tuple, dc.contamination(docs, items, set_bytes=n).collect())) for n in (dc.SET_BYTES, 0))
    assert a == b and any(r[-1] for r in a)
    a, b = (sorted(r.doc_id for r in dc.remove_documents(docs.repartition(3), items, set_bytes=n).collect()) for n in (dc.SET_BYTES, 0))
    assert a == b


def test_no_python_in_the_plan(spark, odd_docs):
    items = spark.createDataFrame(ITEMS, "item_id long, text string")
    plan = dc.contamination(odd_docs, items)._jdf.queryExecution().toString()
    assert "Python" not in plan and "MapInArrow" not in plan and "CartesianProduct" not in plan
