"""Test items in many automata give what one automaton gives, by row."""

from collections import Counter

from corekb.llm import decontamination


def test_blocks_are_judged_together(spark, monkeypatch):
    words = lambda tag, n: " ".join(f"{tag}{k}" for k in range(n))
    items = [("a", words("a", 15)), ("b", words("b", 15)), ("c", f"{words('a', 15)} {words('c', 15)}")]
    bench = spark.createDataFrame(items, "item_id string, text string")
    both = f"{items[0][1]} {words('x', 235)} {items[1][1]} {words('y', 235)}"
    one = f"{items[0][1]} {words('x', 400)}"
    run = f"{items[2][1]} {words('z', 900)}"
    rows = [(None, both), (None, one), (None, "clean text"), (7, both), (7, one), (7, one), (8, run), (9, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    key = lambda r: tuple(tuple(x) if isinstance(x, list) else x for x in r)
    got = []
    for block in (2_000_000, 3):
        monkeypatch.setattr(decontamination, "BLOCK_WORDS", block)
        found = Counter(key(r) for r in decontamination.matches(docs, bench).collect())
        kept = Counter(key(r) for r in decontamination.strip(docs, bench).collect())
        cut = Counter(key(r) for r in decontamination.strip(docs, bench, longest=20).collect())
        got.append((found, kept, cut))
    assert got[0] == got[1]
    assert sum(got[1][0].values()) == len(rows)
    assert got[1][1] == Counter(r for r in rows if r[1] != both)
    assert got[1][2][8, " " + words("z", 900)] == 1


def test_long_spans_go_from_documents_that_stay(spark):
    words = lambda tag, n: " ".join(f"{tag}{k}" for k in range(n))
    bench = spark.createDataFrame([("a", words("a", 50)), ("b", words("b", 51))], "item_id string, text string")
    rest = words("z", 1100)
    docs = spark.createDataFrame([(1, f"{words('a', 50)} {rest}", "x"), (2, f"é\n{words('b', 51)}, {rest}", None), (3, None, "y")], "doc_id long, text string, items string")
    got = {r.doc_id: (r.text, r["items"]) for r in decontamination.strip(docs, bench).collect()}
    assert got == {1: (f"{words('a', 50)} {rest}", "x"), 2: (f"é\n, {rest}", None), 3: (None, "y")}


def test_blocks_and_columns_of_the_same_names(spark, monkeypatch):
    words = lambda tag, n: " ".join(f"{tag}{k}" for k in range(n))
    bench = spark.createDataFrame([("a", words("a", 15)), ("b", words("b", 15))], "item_id string, text string")
    names = ["span_starts", "span_ends", "_span_ends", "items", "n_words", "row", decontamination.ROW]
    rows = [(1, f"{words('a', 15)} {words('b', 15)}", *names), (2, words("z", 40), *names), (None, None, *names)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, " + ", ".join(f"{c} string" for c in names))
    for block in (2_000_000, 3):
        monkeypatch.setattr(decontamination, "BLOCK_WORDS", block)
        out = decontamination.strip(docs, bench)
        assert out.columns == docs.columns
        assert Counter(map(tuple, out.collect())) == Counter(rows[1:])
