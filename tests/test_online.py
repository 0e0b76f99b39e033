import numpy as np
from pyspark.sql import functions as F

from subtoken.functions import text as tx
from subtoken.operators import online


def test_cells_of_texts_are_those_of_the_grams(spark):
    rows = [(1, "Aber ja"), (2, ""), (3, "ab"), (4, "\U0001f600\U0001f601\U0001f602é中文 ß"), (5, "abc"), (6, "über " * 300)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").select("doc_id", F.lower("text").alias("text"))
    want = {r.doc_id: sorted(r.cells) for r in online.hashed(docs, tx.char_grams(F.col("text"), 2, 8), 16).collect()}
    texts = {r.doc_id: r.text for r in docs.collect()}
    got = dict(zip(texts, online.text_cells(list(texts.values()), 2, 8, 16), strict=True))
    assert {k: sorted(c.tolist()) for k, c in got.items()} == want


def test_learner_of_texts_is_that_of_cells(spark):
    rows = [(i, f"aaa bbb {i}" if i % 2 else f"xxx yyy {i}", "a" if i % 2 else "x") for i in range(40)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, variety string").coalesce(1)
    cells = online.hashed(docs, tx.char_grams(F.lower("text"), 3, 4), 12)
    want, got = online.fit_online(cells, ["a", "x"], 12), online.fit_online(docs, ["a", "x"], 12, grams=(3, 4))
    assert want.any() and np.array_equal(want, got)
    a, b = (sorted(map(tuple, d.collect())) for d in (online.score_online(cells, want, ["a", "x"]), online.score_online(docs, got, ["a", "x"], grams=(3, 4))))
    assert len(a) == 80 and a == b


def test_an_ngram_is_hashed_once(monkeypatch):
    asked, hashing = [], online._short_hash
    monkeypatch.setattr(online, "_short_hash", lambda raw, start, size: asked.append(len(start)) or hashing(raw, start, size))
    few = online.text_cells(["abcabc" * 500, "ab", "", "cab" * 400], 3, 4, 16)
    assert sum(asked) < 40 and [len(x) for x in few] == [2 * 3000 - 5, 0, 0, 2 * 1200 - 5]
    monkeypatch.setattr(online, "TABLE", 0)
    assert all((a == b).all() for a, b in zip(few, online.text_cells(["abcabc" * 500, "ab", "", "cab" * 400], 3, 4, 16), strict=True))
