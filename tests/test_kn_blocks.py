import math

import numpy as np
import pytest

from subtoken.operators import kn_blocks, kneser_ney

WORDS = "der die das haus hund kommt geht nach aus mit von zu ein eine".split()


@pytest.mark.parametrize("order, kind, modified", [(2, "word", True), (3, "word", True), (4, "word", True), (3, "word", False), (5, "char", False), (2, "char", True)])
def test_perplexities_are_those_of_the_relations(spark, monkeypatch, order, kind, modified):
    monkeypatch.setattr(kn_blocks, "SLICE", 10)
    text = lambda i, n: " ".join(WORDS[(i * i + j * (i % 5 + 1) + j * j // 3) % len(WORDS)] for j in range(n))
    rows = [(i, text(i, 5 + i % 30), "xyz"[i % 3]) for i in range(120)] + [(900, "", "x"), (901, "\U0001f600 é", "y"), (902, None, "x"), (903, "lost", "other"), (904, "lost", None)]
    train = spark.createDataFrame(rows, "doc_id long, text string, variety string")
    test = spark.createDataFrame([(i, text(i + 7, i % 40)) for i in range(60)] + [(80, "Neu UND nie"), (81, ""), (82, "\U0001f600 é"), (83, None), (84, "der"), (84, "hund")], "doc_id long, text string")
    kinds = ["x", "y", "z", "none"]
    model, base = kneser_ney.fit_kn(train, order, kind, modified)
    want = {(r.doc_id, r.variety): (r.n, r.ppl) for r in kneser_ney.perplexity(model, base, test, order, kind, kinds).collect()}
    found = kn_blocks.perplexity(train, test, order, kind, modified, kinds)
    got = {(r.doc_id, r.variety): (r.n, r.ppl) for r in found.collect()}
    assert len(got) == found.count() and got.keys() == want.keys()
    assert all(got[k][0] == n and math.isclose(got[k][1], p, rel_tol=1e-9) for k, (n, p) in want.items())


def test_ngrams_are_no_rows(spark, sf):
    from subtoken.plans import catalog

    plan = catalog.QUERIES["kn_word3_ppl"](spark, sf)._jdf.queryExecution().toString().lower()
    assert "mapinarrow" in plan and "slice(" not in plan


def test_no_discount_is_negative():
    found = kn_blocks._discounts([27137, 3348, 629, 626], True)  # French trigrams of sf0.01: the third one would be -0.19
    assert found[2] == 0.0 and found[0] > 0.8 and found[1] > 1.5


def test_perplexities_are_finite_where_a_discount_is_estimated_below_zero(spark):
    word = lambda i: "".join(chr(97 + i // 26**k % 26) for k in range(3))
    often = [f"a{word(1000 * n + i)} b{word(1000 * n + i)}" for n, many in ((1, 9), (2, 9), (3, 2), (4, 9)) for i in range(many) for _ in range(n)]
    train = spark.createDataFrame([(i, s, "x") for i, s in enumerate(often)], "doc_id long, text string, variety string")
    test = spark.createDataFrame([(1, f"a{word(4001)} never b{word(4002)} never"), (2, f"a{word(4002)} a{word(4003)} b{word(4004)}")], "doc_id long, text string")
    cut = kneser_ney.discounts(kneser_ney.adjusted_counts(train, 2, "word"), True)
    assert min(r.d3 for r in cut.collect()) < 0
    model, base = kneser_ney.fit_kn(train, 2, "word", True)
    want = {r.doc_id: r.ppl for r in kneser_ney.perplexity(model, base, test, 2, "word", ["x"]).collect()}
    got = {r.doc_id: r.ppl for r in kn_blocks.perplexity(train, test, 2, "word", True, ["x"]).collect()}
    assert all(math.isfinite(p) and math.isclose(p, want[k], rel_tol=1e-9) for k, p in got.items()) and len(got) == 2


def test_orders_made_at_once_are_those_made_alone(spark):
    text = lambda i, n: " ".join(WORDS[(i * i + j * (i % 5 + 1) + j * j // 3) % len(WORDS)] for j in range(n))
    train = spark.createDataFrame([(i, text(i, i % 20), "xy"[i % 2]) for i in range(80)], "doc_id long, text string, variety string")
    test = spark.createDataFrame([(i, text(i + 7, i % 30)) for i in range(40)], "doc_id long, text string")
    got = {(r.doc_id, r.variety): r for r in kn_blocks.perplexities(train, test, [2, 3, 4], "word", True, ["x", "y"]).collect()}
    assert len(got) == 80
    for order in (2, 3, 4):
        want = kn_blocks.perplexity(train, test, order, "word", True, ["x", "y"]).collect()
        assert len(want) == 80 and all(math.isclose(got[r.doc_id, r.variety][f"ppl{order}"], r.ppl, rel_tol=1e-12) for r in want)


def test_keys_that_differ_in_low_bits_only_are_told_apart():
    keys = np.array([5, 3, 5, 1 << 63, 4, 3, 0], np.uint64)
    order, first = kn_blocks.distinct(keys)
    assert keys[order].tolist() == sorted(keys.tolist()) and keys[order[first]].tolist() == [0, 3, 4, 5, 1 << 63]
