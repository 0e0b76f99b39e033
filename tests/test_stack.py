import numpy as np

from subtoken.operators import stack


def test_columns_that_sum_to_one_are_tested(spark):
    rng = np.random.default_rng(4)
    kinds, rows = ["a", "b", "c", "d"], []
    for i in range(400):
        gold = i % 4
        x = rng.random(4) + 2.0 * (np.arange(4) == gold)
        rows.append((kinds[gold], *map(float, x / x.sum()), float(rng.random())))
    table = spark.createDataFrame(rows, "gold string, p_a double, p_b double, p_c double, p_d double, noise double")
    found = {(v, c): p for v, c, p in stack.relevance_linear(table, ["p_a", "p_b", "p_c", "p_d", "noise"], kinds)}
    assert len(found) == 20
    assert all(found[v, f"p_{v}"] < 1e-6 for v in kinds)
