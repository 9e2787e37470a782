"""The search by ranges against the search of every value, and what it leaves out."""

import numpy as np
import pytest

from treegrow.operators import kernels, search
from treegrow.operators.kernels import Params
from treegrow.plans import growth
from treegrow.sources.workloads import TreeSchema


def made(spark, classes: int, rows: int = 3000):
    """Two leaves: a list with nulls, one of few values, one of one value, an outlier, categories with nulls and of many values."""
    rng = np.random.default_rng(classes)
    x, few, odd, y = rng.normal(size=rows), rng.integers(0, 4, rows), rng.normal(size=rows), rng.random(rows)
    odd[7] = 1e300
    cls = (np.digitize(x + 0.3 * y, np.linspace(-1, 1, classes - 1)) + (rng.random(rows) < 0.1)) % classes
    data = []
    for i in range(rows):
        data.append((i % 2 * 5, int(cls[i]), None if i % 11 == 0 else float(x[i]), float(few[i]), 3.0, float(odd[i]), None if i % 13 == 0 else int(i % 5), int(x[i] * 7) % 20))
    schema = TreeSchema(("x", "few", "one", "odd", "cat", "many"), frozenset({"cat", "many"}), tuple("ABCDEFGHIJ"[:classes]))
    df = spark.createDataFrame(data, "node_id long, cls int, x double, few double, one double, odd double, cat int, many int").repartition(3)
    leaves = [{"id": n, "counts": [sum(1 for r in data if r[0] == n and r[1] == k) for k in range(classes)]} for n in (0, 5)]
    return df, leaves, schema


def plain(rows) -> dict:
    return {r["node_id"]: (r["attr"], r["kind"], r["threshold"], r["subset"] and list(r["subset"]), r["score"], list(r["left"]), list(r["right"])) for r in rows}


@pytest.mark.parametrize("classes, criterion", [(2, "gini"), (3, "misclassification"), (8, "gini")])
def test_ranges_find_what_all_values_hold(spark, monkeypatch, classes, criterion):
    df, leaves, schema = made(spark, classes)
    p = Params(criterion=criterion)
    for attrs in (None, [0, 3], [2]):
        names = [schema.features[a] for a in attrs or range(len(schema.features))]
        want = plain(r.asDict() for r in kernels.evaluate(df, growth.node_table(spark, leaves), schema, p, names).collect())
        assert plain(search.winners(df, leaves, schema, p, attrs)) == want  # in one task
        with monkeypatch.context() as m:
            m.setattr(search, "SMALL", 0)
            m.setattr(search, "DIRECT", 0)
            assert plain(search.winners(df, leaves, schema, p, attrs)) == want
            m.setattr(search, "CELLS", 1)  # each leaf by itself
            assert plain(search.winners(df, leaves, schema, p, attrs)) == want


def test_few_ranges_are_searched(spark, monkeypatch):
    df, leaves, schema = made(spark, 2)
    monkeypatch.setattr(search, "SMALL", 0)
    left, seen = search._values, []

    def counted(src, grid, counts, opened, p):
        seen.append(sum(int(counts[i][m].sum()) for i, m in opened.items()))
        return left(src, grid, counts, opened, p)

    monkeypatch.setattr(search, "_values", counted)
    search.winners(df, leaves, schema, Params(), [0])
    assert 0 < seen[0] < 3000 / 4
