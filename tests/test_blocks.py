"""Blocks of columns: what they hold, where splits send their rows, and how often levels read them."""

import numpy as np
import pyarrow as pa
import pytest

from treegrow.operators import blocks, kernels, search
from treegrow.operators.blocks import Blocks
from treegrow.operators.kernels import Params
from treegrow.plans import growth
from treegrow.sources import workloads
from treegrow.sources.workloads import TreeSchema


@pytest.mark.parametrize("values", [[], [1, -128], [300, 2], [70_000, -1], [2**40, 1], [0.5, 1.0], [1.0, np.nan], [np.inf, 1.0]])
def test_lists_keep_their_values(values):
    column = pa.array([blocks.encoded(np.array(values)), blocks.encoded(np.array([3]))], pa.binary())
    assert np.array_equal(blocks.decoded(column).astype(float), np.array([*values, 3], float), equal_nan=True)


def test_rows_go_where_the_wide_rows_go(spark):
    rng = np.random.default_rng(1)
    schema = TreeSchema(("x", "c", "y"), frozenset({"c"}))
    data = [(int(i % 4), int(i % 2), None if i % 7 == 0 else float(rng.normal()), None if i % 5 == 0 else int(i % 9), float(i)) for i in range(900)]
    df = spark.createDataFrame(data, "node_id long, cls int, x double, c int, y double").repartition(3)
    first = [(0, 0, 0, 0.1, None, 4, 5), (1, 1, 1, None, [-1, 2, 4], 6, None), (3, 1, 1, None, [7], None, 7)]  # node 2 has none
    second = [(4, 1, 1, None, [0, 1, 3], 8, 9), (6, 2, 0, 500.0, None, 10, 11), (7, 0, 0, 0.0, None, 12, 13)]
    want, got = df, Blocks.of(df, schema)
    for s in (first, second):
        want = kernels.route(want, spark.createDataFrame(s, "node_id long, attr int, kind int, threshold double, subset array<int>, left_id long, right_id long"), schema)
        got = got.split(s, {})
    want = sorted((r["node_id"], r["y"]) for r in want.collect())
    for b in (got, got.stored(len(want)), got.only([8, 11, 12])):
        rows, read = b.read([2])

        def out(batches):
            for node, _, (y,) in read(batches):
                yield pa.RecordBatch.from_pydict({"node": node, "y": y.astype(float)})

        rows = sorted(map(tuple, rows.mapInArrow(out, "node long, y double").collect()))
        assert rows == (want if b.leaves is None else [([8, 11, 12].index(n), y) for n, y in want if n in (8, 11, 12)])


def test_only_the_root_is_read_for_limits(spark, sf, monkeypatch):
    df, s = workloads.train(spark, sf, "f7")
    df = growth.packed(df, s)
    want = growth.grow(df, s, Params(max_depth=5))
    monkeypatch.setattr(search, "SMALL", 0)
    seen, ranges = [], search._ranges
    monkeypatch.setattr(search, "_ranges", lambda src: seen.append(len(src.ids)) or ranges(src))
    assert growth.same_tree(want, growth.grow(df, s, Params(max_depth=5, local_rows=0))) == 0
    assert seen == [1]
