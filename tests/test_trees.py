"""Split search, growth, schemes and use of a tree on small frames."""

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from treegrow.functions import impurity
from treegrow.operators import kernels, lists, predict, probes
from treegrow.operators.kernels import Params
from treegrow.plans import catalogue, growth, local, oracle, schemes, simulate
from treegrow.sources import workloads
from treegrow.sources.workloads import TreeSchema

TOY = TreeSchema(("x", "k"), frozenset({"k"}), ("a", "b"), {"k": 3})


def toy(spark, rows):
    return spark.createDataFrame(rows, "cls int, x double, k int")


def test_impurity_closed_forms():
    assert impurity.np_side(np.array([[5, 0]]), "gini")[0] == 0
    assert impurity.np_side(np.array([[2, 2]]), "gini")[0] / 4 == 0.5
    assert abs(impurity.np_side(np.array([[3, 3, 3]]), "gini")[0] / 9 - 2 / 3) < 1e-12


def test_toy_by_hand(spark):
    df = toy(spark, [(0, 1.0, 0), (0, 2.0, 0), (0, 3.0, 1), (1, 10.0, 1), (1, 11.0, 2), (1, 12.0, 2)])
    m = growth.grow(df, TOY, Params(local_rows=0))
    assert {p: m.rows[p]["threshold"] for p in m.rows if not m.is_leaf(p)} == {"T": 6.5}
    assert [m.label(p) for p in ("TL", "TR")] == [0, 1]


@pytest.mark.parametrize("rows", [0, 1000])
def test_edge_frames(spark, rows):
    p = Params(local_rows=rows)
    pure = growth.grow(toy(spark, [(0, 1.0, 0), (0, 2.0, 1)]), TOY, p)
    assert pure.is_leaf("T")
    same = growth.grow(toy(spark, [(0, 1.0, 0), (1, 1.0, 0)]), TOY, p)
    assert same.is_leaf("T") and same.label("T") == 0
    empty = growth.grow(toy(spark, []), TOY, p)
    assert not empty.rows
    a, b = 1.0, np.nextafter(1.0, 2)
    near = growth.grow(toy(spark, [(0, a, 0), (1, float(b), 0)]), TOY, p)
    assert near.rows["T"]["threshold"] == b
    nulls = growth.grow(toy(spark, [(0, 1.0, None), (0, 2.0, None), (1, None, 1), (1, None, 1), (1, 3.0, 2)]), TOY, p)
    assert nulls.rows["TL"]["counts"] == [2, 0] and nulls.rows["TR"]["counts"] == [0, 3]


def test_local_equals_distributed_and_bucketed(spark, sf):
    df, s = workloads.train(spark, sf, "f7")
    df = df.cache()
    a = growth.grow(df, s, Params(max_depth=3))
    b = growth.grow(df, s, Params(max_depth=3, local_rows=0))
    c = growth.grow(df, s, Params(max_depth=3, local_rows=0, bounds=kernels.range_bounds(df, s, 16)))
    assert growth.same_tree(a, b) == growth.same_tree(a, c) == 0
    for p, r in a.rows.items():
        if not a.is_leaf(p):
            assert [x + y for x, y in zip(a.rows[p + "L"]["counts"], a.rows[p + "R"]["counts"])] == r["counts"]


def test_levels_of_large_and_small_nodes(spark):
    """Whatever the size from which a node is finished in one task, the tree is the same."""
    rng = np.random.default_rng(5)
    rows = [(int(rng.integers(0, 2)), float(rng.integers(0, 60)), int(rng.integers(0, 3))) for _ in range(400)]
    df = toy(spark, rows).cache()
    for schema in (TOY, TreeSchema(("x",), frozenset(), ("a", "b"))):
        want = growth.grow(df, schema, Params(local_rows=1000, max_depth=7))
        assert len(want.rows) > 40
        assert growth.same_tree(want, growth.grow(df, schema, Params(local_rows=100, max_depth=7))) == 0
    assert growth.same_tree(want, schemes.run_scheme(df, schema, "subtree_groups", 2, 2, Params(local_rows=100, max_depth=7))[0]) == 0


def test_gini_of_very_many_rows():
    c = np.array([[5_000_000_000, 5_000_000_000]], np.int64)
    assert impurity.np_side(c, "gini")[0] == 5e9


def test_full_growth_shapes(spark, sf):
    for fn, nodes in (("f2", 33), ("f7", 283)):
        df, s = workloads.train(spark, sf, fn)
        m = growth.grow(df, s)
        assert abs(len(m.rows) - nodes) <= 0.1 * nodes
        r = predict.accuracy(df, m).first()
        assert r["n"] == r["correct"]


def test_subset_methods_agree_for_two_classes():
    rng = np.random.default_rng(3)
    for _ in range(50):
        counts = rng.integers(0, 30, (rng.integers(2, 9), 2)) + 1
        e, o, g = (kernels.best_subset(counts, how) for how in ("exhaustive", "ordered", "greedy"))
        assert abs(e[0] - o[0]) < 1e-12 and g[0] >= e[0] - 1e-12


def test_schemes_give_the_same_tree(spark, sf):
    df, s = catalogue.frame(spark, sf, "orders")
    df = df.cache()
    want = growth.grow(df, s, Params(max_depth=2))
    for scheme in catalogue.EXECUTED:
        got, trace = schemes.run_scheme(df, s, scheme, 2, 2, Params(max_depth=2))
        assert growth.same_tree(want, got) == 0, scheme


def test_probes_agree(spark):
    df = spark.range(100_000).select(F.col("id").alias("tid"), (F.col("id") % 3).alias("node_id"), (F.col("id") * 7919 % 101).cast("double").alias("x"))
    test = F.col("x") < 30
    want = {tuple(r) for r in probes.by_expression(df, test).collect()}
    sides = probes.winner_sides(df, test)
    for f in (probes.by_hash, probes.by_smaller_child, probes.by_global_bitmap, probes.by_local_bitmap, probes.by_steps):
        assert {tuple(r) for r in f(sides, df.select("node_id", "tid")).collect()} == want


def test_slots_and_windows():
    valid = [True, False, False, False, True, True, False, True, False, True]
    assert [x for x in lists.label_slots(valid, 2) if x] == ["L0", "R0", "L0", "R0", "L0"]
    assert lists.overlap_instances(["L0", "L0", "R0", "R0", "R0"]) == 1
    assert kernels.overlap_pairs(2) == [(0, 1)] and kernels.overlap_pairs(3) == [(0, 1), (0, 2), (1, 2)]
    assert [simulate.window_size(*x) for x in ((8, 8), (8, 4), (4, 8))] == [8, 4, 16]
    assert lists.file_counts(8, 4, 4) == {"four_file": 32, "four_file_combined": 4, "window": 64, "window_combined": 8, "subtree": 128, "subtree_combined": 16}


def test_simulator_order_and_trends():
    con = duckdb.connect()
    for t in ("lineitem", "orders"):
        con.sql(f"create view {t} as select * from '/root/testdata/sf0.001/{t}.parquet'")
    for fn in ("f2", "f7"):
        s = workloads.train_schema()
        df = con.sql(workloads.train_sql(fn)).df()
        rows = local.grow([df[f].to_numpy(float) for f in s.features], df.cls.to_numpy(), s, Params(), "T", 0)
        levels = simulate.levels_of(growth.TreeModel(s, {r["path"]: r for r in rows}))
        total = simulate.simulate(levels, "serial_presort").makespan
        for p in (2, 4, 8):
            t = {x: simulate.simulate(levels, x, p, simulate.window_size(8, p)).makespan for x in ("level_barrier", "block_window", "sliding_window", "subtree_groups", "static_subtree")}
            assert t["sliding_window"] <= t["block_window"] * 1.001 <= t["level_barrier"] * 1.001
            assert t["subtree_groups"] <= t["static_subtree"] * 1.001
            assert min(t.values()) >= total / p * 0.999
        assert abs(simulate.simulate(levels, "level_barrier", 1).makespan - total) < 1e-6 * total


def test_tree_against_sql(spark, sf):
    con = duckdb.connect()
    for t in ("lineitem", "orders", "events"):
        con.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    for name in ("f2", "events"):
        sql, s = catalogue.SETS[name]
        want = con.sql(oracle.tree_sql(sql, s, 2)).fetchall()
        df, _ = catalogue.frame(spark, sf, name)
        got = [tuple(r) for r in growth.grow(df, s, Params(max_depth=2, local_rows=0)).frame(spark).collect()]
        key = lambda r: r[0]
        assert sorted(map(tuple, want), key=key) == sorted(got, key=key)


def test_prediction_forms_agree(spark, sf, tmp_path):
    df, s = workloads.train(spark, sf, "f7")
    m = growth.grow(df, s)
    assert len(m.rows) > 256 or len(m.rows) > 200
    small = growth.grow(df, s, Params(max_depth=4))
    odd = df.unionByName(df.limit(5).withColumn("salary", F.lit(None).cast("double")).withColumn("loan", F.lit(None).cast("double")).withColumn("car", F.lit(19)))
    one, two, three = (sorted(map(tuple, predict.predict(odd, small, how=h).groupBy("pred").count().collect())) for h in ("case", "batch", "join"))
    assert one == two == three
    one = predict.predict(df, small).groupBy("pred").count().collect()
    n0 = df.where(predict.where_for_class(small, 0)).count()
    assert n0 == dict(map(tuple, one)).get(0, 0)
    small.save(spark, str(tmp_path / "tree"))
    assert growth.same_tree(small, growth.TreeModel.load(spark, str(tmp_path / "tree"), s)) == 0
    assert len(predict.prune_mdl(small).rows) <= len(small.rows)


def test_assign_tid_is_the_rank(spark):
    df = spark.range(500).select((F.col("id") * 37 % 500).alias("v"))
    got = lists.assign_tid(df, ["v"], 4).collect()
    assert sorted((r["tid"], r["v"]) for r in got) == [(i, i) for i in range(500)]


def test_wide_sets_hold_all_rows(spark, sf):
    rows = catalogue.frame(spark, sf, "f2")[0].count()
    assert all(catalogue.frame(spark, sf, n)[0].count() == rows for n in ("w3", "w4", "w5", "w6"))


def test_group_and_depth_first_executors(spark, sf):
    df, s = catalogue.frame(spark, sf, "f7")
    df = df.cache()
    p = Params(max_depth=4, local_rows=0)
    want = growth.grow(df, s, p)
    run = {n: schemes.run_scheme(df, s, n, 3, 2, p) for n in ("static_subtree", "subtree_groups", "depth_first_resort")}
    assert all(growth.same_tree(want, got) == 0 for got, _ in run.values())
    static, groups, first = (run[n][1] for n in ("static_subtree", "subtree_groups", "depth_first_resort"))
    order = [r[2] for r in first.rows]
    assert order == sorted(order) and len(set(order)) == len(order) and max(r[0] for r in first.rows) == 3
    owners = {r[4] for r in static.rows}
    assert owners == {0, 1, 2} and static.queue_checks == 0 and groups.queue_checks > 0
    alone = {r[2][:2] for r in static.rows if r[4] == 2 and r[0]}
    assert len(alone) == 1 and all((r[2][:2] in alone) == (r[4] == 2) for r in static.rows if r[0])


def test_natural_trees_grow_in_full(spark, sf):
    deepest = lambda n: catalogue.REGISTRY[f"natural_{n}"][0](spark, sf).selectExpr("max(depth)").first()[0]
    assert deepest("toxic") > 6 and deepest("orders") == 6


def test_lists_of_a_subtree_are_sorted_once(monkeypatch):
    rng = np.random.default_rng(9)
    values = [rng.integers(0, 40, 300).astype(float), rng.random(300), rng.integers(0, 3, 300).astype(float)]
    values[0][:20] = values[2][30:40] = np.nan
    cls = rng.integers(0, 2, 300)
    sorts, sort = [], np.argsort
    monkeypatch.setattr(np, "argsort", lambda *a, **k: sorts.append(1) or sort(*a, **k))
    schema = TreeSchema(("x", "y", "k"), frozenset({"k"}), ("a", "b"), {"k": 3})
    rows = {r["path"]: r for r in local.grow(values, cls, schema, Params(), "T", 0)}
    assert len(rows) > 50 and len(sorts) == 1
    assert all(max(r["counts"]) == sum(r["counts"]) for r in rows.values() if r["attr"] is None)
    assert all(np.add(rows[p + "L"]["counts"], rows[p + "R"]["counts"]).tolist() == r["counts"] for p, r in rows.items() if r["attr"] is not None)
