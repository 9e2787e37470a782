"""The level loop: grow a tree over a frame, breadth first, with any layout of the work."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treegrow.operators import blocks, kernels, search
from treegrow.operators.blocks import Blocks
from treegrow.operators.kernels import Params
from treegrow.plans import local
from treegrow.sources.workloads import TreeSchema

NODE_SCHEMA = "path string, depth int, counts array<long>, attr int, kind int, threshold double, subset array<int>, score double"
NODE_ARROW = pa.schema([("path", pa.string()), ("depth", pa.int32()), ("counts", pa.list_(pa.int64())), ("attr", pa.int32()), ("kind", pa.int32()), ("threshold", pa.float64()), ("subset", pa.list_(pa.int32())), ("score", pa.float64())])
LOCAL_CELLS = 1 << 21  # of a subtree that one task grows, unless the run names a number of rows
LOCAL_ROWS = 50_000  # of such a subtree at least


@dataclass
class TreeModel:
    """A tree as rows keyed by path (the root is T, then L and R); it lives on the driver, as large as the tree."""

    schema: TreeSchema
    rows: dict[str, dict] = field(default_factory=dict)

    def label(self, path: str) -> int:
        """Majority class; ties go to the smallest code."""
        c = self.rows[path]["counts"]
        return int(np.argmax(c))

    def is_leaf(self, path: str) -> bool:
        return self.rows[path]["attr"] is None

    def ordered(self) -> list[str]:
        return sorted(self.rows, key=lambda p: (len(p), p))

    def frame(self, spark: SparkSession) -> DataFrame:
        """The canonical form: path, depth, is_leaf, label, n, attr, kind, threshold, subset, score."""
        out = []
        for p in self.ordered():
            r = self.rows[p]
            name = None if r["attr"] is None else self.schema.features[r["attr"]]
            subset = None if r["subset"] is None else ",".join(map(str, r["subset"]))
            out.append((p, len(p) - 1, self.is_leaf(p), self.label(p), int(sum(r["counts"])), name, r["threshold"], subset, r["score"]))
        return spark.createDataFrame(out, "path string, depth int, is_leaf boolean, label int, n long, attr string, threshold double, subset string, score double")

    def shape(self) -> dict[str, int]:
        depth = [len(p) - 1 for p in self.rows]
        open_ = [len(p) - 1 for p in self.rows if not self.is_leaf(p)]
        per = pd.Series(open_).value_counts() if open_ else pd.Series([0])
        return {"nodes": len(self.rows), "leaves": sum(map(self.is_leaf, self.rows)), "levels": max(depth) + 1, "max_open_leaves": int(per.max())}

    def save(self, spark: SparkSession, path: str) -> None:
        rows = [tuple([*(r[c] for c in ("path", "depth", "counts", "attr", "kind", "threshold", "subset", "score"))]) for r in (self.rows[p] for p in self.ordered())]
        spark.createDataFrame(rows, NODE_SCHEMA).coalesce(1).write.mode("overwrite").parquet(path)

    @classmethod
    def load(cls, spark: SparkSession, path: str, schema: TreeSchema) -> TreeModel:
        return cls(schema, {r["path"]: r.asDict() for r in spark.read.parquet(path).collect()})


Evaluator = Callable[[Blocks, list[dict]], list[dict]]


def root_counts(frame: DataFrame, schema: TreeSchema) -> list[int]:
    r = frame.agg(*(F.count_if(F.col("cls") == k).alias(c) for k, c in enumerate(kernels.count_names(schema)))).first()
    return [int(x) for x in r]


def node_table(spark: SparkSession, leaves: list[dict]) -> DataFrame:
    k = len(leaves[0]["counts"])
    return spark.createDataFrame([(x["id"], *x["counts"]) for x in leaves], "node_id long, " + ", ".join(f"t{i} long" for i in range(k)))


def finish_locally(work: Blocks, leaves: list[dict], schema: TreeSchema, p: Params) -> list[dict]:
    """Ship the rows of small nodes to one task each, by one shuffle, and grow their subtrees there."""
    paths = {x["id"]: x["path"] for x in leaves}
    k = len(schema.features)

    def subtree(key, table):
        path, own = paths[key[0].as_py()], table.combine_chunks()
        values = [blocks.decoded(own.column(3 + i)).astype(np.float64) for i in range(k)]
        rows = local.grow(values, blocks.decoded(own.column(2)).astype(np.int64), schema, p, path, len(path) - 1)
        return pa.Table.from_pylist(rows, NODE_ARROW)

    grown = work.only(list(paths)).by_node(list(range(k))).groupBy("node_id").applyInArrow(subtree, NODE_SCHEMA)
    return [r.asDict() for r in grown.collect()]


def grow(frame: DataFrame, schema: TreeSchema, p: Params = Params(), evaluator: Evaluator | None = None, on_level: Callable | None = None) -> TreeModel:
    """Grow breadth first.  ``evaluator`` schedules steps E and W of a level; all schedules see the same splits."""
    model, work, level, p = start(frame, schema, p)
    depth = 0
    while level:
        work, level = step(model, work, level, depth, p, evaluator, on_level)
        depth += 1
    return model


def start(frame: DataFrame | Blocks, schema: TreeSchema, p: Params) -> tuple[TreeModel, Blocks, list[dict], Params]:
    """An empty model, the rows at node 0, the root as the first level (none without rows), the parameters to use."""
    whole = frame if isinstance(frame, Blocks) else packed(frame, schema)
    work, counts = Blocks(whole.df, schema, whole.rows), whole.counts
    p = replace(p, wide=p.wide or sum(counts) >= impurity_limit(), local_rows=max(LOCAL_ROWS, LOCAL_CELLS // max(1, len(schema.features))) if p.local_rows is None else p.local_rows)
    return TreeModel(schema), work, [{"id": 0, "path": "T", "counts": counts}] if sum(counts) else [], p


def packed(frame: DataFrame, schema: TreeSchema) -> Blocks:
    """The rows of a frame, written once: joins and encodings are not done again when levels, or several runs, read them."""
    # Code of one method for many attributes is beyond what the JVM compiles, and would be interpreted row by row.
    frame.sparkSession.conf.set("spark.sql.codegen.hugeMethodLimit", "8000")
    return blocks.stored(frame, schema)


def step(model: TreeModel, work: Blocks, level: list[dict], depth: int, p: Params, evaluator: Evaluator | None = None, on_level: Callable | None = None) -> tuple[Blocks, list[dict]]:
    """Put the leaves of a level into the model and split them: the routed rows and the next level."""
    schema = model.schema
    for x in level:
        model.rows[x["path"]] = {"path": x["path"], "depth": depth, "counts": x["counts"], "attr": None, "kind": None, "threshold": None, "subset": None, "score": None}
    active = [x for x in level if local.may_split(x["counts"], depth, p)]
    small = [x for x in active if sum(x["counts"]) <= p.local_rows]
    if small:
        for r in finish_locally(work, small, schema, p):
            model.rows[r["path"]] = r
    active = [x for x in active if sum(x["counts"]) > p.local_rows]
    if not active:
        return work, []
    if on_level:
        on_level(depth, active)
    work = work.only([x["id"] for x in active])  # rows of finished subtrees take no part in this level nor in later ones
    if 2 * (rows := sum(sum(x["counts"]) for x in active)) < work.rows:
        work = work.stored(rows)
    won = evaluator(work, active) if evaluator else search.winners(work, active, schema, p)
    at = {x["id"]: x for x in active}
    new_id = max(x["id"] for x in level) + 1
    after, splits, bounds = [], [], {}
    for w in sorted(won, key=lambda w: at[w["node_id"]]["path"]):
        x = at[w["node_id"]]
        if not local.worth(x["counts"], w["score"], p):
            continue
        model.rows[x["path"]] |= {"attr": w["attr"], "kind": w["kind"], "threshold": w["threshold"], "subset": w["subset"], "score": w["score"]}
        kids = []
        for a in range(len(schema.features)):  # a child's values lie within the limits of its parent's
            if got := work.bounds.get((w["node_id"], a)):
                low, high = got
                own = a == w["attr"] and w["kind"] == 0
                bounds[new_id, a] = (low, min(high, w["threshold"])) if own else got
                bounds[new_id + 1, a] = (max(low, w["threshold"]), high) if own else got
        for side in ("left", "right"):
            c = [int(v) for v in w[side]]
            after.append({"id": new_id, "path": x["path"] + side[0].upper(), "counts": c})
            kids.append(new_id if local.may_split(c, depth + 1, p) else None)
            new_id += 1
        splits.append((w["node_id"], w["attr"], w["kind"], w["threshold"], w["subset"], *kids))
    if splits and any(s[5] is not None or s[6] is not None for s in splits):
        work = work.split(splits, bounds)
    return work, after


def impurity_limit() -> int:
    from treegrow.functions.impurity import WIDE_FROM

    return WIDE_FROM


def same_tree(a: TreeModel, b: TreeModel) -> int:
    """Number of paths at which two trees differ."""
    keys = ("attr", "kind", "threshold", "subset", "score", "counts")
    norm = lambda r: tuple(list(v) if isinstance(v := r[k], (list, tuple)) else v for k in keys)
    return sum(1 for q in a.rows.keys() | b.rows.keys() if q not in a.rows or q not in b.rows or norm(a.rows[q]) != norm(b.rows[q]))
