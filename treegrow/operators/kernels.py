"""The three steps of a level: evaluate candidate splits, elect the winners, route the rows.

Everything is keyed by (node, attribute), so one job serves all leaves of a level.  Rows are expanded to
one per attribute and aggregated by distinct value in the scan's own stage; what is shuffled is the class
vector of each distinct value, never the rows.
"""

from __future__ import annotations

import itertools
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from treegrow.functions import impurity
from treegrow.sources.workloads import TreeSchema

EXHAUSTIVE_CARD = 12


@dataclass(frozen=True)
class Params:
    """Stop rules and choices of a run.

    ``bounds`` are range-bucket edges by attribute, found once by the run itself where it is None; an empty
    dictionary asks for one window per list.  ``local_rows`` follows from the number of attributes where it is None.
    """

    min_rows: int = 2
    max_depth: int | None = None
    min_gain: float = 0.0
    min_purity: float = 1.0
    criterion: str = "gini"
    subset: str = "auto"
    wide: bool = False
    bounds: dict[str, tuple[float, ...]] | None = None
    local_rows: int | None = None


def count_names(schema: TreeSchema) -> list[str]:
    return [f"c{k}" for k in range(len(schema.classes))]


def range_bounds(frame: DataFrame, schema: TreeSchema, buckets: int = 256) -> dict[str, tuple[float, ...]]:
    """Edges that cut each continuous attribute into ranges of about equal numbers of rows.

    They are found once and only decide which task searches a range, so they may be approximate.
    """
    cont = schema.continuous
    if not cont:
        return {}
    at = [k / buckets for k in range(1, buckets)]
    row = frame.agg(*(F.percentile_approx(c, F.array(*map(F.lit, at)), 10 * buckets).alias(c) for c in cont)).first()
    return {c: tuple(sorted(set(row[c] or ()))) for c in cont}


def _bucketed(frame: DataFrame, bounds: dict[str, tuple[float, ...]], attrs: list[str]) -> tuple[DataFrame, list[str]]:
    """Add a bucket column for each attribute with edges, by the JVM's binary search."""
    from pyspark.ml.feature import Bucketizer

    own = [a for a in attrs if bounds.get(a)]
    if not own:
        return frame, []
    b = Bucketizer(splitsArray=[[-float("inf"), *bounds[a], float("inf")] for a in own], inputCols=own, outputCols=[f"_b_{a}" for a in own], handleInvalid="keep")
    return b.transform(frame), own


def histograms(frame: DataFrame, schema: TreeSchema, attrs: list[str] | None = None, bounds: dict | None = None) -> DataFrame:
    """node_id, attr, bucket, value, c0..: the class vector of every distinct value in every node."""
    attrs = list(attrs or schema.features)
    frame, own = _bucketed(frame, bounds or {}, attrs)
    parts = []
    for a in attrs:
        bucket = f"cast(`_b_{a}` as int)" if a in own else "0"
        parts.append(f"{schema.features.index(a)}, {bucket}, cast(`{a}` as double)")
    long = frame.select("node_id", "cls", F.expr(f"stack({len(parts)}, {', '.join(parts)}) as (attr, bucket, value)"))
    counts = [F.count_if(F.col("cls") == k).alias(c) for k, c in enumerate(count_names(schema))]
    return long.groupBy("node_id", "attr", "bucket", "value").agg(*counts)


def running_counts(hist: DataFrame, schema: TreeSchema, bucketed: bool) -> DataFrame:
    """hist of continuous attributes with b0.. (class counts up to and with the value) and nxt (the next value).

    With buckets, the window covers one bucket; what lies below the bucket, and the first value after it,
    come from the bucket totals, which are few.  The sums are of integers, so both forms give the same.
    """
    names = count_names(schema)
    hist = hist.where(F.col("value").isNotNull())
    keys = ["node_id", "attr"] + ["bucket"] * bucketed
    order = Window.partitionBy(*keys).orderBy("value")
    upto = order.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    out = hist.select("*", *(F.sum(c).over(upto).alias(f"b{k}") for k, c in enumerate(names)), F.lead("value").over(order).alias("nxt"))
    if not bucketed:
        return out
    tot = hist.groupBy(*keys).agg(F.min("value").alias("first"), *(F.sum(c).alias(c) for c in names))
    over = Window.partitionBy("node_id", "attr").orderBy("bucket")
    before = over.rowsBetween(Window.unboundedPreceding, -1)
    off = tot.select(*keys, F.lead("first").over(over).alias("after"), *(F.coalesce(F.sum(c).over(before), F.lit(0)).alias(f"o{k}") for k, c in enumerate(names)))
    joined = out.join(off, keys)
    rest = [c for c in out.columns if c not in {"nxt", *(f"b{k}" for k in range(len(names)))}]
    return joined.select(*rest, *((F.col(f"b{k}") + F.col(f"o{k}")).alias(f"b{k}") for k in range(len(names))), F.coalesce("nxt", "after").alias("nxt"))


def midpoint(low: Column, high: Column) -> Column:
    """The threshold between two values; the upper one if the mean rounds down to the lower."""
    mid = (low + high) / F.lit(2.0)
    return F.when(mid > low, mid).otherwise(high)


def continuous_candidates(hist: DataFrame, nodes: DataFrame, schema: TreeSchema, p: Params) -> DataFrame:
    """node_id, attr, kind, threshold, subset, score, left, right: every midpoint of every continuous list.

    ``nodes`` holds node_id and t0.. (the node's class totals, null values included); it has a row for each
    open leaf of the level, so it is broadcast.
    """
    k = len(schema.classes)
    cont = [schema.features.index(a) for a in schema.continuous]
    run = running_counts(hist.where(F.col("attr").isin(cont)), schema, bool(p.bounds)).where("nxt is not null").join(F.broadcast(nodes), "node_id")
    left = [F.col(f"b{i}") for i in range(k)]
    right = [F.col(f"t{i}") - F.col(f"b{i}") for i in range(k)]
    return run.select("node_id", "attr", F.lit(0).alias("kind"), midpoint(F.col("value"), F.col("nxt")).alias("threshold"), F.lit(None).cast("array<int>").alias("subset"), impurity.split_score(left, right, p.criterion, p.wide).alias("score"), F.array(*left).alias("left"), F.array(*right).alias("right"))


def best_subset(counts: np.ndarray, method: str = "auto", criterion: str = "gini", total: np.ndarray | None = None) -> tuple[float, list[int]] | None:
    """Best subset of the rows of a count matrix (present values, in dictionary order); the first row goes left.

    exhaustive: all subsets; ordered: one cut in the order of the first class's share (optimal for two
    classes); greedy: add the value that improves most until none does.  Ties go to the earliest mask.
    """
    v = len(counts)
    if v < 2:
        return None
    total = counts.sum(0) if total is None else total
    if method == "auto":
        method = "exhaustive" if v <= EXHAUSTIVE_CARD else "ordered" if counts.shape[1] == 2 else "greedy"
    if method == "exhaustive":
        masks = np.arange(1 << (v - 1), dtype=np.int64)[: (1 << (v - 1)) - 1] * 2 + 1
        bits = (masks[:, None] >> np.arange(v)) & 1
        left = bits @ counts
        score = impurity.np_score(left, total - left, criterion)
        at = int(score.argmin())
        return float(score[at]), np.flatnonzero(bits[at]).tolist()
    if method == "ordered":
        share = counts[:, 0] / counts.sum(1)
        order = np.lexsort((np.arange(v), share))
        left = counts[order].cumsum(0)[:-1]
        score = impurity.np_score(left, total - left, criterion)
        at = int(score.argmin())
        own = sorted(order[: at + 1].tolist())
        return float(score[at]), own if 0 in own else sorted(order[at + 1 :].tolist())
    chosen: list[int] = []
    best, now = np.inf, np.zeros_like(total)
    while len(chosen) < v - 1:
        rest = [i for i in range(v) if i not in chosen]
        left = now + counts[rest]
        score = impurity.np_score(left, total - left, criterion)
        at = int(score.argmin())
        if score[at] >= best:
            break
        best, now = float(score[at]), left[at]
        chosen.append(rest[at])
    own = sorted(chosen)
    return best, own if 0 in own else sorted(set(range(v)) - set(own))


def categorical_candidates(hist: DataFrame, schema: TreeSchema, p: Params) -> DataFrame | None:
    """The best subset of every categorical count matrix; a matrix has a row for each value, not for each record."""
    cat = [schema.features.index(a) for a in schema.features if a in schema.categorical]
    if not cat:
        return None
    names = count_names(schema)

    def search(m: pd.DataFrame) -> pd.DataFrame:
        m = m.sort_values("value", na_position="first")
        counts = m[names].to_numpy(np.int64)
        got = best_subset(counts, p.subset, p.criterion)
        rows = []
        if got:
            score, own = got
            left = counts[own].sum(0)
            code = m.value.fillna(-1).astype(int).tolist()
            rows.append((int(m.node_id.iloc[0]), int(m.attr.iloc[0]), 1, None, [code[i] for i in own], score, left.tolist(), (counts.sum(0) - left).tolist()))
        return pd.DataFrame(rows, columns=["node_id", "attr", "kind", "threshold", "subset", "score", "left", "right"])

    schema_text = "node_id long, attr int, kind int, threshold double, subset array<int>, score double, left array<long>, right array<long>"
    return hist.where(F.col("attr").isin(cat)).groupBy("node_id", "attr").applyInPandas(search, schema_text)


def elect(candidates: DataFrame, per_attribute: bool = False) -> DataFrame:
    """The winner of each node: least score; ties by attribute order, kind, threshold, subset."""
    keys = ["node_id"] + ["attr"] * per_attribute
    fields = ["attr", "kind", "threshold", "subset", "score", "left", "right"]
    order = F.struct("score", "attr", "kind", F.coalesce("threshold", F.lit(0.0)).alias("t"), F.coalesce("subset", F.array().cast("array<int>")).alias("s"))
    best = candidates.groupBy(*keys).agg(F.min_by(F.struct(*fields), order).alias("w"))
    return best.select("node_id", *(F.col(f"w.{f}").alias(f) for f in fields))


def evaluate(frame: DataFrame, nodes: DataFrame, schema: TreeSchema, p: Params, attrs: list[str] | None = None, per_attribute: bool = False) -> DataFrame:
    """Step E for some attributes of all nodes present, reduced to the best candidate."""
    attrs = list(attrs or schema.features)
    hist = histograms(frame, schema, attrs, p.bounds)
    parts = []
    if any(a not in schema.categorical for a in attrs):
        parts.append(continuous_candidates(hist, nodes, schema, p))
    if any(a in schema.categorical for a in attrs):
        parts.append(categorical_candidates(hist, schema, p))
    out = parts[0]
    for x in parts[1:]:
        out = out.unionByName(x)
    return elect(out, per_attribute)


def goes_left(schema: TreeSchema, prefix: str = "") -> Column:
    """The side of a row, from the split columns attr, kind, threshold, subset joined to it."""
    values = F.array(*(F.col(f"{prefix}{f}").cast("double") for f in schema.features))
    value = F.element_at(values, F.col("attr") + 1)
    number = F.coalesce(value < F.col("threshold"), F.lit(False))
    member = F.array_contains("subset", F.coalesce(value.cast("int"), F.lit(-1)))
    return F.when(F.col("kind") == 0, number).otherwise(member)


def route(frame: DataFrame, splits: DataFrame, schema: TreeSchema) -> DataFrame:
    """Step S on the wide row: no record id, no probe, no shuffle.  Rows of finished leaves drop out."""
    joined = frame.join(F.broadcast(splits.select("node_id", "attr", "kind", "threshold", "subset", "left_id", "right_id")), "node_id")
    child = F.when(goes_left(schema), F.col("left_id")).otherwise(F.col("right_id"))
    return joined.withColumn("node_id", child).select(frame.columns).where("node_id is not null")


def overlap_pairs(k: int) -> list[tuple[int, int]]:
    """Pairs (leaf being won, later leaf being evaluated) that may overlap inside one block of k leaves."""
    return list(itertools.combinations(range(k), 2))
