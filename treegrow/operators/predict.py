"""Using a tree: prediction, SQL, rules, pruning, accuracy."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from treegrow.operators import kernels
from treegrow.plans.growth import TreeModel

INLINE_NODES = 256  # one expression of a larger tree would pass the JVM's method limit


def condition(model: TreeModel, path: str) -> str:
    """The test of a node in SQL; null goes right.  Codes never seen in the node follow the larger child."""
    r = model.rows[path]
    name = model.schema.features[r["attr"]]
    if r["kind"] == 0:
        return f"coalesce({name} < cast('{r['threshold']!r}' as double), false)"
    return f"coalesce({name}, -1) IN ({', '.join(map(str, r['subset']))})"


def to_sql(model: TreeModel, path: str = "T", value=None) -> str:
    """One CASE expression that gives the class code (or ``value(path)``) of a row."""
    value = value or (lambda p: str(model.label(p)))
    if model.is_leaf(path):
        return value(path)
    return f"CASE WHEN {condition(model, path)} THEN {to_sql(model, path + 'L', value)} ELSE {to_sql(model, path + 'R', value)} END"


def where_for_class(model: TreeModel, code: int) -> str:
    """A WHERE clause that selects the rows of one class: a conjunction for each leaf."""
    parts = []
    for p in model.ordered():
        if model.is_leaf(p) and model.label(p) == code:
            tests = [("" if p[i] == "L" else "NOT ") + f"({condition(model, p[:i])})" for i in range(1, len(p))]
            parts.append("(" + (" AND ".join(tests) or "true") + ")")
    return " OR ".join(parts) or "false"


def node_path(model: TreeModel, depth: int | None = None) -> Column:
    """The path of the leaf, or of the node at ``depth``, that a row reaches."""
    cut = TreeModel(model.schema, {p: r for p, r in model.rows.items() if depth is None or len(p) - 1 <= depth})
    for p, r in list(cut.rows.items()):
        if r["attr"] is not None and p + "L" not in cut.rows:
            cut.rows[p] = r | {"attr": None}
    return F.expr(to_sql(cut, value=lambda p: f"'{p}'"))


class Router:
    """A tree as arrays: whole batches walk it one level at a time."""

    def __init__(self, model: TreeModel):
        ids = {p: n for n, p in enumerate(model.ordered())}
        n = len(ids)
        self.attr, self.left, self.right = np.full(n, -1), np.zeros(n, np.int64), np.zeros(n, np.int64)
        self.threshold, self.label = np.full(n, np.nan), np.zeros(n, np.int32)
        cards = max([model.schema.cards.get(f, 1) for f in model.schema.features] + [1])
        self.member = np.zeros((n, cards + 1), bool)
        for p, i in ids.items():
            r = model.rows[p]
            self.label[i] = model.label(p)
            if r["attr"] is None:
                continue
            self.attr[i], self.left[i], self.right[i] = r["attr"], ids[p + "L"], ids[p + "R"]
            if r["kind"] == 0:
                self.threshold[i] = r["threshold"]
            else:
                self.member[i, [c for c in r["subset"] if c < cards]] = True  # -1, a missing value, is the last column

    def __call__(self, values: np.ndarray) -> np.ndarray:
        """Labels of rows of a float matrix; a null goes right, or with its own code."""
        node = np.zeros(len(values), np.int64)
        open_ = np.flatnonzero(self.attr[node] >= 0)
        while len(open_):
            at = node[open_]
            v = values[open_, self.attr[at]]
            with np.errstate(invalid="ignore"):
                small = v < self.threshold[at]
            code = np.where(np.isnan(v), -1, np.clip(v, -1, self.member.shape[1] - 1)).astype(np.int64)
            goes = np.where(np.isnan(self.threshold[at]), self.member[at, code], small)
            node[open_] = np.where(goes, self.left[at], self.right[at])
            open_ = open_[self.attr[node[open_]] >= 0]
        return self.label[node]


def predict(df: DataFrame, model: TreeModel, out: str = "pred", how: str = "auto") -> DataFrame:
    """Add the predicted class code.

    case: one CASE expression, inside the generated code; batch: whole Arrow batches walk the tree as
    arrays; join: a broadcast join for each level.  auto takes case up to INLINE_NODES nodes, then batch.
    """
    if how == "case" or (how == "auto" and len(model.rows) <= INLINE_NODES):
        return df.withColumn(out, F.expr(to_sql(model)).cast("int"))
    if how == "join":
        return _predict_by_joins(df, model, out)
    router, features = Router(model), list(model.schema.features)

    @F.pandas_udf("int")
    def walk(rows: pd.DataFrame) -> pd.Series:
        return pd.Series(router(rows.to_numpy(np.float64, na_value=np.nan)))

    return df.withColumn(out, walk(F.struct(*(F.col(f).cast("double").alias(f) for f in features))))


def _predict_by_joins(df: DataFrame, model: TreeModel, out: str) -> DataFrame:
    spark = df.sparkSession
    ids = {p: n for n, p in enumerate(model.ordered())}
    rows = [(ids[p], r["attr"], r["kind"], r["threshold"], r["subset"], ids[p + "L"], ids[p + "R"]) for p, r in model.rows.items() if r["attr"] is not None]
    table = F.broadcast(spark.createDataFrame(rows, "_node long, attr int, kind int, threshold double, subset array<int>, _l long, _r long"))
    names = df.columns
    now = df.withColumn("_node", F.lit(0).cast("long"))
    for _ in range(model.shape()["levels"] - 1):
        joined = now.join(table, "_node", "left")
        now = joined.withColumn("_node", F.when(F.col("attr").isNull(), F.col("_node")).when(kernels.goes_left(model.schema), F.col("_l")).otherwise(F.col("_r"))).select(*names, "_node")
    labels = F.broadcast(spark.createDataFrame([(ids[p], model.label(p)) for p in model.rows if model.is_leaf(p)], f"_node long, {out} int"))
    return now.join(labels, "_node", "left").select(*names, out)


def rules(spark: SparkSession, model: TreeModel) -> DataFrame:
    """path, rule, label, support, confidence of each leaf."""
    rows = []
    for p in model.ordered():
        if model.is_leaf(p):
            c = model.rows[p]["counts"]
            tests = [("" if p[i] == "L" else "NOT ") + condition(model, p[:i]) for i in range(1, len(p))]
            rows.append((p, " AND ".join(tests) or "true", model.schema.classes[model.label(p)], int(sum(c)), max(c) / max(1, sum(c))))
    return spark.createDataFrame(rows, "path string, rule string, label string, support long, confidence double")


def importance(spark: SparkSession, model: TreeModel) -> DataFrame:
    """attr, gain: decrease of size-weighted impurity by attribute, as a share of the root's rows."""
    gain = dict.fromkeys(model.schema.features, 0.0)
    n = sum(model.rows["T"]["counts"])
    for r in model.rows.values():
        if r["attr"] is not None:
            own = sum(r["counts"])
            gain[model.schema.features[r["attr"]]] += own * (1 - sum(c * c for c in r["counts"]) / own**2 - r["score"]) / n
    return spark.createDataFrame(list(gain.items()), "attr string, gain double")


def train_test(df: DataFrame, tid: str = "tid", every: int = 5) -> tuple[DataFrame, DataFrame]:
    """Every ``every``-th id is a test example."""
    return df.where(F.col(tid) % every != 0), df.where(F.col(tid) % every == 0)


def accuracy(df: DataFrame, model: TreeModel) -> DataFrame:
    return predict(df, model).agg(F.count("*").alias("n"), F.count_if(F.col("pred") == F.col("cls")).alias("correct"))


def confusion(df: DataFrame, model: TreeModel) -> DataFrame:
    """cls, p0, p1, ...: rows of each class by predicted class."""
    return predict(df, model).groupBy("cls").agg(*(F.count_if(F.col("pred") == k).alias(f"p{k}") for k in range(len(model.schema.classes))))


def _cut_below(model: TreeModel, path: str) -> None:
    for p in [p for p in model.rows if p.startswith(path) and p != path]:
        del model.rows[p]
    model.rows[path] = model.rows[path] | {"attr": None, "kind": None, "threshold": None, "subset": None, "score": None}


def prune_mdl(model: TreeModel) -> TreeModel:
    """Bottom-up: a node becomes a leaf when coding its errors is no dearer than coding the split and both subtrees."""
    out = TreeModel(model.schema, dict(model.rows))
    cost: dict[str, float] = {}
    d = len(model.schema.features)
    for p in sorted(model.rows, key=len, reverse=True):
        r = model.rows[p]
        leaf = 1 + sum(r["counts"]) - max(r["counts"])
        if r["attr"] is None:
            cost[p] = leaf
            continue
        f = model.schema.features[r["attr"]]
        test = math.log2(d) + (math.log2(max(2, sum(r["counts"]))) if r["kind"] == 0 else model.schema.cards.get(f, 8))
        both = 1 + test + cost[p + "L"] + cost[p + "R"]
        cost[p] = min(leaf, both)
        if leaf <= both:
            _cut_below(out, p)
    return out


def prune_reduced_error(model: TreeModel, holdout: DataFrame) -> TreeModel:
    """Bottom-up: a node becomes a leaf when that loses no held-out row.  One pass counts the classes by leaf."""
    out = TreeModel(model.schema, dict(model.rows))
    k = len(model.schema.classes)
    seen = {p: [0] * k for p in model.rows}
    if len(model.rows) <= INLINE_NODES:
        placed = holdout.select(node_path(model).alias("path"), "cls")
    else:
        names = {p: n for n, p in enumerate(model.ordered())}
        as_label = TreeModel(model.schema, model.rows)
        as_label.label = lambda p: names[p]  # type: ignore[method-assign]
        back = holdout.sparkSession.createDataFrame([(n, p) for p, n in names.items()], "pred int, path string")
        placed = predict(holdout, as_label).join(F.broadcast(back), "pred").select("path", "cls")
    for r in placed.groupBy("path", "cls").count().collect():  # leaves times classes
        for i in range(1, len(r["path"]) + 1):
            seen[r["path"][:i]][r["cls"]] += r["count"]
    good: dict[str, int] = {}
    for p in sorted(model.rows, key=len, reverse=True):
        leaf = seen[p][model.label(p)]
        kids = good[p + "L"] + good[p + "R"] if model.rows[p]["attr"] is not None else -1
        good[p] = max(leaf, kids)
        if model.rows[p]["attr"] is not None and leaf >= kids:
            _cut_below(out, p)
    return out


def binned_baseline(df: DataFrame, model: TreeModel, max_depth: int = 5) -> DataFrame:
    """Accuracy of the library's binned tree on the same frame, as an outside comparison."""
    from pyspark.ml.classification import DecisionTreeClassifier
    from pyspark.ml.feature import VectorAssembler

    vec = VectorAssembler(inputCols=list(model.schema.features), outputCol="_v").transform(df)
    fit = DecisionTreeClassifier(featuresCol="_v", labelCol="cls", maxDepth=max_depth, maxBins=64).fit(vec)
    return fit.transform(vec).agg(F.count("*").alias("n"), F.count_if(F.col("prediction") == F.col("cls")).alias("correct"))
