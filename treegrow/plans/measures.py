"""Cost and accuracy measures, each as rows (measure, scheme, p, k, value)."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treegrow.operators import lists, predict, probes
from treegrow.plans import simulate
from treegrow.plans.growth import TreeModel, same_tree
from treegrow.plans.simulate import Costs, Leaf

Row = tuple[str, str, int, int, float]
SCHEMA = "measure string, scheme string, p int, k int, value double"


def table(spark: SparkSession, rows: list[Row]) -> DataFrame:
    return spark.createDataFrame([(m, s, int(p), int(k), float(v)) for m, s, p, k, v in rows], SCHEMA)


def accuracy(test: DataFrame, model: TreeModel, scheme: str = "any") -> list[Row]:
    """Share of unseen examples classified correctly."""
    r = predict.accuracy(test, model).first()
    return [("accuracy", scheme, 1, 0, r["correct"] / max(1, r["n"]))]


def build_time(build: Callable[[], object], scheme: str = "any") -> list[Row]:
    """Wall seconds of an action."""
    t = time.perf_counter()
    build()
    return [("build_s", scheme, 1, 0, time.perf_counter() - t)]


def tree_size(model: TreeModel) -> list[Row]:
    return [(m, "any", 1, 0, v) for m, v in model.shape().items()]


def phase_shares(setup: float, sort: float, build: float) -> list[Row]:
    total = setup + sort + build
    return [("setup_share", "any", 1, 0, setup / total), ("sort_share", "any", 1, 0, sort / total), ("total_s", "any", 1, 0, total)]


def build_speedup(levels: list[list[Leaf]], scheme: str, p: int, k: int = 4, c: Costs = Costs()) -> list[Row]:
    one, many = (simulate.simulate(levels, scheme, q, k, c).makespan for q in (1, p))
    return [("build_speedup", scheme, p, k, one / many)]


def total_speedup(levels: list[list[Leaf]], scheme: str, p: int, setup: float, sort: float, k: int = 4, c: Costs = Costs()) -> list[Row]:
    """Set-up stays serial; sorting is spread over the workers; both in the simulator's unit of cost."""
    one, many = (simulate.simulate(levels, scheme, q, k, c).makespan for q in (1, p))
    return [("total_speedup", scheme, p, k, (setup + sort + one) / (setup + sort / p + many))]


def relative_gain(levels: list[list[Leaf]], p: int, k: int = 4, c: Costs = Costs()) -> list[Row]:
    """How much shorter the sliding window is than subtree groups, relative to the latter."""
    a, b = (simulate.simulate(levels, s, p, k, c).makespan for s in ("sliding_window", "subtree_groups"))
    return [("relative_gain", "sliding_window", p, k, (b - a) / b)]


def sync_counts(levels: list[list[Leaf]], scheme: str, p: int, k: int = 4, c: Costs = Costs()) -> list[Row]:
    """Barriers, locks, waits, queue checks, and the idle time, imbalance and root share they leave."""
    return [(m, scheme, p, k, v) for m, v in simulate.simulate(levels, scheme, p, k, c).measures().items()]


def file_counts(d: int, p: int, k: int) -> list[Row]:
    return [(f"files_{m}", m, p, k, v) for m, v in lists.file_counts(d, p, k).items()]


def probe_size(model: TreeModel) -> list[Row]:
    """Entries and bits of each probe variant at the root."""
    n, left = sum(model.rows["T"]["counts"]), sum(model.rows.get("TL", model.rows["T"])["counts"])
    return [(f"probe_{m}", m, 1, 0, v) for m, v in probes.probe_size(n, left).items()]


def list_passes(levels: list[list[Leaf]], depth_first: bool = False) -> list[Row]:
    """Sequential passes over a list: two a level (evaluate, split) breadth first, two a leaf depth first."""
    return [("list_passes", "depth_first_resort" if depth_first else "level_barrier", 1, 0, 2 * (sum(map(len, levels)) if depth_first else len(levels)))]


def dataset_size(frame: DataFrame) -> list[Row]:
    n = frame.count()
    return [("rows", "any", 1, 0, n), ("cells", "any", 1, 0, n * (len(frame.columns) - 1))]


def plan_nodes(frame: DataFrame) -> list[Row]:
    """Exchanges, sorts and joins of a physical plan, and the scans it makes."""
    plan = frame._jdf.queryExecution().executedPlan().toString()
    return [(f"plan_{word.lower()}", "any", 1, 0, plan.count(word)) for word in ("Exchange", "Sort ", "Join", "FileScan")]


def tree_diff(models: dict[str, TreeModel]) -> list[Row]:
    """Paths at which each tree differs from the first."""
    first = next(iter(models.values()))
    return [("differing_paths", s, 1, 0, same_tree(first, m)) for s, m in models.items()]


def class_skew(frame: DataFrame) -> list[Row]:
    r = frame.groupBy("cls").count().agg(F.max("count") / F.avg("count")).first()
    return [("class_skew", "any", 1, 0, r[0] or 0.0)]
