"""Goodness of a split, as columns, as vectorised Python, and as SQL text: one order of operations everywhere.

Counts are integers, so their sums do not depend on the order of rows; only the last division is in
doubles, and it is written the same way in all three forms, which makes scores equal bit for bit.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

WIDE_FROM = 2_000_000_000  # rows from which squares of counts need more than 64 bits


def squares(counts: list[Column], wide: bool = False) -> Column:
    terms = [c.cast("decimal(19,0)") * c.cast("decimal(19,0)") if wide else c * c for c in counts]
    out = terms[0]
    for t in terms[1:]:
        out = out + t
    return out


def total(counts: list[Column]) -> Column:
    out = counts[0]
    for c in counts[1:]:
        out = out + c
    return out


def gini(counts: list[Column], wide: bool = False) -> Column:
    n = total(counts)
    return F.lit(1.0) - squares(counts, wide).cast("double") / (n.cast("double") * n.cast("double"))


def side(counts: list[Column], criterion: str, wide: bool = False) -> Column:
    """Impurity of one side times its size."""
    n = total(counts).cast("double")
    if criterion == "gini":
        return n * (F.lit(1.0) - squares(counts, wide).cast("double") / (n * n))
    if criterion == "entropy":
        out = F.lit(0.0)
        for c in counts:
            out = out - F.when(c > 0, c.cast("double") * F.log2(c.cast("double") / n)).otherwise(0.0)
        return out
    if criterion == "misclassification":
        return n - F.greatest(*counts, F.lit(0)).cast("double")
    raise ValueError(criterion)


def split_score(left: list[Column], right: list[Column], criterion: str = "gini", wide: bool = False) -> Column:
    return (side(left, criterion, wide) + side(right, criterion, wide)) / (total(left) + total(right)).cast("double")


def np_side(counts: np.ndarray, criterion: str) -> np.ndarray:
    """The same for an integer array of shape (candidates, classes)."""
    n = counts.sum(1).astype(np.float64)
    if criterion == "gini":
        whole = counts.astype(object) if len(counts) and counts.sum(1).max() >= WIDE_FROM else counts
        return n * (1.0 - (whole * whole).sum(1).astype(np.float64) / (n * n))
    c = counts.astype(np.float64)
    if criterion == "entropy":
        with np.errstate(divide="ignore", invalid="ignore"):
            terms = np.where(c > 0, c * np.log2(c / n[:, None]), 0.0)
        out = np.zeros(len(n))
        for k in range(c.shape[1]):
            out = out - terms[:, k]
        return out
    return n - c.max(1)


def np_score(left: np.ndarray, right: np.ndarray, criterion: str = "gini") -> np.ndarray:
    return (np_side(left, criterion) + np_side(right, criterion)) / (left.sum(1) + right.sum(1)).astype(np.float64)


def sql_score(left: list[str], right: list[str]) -> str:
    """The Gini score of a split in SQL, from the names of integer count columns."""

    def one(c: list[str]) -> str:
        n, q = f"cast({' + '.join(c)} as double)", f"cast({' + '.join(f'{x} * {x}' for x in c)} as double)"
        return f"{n} * (cast(1 as double) - {q} / ({n} * {n}))"

    return f"({one(left)} + {one(right)}) / cast({' + '.join([*left, *right])} as double)"
