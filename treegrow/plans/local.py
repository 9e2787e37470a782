"""Growing whole subtrees inside one task, once a node's rows fit it."""

from __future__ import annotations

import collections
import functools

import numpy as np

from treegrow.functions import impurity
from treegrow.operators.kernels import EXHAUSTIVE_CARD, Params, best_subset
from treegrow.sources.workloads import TreeSchema


class Node:
    """The rows of a node: their classes, codes by categorical attribute, and places in order by continuous attribute.

    Each continuous list is sorted once, at the root of the subtree; a split keeps the order of what goes either way.
    """

    def __init__(self, cls: np.ndarray, codes: np.ndarray, cards: list[int], values: np.ndarray, side: np.ndarray, order: np.ndarray, at: np.ndarray):
        self.cls, self.codes, self.cards, self.values, self.side, self.order, self.at = cls, codes, cards, values, side, order, at

    @classmethod
    def root(cls, values: list[np.ndarray], classes: np.ndarray, schema: TreeSchema) -> Node:
        n = len(classes)
        cont = [v for v, name in zip(values, schema.features) if name not in schema.categorical]
        cat = [np.where(np.isnan(v), -1, v).astype(np.int64) + 1 for v, name in zip(values, schema.features) if name in schema.categorical]
        own = np.array(cont, np.float64).reshape(len(cont), n)
        codes = np.array(cat, np.int64).reshape(len(cat), n)
        cards = [int(c.max(initial=0)) + 1 for c in codes]
        return cls(classes, codes, cards, own, np.zeros(n, bool), np.argsort(own, 1, kind="stable"), np.arange(n))  # NaN comes last

    def split(self, left: np.ndarray) -> tuple[Node, Node]:
        """Both children, by a mask over the rows at; each list holds all of them, so its parts are equally long."""
        self.side[self.at] = left
        goes = self.side[self.order]
        return tuple(self._with(self.order[m].reshape(len(self.order), -1 if len(self.order) else 0), self.at[n]) for m, n in ((goes, left), (~goes, ~left)))

    def _with(self, order: np.ndarray, at: np.ndarray) -> Node:
        return Node(self.cls, self.codes, self.cards, self.values, self.side, order, at)


@functools.cache
def _subsets(v: int) -> np.ndarray:
    """The subsets of v values that hold the first and not all, as rows of bits in order of their masks."""
    masks = np.arange(1 << (v - 1), dtype=np.int64)[: (1 << (v - 1)) - 1] * 2 + 1
    return (masks[:, None] >> np.arange(v)) & 1


def _best_cut(node: Node, k: int, attrs: list[int], total: np.ndarray, p: Params):
    """(score, attr, kind, threshold, subset, left mask) of the best midpoint: the first in order of score, attribute, threshold."""
    if not attrs or len(node.at) < 2:
        return None
    s = np.take_along_axis(node.values, node.order, 1)
    row, col = np.nonzero(s[:, 1:] > s[:, :-1])  # never true beside NaN
    if not len(row):
        return None
    c = node.cls[node.order]
    below = np.stack([np.cumsum(c == j, 1)[row, col] for j in range(k)], 1).astype(np.int64)
    score = impurity.np_score(below, total - below, p.criterion)
    at = int(score.argmin())
    v, (low, high) = node.values[row[at]], s[row[at], col[at] : col[at] + 2]
    mid = (low + high) / 2.0
    threshold = float(mid if mid > low else high)
    return float(score[at]), attrs[row[at]], 0, threshold, None, v[node.at] < threshold


def _best_subset(node: Node, k: int, attrs: list[int], total: np.ndarray, p: Params):
    """The same for categorical attributes; those of equally many present values are searched together."""
    cls = node.cls[node.at]
    best, groups = None, {}
    for i, card in enumerate(node.cards):
        counts = np.bincount(node.codes[i, node.at] * k + cls, minlength=card * k).reshape(card, k)
        present = np.flatnonzero(counts.any(1))
        if len(present) > 1:
            groups.setdefault(len(present), []).append((i, present, counts[present]))
    for v, members in groups.items():
        if v <= EXHAUSTIVE_CARD and p.subset in ("auto", "exhaustive"):
            bits = _subsets(v)
            left = np.stack([bits @ counts for _, _, counts in members]).reshape(-1, k)
            score = impurity.np_score(left, total - left, p.criterion)
            at = int(score.argmin())
            i, present, _ = members[at // len(bits)]
            found = [(float(score[at]), i, present[np.flatnonzero(bits[at % len(bits)])])]
        else:
            found = []
            for i, present, counts in members:
                got = best_subset(counts, p.subset, p.criterion)
                found.append((got[0], i, present[got[1]]))
        for score, i, own in found:
            if best is None or (score, attrs[i]) < best[:2]:
                best = score, attrs[i], i, own
    if best is None:
        return None
    score, attr, i, own = best
    return score, attr, 1, None, (own - 1).tolist(), np.isin(node.codes[i, node.at], own)


def best_split(node: Node, schema: TreeSchema, p: Params):
    """(score, attr, kind, threshold, subset, mask of the node's rows that go left) of the winner among all attributes, or None."""
    k = len(schema.classes)
    total = np.bincount(node.cls[node.at], minlength=k)
    cont = [i for i, name in enumerate(schema.features) if name not in schema.categorical]
    cat = [i for i, name in enumerate(schema.features) if name in schema.categorical]
    found = [x for x in (_best_cut(node, k, cont, total, p), _best_subset(node, k, cat, total, p)) if x]
    return min(found, key=lambda x: x[:2], default=None)


def grow(values: list[np.ndarray], cls: np.ndarray, schema: TreeSchema, p: Params, path: str, depth: int) -> list[dict]:
    """The rows of the subtree below ``path``, breadth first."""
    out, queue = [], collections.deque([(path, depth, Node.root(values, cls, schema))])
    k = len(schema.classes)
    while queue:
        path, depth, node = queue.popleft()
        counts = np.bincount(node.cls[node.at], minlength=k)
        row = {"path": path, "depth": depth, "counts": counts.tolist(), "attr": None, "kind": None, "threshold": None, "subset": None, "score": None}
        out.append(row)
        if may_split(counts, depth, p):
            got = best_split(node, schema, p)
            if got and worth(counts, got[0], p):
                row |= {"attr": got[1], "kind": got[2], "threshold": got[3], "subset": got[4], "score": got[0]}
                queue += [(path + side, depth + 1, child) for side, child in zip("LR", node.split(got[5]))]
    return out


def may_split(counts, depth: int, p: Params) -> bool:
    """Impure, large enough and not too deep."""
    n = sum(counts)
    return n >= p.min_rows and max(counts) < n and max(counts) < p.min_purity * n and (p.max_depth is None or depth < p.max_depth)


def worth(counts, score: float, p: Params) -> bool:
    if not p.min_gain:
        return True
    c = np.array([counts], np.int64)
    return float(impurity.np_side(c, p.criterion)[0] / c.sum()) - score >= p.min_gain
