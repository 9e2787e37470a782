"""Exact top-k inner products by pivot-table elimination.

The table holds the distance of every vector to a few pivots.  By the triangle inequality the largest
difference of a query's and a vector's pivot distances bounds their distance from below, hence their
inner product from above; each task evaluates its vectors in the order of that bound and stops, for a
query, when the next bound cannot reach the k-th best score any more.

Defined results: see vectors.usable for rows that take no part; rows that repeat a vec_id count once and
are never neighbours of that id's query; fewer than k candidates give fewer rows; an empty table none.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treegrow.llm.vectors import best, matrix, query_blocks, usable

PIVOTS = 16
SCALE = 1024
STEP = 512


def pick_pivots(sample: np.ndarray, n: int = PIVOTS) -> np.ndarray:
    """Farthest-first pivots from a bounded sample; any choice gives exact results."""
    chosen = [sample[0]]
    near = ((sample - chosen[0]) ** 2).sum(1)
    while len(chosen) < min(n, len(sample)):
        chosen.append(sample[int(near.argmax())])
        near = np.minimum(near, ((sample - chosen[-1]) ** 2).sum(1))
    return np.array(chosen)


def products(x: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Exact integer inner products: in doubles while every partial sum stays below 2^53, else in integers."""
    if float(np.abs(x).max(initial=0)) * float(np.abs(q).max(initial=0)) * x.shape[1] < 2.0**53:
        return (x @ q).astype(np.int64)
    return (x.astype(np.int64) * q.astype(np.int64)).sum(1)


class Searcher:
    """Running k best of every query of a block, over the vectors one task sees."""

    def __init__(self, ids: np.ndarray, q: np.ndarray, pivots: np.ndarray, k: int):
        self.ids, self.q, self.pivots, self.k = ids, q, pivots, k
        self.to_pivot = self._distances(q)
        self.norm = (q**2).sum(1)
        self.found: list[tuple[np.ndarray, np.ndarray]] = [(np.zeros(0, np.int64), np.zeros(0, np.int64))] * len(ids)
        self.evaluated = self.seen = 0

    def _distances(self, x: np.ndarray) -> np.ndarray:
        return np.sqrt(np.maximum(((x[:, None, :] - self.pivots[None]) ** 2).sum(2), 0)) if len(x) < 64 else np.sqrt(np.maximum((x**2).sum(1)[:, None] + (self.pivots**2).sum(1) - 2 * x @ self.pivots.T, 0))

    def add(self, ids: np.ndarray, x: np.ndarray) -> None:
        ids, first = np.unique(ids, return_index=True)
        x = x[first]
        table, norm = self._distances(x).T.copy(), (x**2).sum(1)
        slack = 1e-6 * (norm.max(initial=1) + self.norm.max(initial=1)) + 1
        for n, own in enumerate(self.ids.tolist()):
            low = np.abs(table - self.to_pivot[n][:, None]).max(0)
            bound = (norm + self.norm[n] - low * low) / 2 + slack
            bound[ids == own] = -np.inf
            score, vec = self.found[n]
            least = score[-1] if len(score) == self.k else -np.inf
            left = np.flatnonzero((bound >= least) & (bound > -np.inf))
            left = left[np.argsort(-bound[left], kind="stable")]
            self.seen += len(ids)
            for lo in range(0, len(left), STEP):
                part = left[lo : lo + STEP]
                if bound[part[0]] < least:
                    break
                got = products(x[part], self.q[n])
                self.evaluated += len(part)
                keep = got >= least
                score, vec = np.concatenate([score, got[keep]]), np.concatenate([vec, ids[part][keep]])
                top = np.lexsort((vec, -score))[: self.k]
                score, vec = score[top], vec[top]
                least = score[-1] if len(score) == self.k else -np.inf
            self.found[n] = score, vec

    def rows(self) -> pa.RecordBatch:
        count = [len(s) for s, _ in self.found]
        cols = np.repeat(self.ids, count), np.concatenate([v for _, v in self.found] or [np.zeros(0, np.int64)]), np.concatenate([s for s, _ in self.found] or [np.zeros(0, np.int64)])
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], ["query_id", "vec_id", "score"])


def quantise(x: np.ndarray, scale: int = SCALE) -> np.ndarray:
    return np.floor(scale * x)


def top_products(vectors: DataFrame, every: int = 100, k: int = 10, pivots: int = PIVOTS, scale: int = SCALE) -> DataFrame:
    """query_id, rank, vec_id, score: exact k best integer inner products of every ``every``-th vector."""
    spark = vectors.sparkSession
    v = usable(vectors)
    sample = v.orderBy(F.xxhash64("vec_id"), "vec_id").limit(1000).toArrow().combine_chunks()
    out = None
    centre = pick_pivots(quantise(matrix(sample["vec"].combine_chunks()), scale), pivots) if sample.num_rows else None
    for ids, q in query_blocks(v, every):
        sent = spark.sparkContext.broadcast((ids, quantise(q, scale), centre, k))

        def run(batches, sent=sent):
            s = Searcher(*sent.value)
            for b in batches:
                for lo in range(0, b.num_rows, 4096):
                    part = b.slice(lo, 4096)
                    s.add(part.column(0).to_numpy(), quantise(matrix(part.column(1)), scale))
            yield s.rows()

        found = v.mapInArrow(run, "query_id long, vec_id long, score long")
        out = found if out is None else out.unionAll(found)
    if out is None:
        out = spark.createDataFrame([], "query_id long, vec_id long, score long")
    return best(out, k, "long")
