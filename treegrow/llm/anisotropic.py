"""Approximate nearest neighbours: score-aware quantisation, four-bit table scans, exact reranking.

Unit vectors are cut into two-dimensional parts of 16 codewords each.  Codewords and codes minimise
|r|^2 + (eta - 1) <r, x>^2, which weighs the residual r along the vector x more than that across it,
since only the parallel part moves large inner products.  Codes are packed two to a byte; a query scans
them with tables of partial products, and the best ``rerank`` of each block of vectors are scored
exactly.  The codebook is fitted on at most FIT_ROWS vectors (those of smallest hash); all are indexed.

Defined results: see vectors.usable for rows that take no part (zero vectors too); rows that repeat a
vec_id count once; equal scores go to the smaller vec_id; fewer candidates give fewer rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treegrow.llm.common import cut
from treegrow.llm.vectors import best, matrix, query_blocks, usable

FIT_ROWS = 20_000
PART = 2
WORDS = 16
RERANK = 160
THRESHOLD = 0.3


def unit(x: np.ndarray) -> np.ndarray:
    """Rows scaled to length 1, and padded by zeros to whole bytes of codes."""
    peak = np.abs(x).max(1, keepdims=True)
    x = x / np.where(peak > 0, peak, 1)
    x = x / np.linalg.norm(x, axis=1, keepdims=True)
    return np.pad(x, ((0, 0), (0, -x.shape[1] % (2 * PART))))


class Codebook:
    """16 codewords for each two-dimensional part."""

    def __init__(self, words: np.ndarray, eta: float):
        self.words, self.eta = words, eta

    def encode(self, x: np.ndarray, passes: int = 2) -> np.ndarray:
        """Codes by coordinate descent on the anisotropic loss, from the nearest codewords."""
        n, parts = len(x), len(self.words)
        xp = x.reshape(n, parts, PART)
        codes = np.empty((n, parts), np.uint8)
        along = np.zeros(n)
        for m in range(parts):
            diff = xp[:, m, None, :] - self.words[m]
            codes[:, m] = (diff**2).sum(2).argmin(1)
            along += (diff[np.arange(n), codes[:, m]] * xp[:, m]).sum(1)
        for _ in range(passes):
            for m in range(parts):
                diff = xp[:, m, None, :] - self.words[m]
                dot = (diff * xp[:, m, None, :]).sum(2)
                rest = along - dot[np.arange(n), codes[:, m]]
                loss = (diff**2).sum(2) + (self.eta - 1) * (rest[:, None] + dot) ** 2
                codes[:, m] = loss.argmin(1)
                along = rest + dot[np.arange(n), codes[:, m]]
        return codes

    @classmethod
    def fit(cls, x: np.ndarray, threshold: float = THRESHOLD, rounds: int = 8, seed: int = 7) -> Codebook:
        """Alternate encoding with the weighted least squares of each codeword."""
        n, d = x.shape
        parts = d // PART
        rng = np.random.default_rng(seed)
        eta = max(1.0, (d - 1) * threshold**2 / (1 - threshold**2))
        xp = x.reshape(n, parts, PART)
        book = cls(np.stack([xp[rng.choice(n, WORDS, replace=n < WORDS), m] for m in range(parts)]), eta)
        for r in range(rounds):
            codes = book.encode(x, passes=r > 1)
            r_all = xp - book.words[np.arange(parts), codes]
            along = (r_all * xp).sum((1, 2))
            for m in range(parts):
                own = xp[:, m]
                target = along - (r_all[:, m] * own).sum(1) + (own * own).sum(1)
                outer = (eta - 1) * own[:, :, None] * own[:, None, :] + np.eye(PART)
                right = own + (eta - 1) * target[:, None] * own
                for w in range(WORDS):
                    if (at := codes[:, m] == w).any():
                        book.words[m, w] = np.linalg.solve(outer[at].sum(0), right[at].sum(0))
        return book

    def tables(self, q: np.ndarray) -> np.ndarray:
        """Partial products of unit queries by packed byte, as integers: (queries, bytes, 256)."""
        parts = len(self.words)
        lut = np.einsum("qmd,mwd->qmw", q.reshape(len(q), parts, PART), self.words)
        byte = lut[:, 0::2, :, None] + lut[:, 1::2, None, :]
        return np.rint(byte.reshape(len(q), parts // 2, 256) * 8192).astype(np.int32)


def pack(codes: np.ndarray) -> np.ndarray:
    return codes[:, 0::2] << 4 | codes[:, 1::2]


def scan(table: np.ndarray, packed: np.ndarray) -> np.ndarray:
    """Approximate score of every vector: one table look-up per byte of two codes."""
    acc = np.zeros(packed.shape[1], np.int64)
    for m in range(len(table)):
        acc += table[m].take(packed[m])
    return acc


def build_index(v: DataFrame, fit_rows: int = FIT_ROWS) -> tuple[Codebook | None, DataFrame | None]:
    """Codebook, and vec_id, vec, codes of every row."""
    sample = v.orderBy(F.xxhash64("vec_id"), "vec_id").limit(fit_rows).toArrow().combine_chunks()
    if not sample.num_rows:
        return None, None
    book = Codebook.fit(unit(matrix(sample["vec"].combine_chunks())))

    def run(batches):
        for b in batches:
            for lo in range(0, b.num_rows, 4096):
                part = b.slice(lo, 4096)
                codes = pack(book.encode(unit(matrix(part.column(1)))))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array([r.tobytes() for r in codes], pa.binary())], ["vec_id", "vec", "codes"])

    return book, cut(v.mapInArrow(run, "vec_id long, vec array<double>, codes binary"))


def search(vectors: DataFrame, every: int = 50, k: int = 5, rerank: int = RERANK) -> DataFrame:
    """query_id, rank, vec_id, score: the k nearest found by cosine for every ``every``-th vector."""
    spark = vectors.sparkSession
    v = usable(vectors, zero=False)
    book, index = build_index(v)
    out = None
    for ids, q in query_blocks(v, every) if book else ():
        sent = spark.sparkContext.broadcast((ids, q, book))

        def run(batches, sent=sent):
            own, raw, book = sent.value
            norm = np.sqrt((raw * raw).sum(1))
            for b in batches:
                vec_ids, first = np.unique(b.column(0).to_numpy(), return_index=True)
                x = matrix(b.column(1))[first]
                size = np.sqrt((x * x).sum(1))
                packed = np.frombuffer(b"".join(b.column(2).to_pylist()), np.uint8).reshape(b.num_rows, -1)[first].T.copy()
                tie = len(vec_ids) - 1 - np.arange(len(vec_ids))
                got = []
                for lo in range(0, len(own), 256):
                    tables = book.tables(unit(raw[lo : lo + 256]))
                    for n, table in enumerate(tables, lo):
                        key = scan(table, packed) << 24 | tie
                        at = np.argpartition(-key, rerank)[: rerank + 1] if len(key) > rerank + 1 else np.arange(len(key))
                        at = at[vec_ids[at] != own[n]]
                        score = (x[at] * raw[n]).sum(1) / (size[at] * norm[n])
                        top = np.lexsort((vec_ids[at], -score))[:k]
                        got.append((np.full(len(top), own[n]), vec_ids[at][top], score[top]))
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*got)], ["query_id", "vec_id", "score"])

        found = index.mapInArrow(run, "query_id long, vec_id long, score double")
        out = found if out is None else out.unionAll(found)
    if out is None:
        out = spark.createDataFrame([], "query_id long, vec_id long, score double")
    return best(out, k, "double")
