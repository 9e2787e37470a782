"""Packing of token sequences by minimum bin slack.

Each bin starts from the longest piece left and gets the combination of further available lengths that
fills it best, found by a subset-sum dynamic program over a bitset of reachable fill levels; that
combination is then removed.  What can be combined depends on the multiset of lengths alone, so the
program runs over the histogram of lengths (``capacity`` entries at most, however large the corpus), and
a combination is applied as often as the histogram allows.  Pieces are dealt to the planned places by
their rank among the pieces of equal length, counted in two steps so that no length, however common,
meets in one task.

Defined results: null text counts as empty; an empty text is a piece of the separator alone; a text of
more than ``capacity`` tokens is cut into full pieces and a rest; repeated rows and equal lengths are
told apart by (doc_id, piece, digest); an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from treegrow.llm import textkernel as K
from treegrow.llm.bpe import codec
from treegrow.llm.common import cut, hot_bucket, width

CAPACITY = 2048
SEPARATOR = 0


def token_pieces(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY) -> DataFrame:
    """Encode, end each text with the separator and cut what is longer than a sequence."""
    end = SEPARATOR.to_bytes(4, "little")

    def run(batches):
        c = codec(tokenizer, texts=False)
        for b in batches:
            rows = []
            for doc, (ids, n, _) in zip(b.column(0).to_pylist(), c.encode(b.column(1))):
                ids, n = ids + end, n + 1
                for k, lo in enumerate(range(0, n, capacity)):
                    hi = min(n, lo + capacity)
                    rows.append((doc, k, lo, hi - lo, zlib.crc32(ids[4 * lo : 4 * hi])))
            cols = list(zip(*rows)) or [()] * 5
            yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(cols, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()))], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long")


def fullest(counts: dict[int, int], room: int) -> list[int]:
    """The lengths, from those available, whose sum comes closest to ``room`` without passing it.

    Bit s of ``reach`` is set when some combination sums to s.  Counts are split into powers of two so
    that a common length costs a logarithm of its count; longer lengths come first.
    """
    reach, goal = 1, 1 << room
    within = (goal << 1) - 1
    steps: list[tuple[int, int, int]] = []
    for size in sorted((s for s in counts if s <= room), reverse=True):
        left, lot = min(counts[size], room // size), 1
        while left:
            take = min(lot, left)
            steps.append((size, take, reach))
            reach = (reach | reach << (take * size)) & within
            if reach & goal:
                break
            left, lot = left - take, lot * 2
        if reach & goal:
            break
    level, chosen = reach.bit_length() - 1, []
    for size, take, before in reversed(steps):
        if not before >> level & 1:
            chosen += [size] * take
            level -= size * take
    return chosen


def plan(histogram: dict[int, int], capacity: int = CAPACITY) -> list[tuple[dict[int, int], int]]:
    """Combinations (length -> how often in one bin) and how many bins get each."""
    left = {s: n for s, n in histogram.items() if n}
    bins: list[tuple[dict[int, int], int]] = []
    while left:
        seed = max(left)
        left[seed] -= 1
        got: dict[int, int] = {seed: 1}
        for s in fullest({s: n for s, n in left.items() if n}, capacity - seed):
            got[s] = got.get(s, 0) + 1
        left[seed] += 1
        times = min(left[s] // n for s, n in got.items())
        for s, n in got.items():
            left[s] -= n * times
            if not left[s]:
                del left[s]
        bins.append((got, times))
    return bins


def places(bins: list[tuple[dict[int, int], int]], capacity: int = CAPACITY) -> np.ndarray:
    """Rows (length, first rank, pieces a bin, first sequence, offset), sorted by length and rank."""
    rows, rank, seq = [], {}, 0
    for got, times in bins:
        at = 0
        for size in sorted(got, reverse=True):
            rows.append((size, rank.get(size, 0), got[size], seq, at))
            rank[size] = rank.get(size, 0) + got[size] * times
            at += size * got[size]
        seq += times
    return np.array(sorted(rows), np.int64).reshape(-1, 5)


def pack(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """``pieces`` with sequence_id and offset.  ``pieces`` is read twice: pass a materialised frame."""
    spark = pieces.sparkSession
    n, names = width(spark), pieces.columns
    histogram = {int(r[0]): int(r[1]) for r in pieces.groupBy("length").count().collect()}  # capacity rows at most
    table = places(plan(histogram, capacity), capacity)
    salted = pieces.withColumn("_salt", hot_bucket(4 * n, "doc_id", "piece", "ids_crc32"))
    before = Window.partitionBy("length").orderBy("_salt").rowsBetween(Window.unboundedPreceding, -1)
    lots = salted.groupBy("length", "_salt").count().select("length", "_salt", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("_before"))
    inside = Window.partitionBy("length", "_salt").orderBy("doc_id", "piece", "ids_crc32")
    ranked = salted.withColumn("_in", F.row_number().over(inside) - 1).join(lots, ["length", "_salt"])
    ranked = ranked.select(*pieces.columns, (F.col("_before") + F.col("_in")).alias("_rank"))

    def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys = table[:, 0] << 44 | table[:, 1]
        for b in batches:
            size, rank = b.column("length").to_numpy(zero_copy_only=False), b.column("_rank").to_numpy(zero_copy_only=False)
            at = np.searchsorted(keys, size << 44 | rank, "right") - 1
            _, first, per, seq, off = table[at].T if len(at) else table[:0].T
            k = rank - first
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in names), pa.array(seq + k // per, pa.int64()), pa.array(off + k % per * size, pa.int64())], [*names, "sequence_id", "offset"])

    types = ", ".join(f"`{c}` {t}" for c, t in pieces.dtypes)
    return ranked.mapInArrow(assign, f"{types}, sequence_id long, offset long")


def pack_documents(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset of every piece of every document."""
    return pack(cut(token_pieces(docs, tokenizer, capacity)), capacity)
