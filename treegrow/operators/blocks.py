"""Training rows as blocks of columns: what a level reads many times is packed once.

A row of the frame of blocks holds a few thousand training rows, each column as one binary value in the narrowest type
that keeps all its values.  The JVM then hands over bytes instead of converting rows one by one, and a reader takes only
the columns that it needs.  Splits are not applied to the stored rows: a reader sends its rows down the splits made since
the blocks were written, all rows of a piece at once, and rows of leaves that are not asked for drop out.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from treegrow.session import written
from treegrow.sources.workloads import TreeSchema

BLOCK = 1 << 16  # cells of a block
FLUSH = 1 << 23  # bytes that a reader takes at a time
PARTS = 4  # files of a frame for each core, so that no core waits long for another
TYPES = (np.int8, np.int16, np.int32, np.float64)


def encoded(v: np.ndarray) -> bytes:
    """The values as bytes after the number of their type; nulls are NaN and keep the list in doubles."""
    v = np.asarray(v)
    if len(v):
        low, high = v.min(), v.max()
        for i, t in enumerate(TYPES[:-1]):
            if np.iinfo(t).min <= low and high <= np.iinfo(t).max:
                own = v.astype(t)
                if (own == v).all():
                    return bytes([i]) + own.tobytes()
                break
    return bytes([len(TYPES) - 1]) + v.astype(np.float64).tobytes()


def decoded(column: pa.Array) -> np.ndarray:
    """The values of a column over some blocks."""
    parts = [np.frombuffer(b, TYPES[b[0]], offset=1) for b in (x.as_buffer() for x in column)]
    return np.concatenate(parts) if parts else np.zeros(0)


def text(features: Iterable[str]) -> str:
    return ", ".join(f"`{f}` binary" for f in ("node", "cls", *features))


class Splits:
    """The splits of a level: where the rows of each node go; rows of nodes without a split drop out."""

    def __init__(self, splits: list[tuple]):
        """splits: (node, attr, kind, threshold, subset, left id or None, right id or None)."""
        self.base = min(s[0] for s in splits)
        self.table = np.full(max(s[0] for s in splits) - self.base + 2, -1, np.int64)  # the last place is that of other nodes
        self.table[[s[0] - self.base for s in splits]] = np.arange(len(splits))
        self.attr = np.array([s[1] for s in splits])
        self.attrs = sorted({int(a) for a in self.attr})
        self.threshold = np.array([np.nan if s[3] is None else s[3] for s in splits])
        self.kids = np.array([[-1 if x is None else x for x in s[5:7]] for s in splits], np.int64)
        self.member: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for a in self.attrs:
            own = [n for n, s in enumerate(splits) if s[1] == a and s[2] == 1]
            if own:
                # Codes begin with -1 for null; the last column stands for all greater ones.
                bits = np.zeros((len(own), max(max(splits[n][4]) for n in own) + 3), bool)
                for i, n in enumerate(own):
                    bits[i, np.array(splits[n][4]) + 1] = True
                place = np.zeros(len(splits), np.int64)
                place[own] = np.arange(len(own))
                self.member[a] = place, bits

    def left(self, a: int, n: np.ndarray, v: np.ndarray) -> np.ndarray:
        """Which of the rows with values v of attribute a go left at the splits n."""
        if a not in self.member:
            return v < self.threshold[n]
        place, bits = self.member[a]
        return bits[place[n], np.clip(v.astype(np.int64) + 1, 0, bits.shape[1] - 1)]


def _placed(node: np.ndarray, base: int, table: np.ndarray) -> np.ndarray:
    off = node.astype(np.int64) - base
    off[(off < 0) | (off >= len(table))] = len(table) - 1
    return table[off]


class Blocks:
    """Rows of leaves: their blocks, the splits made since these were written, and the leaves that are asked for."""

    def __init__(self, df: DataFrame, schema: TreeSchema, rows: int, steps: tuple[Splits, ...] = (), leaves: tuple[int, ...] | None = None, bounds: dict | None = None):
        self.df, self.schema, self.rows, self.steps, self.leaves = df, schema, rows, steps, leaves
        self.counts: list[int] = []  # of the classes, in a whole frame
        self.bounds = {} if bounds is None else bounds  # (leaf, attribute): limits that hold all its values, as far as they are known

    @classmethod
    def of(cls, frame: DataFrame, schema: TreeSchema) -> Blocks:
        """The blocks of a frame of node_id, cls and the features; they are made when they are read."""
        # Batches are bounded by bytes, since a row of blocks is long.
        frame.sparkSession.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", "16m")
        cat = [f in schema.categorical for f in schema.features]
        step = max(256, BLOCK // (len(cat) + 2))
        names = ["node", "cls", *schema.features]

        def pack(batches):
            for b in batches:
                table = pa.Table.from_batches([b])
                cols = [table.column(i).to_numpy() for i in range(2)]
                for i, c in enumerate(cat):
                    v = table.column(2 + i).to_numpy().astype(np.float64, copy=False)
                    cols.append(np.nan_to_num(v, nan=-1.0) if c else v)
                at = range(0, b.num_rows, step)
                if len(at):
                    yield pa.RecordBatch.from_arrays([pa.array([encoded(v[i : i + step]) for i in at], pa.binary()) for v in cols], names=names)

        return cls(frame.select("node_id", "cls", *schema.features).mapInArrow(pack, text(schema.features)), schema, 0)

    def only(self, ids: list[int]) -> Blocks:
        return Blocks(self.df, self.schema, self.rows, self.steps, tuple(sorted(ids)), self.bounds)

    def split(self, splits: list[tuple], bounds: dict) -> Blocks:
        """The rows at the children; bounds: the limits of their values.  Ids repeat in other subtrees, so these are the frame's own."""
        return Blocks(self.df, self.schema, self.rows, (*self.steps, Splits(splits)), None, bounds)

    def read(self, attrs: list[int]) -> tuple[DataFrame, Callable[[Iterator[pa.RecordBatch]], Iterator[tuple[np.ndarray, np.ndarray, list[np.ndarray]]]]]:
        """The columns to read for some attributes, and a function from their batches to (node or place among the leaves, class, values), large pieces at a time.

        Where leaves are asked for, rows come with the places of these in order, otherwise with the ids of their nodes.
        """
        steps, leaves, features = self.steps, self.leaves, self.schema.features
        need = sorted({*attrs, *(a for s in steps for a in s.attrs)})
        at = {a: 2 + i for i, a in enumerate(need)}
        goal = None
        if leaves is not None:
            goal = np.full(max(leaves, default=0) - min(leaves, default=0) + 2, -1, np.int64)
            goal[[x - leaves[0] for x in leaves]] = np.arange(len(leaves))

        def piece(batches: list[pa.RecordBatch]):
            table = pa.Table.from_batches(batches).combine_chunks()
            held: dict[int, np.ndarray] = {}

            def column(i: int) -> np.ndarray:
                if i not in held:
                    held[i] = decoded(table.column(i))
                return held[i]

            node, own = column(0), None  # own: the rows that are left, None for all

            def some(keep: np.ndarray) -> np.ndarray:
                return np.flatnonzero(keep) if own is None else own[keep]

            def values(i: int) -> np.ndarray:
                return column(i) if own is None else column(i)[own]

            for s in steps:
                n = _placed(node, s.base, s.table)
                if not (live := n >= 0).all():
                    own, n = some(live), n[live]
                if len(s.attrs) == 1:
                    left = s.left(s.attrs[0], n, values(at[s.attrs[0]]))
                else:
                    left, by = np.zeros(len(n), bool), s.attr[n]
                    for a in s.attrs:
                        m = np.flatnonzero(by == a)
                        left[m] = s.left(a, n[m], column(at[a])[m if own is None else own[m]])
                node = np.where(left, s.kids[n, 0], s.kids[n, 1])
            if goal is not None:
                node = _placed(node, leaves[0], goal) if leaves else np.full(len(node), -1)
            if not (live := node >= 0).all():
                own, node = some(live), node[live]
            return node.astype(np.int64, copy=False), values(1).astype(np.int64), [values(at[a]) for a in attrs]

        def read(batches):
            held, n = [], 0
            for b in batches:
                held.append(b)
                n += b.nbytes
                if n >= FLUSH:
                    yield piece(held)
                    held, n = [], 0
            if held:
                yield piece(held)

        return self.df.select("node", "cls", *(f"`{features[a]}`" for a in need)), read

    def by_node(self, attrs: list[int]) -> DataFrame:
        """Blocks of one node each: node_id and the columns of blocks, for some attributes in this order."""
        features = [self.schema.features[a] for a in attrs]
        rows, read = self.read(attrs)
        ids = None if self.leaves is None else np.array(self.leaves, np.int64)
        names = ["node_id", "node", "cls", *features]

        def cut(batches):
            for node, cls, values in read(batches):
                if not len(node):
                    continue
                order = np.argsort(node, kind="stable")
                node = node[order]
                start = np.flatnonzero(np.diff(node, prepend=-1))
                ends = np.r_[start[1:], len(node)]
                node = node if ids is None else ids[node]
                cols = [node, cls[order], *(v[order] for v in values)]
                yield pa.RecordBatch.from_arrays([pa.array(node[start]), *(pa.array([encoded(v[i:j]) for i, j in zip(start, ends)], pa.binary()) for v in cols)], names=names)

        return rows.mapInArrow(cut, "node_id long, " + text(features))

    def stored(self, rows: int) -> Blocks:
        """The same rows, written with the splits applied and without the rows of other leaves; rows: how many these are."""
        attrs = list(range(len(self.schema.features)))
        df, read = self.read(attrs)
        ids = None if self.leaves is None else np.array(self.leaves, np.int64)
        step = max(256, BLOCK // (len(attrs) + 2))
        names = ["node", "cls", *self.schema.features]

        def again(batches):
            for node, cls, values in read(batches):
                at = range(0, len(node), step)
                if len(at):
                    cols = [node if ids is None else ids[node], cls, *values]
                    yield pa.RecordBatch.from_arrays([pa.array([encoded(v[i : i + step]) for i in at], pa.binary()) for v in cols], names=names)

        return Blocks(written(df.mapInArrow(again, text(self.schema.features)), PARTS), self.schema, rows, (), self.leaves, self.bounds)


def stored(frame: DataFrame, schema: TreeSchema) -> Blocks:
    """A frame of cls and the features as written blocks with all rows at node 0; ``counts`` are its class counts."""
    from pyspark.sql import functions as F

    own = Blocks.of(frame.withColumn("node_id", F.lit(0)), schema)
    own = Blocks(written(own.df, PARTS), schema, 0)
    df, read = own.read([])
    k = len(schema.classes)

    def count(batches):
        total = np.zeros(k, np.int64)
        for _, cls, _ in read(batches):
            total += np.bincount(cls, minlength=k)
        yield pa.RecordBatch.from_pydict({"n": pa.array([total.tolist()], pa.list_(pa.int64()))})

    counts = np.zeros(k, np.int64)
    for r in df.mapInArrow(count, "n array<long>").collect():
        counts += np.array(r["n"], np.int64)
    out = Blocks(own.df, schema, int(counts.sum()))
    out.counts = counts.tolist()
    return out
