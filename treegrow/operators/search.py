"""Exact best splits of a level by histograms of ranges: a range is searched value by value only where it may hold the winner.

The rows are read twice: for the class counts of equally wide ranges of each list (and of all categories), and, as far
as their lists need it, for the values of the ranges that are left.  The limits of the ranges come from the level before;
at the root, or where they are not known, the least and greatest values are found by one reading more.  The scores at the borders
of the ranges are exact.  The size of a side times its impurity is concave in its class counts, so no cut inside a
range scores below the least over the corners of the box of counts that such a cut may send left; ranges whose
corners all lie above the best score known so far fall out, others are searched in full.  What tasks and driver hold
is bounded by CELLS, whatever the number of rows: leaves are taken in parts where they are many.

Ties go as in ``kernels.elect``: least score, then attribute, threshold, subset.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from treegrow.functions import impurity
from treegrow.operators import blocks
from treegrow.operators.blocks import Blocks
from treegrow.operators.kernels import EXHAUSTIVE_CARD, Params, best_subset
from treegrow.sources.workloads import TreeSchema

CELLS = 1 << 21  # counts of a part's ranges and categories, over all its leaves
RANGES, FEW_RANGES = 1024, 64  # of a list
CORNER_CLASSES = 6  # up to which the corners of a box are looked at
DIRECT = 1 << 17  # counts of a task up to which they go to the driver without being added up before
SMALL = 50_000  # rows of leaves that one task searches at once
ROWS = 1 << 20  # of the values of one task of the last step


class Source:
    """The rows of some leaves: their blocks, the attributes to look at and the leaves' ids in order."""

    def __init__(self, blocks: Blocks, leaves: list[dict], schema: TreeSchema, attrs: list[int]):
        self.attrs, self.classes = attrs, len(schema.classes)
        self.cat = [schema.features[a] in schema.categorical for a in attrs]
        self.leaves = sorted(leaves, key=lambda x: x["id"])
        self.ids = np.array([x["id"] for x in self.leaves], np.int64)
        self.total = np.array([x["counts"] for x in self.leaves], np.int64)
        self.blocks = blocks.only([x["id"] for x in self.leaves])


def _ranges(src: Source) -> tuple[np.ndarray, np.ndarray]:
    """Least and greatest value by attribute and leaf; NaN where a leaf has none."""
    shape = len(src.attrs), len(src.ids)
    rows, read = src.blocks.read(src.attrs)

    def scan(batches):
        low, high = np.full(shape, np.nan), np.full(shape, np.nan)
        for at, _, values in read(batches):
            if not len(at):
                continue
            order = np.argsort(at, kind="stable") if shape[1] > 1 else None
            start = np.flatnonzero(np.diff(at[order], prepend=-1)) if shape[1] > 1 else np.zeros(1, np.int64)
            own = at[order][start] if shape[1] > 1 else np.zeros(1, np.int64)
            for i, v in enumerate(values):
                v = v if order is None else v[order]
                low[i, own] = np.fmin(low[i, own], np.fmin.reduceat(v, start))
                high[i, own] = np.fmax(high[i, own], np.fmax.reduceat(v, start))
        yield pa.RecordBatch.from_pydict({"low": pa.array([low.tobytes()], pa.binary()), "high": pa.array([high.tobytes()], pa.binary())})

    low, high = np.full(shape, np.nan), np.full(shape, np.nan)
    for r in rows.mapInArrow(scan, "low binary, high binary").collect():
        low, high = np.fmin(low, np.frombuffer(r["low"]).reshape(shape)), np.fmax(high, np.frombuffer(r["high"]).reshape(shape))
    for i, a in enumerate(src.attrs):
        for n, leaf in enumerate(src.ids):
            src.blocks.bounds[int(leaf), a] = float(low[i, n]), float(high[i, n])
    return low, high


def _known(src: Source) -> tuple[np.ndarray, np.ndarray] | None:
    """The same from what earlier levels told: limits that hold all values, though they may be wide; None if a leaf has none."""
    low, high = np.full((len(src.attrs), len(src.ids)), np.nan), np.full((len(src.attrs), len(src.ids)), np.nan)
    for i, a in enumerate(src.attrs):
        for n, leaf in enumerate(src.ids):
            if (got := src.blocks.bounds.get((int(leaf), a))) is None:
                return None
            low[i, n], high[i, n] = got
    return low, high


class Grid:
    """The slots (leaf, range or category) of every attribute; a range's number never falls as values rise."""

    def __init__(self, src: Source, low: np.ndarray, high: np.ndarray):
        top = np.nan_to_num(high, nan=-1.0).max(1, initial=-1.0)
        cats = sum(int(t) + 2 for t, c in zip(top, src.cat) if c)
        cont = max(1, sum(not c for c in src.cat))
        room = (CELLS // (src.classes * len(src.ids)) - cats) // cont
        self.width = [int(t) + 2 if c else min(RANGES, max(FEW_RANGES, room)) for t, c in zip(top, src.cat)]
        self.cat, self.low = src.cat, np.nan_to_num(low)
        with np.errstate(all="ignore"):
            scale = np.array(self.width)[:, None] / (high - low)
        self.scale = np.where(np.isfinite(scale), scale, 0.0)
        self.plain = np.isfinite(low).all(1) & np.isfinite(high).all(1)  # no value is infinite, so no place is unknown

    def tell(self, i: int, h: np.ndarray, ids: np.ndarray, attr: int, bounds: dict) -> None:
        """Keep the limits of the ranges with values, for the leaves below; h: counts (leaf, slot, class) of attribute i."""
        some = h.any(2)
        for n, leaf in enumerate(ids):
            at = np.flatnonzero(some[n])
            if self.cat[i]:
                bounds[int(leaf), attr] = (-1.0, float(at[-1] - 1)) if len(at) else (np.nan, np.nan)
            elif len(at) and self.scale[i, n] > 0:
                low, high = bounds[int(leaf), attr]
                near = max(low, low + (at[0] - 0.01) / self.scale[i, n]), min(high, low + (at[-1] + 1.01) / self.scale[i, n])
                if near[1] - near[0] > 1e-9 * max(abs(low), abs(high)):  # no limits that rounding may have moved past a value
                    bounds[int(leaf), attr] = near

    def slots(self, i: int, at: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray | slice]:
        """Slots of the values of attribute i and which rows have one: null is a category, but in no range."""
        if self.cat[i]:
            return at * self.width[i] + (v.astype(np.int64) + 1), slice(None)  # null is -1
        known = slice(None)
        if v.dtype.kind == "f" and (null := np.isnan(v)).any():
            known = ~null
            at, v = at[known], v[known]
        one = len(self.low[i]) == 1
        with np.errstate(all="ignore"):
            place = v - (self.low[i, 0] if one else self.low[i][at])
            place *= self.scale[i, 0] if one else self.scale[i][at]
        np.clip(place, 0, self.width[i] - 1, out=place)
        if not self.plain[i]:
            np.nan_to_num(place, copy=False, nan=0.0)
        place = place.astype(np.int64)
        return place if one else place + at * self.width[i], known


def _counts(src: Source, grid: Grid) -> list[np.ndarray]:
    """Class counts (leaf, slot, class) of every attribute."""
    n, k, width = len(src.ids), src.classes, len(src.attrs)
    rows, read = src.blocks.read(src.attrs)
    text = "attr int, counts binary"

    def scan(batches):
        out = [np.zeros(n * w * k, np.int64) for w in grid.width]
        for at, cls, values in read(batches):
            for i, v in enumerate(values):
                slot, known = grid.slots(i, at, v)
                slot *= k
                slot += cls[known]
                out[i] += np.bincount(slot, minlength=len(out[i]))
        yield pa.RecordBatch.from_pydict({"attr": pa.array(range(width), pa.int32()), "counts": pa.array([x.tobytes() for x in out], pa.binary())})

    def added(key, table):
        total = sum(np.frombuffer(x.as_buffer(), np.int64) for x in table.column("counts"))
        return pa.table({"attr": pa.array([key[0].as_py()], pa.int32()), "counts": pa.array([total.tobytes()], pa.binary())})

    made = rows.mapInArrow(scan, text)
    if n * k * sum(grid.width) > DIRECT:
        made = made.groupBy("attr").applyInArrow(added, text)
    out = [np.zeros(n * w * k, np.int64) for w in grid.width]
    for r in made.collect():
        out[r["attr"]] += np.frombuffer(r["counts"], np.int64)
    return [x.reshape(n, w, k) for x, w in zip(out, grid.width)]


def _scores(left: np.ndarray, total: np.ndarray, criterion: str) -> np.ndarray:
    """Scores of the cuts that send these counts left; an empty side weighs nothing."""
    k = left.shape[-1]
    right = np.broadcast_to(total, left.shape) - left
    with np.errstate(all="ignore"):
        sides = [np.nan_to_num(impurity.np_side(np.ascontiguousarray(x).reshape(-1, k), criterion)) for x in (left, right)]
    return ((sides[0] + sides[1]) / np.maximum(1, np.broadcast_to(total, left.shape).reshape(-1, k).sum(1)).astype(np.float64)).reshape(left.shape[:-1])


def _border_scores(h: np.ndarray, total: np.ndarray, criterion: str) -> np.ndarray:
    """Least score by leaf of the cuts between two ranges with values."""
    upto = h.cumsum(1)
    some = h.any(2)
    after = upto.sum(2) < upto[:, -1:].sum(2)
    return np.where(some & after, _scores(upto, total[:, None], criterion), np.inf).min(1)


def _open(h: np.ndarray, total: np.ndarray, best: np.ndarray, criterion: str) -> np.ndarray:
    """Which ranges (leaf, range) may hold a cut that is as good as the best."""
    k = h.shape[2]
    some = h.any(2)
    if k > CORNER_CLASSES:
        return some
    below, least = h.cumsum(1) - h, np.full(some.shape, np.inf)
    for corner in range(1 << k):
        least = np.minimum(least, _scores(below + h * (corner >> np.arange(k) & 1), total[:, None], criterion))
    return some & (least <= best[:, None] + 1e-9 * (1 + np.abs(np.nan_to_num(best[:, None], posinf=0.0))))


def _subsets(counts: np.ndarray, attr: int, p: Params) -> list[tuple | None]:
    """(score, attr, 1, None, subset, left) of the best subset of each leaf; leaves of equally many values are searched together."""
    from treegrow.plans.local import _subsets as bits_of

    out, groups = [None] * len(counts), {}
    for n, c in enumerate(counts):
        present = np.flatnonzero(c.any(1))
        if len(present) > 1:
            groups.setdefault(len(present), []).append((n, present, c[present]))
    for v, members in groups.items():
        if v <= EXHAUSTIVE_CARD and p.subset in ("auto", "exhaustive"):
            bits = bits_of(v)
            step = max(1, (1 << 20) // len(bits))
            for i in range(0, len(members), step):
                some = members[i : i + step]
                own = np.stack([c for _, _, c in some])
                left = bits @ own
                score = impurity.np_score(left.reshape(-1, own.shape[2]), (own.sum(1, keepdims=True) - left).reshape(-1, own.shape[2]), p.criterion).reshape(left.shape[:2])
                for j, (n, present, _) in enumerate(some):
                    at = int(score[j].argmin())
                    out[n] = float(score[j, at]), attr, 1, None, (present[np.flatnonzero(bits[at])] - 1).tolist(), left[j, at]
        else:
            for n, present, c in members:
                score, own = best_subset(c, p.subset, p.criterion)
                out[n] = score, attr, 1, None, (present[own] - 1).tolist(), c[own].sum(0)
    return out


def _values(src: Source, grid: Grid, counts: list[np.ndarray], opened: dict[int, np.ndarray], p: Params) -> Iterator[tuple[int, tuple]]:
    """(place of the leaf, (score, attr, 0, threshold, None, left)): the best cuts inside and behind the open ranges."""
    k, total, attrs, criterion = src.classes, src.total, src.attrs, p.criterion
    rows, read = src.blocks.read([attrs[i] for i in opened])  # no other lists are read
    lists = {}
    for i, m in opened.items():
        own = np.flatnonzero(m)
        full = np.flatnonzero(counts[i].reshape(-1, k).any(1))
        before = np.full(m.size, -1)  # the range with values before an open one, if it is open as well
        before[full[1:]] = np.where((full[1:] // grid.width[i] == full[:-1] // grid.width[i]) & m.reshape(-1)[full[:-1]], full[:-1], -1)
        below = (counts[i].cumsum(1) - counts[i]).reshape(-1, k)
        lists[i] = own, before[own], below[own], grid.width[i]
    names = [f"c{j}" for j in range(k)]
    text = "attr int, slot long, value double, " + ", ".join(f"{c} long" for c in names)
    open_rows = int(sum(counts[i][m].sum() for i, m in opened.items()))

    def merged(attr: np.ndarray, slot: np.ndarray, value: np.ndarray, own: np.ndarray):
        order = np.lexsort((value, slot, attr))
        attr, slot, value = attr[order], slot[order], value[order]
        new = np.ones(len(order), bool)
        new[1:] = (attr[1:] != attr[:-1]) | (slot[1:] != slot[:-1]) | (value[1:] != value[:-1])
        start = np.flatnonzero(new)
        return attr[start], slot[start], value[start], np.add.reduceat(own[order], start, axis=0)

    def batch(attr, slot, value, own) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(attr, pa.int32()), pa.array(slot), pa.array(value), *(pa.array(np.ascontiguousarray(own[:, j])) for j in range(k))], names=["attr", "slot", "value", *names])

    def scan(batches):
        for at, cls, values in read(batches):
            for (i, (own, before, _, _)), v in zip(lists.items(), values):
                slot, known = grid.slots(i, at, v)
                place = np.minimum(np.searchsorted(own, slot), len(own) - 1)
                take = own[place] == slot
                if not take.any():
                    continue
                slot, value, cl = slot[take], v[known][take].astype(np.float64), cls[known][take]
                one = np.zeros((len(cl), k), np.int64)
                one[np.arange(len(cl)), cl] = 1
                _, slot, value, one = merged(np.zeros(len(slot), np.int32), slot, value, one)
                yield batch(np.full(len(slot), i, np.int32), slot, value, one)
                first = np.flatnonzero(np.diff(slot, prepend=-1))  # the least value of a range ends the cuts of the one before
                ends = before[np.searchsorted(own, slot[first])]
                first, ends = first[ends >= 0], ends[ends >= 0]
                if len(first):
                    yield batch(np.full(len(first), i, np.int32), ends, value[first], np.zeros((len(first), k), np.int64))

    def best(batches):
        held = pa.Table.from_batches(own) if (own := list(batches)) else None
        if held is None or not held.num_rows:
            return
        cols = [held.column(c).to_numpy() for c in ("attr", "slot", "value", *names)]
        attr, slot, value, own = merged(*cols[:3], np.stack(cols[3:], 1))
        same = np.flatnonzero((attr[1:] == attr[:-1]) & (slot[1:] == slot[:-1]))
        if not len(same):
            return
        start = np.flatnonzero(np.r_[True, (attr[1:] != attr[:-1]) | (slot[1:] != slot[:-1])])
        group = np.repeat(np.arange(len(start)), np.diff(np.r_[start, len(attr)]))
        left = own.cumsum(0)
        left -= (left[start] - own[start])[group]
        node = np.empty(len(attr), np.int64)
        for i, (slots, _, below, width) in lists.items():
            m = attr == i
            left[m] += below[np.searchsorted(slots, slot[m])]
            node[m] = slot[m] // width
        left, node, a, low, high = left[same], node[same], np.array(attrs)[attr[same]], value[same], value[same + 1]
        mid = (low + high) / 2.0
        threshold = np.where(mid > low, mid, high)
        score = impurity.np_score(left, total[node] - left, criterion)
        order = np.lexsort((threshold, a, score, node))
        first = order[np.flatnonzero(np.diff(node[order], prepend=-1))]
        yield pa.RecordBatch.from_pydict({"node": node[first], "score": score[first], "attr": pa.array(a[first], pa.int32()), "threshold": threshold[first], "side": pa.array(left[first].tolist(), pa.list_(pa.int64()))})

    parts = max(int(rows.sparkSession.sparkContext.defaultParallelism), open_rows // ROWS)
    dealt = rows.mapInArrow(scan, text).repartition(parts, "attr", "slot") if open_rows > SMALL else rows.mapInArrow(scan, text).repartition(1)
    for r in dealt.mapInArrow(best, "node long, score double, attr int, threshold double, side array<long>").collect():
        yield r["node"], (r["score"], r["attr"], 0, r["threshold"], None, np.array(r["side"]))


def _small(src: Source, schema: TreeSchema, p: Params) -> list[dict]:
    """The winners of leaves of few rows: one task searches them."""
    from treegrow.plans import local

    ids, attrs = src.ids, src.attrs
    own = TreeSchema(tuple(schema.features[a] for a in attrs), schema.categorical, schema.classes)
    dealt = src.blocks.by_node(attrs).repartition(1)

    def task(batches):
        if not (pieces := [b for b in batches if b.num_rows]):
            return
        held = pa.Table.from_batches(pieces).combine_chunks()
        at, cls = (blocks.decoded(held.column(c)).astype(np.int64) for c in (1, 2))
        at = np.searchsorted(ids, at)
        values = [blocks.decoded(held.column(3 + i)).astype(np.float64) for i in range(len(attrs))]
        out = []
        for n in range(len(ids)):
            m = at == n
            got = local.best_split(local.Node.root([v[m] for v in values], cls[m], own), own, p)
            if got:
                out.append({"node": n, "score": got[0], "attr": attrs[got[1]], "kind": got[2], "threshold": got[3], "subset": got[4], "side": np.bincount(cls[m][got[5]], minlength=len(own.classes)).tolist()})
        if out:
            yield pa.RecordBatch.from_pylist(out, pa.schema([("node", pa.int64()), ("score", pa.float64()), ("attr", pa.int32()), ("kind", pa.int32()), ("threshold", pa.float64()), ("subset", pa.list_(pa.int32())), ("side", pa.list_(pa.int64()))]))

    found = dealt.mapInArrow(task, "node long, score double, attr int, kind int, threshold double, subset array<int>, side array<long>")
    return [_row(src, r["node"], (r["score"], r["attr"], r["kind"], r["threshold"], r["subset"], np.array(r["side"]))) for r in found.collect()]


def _row(src: Source, n: int, w: tuple) -> dict:
    return {"node_id": int(src.ids[n]), "attr": w[1], "kind": w[2], "threshold": w[3], "subset": w[4], "score": w[0], "left": w[5].tolist(), "right": (src.total[n] - w[5]).tolist()}


def _part(src: Source, low: np.ndarray, high: np.ndarray, p: Params) -> list[dict]:
    grid = Grid(src, low, high)
    counts = _counts(src, grid)
    found: list[list[tuple]] = [[] for _ in src.ids]
    best = np.full(len(src.ids), np.inf)
    for i, h in enumerate(counts):
        grid.tell(i, h, src.ids, src.attrs[i], src.blocks.bounds)
        if grid.cat[i]:
            for n, w in enumerate(_subsets(h, src.attrs[i], p)):
                if w:
                    found[n].append(w)
                    best[n] = min(best[n], w[0])
        else:
            best = np.minimum(best, _border_scores(h, src.total, p.criterion))
    opened = {i: _open(h, src.total, best, p.criterion) & (high[i] > low[i])[:, None] for i, h in enumerate(counts) if not grid.cat[i]}
    opened = {i: m for i, m in opened.items() if m.any()}
    if opened:
        for n, w in _values(src, grid, counts, opened, p):
            found[n].append(w)
    return [_row(src, n, min(ws, key=lambda w: (w[0], w[1], w[3] or 0.0))) for n, ws in enumerate(found) if ws]


def winners(frame: DataFrame | Blocks, leaves: list[dict], schema: TreeSchema, p: Params, attrs: list[int] | None = None) -> list[dict]:
    """The best split of each leaf that has one, among the given attributes: steps E and W of a level."""
    attrs = list(range(len(schema.features))) if attrs is None else attrs
    if not attrs or not leaves:
        return []
    frame = frame if isinstance(frame, Blocks) else Blocks.of(frame, schema)
    src = Source(frame, leaves, schema, attrs)
    if src.total.sum() <= SMALL:
        return _small(src, schema, p)
    low, high = _known(src) or _ranges(src)
    cards = sum(int(t) + 2 for t, c in zip(np.nan_to_num(high, nan=-1.0).max(1), src.cat) if c)
    step = max(1, CELLS // (src.classes * (cards + FEW_RANGES * sum(not c for c in src.cat))))
    out = []
    for i in range(0, len(src.ids), step):
        part = src if step >= len(src.ids) else Source(frame, src.leaves[i : i + step], schema, attrs)
        out += _part(part, low[:, i : i + step], high[:, i : i + step], p)
    return out
