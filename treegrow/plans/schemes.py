"""Executors: the schemes as real Spark jobs.  Each schedules steps E and W of a level; none changes the splits.

Jobs are submitted from driver threads into the session's scheduler; a worker of a scheme is a thread
that claims units.  The number of units a level may submit is bounded by packing leaves together.
"""

from __future__ import annotations

import threading
import time
from dataclasses import dataclass, field

from pyspark import InheritableThread
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treegrow.operators import kernels, search
from treegrow.operators.blocks import Blocks
from treegrow.operators.kernels import Params
from treegrow.plans import growth
from treegrow.plans.simulate import chunks
from treegrow.sources.workloads import TreeSchema

MAX_UNITS = 64


@dataclass
class Trace:
    """What a run did: rows (level, step, leaf, attributes, worker, start, finish) and counts of synchronisation."""

    rows: list[tuple] = field(default_factory=list)
    barriers: int = 0
    locks: int = 0
    waits: int = 0
    queue_checks: int = 0
    lock: threading.Lock = field(default_factory=threading.Lock)

    def add(self, *row) -> None:
        with self.lock:
            self.rows.append(row)


def _workers(p: int, task) -> None:
    """Run task(worker) on p threads and hand on the first error."""
    errors: list[BaseException] = []

    def call(w: int) -> None:
        try:
            task(w)
        except BaseException as e:  # noqa: BLE001  raised again below
            errors.append(e)

    threads = [InheritableThread(target=call, args=(w,)) for w in range(p)]
    for t in threads:
        t.start()
    for t in threads:
        t.join()
    if errors:
        raise errors[0]


def _order(w: dict) -> tuple:
    return w["score"], w["attr"], w["kind"], w["threshold"] or 0.0, w["subset"] or []


def _best(found: list[dict]) -> list[dict]:
    out: dict[int, dict] = {}
    for w in found:
        if (old := out.get(w["node_id"])) is None or _order(w) < _order(old):
            out[w["node_id"]] = w
    return list(out.values())


class Scheduler:
    """Evaluates one level: calls are units of (leaves, attributes), each one or a few Spark jobs."""

    def __init__(self, schema: TreeSchema, p: Params, scheme: str, workers: int, window: int, trace: Trace):
        self.schema, self.p, self.scheme, self.workers, self.window, self.trace = schema, p, scheme, workers, window, trace
        self.level = 0

    def unit(self, frame: Blocks, leaves: list[dict], attrs: list[int], worker: int) -> list[dict]:
        start = time.perf_counter()
        own = frame if len(leaves) == self.width else _of(frame, leaves)
        got = search.winners(own, leaves, self.schema, self.p, attrs)
        self.trace.add(self.level, "E", leaves[0]["path"], len(attrs), worker, start, time.perf_counter())
        return got

    def _pool(self, units: list, run, fixed: bool = False) -> None:
        """Claim units in order under a lock, or by a fixed share."""
        at, lock = iter(units), threading.Lock()

        def work(w: int) -> None:
            if fixed:
                for u in units[w :: self.workers]:
                    run(u, w)
                return
            while True:
                with lock:
                    self.trace.locks += 1
                    u = next(at, None)
                if u is None:
                    return
                run(u, w)

        _workers(min(self.workers, max(1, len(units))), work)

    def __call__(self, frame: Blocks, leaves: list[dict]) -> list[dict]:
        self.width = len(leaves)
        d = len(self.schema.features)
        found: list[dict] = []
        save = lambda rows: found.extend(rows)  # noqa: E731  list.extend is atomic
        if self.scheme == "serial_presort":
            save(self.unit(frame, leaves, list(range(d)), 0))
        elif self.scheme == "record_partition":  # the workers share the records of one node at a time
            for x in leaves:
                save(self.unit(frame, [x], list(range(d)), 0))
                self.trace.barriers += 1
        elif self.scheme in ("level_barrier", "self_scheduling", "static_attributes", "guided"):
            units = [list(c) for c in chunks(d, self.workers, self.scheme)]
            self._pool(units, lambda u, w: save(self.unit(frame, leaves, u, w)), self.scheme == "static_attributes")
            self.trace.barriers += 2
        elif self.scheme in ("block_window", "sliding_window"):
            self._windows(frame, leaves, d, save)
        else:
            raise ValueError(self.scheme)
        self.level += 1
        return _best(found)

    def _windows(self, frame, leaves, d, save) -> None:
        """Units (leaf, attribute chunk); a leaf may start once the leaf ``window`` before it has its winner."""
        pack = -(-len(leaves) // MAX_UNITS)
        packs = [leaves[i : i + pack] for i in range(0, len(leaves), pack)]
        parts = [c for c in (list(range(w, d, self.workers)) for w in range(self.workers)) if c]
        won = [threading.Event() for _ in packs]
        left, lock = [len(parts)] * len(packs), threading.Lock()
        k, failed = self.window, threading.Event()

        def run(u, w) -> None:
            i, attrs = u
            before = i - k if self.scheme == "sliding_window" else i // k * k - 1
            if before >= 0:
                self.trace.waits += 1
                for j in [before] if self.scheme == "sliding_window" else range(before + 1):
                    while not won[j].wait(1):
                        if failed.is_set():
                            return
            try:
                save(self.unit(frame, packs[i], attrs, w))
            except BaseException:
                failed.set()
                raise
            with lock:
                left[i] -= 1
                last = left[i] == 0
            if last:  # the last worker to leave a leaf finds its winner
                self.trace.add(self.level, "W", packs[i][0]["path"], 0, w, time.perf_counter(), time.perf_counter())
                won[i].set()

        self._pool([(i, c) for i in range(len(packs)) for c in parts], run)
        self.trace.barriers += 1 if self.scheme == "sliding_window" else -(-len(packs) // k) + 1


def _of(work: Blocks, leaves: list[dict]) -> Blocks:
    return work.only([x["id"] for x in leaves])


def run_depth_first(frame: DataFrame | Blocks, schema: TreeSchema, p: Params, trace: Trace) -> growth.TreeModel:
    """One node at a time, left before right; each node's lists are made and sorted anew from its own rows."""
    model, work, level, p = growth.start(frame, schema, p)
    todo = [(work, x, 0) for x in level]
    while todo:
        work, leaf, depth = todo.pop()
        one = Scheduler(schema, p, "serial_presort", 1, 1, trace)
        one.level = depth
        work, kids = growth.step(model, _of(work, [leaf]), [leaf], depth, p, one)
        todo += [(work, x, depth + 1) for x in reversed(kids)]
    return model


def run_groups(frame: DataFrame | Blocks, schema: TreeSchema, p: Params, workers: int, window: int, trace: Trace, dynamic: bool, inner: str = "level_barrier") -> growth.TreeModel:
    """Groups of workers that own subtrees, each growing its leaves level by level with the inner scheme.

    After a level a group of several workers and leaves halves both, and each half goes on by itself.  A
    dynamic group that ends puts its workers on the FREE queue, and a group that ends a level takes all that
    wait there; a static group keeps its workers and its leaves.
    """
    model, work, level, p = growth.start(frame, schema, p)
    free: list[int] = []
    threads: list[InheritableThread] = []
    errors: list[BaseException] = []

    def launch(*own) -> None:
        t = InheritableThread(target=group, args=own)
        with trace.lock:
            threads.append(t)
        t.start()

    def group(team: list[int], work: Blocks, leaves: list[dict], depth: int) -> None:
        try:
            while leaves and not errors:
                mine = Trace()
                one = Scheduler(schema, p, inner, len(team), window, mine)
                one.level = depth
                work, leaves = growth.step(model, _of(work, leaves), leaves, depth, p, one)
                depth += 1
                with trace.lock:
                    trace.rows += [(*r[:4], team[r[4]], *r[5:]) for r in mine.rows]
                    trace.barriers, trace.locks, trace.waits = trace.barriers + mine.barriers, trace.locks + mine.locks, trace.waits + mine.waits
                    if dynamic and leaves:
                        trace.queue_checks += 1
                        team = team + free
                        free.clear()
                if len(team) > 1 and len(leaves) > 1:
                    m, w = (len(leaves) + 1) // 2, (len(team) + 1) // 2
                    launch(team[w:], work, leaves[m:], depth)
                    team, leaves = team[:w], leaves[:m]
            if dynamic:
                with trace.lock:
                    free.extend(team)
        except BaseException as e:  # noqa: BLE001  raised again below
            errors.append(e)

    launch(list(range(workers)), work, level, 0)
    at = 0
    while at < len(threads):  # a group is launched before the one that launches it ends
        threads[at].join()
        at += 1
    if errors:
        raise errors[0]
    return model


def run_scheme(frame: DataFrame | Blocks, schema: TreeSchema, scheme: str, workers: int = 2, window: int = 4, p: Params = Params()) -> tuple[growth.TreeModel, Trace]:
    """Grow with one scheme; local finishing is part of subtree schemes only."""
    trace = Trace()
    if scheme not in ("subtree_groups", "static_subtree"):
        p = Params(**{**p.__dict__, "local_rows": 0})
    if scheme == "depth_first_resort":
        return run_depth_first(frame, schema, p, trace), trace
    if scheme in ("subtree_groups", "static_subtree"):
        return run_groups(frame, schema, p, workers, window, trace, scheme == "subtree_groups"), trace
    return growth.grow(frame, schema, p, Scheduler(schema, p, scheme, workers, window, trace)), trace


def section_skew(frame: DataFrame, schema: TreeSchema, model: growth.TreeModel, attr: str, workers: int, levels: int = 3) -> DataFrame:
    """level, node, skew: largest over mean rows of a node in the equal range sections of one list."""
    from treegrow.operators.predict import node_path

    edges = kernels.range_bounds(frame, schema, workers)[attr]
    section = sum((F.when(F.col(attr) > e, 1).otherwise(0) for e in edges), F.lit(0))
    out = None
    for level in range(levels):
        placed = frame.select(node_path(model, level).alias("node"), section.alias("section")).groupBy("node", "section").count()
        one = placed.groupBy("node").agg((F.max("count") * workers / F.sum("count")).alias("skew"), F.sum("count").alias("n")).select(F.lit(level).alias("level"), "node", "n", "skew")
        out = one if out is None else out.unionAll(one)
    return out
