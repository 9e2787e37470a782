"""Attribute lists: the vertical layout, its one-time sort, row ids, and file bookkeeping."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from treegrow.session import cut
from treegrow.sources.workloads import TreeSchema


def assign_tid(df: DataFrame, order: list[str], partitions: int | None = None) -> DataFrame:
    """Add tid: the rank of a row under a total order, from 0, without a global window.

    The sorted rows are written first, so that partition numbers hold when a task is repeated; then each
    partition's count gives the offset of the next.
    """
    parts = partitions or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    placed = cut(df.repartitionByRange(parts, *order).sortWithinPartitions(*order).withColumn("_at", F.monotonically_increasing_id()))
    part, mask = F.shiftright("_at", 33), (1 << 33) - 1
    sizes = placed.groupBy(part.alias("_part")).count()
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each partition
    offsets = sizes.select("_part", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("_off"))
    joined = placed.withColumn("_part", part).join(F.broadcast(offsets), "_part")
    return joined.select((F.col("_off") + F.col("_at").bitwiseAND(F.lit(mask))).alias("tid"), *df.columns)


def build_lists(frame: DataFrame, schema: TreeSchema) -> DataFrame:
    """attr_id, node_id, num, cat, cls, tid: one row for each record and attribute (the setup phase)."""
    parts = []
    for k, a in enumerate(schema.features):
        num, cat = ("cast(null as double)", f"`{a}`") if a in schema.categorical else (f"`{a}`", "cast(null as int)")
        parts.append(f"{k}, {num}, {cat}")
    long = F.expr(f"stack({len(parts)}, {', '.join(parts)}) as (attr_id, num, cat)")
    return frame.select(F.lit(0).cast("long").alias("node_id"), "cls", "tid", long).select("attr_id", "node_id", "num", "cat", "cls", "tid")


def presort(alist: DataFrame, partitions: int | None = None) -> DataFrame:
    """Sort continuous lists once; categorical lists only travel with them."""
    parts = partitions or int(alist.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return alist.repartitionByRange(parts, "attr_id", "num", "tid").sortWithinPartitions("attr_id", "num", "tid")


def unsorted_neighbours(alist: DataFrame) -> DataFrame:
    """attr_id, n: neighbours of a list, in stored order, that are out of order (0 everywhere after presort)."""
    marked = alist.where("num is not null").withColumn("part", F.spark_partition_id()).withColumn("at", F.monotonically_increasing_id())
    over = Window.partitionBy("part", "attr_id").orderBy("at")
    return marked.withColumn("prev", F.lag("num").over(over)).groupBy("attr_id").agg(F.count_if(F.col("prev") > F.col("num")).alias("n"))


def split_lists(alist: DataFrame, probe: DataFrame) -> DataFrame:
    """Step S on the vertical layout: every list follows the probe (node_id, tid, side) to its children."""
    return alist.join(probe, ["node_id", "tid"]).withColumn("node_id", F.col("node_id") * 2 + F.when(F.col("side") == "L", 1).otherwise(2)).drop("side")


def label_slots(valid: list[bool], k: int, how: str = "relabel") -> list[str | None]:
    """Slot of each child of a level, in order; None for children that are pure.

    Children come in left, right pairs.  simple: slot by side and pair, holes where a child is pure;
    relabel: the valid children take the slots in turn.
    """
    names = [f"{'L' if s % 2 == 0 else 'R'}{s // 2}" for s in range(k)]
    if how == "simple":
        return [f"{'L' if n % 2 == 0 else 'R'}{n // 2 % max(1, k // 2)}" if v else None for n, v in enumerate(valid)]
    out, at = [], 0
    for v in valid:
        out.append(names[at % k] if v else None)
        at += v
    return out


def overlap_instances(labels: list[str | None]) -> int:
    """Neighbouring valid children in different slots: the places where work can overlap."""
    own = [x for x in labels if x is not None]
    return sum(a != b for a, b in zip(own, own[1:]))


def file_counts(d: int, p: int, k: int) -> dict[str, int]:
    """Temporary files of each scheme, separate by attribute and combined."""
    return {"four_file": 4 * d, "four_file_combined": 4, "window": 2 * k * d, "window_combined": 2 * k, "subtree": 4 * d * p, "subtree_combined": 4 * p}
